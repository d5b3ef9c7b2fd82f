"""Part of stackline: sources."""
