"""Part of stackline: plans."""
