"""Part of stackline: streaming."""
