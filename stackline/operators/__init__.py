"""Part of stackline: operators."""
