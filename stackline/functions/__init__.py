"""Part of stackline: functions."""
