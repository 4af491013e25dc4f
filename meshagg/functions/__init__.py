"""Part of meshagg: functions."""
