"""Part of edgestream: functions."""
