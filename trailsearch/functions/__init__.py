"""Sequence search: functions."""
