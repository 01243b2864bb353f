"""Sequence search: streaming."""
