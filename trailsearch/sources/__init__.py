"""Sequence search: sources."""
