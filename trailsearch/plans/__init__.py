"""Sequence search: plans."""
