"""Sequence search: operators."""
