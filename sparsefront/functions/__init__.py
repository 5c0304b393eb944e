"""Semirings and user-defined functions."""
