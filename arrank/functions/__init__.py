"""Rank specifications, the dual mapping and SQL functions."""
