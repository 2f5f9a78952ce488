"""Sliding windows and update cycles."""
