"""Inputs, query relations and index tables."""
