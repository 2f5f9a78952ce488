"""Measures, workloads and the registered queries."""
