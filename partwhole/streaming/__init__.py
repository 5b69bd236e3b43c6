"""Percentages while rows arrive."""
