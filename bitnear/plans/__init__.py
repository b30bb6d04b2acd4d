"""Partitioning, choice of plan, and measures."""
