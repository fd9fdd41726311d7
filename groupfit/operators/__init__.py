"""Grouping, placement, execution and measures."""
