"""Portable scalar functions."""
