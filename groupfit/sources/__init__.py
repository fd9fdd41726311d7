"""Readers of tables and the frames that workloads start from."""
