"""Incremental index segments."""
