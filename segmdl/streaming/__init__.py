"""Incremental statistics and scoring of streams."""
