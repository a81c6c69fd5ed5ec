"""Incremental change counts and linkage."""
