"""Incremental index and standing queries over events."""
