"""Readers of articles and snapshots, and sinks."""
