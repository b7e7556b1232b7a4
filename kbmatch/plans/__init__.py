"""Fixtures, the engine's plans, workloads and the query catalogue."""
