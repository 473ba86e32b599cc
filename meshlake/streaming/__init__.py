"""Streaming forms of the measures, snapshots and the coalescing buffer."""
