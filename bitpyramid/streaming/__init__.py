"""Streams of points: counts per node, sessions, and an index that grows by segments."""
