"""Range-query workloads over 2-D points, answered from a pyramid of compressed bitmaps."""
