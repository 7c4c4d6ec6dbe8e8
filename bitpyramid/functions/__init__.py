"""Column functions and the bitmap codec."""
