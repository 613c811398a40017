"""The tile index and the range retrievals over it."""
