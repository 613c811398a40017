"""Where points and requests come from."""
