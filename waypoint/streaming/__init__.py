"""Arriving points and requests: windows, sessions, late rows, standing requests, and routes in micro-batches."""
