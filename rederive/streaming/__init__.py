"""Structured Streaming: arrivals as extents, windows, late data and stateful operators."""
