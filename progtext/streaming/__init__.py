"""Structured Streaming forms: appends, rounds as micro-batches, windows over events."""
