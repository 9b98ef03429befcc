"""Structured Streaming over planes: windows, sessions, late rows, deduplication, running digests."""
