"""Structured Streaming forms of acquisition, rates and incremental indexing."""
