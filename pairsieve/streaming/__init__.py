"""Structured Streaming forms of the rules, the deduplication and the scores."""
