"""Structured Streaming forms of the log and document operators."""
