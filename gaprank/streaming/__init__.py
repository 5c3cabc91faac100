"""Structured Streaming forms of the counts and of event windows."""
