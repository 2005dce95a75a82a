"""Structured Streaming forms of the miners and event-time operators."""
