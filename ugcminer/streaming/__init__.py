"""Structured Streaming forms of the feed, the queue and the windows."""
