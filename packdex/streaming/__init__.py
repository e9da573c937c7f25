"""Structured Streaming: ingestion into a live index, event-time statistics of the change stream, and stateful operators."""
