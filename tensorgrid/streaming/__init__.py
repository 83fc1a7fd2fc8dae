"""Structured Streaming: tensors from event streams, deduplication, scoring, model refresh."""
