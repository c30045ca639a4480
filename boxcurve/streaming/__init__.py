"""Structured Streaming: boxes from event streams, appends, probes of streams."""
