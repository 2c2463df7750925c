"""Structured Streaming: the maintenance agent and streaming views of events."""
