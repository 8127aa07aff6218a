"""Structured Streaming: query streams that drive adaptation, windows over events, and stateful merge triggers."""
