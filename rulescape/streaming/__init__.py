"""Structured Streaming: periods that close as data arrive."""
