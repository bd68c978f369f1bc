"""Continuous synopses over Structured Streaming."""
