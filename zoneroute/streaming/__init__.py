"""Structured Streaming operators around zones and answers."""
