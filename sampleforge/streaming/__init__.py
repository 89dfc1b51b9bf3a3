"""Streaming windows and stateful samples."""
