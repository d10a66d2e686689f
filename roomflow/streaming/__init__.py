"""Streaming ingestion and the running ranking."""
