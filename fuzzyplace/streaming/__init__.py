"""Structured Streaming: standing range queries and signature upkeep."""
