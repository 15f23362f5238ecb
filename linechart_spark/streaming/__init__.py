"""Structured Streaming upkeep of pages and windowed samplers."""
