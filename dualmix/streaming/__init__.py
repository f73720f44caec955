"""Streaming counters, joins and context updates."""
