"""Structured Streaming: windows, duplicates, late rows, parsing, corrections."""
