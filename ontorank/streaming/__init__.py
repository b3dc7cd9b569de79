"""Structured Streaming over events: windows, late rows, standing queries."""
