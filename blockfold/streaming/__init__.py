"""Edges as streams: windows, duplicates, state, summaries per window."""
