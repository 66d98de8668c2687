"""Graphs of event streams: windowed edge counts, successor edges with state, components by window, insertions."""
