"""Graphs and index maintenance on streams."""
