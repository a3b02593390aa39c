"""Graphs from tables, and other sources and sinks."""
