"""Streams of events as streams of edges, windows and incrementally kept components."""
