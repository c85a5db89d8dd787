"""Streams of edges: windows, noisy releases and estimates per closed window."""
