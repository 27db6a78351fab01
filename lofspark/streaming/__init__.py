"""Streams of points: the batch answer of each closed window."""
