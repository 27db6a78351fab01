"""Whole methods: brute force, the three baselines and the dual-safe search."""
