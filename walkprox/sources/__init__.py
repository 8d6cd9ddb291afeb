"""Readers and writers of graphs, and graphs built from tables."""
