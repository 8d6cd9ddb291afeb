"""Streaming maintenance of trigram counts."""
