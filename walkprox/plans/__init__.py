"""Iteration, storage of intermediate results, and choice of strategy."""
