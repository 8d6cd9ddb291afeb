"""Random-walk proximity on large graphs, where the next hop may depend on the current and the previous node."""
