"""Dense reference of all measures on a small graph, step for step."""

from math import comb

import numpy as np


class Dense:
    def __init__(self, edges, n, alpha):
        self.n, self.ends = n, [(a, b) for a, b, _ in edges]
        w = np.zeros((n, n))
        for a, b, x in edges:
            w[a, b] += x
        self.p = w / np.maximum(w.sum(1, keepdims=True), 1e-300)
        m = len(edges)
        self.h, self.e, self.m = np.zeros((n, m)), np.zeros((m, n)), np.zeros((m, m))
        for u, (i, j) in enumerate(self.ends):
            self.h[i, u], self.e[u, j] = self.p[i, j], 1
            for v, (a, k) in enumerate(self.ends):
                if a == j:
                    self.m[u, v] = (1 - alpha) * self.p[j, k] + alpha * self.p[i, k]
        self.m /= np.maximum(self.m.sum(1, keepdims=True), 1e-300)

    def rank(self, jump, c, steps):
        s0 = s = self.h.T @ jump
        for _ in range(steps):
            s = c * self.m.T @ s + (1 - c) * s0
        return c * self.e.T @ s + (1 - c) * jump

    def hops(self, a):
        return np.eye(self.n) if a == 0 else self.h @ np.linalg.matrix_power(self.m, a - 1) @ self.e

    def simrank(self, q, c, eta):
        return sum((1 - c) * c**a * self.hops(a) @ self.hops(a)[q] for a in range(eta + 1))

    def star(self, q, c, length):
        return sum((1 - c) * (c / 2) ** (a + b) * comb(a + b, a) * self.hops(b) @ self.hops(a)[q] for a in range(length + 1) for b in range(length + 1 - a))
