"""Links of one tile pair, kept as a forest so that a dense group costs one edge a node."""

from __future__ import annotations

import numpy as np


class Forest:
    """Union of index pairs in bulk; the root of a tree is its smallest index."""

    def __init__(self, n: int):
        self.root = np.arange(n)

    def link(self, i: np.ndarray, j: np.ndarray) -> None:
        while len(i):
            a, b = self.root[i], self.root[j]
            apart = a != b
            if not apart.any():
                return
            i, j, a, b = i[apart], j[apart], a[apart], b[apart]
            low = np.minimum(a, b)
            np.minimum.at(self.root, a, low)
            np.minimum.at(self.root, b, low)
            while True:
                up = self.root[self.root]
                if (up == self.root).all():
                    break
                self.root = up
