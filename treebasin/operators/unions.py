"""Sets and pointers of bounded size in one task's memory."""

from __future__ import annotations

import numpy as np

#: Rows up to which one task takes a whole edge or pointer table; beyond, the distributed rounds run.
SMALL = 1 << 20


class Union:
    """Disjoint sets over 0..n-1 that take many links at once; every root is the smallest of its set."""

    def __init__(self, n: int) -> None:
        self.parent = np.arange(n)

    def link(self, a: np.ndarray, b: np.ndarray) -> None:
        while True:
            ra, rb = self.parent[a], self.parent[b]
            apart = ra != rb
            if not apart.any():
                return
            a, b, ra, rb = a[apart], b[apart], ra[apart], rb[apart]
            np.minimum.at(self.parent, np.maximum(ra, rb), np.minimum(ra, rb))
            while not np.array_equal(up := self.parent[self.parent], self.parent):
                self.parent = up


def jump(nodes: np.ndarray, to: np.ndarray) -> np.ndarray:
    """The end of each node's pointers; every target is a node."""
    order = np.argsort(nodes)
    at = order[np.searchsorted(nodes[order], to)]
    for _ in range(64):
        if np.array_equal(after := at[at], at):
            return nodes[at]
        at = after
    raise RuntimeError("pointers do not end: is there a cycle?")
