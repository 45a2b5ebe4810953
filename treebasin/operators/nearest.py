"""Nearest points in one task's memory, by buckets that grow until the nearest is sure."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np

#: Candidates worked on at once.
BLOCK = 1 << 18


def _met(px: np.ndarray, py: np.ndarray, qx: np.ndarray, qy: np.ndarray, side: int) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """(p, q, d2) in blocks: points and the targets in the 3 x 3 buckets around. A point's targets share a block."""
    bx, by, cx, cy = px // side, py // side, qx // side, qy // side
    x0, y0 = min(bx.min(), cx.min()) - 1, min(by.min(), cy.min()) - 1
    wide = max(by.max(), cy.max()) - y0 + 2
    code = (cx - x0) * wide + cy - y0
    order = np.argsort(code, kind="stable")
    code = code[order]
    at = ((bx - x0) * wide + by - y0)[:, None] + np.arange(-1, 2) * wide
    lo, hi = np.searchsorted(code, at - 1), np.searchsorted(code, at + 1, side="right")
    wide = (hi - lo).sum(axis=1)
    total, first = np.cumsum(wide), 0
    while first < len(px):
        done = total[first - 1] if first else 0
        last = max(first + 1, int(np.searchsorted(total, done + BLOCK, side="right")))
        n = (hi[first:last] - lo[first:last]).ravel()
        q = np.repeat(lo[first:last].ravel() - (np.cumsum(n) - n), n)
        q = order[q + np.arange(len(q))]
        p = np.repeat(np.arange(first, last), wide[first:last])
        yield p, q, (px[p] - qx[q]) ** 2 + (py[p] - qy[q]) ** 2
        first = last


def nearest(px: np.ndarray, py: np.ndarray, qx: np.ndarray, qy: np.ndarray, side: int, reach: int, earlier: bool = False) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(p, q, d2): each point's nearest targets within ``reach``, all that are equally near, sorted by p and q. ``earlier``: targets are the points, and only those before a point count.

    Buckets of ``side`` first; a point that something beyond their border could be nearer to goes on with buckets twice as wide.
    """
    left, found = np.arange(len(px)), [(np.empty(0, "int64"),) * 3]
    while len(left) and len(qx):
        x, y = px[left], py[left]
        best, parts = np.full(len(left), np.iinfo("int64").max), []
        for p, q, d2 in _met(x, y, qx, qy, side):
            ok = d2 <= reach * reach
            if earlier:
                ok &= q < left[p]
            p, q, d2 = p[ok], q[ok], d2[ok]
            if len(p):
                at = np.flatnonzero(np.append(True, p[1:] != p[:-1]))
                low = np.minimum.reduceat(d2, at)
                best[p[at]] = low
                ok = d2 == np.repeat(low, np.diff(np.append(at, len(p))))
                parts.append((p[ok], q[ok], d2[ok]))
        edge = np.minimum.reduce([e for c in (x, y) for e in (c % side + side + 1, 2 * side - c % side)])
        sure = (best < edge * edge) | (side >= reach)
        for p, q, d2 in parts:
            ok = sure[p]
            found.append((left[p[ok]], q[ok], d2[ok]))
        left, side = left[~sure], side * 2
    p, q, d2 = (np.concatenate(c) for c in zip(*found, strict=True))
    order = np.lexsort((q, p))
    return p[order], q[order], d2[order]
