"""Which rows belong to which node: a permutation of row numbers with a span per node.

Splitting a node scans its span from both ends and swaps misplaced pairs, so
both children are spans again and a node's rows are read without touching
others.
"""

from __future__ import annotations

from collections.abc import Callable

import numpy as np


def child_ids(node: int) -> tuple[int, int]:
    return 2 * node + 1, 2 * node + 2


class NodeIndex:
    def __init__(self, n: int):
        self.order = np.arange(n)
        self.span: dict[int, tuple[int, int]] = {0: (0, n)}

    def rows(self, node: int) -> np.ndarray:
        lo, hi = self.span.get(node, (0, 0))
        return self.order[lo:hi]

    def split(self, node: int, goes_left: np.ndarray | Callable[[np.ndarray], np.ndarray]) -> tuple[tuple[int, int], tuple[int, int]]:
        """Rearrange a node's span; returns the spans of both children.

        ``goes_left`` answers for every row number, or is a function that answers
        for the row numbers of the span.  The k-th misplaced row from the left
        meets the k-th misplaced row from the right: all swaps of the two-ended
        scan at once.
        """
        lo, hi = self.span.get(node, (0, 0))
        part = self.order[lo:hi]
        left = goes_left(part) if callable(goes_left) else goes_left[part]
        middle = int(left.sum())
        wrong_left = np.flatnonzero(~left[:middle])
        wrong_right = middle + np.flatnonzero(left[middle:])[::-1]
        part[wrong_left], part[wrong_right] = part[wrong_right], part[wrong_left].copy()
        a, b = child_ids(node)
        self.span[a], self.span[b] = (lo, lo + middle), (lo + middle, hi)
        return self.span[a], self.span[b]
