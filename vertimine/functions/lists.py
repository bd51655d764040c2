"""Kernels on sorted transaction lists: tid form, diff form, and the mixed forms between them."""

from __future__ import annotations

import numpy as np

TIDS, DIFFS = "t", "d"
JOINT = 1 << 16


def minus(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Sorted a without b."""
    if not len(a) or not len(b):
        return a
    at = np.searchsorted(b, a)
    at[at == len(b)] = 0
    return a[b[at] != a]


def both(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Sorted intersection; the shorter list is looked up in the longer."""
    if len(a) > len(b):
        a, b = b, a
    if not len(a):
        return a
    at = np.searchsorted(b, a)
    at[at == len(b)] = 0
    return a[b[at] == a]


def extend(x: tuple, y: tuple, wanted: str, size=len) -> tuple[int, str, np.ndarray]:
    """(support, form, list) of prefix+x+y from members x, y = (item, support, form, list) of one class; ``size`` counts the transactions of a list.

    The form that cannot be had from the two at hand (a diff list needs t(x) or both diffs) falls back to the other."""
    _, sx, fx, lx = x
    _, sy, fy, ly = y
    if fx == TIDS and fy == TIDS:
        if wanted == DIFFS:
            d = minus(lx, ly)
            return sx - size(d), DIFFS, d
        t = both(lx, ly)
        return size(t), TIDS, t
    if fx == DIFFS and fy == DIFFS:
        d = minus(ly, lx)
        return sx - size(d), DIFFS, d
    if fx == TIDS:  # y by its diff list
        if wanted == DIFFS:
            d = both(lx, ly)
            return sx - size(d), DIFFS, d
        t = minus(lx, ly)
        return size(t), TIDS, t
    t = minus(ly, lx)  # x by its diff list, y by its tids
    return size(t), TIDS, t


def form_for(layout: str, level: int, px: int, pxy: int | None = None) -> str:
    """Form wanted for a child at ``level``: 'diffs', 'tids', 'diff_from_K' or 'adaptive' (diffs pay if the support at least halves the loss)."""
    if layout in ("diffs", "rootdiff"):
        return DIFFS
    if layout.startswith("diff_from_"):
        return DIFFS if level >= int(layout.rsplit("_", 1)[1]) else TIDS
    if layout == "adaptive" and pxy is not None:
        return DIFFS if px <= 2 * pxy else TIDS
    return TIDS


class Groups:
    """Transactions of one class, equal ones as one group: lists hold group numbers, sizes and signatures are those of the transactions.

    n counts the transactions of each group, h holds the exclusive or of two hashes of their tids, so equal sets of transactions have equal signatures in every class."""

    def __init__(self, n, h1, h2):
        self.n, self.h1, self.h2 = np.asarray(n, np.int64), np.asarray(h1, np.int64), np.asarray(h2, np.int64)

    def size(self, groups: np.ndarray) -> int:
        return int(self.n[groups].sum())

    def sign(self, groups: np.ndarray) -> tuple[int, int]:
        return int(np.bitwise_xor.reduce(self.h1[groups])), int(np.bitwise_xor.reduce(self.h2[groups]))

    def supports(self, members: list):
        """For members of one form, with few groups and entries in all: a function from a place to the supports that its member has with each later one, from all lists at once. Else None."""
        length = np.array([len(m[3]) for m in members])
        if len(members) < 3 or len({m[2] for m in members}) > 1 or max(length.sum(), len(self.n)) > JOINT:
            return None
        tids, entries = members[0][2] == TIDS, np.concatenate([m[3] for m in members])
        n, ends = self.n[entries], np.cumsum(length)

        def of(i: int) -> list[int]:
            mine = np.zeros(len(self.n), bool)
            mine[members[i][3]] = True
            inside = mine[entries[ends[i]:]]
            total = np.concatenate(([0], np.cumsum(n[ends[i]:] * (inside if tids else ~inside))))
            part = np.diff(total[ends[i:] - ends[i]])
            return (part if tids else members[i][1] - part).tolist()

        return of
