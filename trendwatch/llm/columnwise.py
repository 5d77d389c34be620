"""Column-wise construction over many aligned texts: one symbol per text and round.

All texts of a group are aligned at a shared column. Rounds run from the last column to the first. In each round every
text puts one symbol in front of what it has; the texts' order (by group, then by what they have so far) follows by a
stable sort on that symbol, exactly as the last-to-first mapping of a collection Burrows-Wheeler transform does, and the
common prefix of neighbours follows by a range minimum over the old order. Kept per neighbour pair is the column of
first mismatch, so a pair shares at least L symbols from column c on when that column is c + L or more.
Memory is one matrix of symbols; no suffix of an earlier round is kept, since only texts at one column are compared.
"""

from __future__ import annotations

import numpy as np

PAD = 255  # never a byte of UTF-8


def shared_strings(group: np.ndarray, lead: np.ndarray, texts: list, length: int) -> np.ndarray:
    """Boolean matrix [start column, text]: the ``length`` symbols from there on also stand in another text of its group.

    group: non-decreasing ids; lead: symbols before the alignment column, at most ``max(lead)``; row r of the result is
    the start ``max(lead) - r`` symbols before the alignment.
    """
    n, most = len(texts), int(lead.max(initial=0))
    width = max((most - int(a) + len(t) for a, t in zip(lead, texts)), default=0)
    grid = np.full((n, width), PAD, np.uint8)
    for i in range(n):
        at = most - lead[i]
        grid[i, at : at + len(texts[i])] = np.frombuffer(texts[i], np.uint8)
    columns = np.ascontiguousarray(grid.T)
    del grid
    base = np.cumsum(np.r_[0, group[1:] != group[:-1]]).astype(np.int32) * 256
    order = np.arange(n, dtype=np.int32)
    miss = np.full(n + 1, width, np.int32)
    hit = np.zeros((most + 1, n), bool)
    for c in range(width - 1, -1, -1):
        key = base + columns[c][order]
        if n > 1 and not np.all(key[1:] >= key[:-1]):
            perm = np.argsort(key, kind="stable")
            order, key = order[perm], key[perm]
            least = np.minimum.reduceat(miss, perm + 1)[:-1]
        else:
            least = miss[1:n]
        same = (key[1:] == key[:-1]) & (key[1:] & 255 != PAD)
        miss[1:n] = np.where(same, least, c)
        if c <= most:
            far = miss[1:n] >= c + length
            if far.any():
                t = np.flatnonzero(far)
                hit[c, order[t]] = True
                hit[c, order[t + 1]] = True
    return hit


def runs(hit: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(text, first row, last row) of the maximal runs of true cells in each column of ``hit``."""
    grid = np.zeros((hit.shape[1], hit.shape[0] + 2), np.int8)
    grid[:, 1:-1] = hit.T
    step = np.diff(grid, axis=1)
    text, first = np.nonzero(step == 1)
    return text, first, np.nonzero(step == -1)[1] - 1
