"""Simple-8b word-aligned coding of unsigned integers, encoded and decoded in numpy.

A 64-bit word holds a selector in its top 4 bits. Selector s of 1..14 packs COUNT[s] values of BITS[s] bits each, first
value lowest. Selector 0 is the escape: the next word is one raw value of up to 64 bits. Values are cut into blocks of
a fixed count, each begins at a word of its own, and a table has the first word of every block, so that all blocks are
decoded at once (and any one alone).
"""

from __future__ import annotations

import numpy as np

BLOCK = 256
SEGMENT = 1 << 19
# Selector 1..14 -> values a word, bits a value
COUNT = np.array([1, 60, 30, 20, 15, 12, 10, 8, 7, 6, 5, 4, 3, 2, 1])
BITS = np.array([64, 1, 2, 3, 4, 5, 6, 7, 8, 10, 12, 15, 20, 30, 60])


def _width(v: np.ndarray) -> np.ndarray:
    """How many of the selectors' widths are too narrow for each value."""
    if len(v) and v.max() < len(_SMALL):
        return _SMALL[v]
    out = np.zeros(len(v), np.int8)
    for b in BITS[1:]:
        out += v >> np.uint64(b) > 0
    return out


_SMALL = np.zeros(0, np.int8)
_SMALL = _width(np.arange(1 << 16, dtype=np.uint64))


def encode(values: np.ndarray, block: int = BLOCK) -> tuple[np.ndarray, np.ndarray]:
    """(words, first word of each block and the number of words at the end); a bounded number of values at a time."""
    step = max(1, SEGMENT // block) * block
    parts = [_encode(values[lo : lo + step], block) for lo in range(0, len(values), step)]
    if not parts:
        return np.zeros(0, np.uint64), np.zeros(1, np.uint64)
    base = np.append(0, np.cumsum([len(w) for w, _ in parts])).astype(np.uint64)
    offsets = [o[:-1] + b for (_, o), b in zip(parts, base)]
    return np.concatenate([w for w, _ in parts]), np.concatenate([*offsets, base[-1:]])


def _selectors(need: np.ndarray) -> np.ndarray:
    """For a word that began at each value: the selector that takes most values, 0 for the escape.

    The widest of the next c values is found for every c that a selector packs, each from two shorter runs. A selector
    that fits leaves those with fewer, wider places fitting, so the number of fitting ones tells the first.
    """
    widest, fits = {1: need}, np.zeros(len(need), np.int8)
    for c in sorted(set(COUNT[1:].tolist()) - {1}):
        a = max(k for k in widest if k < c)
        b = min(k for k in widest if k >= c - a)  # the two runs may overlap
        x, y = widest[a], widest[b][c - b :]
        widest[c] = np.zeros_like(need)
        n = min(len(x), len(y))
        np.maximum(x[:n], y[:n], out=widest[c][:n])
    for s in range(1, 15):
        fits += widest[int(COUNT[s])] < s
    return np.where(fits, 15 - fits, 0)


def _encode(values: np.ndarray, block: int) -> tuple[np.ndarray, np.ndarray]:
    n, blocks = len(values), -(-len(values) // block)
    if not n:
        return np.zeros(0, np.uint64), np.zeros(1, np.uint64)
    row = block + int(COUNT[1])  # every block is followed by zeros: its last word may hold fewer values
    v = np.zeros((blocks, row), np.uint64)
    whole = n // block
    v[:whole, :block] = values[: whole * block].reshape(whole, block)
    v[whole:, : n - whole * block] = values[whole * block :]
    v = v.ravel()
    how = _selectors(_width(v))
    pos = np.arange(blocks) * row
    ends = pos + np.minimum(block, n - np.arange(blocks) * block)
    begins = np.zeros(len(v), bool)
    while len(pos):
        begins[pos] = True
        pos = pos + COUNT[how[pos]]
        live = pos < ends
        pos, ends = pos[live], ends[live]
    first = np.flatnonzero(begins)
    sel = how[first]
    slots = 1 + (sel == 0)
    place = np.cumsum(slots) - slots
    words = np.zeros(int(slots.sum()), np.uint64)
    for s in range(1, 15):
        k = np.flatnonzero(sel == s)
        if len(k):
            at, word = first[k], np.full(len(k), np.uint64(s << 60))
            for j in range(int(COUNT[s])):
                word |= v[at + j] << np.uint64(j * int(BITS[s]))
            words[place[k]] = word
    k = np.flatnonzero(sel == 0)
    words[place[k] + 1] = v[first[k]]
    offsets = np.append(place[first % row == 0], len(words)).astype(np.uint64)
    return words, offsets


def decode(words: np.ndarray, offsets: np.ndarray, n: int, block: int = BLOCK) -> np.ndarray:
    """The ``n`` values; all blocks of a segment at once."""
    off, step = offsets.astype(np.int64), max(1, SEGMENT // block)
    parts = [_decode(words[off[lo] : off[min(lo + step, len(off) - 1)]], off[lo : lo + step + 1] - off[lo], block) for lo in range(0, len(off) - 1, step)]
    return np.concatenate(parts)[:n] if parts else np.zeros(0, np.uint64)


def _decode(words: np.ndarray, off: np.ndarray, block: int) -> np.ndarray:
    """Values of whole blocks; behind the last value of all stand zeros."""
    blocks, row = len(off) - 1, block + int(COUNT[1])  # a block's last word may run beyond it
    out = np.zeros(blocks * row, np.uint64)
    sel, which = (words >> np.uint64(60)).astype(np.int8), np.repeat(np.arange(blocks), np.diff(off))
    head = np.arange(len(words))
    escaped = np.flatnonzero(sel == 0)
    if len(escaped):  # a raw word may look like anything, so escapes are told apart in order
        raw = np.zeros(len(words), bool)
        for i in escaped:
            if not raw[i] and i + 1 < len(words):
                raw[i + 1] = True
        head = np.flatnonzero(~raw)
        sel, which = sel[head], which[head]
    count = COUNT[sel]
    before = np.cumsum(count) - count
    at = which * row + before - before[np.searchsorted(head, off[:-1])][which]
    for s in range(1, 15):
        k = np.flatnonzero(sel == s)
        if len(k):
            word, mask, a = words[head[k]], np.uint64((1 << int(BITS[s])) - 1), at[k]
            for j in range(int(COUNT[s])):
                out[a + j] = word >> np.uint64(j * int(BITS[s])) & mask
    k = np.flatnonzero(sel == 0)
    out[at[k]] = words[head[k] + 1]
    return out.reshape(blocks, row)[:, :block].ravel()
