"""Byte-window hashing over Arrow buffers: anchors (window minima) of every fixed-length string, in numpy."""

from __future__ import annotations

import numpy as np
import pyarrow as pa

SLICE = 1 << 18
_rng = np.random.default_rng(20240501)
_BYTE = _rng.integers(1, 1 << 63, 256, dtype=np.uint64)
_MIX = _rng.integers(1, 1 << 63, 7, dtype=np.uint64) | np.uint64(1)


def doubled(values: np.ndarray, levels: int) -> list[np.ndarray]:
    """Hashes of all windows of 1, 2, 4 .. 2**levels bytes; entry i of a level starts at byte i."""
    out = [_BYTE[values]]
    for k in range(levels):
        h = out[-1]
        half = 1 << k
        if len(h) <= half:
            break
        nxt = h[:-half] * _MIX[k]
        nxt += h[half:]
        nxt ^= nxt >> np.uint64(29)
        nxt *= _MIX[k + 1]
        nxt ^= nxt >> np.uint64(32)
        out.append(nxt)
    return out


def text_buffer(col: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """(bytes of all texts, n + 1 offsets) of a string or binary array without copying."""
    wide = pa.types.is_large_string(col.type) or pa.types.is_large_binary(col.type)
    off = np.frombuffer(col.buffers()[1], np.int64 if wide else np.int32)[col.offset : col.offset + len(col) + 1].astype(np.int64)
    data = col.buffers()[2]
    raw = np.frombuffer(data, np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    return raw[off[0] : off[-1]], off - off[0]


def gram_bytes(length: int) -> int:
    """Bytes of the grams among which a string's anchor is chosen: a power of two, at most 64."""
    return 1 << max(0, min(6, (length // 4).bit_length() - 1))


def anchors(raw: np.ndarray, off: np.ndarray, length: int) -> tuple[np.ndarray, ...]:
    """Anchors of all strings of ``length`` bytes inside documents: (doc, hash, position, first start, last start).

    The anchor of a string is the leftmost of the least gram hashes in it, so it depends on the string alone; equal
    strings have equal anchors at equal distance. Each start belongs to one anchor, and an anchor's starts are a run.
    """
    gram = gram_bytes(length)
    span = length - gram + 1
    found = []
    for lo in range(0, max(0, len(raw) - length + 1), SLICE):
        piece = raw[lo : lo + SLICE + length - 1]
        h = doubled(piece, gram.bit_length() - 1)[-1]
        starts = len(piece) - length + 1
        key = (h & np.uint64(0xFFFFFFFFFF000000)) | np.arange(len(h), dtype=np.uint64)
        rows = -(-len(key) // span)
        padded = np.full(rows * span, np.iinfo(np.uint64).max, np.uint64)
        padded[: len(key)] = key
        grid = padded.reshape(rows, span)
        ahead = np.minimum.accumulate(grid, axis=1).ravel()
        back = np.minimum.accumulate(grid[:, ::-1], axis=1)[:, ::-1].ravel()
        at = (np.minimum(back[:starts], ahead[span - 1 : span - 1 + starts]) & np.uint64(0xFFFFFF)).astype(np.int64)
        s = np.arange(lo, lo + starts)
        doc = np.searchsorted(off, s, side="right") - 1
        ok = s + length <= off[doc + 1]
        s, at, doc = s[ok], at[ok], doc[ok]
        if not len(s):
            continue
        new = np.ones(len(s), bool)
        new[1:] = (at[1:] != at[:-1]) | (doc[1:] != doc[:-1])
        first = np.flatnonzero(new)
        last = np.append(first[1:], len(s)) - 1
        found.append((doc[first], h[at[first]].view(np.int64), at[first] + lo, s[first], s[last]))
    if not found:
        z = np.zeros(0, np.int64)
        return z, z, z, z, z
    return tuple(np.concatenate(x) for x in zip(*found))
