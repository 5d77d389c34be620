"""Exact byte-pair segmentation as a max-plus problem over a lattice of pieces.

A segmentation into pieces is the one that merging yields exactly when every two neighbouring pieces stay apart when
merged on their own. So give a path through the lattice weight 0 where each pair of neighbours stays apart and minus
infinity elsewhere: the only path of weight 0 is the answer, and it can be found from any cut of the text by transfer
matrices. The state at a cut is the piece that crosses or ends at it. Entries are only 0 and minus infinity, so a row
of a matrix is a bit set, its max-plus product is an or of ands, and it is associative.

Pieces never cross the start of a word (the vocabulary is checked), so between a chunk's first and last word start
there is one state: its matrix is the outer sum of a head and a tail, and the body is encoded by the library.
"""

from __future__ import annotations

import re
from functools import lru_cache

import numpy as np
import pyarrow as pa

BLANK = "▁"
Edge = tuple[int, int, int]  # start, end, piece (-1: a character by its bytes)
_WORD = re.compile(f"(?<!{BLANK}){BLANK}")


class Pieces:
    def __init__(self, path: str):
        from sentencepiece import SentencePieceProcessor

        self.sp = SentencePieceProcessor(model_file=path)
        n = self.sp.get_piece_size()
        odd = lambda i: self.sp.is_control(i) or self.sp.is_unknown(i) or self.sp.is_byte(i) or self.sp.is_unused(i)
        self.name = [self.sp.id_to_piece(i) for i in range(n)]
        self.ids = {p: i for i, p in enumerate(self.name) if not odd(i)}
        self.score = {p: self.sp.get_score(i) for p, i in self.ids.items()}
        self.byte = {int(self.name[i][3:5], 16): i for i in range(n) if self.sp.is_byte(i)}
        values = {i: bytes([b]) for b, i in self.byte.items()}
        self.bytes_of = pa.array([values.get(i, p.replace(BLANK, " ").encode() if p in self.ids else b"") for i, p in enumerate(self.name)], pa.large_binary())
        if any(_WORD.search(p, 1) for p in self.ids):
            raise ValueError("pieces of this vocabulary cross the starts of words")
        self.longest = max(map(len, self.ids))
        self.merged = lru_cache(1 << 18)(self._merged)
        self.apart = lru_cache(1 << 20)(self._apart)

    def _merged(self, text: str) -> tuple[str, ...]:
        """Merging by best score, leftmost first."""
        s, score = list(text), self.score
        while len(s) > 1:
            best, k = max(((score.get(s[i] + s[i + 1], -np.inf), -i) for i in range(len(s) - 1)))
            if best == -np.inf:
                break
            s[-k : 2 - k] = ["".join(s[-k : 2 - k])]
        return tuple(s)

    def _apart(self, a: int, b: int) -> bool:
        return a < 0 or b < 0 or self.merged(self.name[a] + self.name[b]) == (self.name[a], self.name[b])

    def starting(self, text: str, at: int) -> list[Edge]:
        """Edges of the lattice that start at a place: whole pieces, or the character's bytes where it is no piece."""
        out = []
        for n in range(1, min(self.longest, len(text) - at) + 1):
            i = self.ids.get(text[at : at + n])
            if i is not None and len(self.merged(self.name[i])) == 1:
                out.append((at, at + n, i))
        if text[at] not in self.ids:
            out.append((at, at + 1, -1))
        return out

    def crossing(self, text: str, cut: int) -> list[Edge]:
        """The states at a cut, in a fixed order: edges that start before it and end at or after it."""
        return [e for s in range(max(0, cut - self.longest), cut) for e in self.starting(text, s) if e[1] >= cut]

    def forward(self, text: str, sources: list[tuple[int, Edge | None, int]], stop: int) -> dict[int, dict[Edge | None, int]]:
        """Bit sets of the sources from which paths of weight 0 reach each edge, by end; edges start before ``stop``."""
        at: dict[int, dict[Edge | None, int]] = {}
        for pos, edge, bits in sources:
            at.setdefault(pos, {})[edge] = bits
        for pos in range(min(at, default=stop), stop):
            here = at.get(pos)
            if not here:
                continue
            for new in self.starting(text, pos):
                bits = 0
                for old, b in here.items():
                    if old is None or self.apart(old[2], new[2]):
                        bits |= b
                if bits:
                    ends = at.setdefault(new[1], {})
                    ends[new] = ends.get(new, 0) | bits
        return at

    def path(self, text: str, source: tuple[int, Edge | None], target: Edge | int, stop: int) -> list[Edge]:
        """Edges of the path from a source to an edge, or to a place (any edge that ends there)."""
        at = self.forward(text, [(*source, 1)], stop)
        if isinstance(target, int):
            if target == source[0]:
                return []
            target = next(iter(at[target]))
        out = [target]
        while out[-1][0] != source[0]:
            out.append(next(e for e in at[out[-1][0]] if e[1] > source[0] and self.apart(e[2], out[-1][2])))
        return out[::-1]

    def expand(self, text: str, edges: list[Edge]) -> list[int]:
        return [i for s, e, p in edges for i in ([p] if p >= 0 else [self.byte[b] for b in text[s:e].encode()])]

    def decode(self, ids: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(bytes of all ids one after another, their edges): a gather over the vocabulary's bytes."""
        found = self.bytes_of.take(pa.array(ids, pa.int32()))
        edge = np.frombuffer(found.buffers()[1], np.int64)[: len(ids) + 1] if len(ids) else np.zeros(1, np.int64)
        return np.frombuffer(found.buffers()[2] or b"", np.uint8), edge


def product(a: list[int], b: list[int]) -> list[int]:
    """Max-plus product: entry j of a matrix is the set of in-states from which out-state j is reached."""
    out = []
    for through in b:
        bits, k = 0, 0
        while through:
            if through & 1:
                bits |= a[k]
            through >>= 1
            k += 1
        out.append(bits)
    return out
