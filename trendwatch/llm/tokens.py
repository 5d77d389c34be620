"""Encoding of whole texts with a tokenizers file, each distinct chunk once.

A text is cut where the tokenizer itself must cut, so the ids of the chunks put together are the ids of the text:

* ``words`` (white space is dropped): at every blank and line feed, and between a letter and a mark;
* ``bytes`` (byte-level with leading blanks): at single blanks and line feeds between characters that are no white
  space, and between a letter and a mark. A text with any other white space goes to the library whole;
* ``whole``: a file whose normaliser, pre-tokenizer or added tokens aren't those of the two kinds is never cut.

The file says which kind it is (``kind_of``). A text that holds the content of an added token goes to the library whole,
too, so ``<|endoftext|>`` in a text means what the loaded tokenizer makes of it; with ``plain_specials`` it's ordinary text.

Cutting and telling chunks apart runs on Arrow buffers. Chunks repeat far more than texts do; a worker keeps the ids of
those it has met, bounded in number and in bytes, and encodes the rest in batches.
"""

from __future__ import annotations

import gc
import json
import os
from collections.abc import Iterator
from itertools import chain

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

CACHE_CHUNKS = 400_000
CACHE_BYTES = 24 << 20
LONG_CHUNK = 256
SLICE_BYTES = 4 << 20
JOINED = 64
GLUED = "\x01"  # before a chunk of `bytes` that has no blank before it
_LETTER_MARK = r"([A-Za-zÀ-ÖØ-öø-ɏ])([!-/:-@\[-`{-~])"  # a word of letters ends there in either kind
_OTHER_SPACE = r"[\t\r\f\x0b\x1c-\x1f\x{85}\x{a0}\x{1680}\x{180e}\x{2000}-\x{200b}\x{2028}\x{2029}\x{202f}\x{205f}\x{3000}\x{feff}]"
_UNSAFE = rf"{_OTHER_SPACE}|[ \n][ \n]|^[ \n]|[ \n]$"
# The patterns of the two kinds of file
_WORD_SPLIT = r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+"
_encoders: dict[tuple[str, bool], Encoder] = {}


def kind_of(spec: dict) -> str:
    """``words``, ``bytes`` or ``whole``, from the file's own description."""
    model, norm, pre = spec["model"], spec.get("normalizer"), spec.get("pre_tokenizer") or {}
    if model.get("type", "BPE") != "BPE" or model.get("dropout") or any(t["normalized"] or t["single_word"] for t in spec["added_tokens"]) or spec.get("truncation") or spec.get("padding"):
        return "whole"
    if norm is None and pre.get("type") == "ByteLevel" and pre.get("use_regex") and not pre.get("add_prefix_space"):
        return "bytes"
    norms, parts = (norm or {}).get("normalizers", []), pre.get("pretokenizers", [])
    if [n["type"] for n in norms] != ["NFC", "Replace", "Lowercase"] or [p["type"] for p in parts] != ["Split", "ByteLevel"] or model.get("end_of_word_suffix") != "</w>":
        return "whole"
    spaces = norms[1]["pattern"] == {"Regex": r"\s+"} and norms[1]["content"] == " "
    split = parts[0]["pattern"] == {"Regex": _WORD_SPLIT} and parts[0]["invert"] and parts[0]["behavior"] == "Removed"
    return "words" if spaces and split and not parts[1]["add_prefix_space"] and not parts[1]["use_regex"] else "whole"


def spread(first: np.ndarray, edge: np.ndarray) -> np.ndarray:
    """For runs of given first places and edges: the places of all their members, one after another."""
    small = np.int32 if max(int(edge[-1]), int(first.max(initial=0)) + int(edge[-1])) < 1 << 31 else np.int64
    out = np.repeat((first - edge[:-1]).astype(small), np.diff(edge))
    out += np.arange(edge[-1], dtype=small)
    return out


class ChunkStore:
    """Ids of chunks by name, in flat arrays."""

    def __init__(self, dtype: type):
        self.index: dict[str, int] = {}
        self.flat = np.zeros(1 << 16, dtype)
        self.used = self.weight = 0
        self.start = np.zeros(1 << 14, np.int64)
        self.size = np.zeros(1 << 14, np.int32)
        self.used_in = np.zeros(1 << 14, np.int32)
        self.turn = 0

    def add(self, names: list[str], sizes: np.ndarray, ids: np.ndarray) -> None:
        n = len(self.index)
        while self.used + len(ids) > len(self.flat):
            self.flat = np.concatenate([self.flat, np.zeros_like(self.flat)])
        while n + len(names) > len(self.start):
            self.start, self.size, self.used_in = (np.concatenate([x, np.zeros_like(x)]) for x in (self.start, self.size, self.used_in))
        self.flat[self.used : self.used + len(ids)] = ids
        self.start[n : n + len(names)] = self.used + np.cumsum(sizes) - sizes
        self.size[n : n + len(names)] = sizes
        self.used_in[n : n + len(names)] = self.turn
        self.index.update(zip(names, range(n, n + len(names))))
        self.used += len(ids)
        self.weight += sum(map(len, names))

    def find(self, names: list[str]) -> np.ndarray:
        """Places of stored names; they count as used in this turn."""
        at = np.fromiter(map(self.index.__getitem__, names), np.int64, len(names))
        self.used_in[at] = self.turn
        return at

    def gather(self, at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(ids of stored entries one after another, their edges)."""
        size = self.size[at]
        edge = np.append(0, np.cumsum(size, dtype=np.int64))
        return self.flat[spread(self.start[at], edge)], edge

    def next_turn(self, most: int, most_bytes: int) -> None:
        """Over a bound, keep the half that was used last, and no long names."""
        if len(self.index) > most or self.weight > most_bytes:
            n = len(self.index)
            keep = np.zeros(n, bool)
            keep[np.argsort(self.used_in[:n], kind="stable")[n // 2 :]] = True
            at = np.flatnonzero(keep & np.fromiter((len(k) <= LONG_CHUNK for k in self.index), bool, n))
            ids, edge = self.gather(at)
            every = list(self.index)
            names, turns = [every[i] for i in at], self.used_in[at]
            self.index, self.used, self.weight = {}, 0, 0
            self.add(names, np.diff(edge).astype(np.int32), ids)
            self.used_in[: len(names)] = turns
        self.turn += 1


def slices(batch: pa.RecordBatch, column: str, most_bytes: int = SLICE_BYTES) -> Iterator[pa.RecordBatch]:
    """Consecutive slices of a batch, each of a bounded number of bytes of a string column (or one row)."""
    size = pc.fill_null(pc.binary_length(batch.column(column)), 0).to_numpy(zero_copy_only=False).astype(np.int64)
    run, lo = np.cumsum(size), 0
    while lo < batch.num_rows:
        before = run[lo - 1] if lo else 0
        hi = max(lo + 1, int(np.searchsorted(run, before + most_bytes, side="right")))
        yield batch.slice(lo, hi - lo)
        lo = hi


def give_back() -> None:
    """At a task's end: what Arrow keeps of freed buffers goes back, as the worker lives on."""
    pa.default_memory_pool().release_unused()


def told_apart(texts: pa.Array) -> tuple[list[str], np.ndarray, np.ndarray]:
    """(distinct pieces between blanks, number of each piece, edges of texts in that)."""
    cut = pc.split_pattern(texts.cast(pa.large_string()), " ")
    coded = cut.flatten().dictionary_encode()
    off = np.asarray(cut.offsets).astype(np.int64)
    return coded.dictionary.to_pylist(), coded.indices.to_numpy(zero_copy_only=False), off - off[0]


class Encoder:
    def __init__(self, path: str, plain_specials: bool = False):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.tok = Tokenizer.from_file(path)
        self.tok.encode_special_tokens = plain_specials
        spec = json.loads(self.tok.to_str())
        self.kind = kind_of(spec)
        self.added = [] if plain_specials else [t["content"] for t in spec["added_tokens"]]
        self.dtype = np.uint16 if self.tok.get_vocab_size() <= 1 << 16 else np.uint32
        vocab = self.tok.get_vocab()
        self.edge = np.zeros(max(vocab.values()) + 1, bool)  # ids that end (words) or begin (bytes) a word of letters
        for name, i in vocab.items():
            self.edge[i] = name.endswith("</w>") if self.kind == "words" else name.startswith(("Ġ", "Ċ"))
        self.store = ChunkStore(self.dtype)

    def _library(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
        found = [e.ids for e in self.tok.encode_batch_fast(texts, add_special_tokens=False)]
        sizes = np.fromiter(map(len, found), np.int32, len(found))
        return np.fromiter(chain.from_iterable(found), np.uint32, int(sizes.sum())), sizes

    def _written(self, name: str) -> str:
        """A chunk as the library is to see it: in ``bytes`` a blank stands before it, but not where a line feed begins it
        or where it was cut from a word."""
        if self.kind == "words" or name[:1] == "\n":
            return name
        return name[1:] if name[:1] == GLUED else " " + name

    def _one_by_one(self, names: list[str]) -> None:
        for lo in range(0, len(names), 4096):
            part = names[lo : lo + 4096]
            ids, sizes = self._library([self._written(k) for k in part])
            self.store.add(part, sizes, ids)

    def _letters(self, names: list[str]) -> None:
        """Words of letters only: many in one text, told apart again by the ids that end or begin a word."""
        between = " " if self.kind == "words" else ""
        for lo in range(0, len(names), 8192):
            part = names[lo : lo + 8192]
            groups = [part[k : k + JOINED] for k in range(0, len(part), JOINED)]
            ids, sizes = self._library([between.join(map(self._written, g)) for g in groups])
            mark = self.edge[ids]
            stop = np.cumsum(sizes)
            count = np.add.reduceat(mark, stop - sizes, dtype=np.int64) if len(ids) and sizes.all() else np.full(len(groups), -1)
            if not np.array_equal(count, [len(g) for g in groups]) or not (mark[stop - 1] if self.kind == "words" else mark[stop - sizes]).all():
                self._one_by_one(part)
                continue
            at = np.flatnonzero(mark)
            edge = np.append(0, at + 1) if self.kind == "words" else np.append(at, len(ids))
            self.store.add(part, np.diff(edge).astype(np.int32), ids)

    def _learn(self, fresh: list[str]) -> None:
        """Store the ids of chunks."""
        alpha = pc.utf8_is_alpha(pc.utf8_ltrim(pa.array(fresh, pa.large_string()), characters="\n")).to_numpy(zero_copy_only=False)
        self._letters([c for c, a in zip(fresh, alpha) if a])
        self._one_by_one([c for c, a in zip(fresh, alpha) if not a])

    def _apart(self, texts: pa.Array) -> np.ndarray:
        """Texts that go to the library whole."""
        odd = np.full(len(texts), self.kind == "whole")
        for token in self.added:
            odd |= pc.match_substring(texts, token).to_numpy(zero_copy_only=False)
        if self.kind == "bytes":
            odd |= pc.match_substring_regex(texts, _UNSAFE).to_numpy(zero_copy_only=False) | pc.match_substring(texts, GLUED).to_numpy(zero_copy_only=False)
        return odd

    def _cut(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """(ids, number for each text) of texts that may be cut."""
        if self.kind == "words":
            texts = pc.if_else(pc.string_is_ascii(texts), pc.ascii_lower(texts), texts)  # as the tokenizer does, but before chunks are told apart
            texts = pc.replace_substring_regex(pc.replace_substring(texts, "\n", " "), _LETTER_MARK, r"\1 \2")
        else:  # a line feed before each text: its first word has no blank before it
            texts = pc.replace_substring(pc.binary_join_element_wise("", texts, "\n"), "\n", " \n")
            texts = pc.replace_substring_regex(texts, _LETTER_MARK, rf"\1 {GLUED}\2")
        names, which, off = told_apart(texts)
        self.store.next_turn(CACHE_CHUNKS, CACHE_BYTES)
        fresh = [k for k in names if k not in self.store.index]
        if fresh:
            gc.disable()  # many short-lived lists, no cycles
            self._learn(fresh)
            gc.enable()
        at = self.store.find(names)[which]
        if self.kind == "bytes":  # before each text's first line feed stands an empty piece
            keep = np.ones(len(at), bool)
            keep[off[:-1]] = False
            at, off = at[keep], off - np.arange(len(off))
        ids, edge = self.store.gather(at)
        ends = edge[off]
        if self.kind == "bytes":  # the line feed put there
            keep = np.ones(len(ids), bool)
            keep[ends[:-1]] = False
            ids, ends = ids[keep], ends - np.arange(len(ends))
        return ids, np.diff(ends)

    def encode(self, texts: pa.Array, end: int) -> tuple[np.ndarray, np.ndarray]:
        """(ids of all texts in order, each closed by ``end``; number of ids of each text, with that id)."""
        if not len(texts):
            return np.zeros(0, np.uint32), np.zeros(0, np.int64)
        odd = self._apart(texts)
        parts = []
        if not odd.all():
            parts.append((np.flatnonzero(~odd), *self._cut(texts.filter(pa.array(~odd)) if odd.any() else texts)))
        if odd.any():
            parts.append((np.flatnonzero(odd), *self._library(texts.filter(pa.array(odd)).to_pylist())))
        size = np.zeros(len(texts), np.int64)
        for rows, _, n in parts:
            size[rows] = n
        first = np.cumsum(size + 1) - size - 1
        out = np.empty(int(size.sum()) + len(texts), np.uint32)
        out[first + size] = end
        for rows, ids, n in parts:
            out[spread(first[rows], np.append(0, np.cumsum(n)))] = ids
        return out, size + 1


def encoder(path: str, plain_specials: bool = False) -> Encoder:
    """The worker's own encoder of a file."""
    if (path, plain_specials) not in _encoders:
        _encoders[path, plain_specials] = Encoder(path, plain_specials)
    return _encoders[path, plain_specials]
