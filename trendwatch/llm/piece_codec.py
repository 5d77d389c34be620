"""SentencePiece encoding and decoding with a max-plus scan over the chunks of giant documents.

Documents up to ``chunk`` characters are one chunk. Longer ones are cut into chunks, which are dealt over all tasks and
yield boundary-state transfer matrices (``piece_lattice``). The product of matrices is associative, so it's taken as a
tree: ``FAN`` neighbours at a time up to one matrix a document, then the states at the cuts back down. Every chunk is then
traced back on its own; no task ever holds a document's matrices, ids or text.

What the scan decides and what the library does: between a chunk's first and last word start (and in documents of one
chunk) there is one state at each word start, whatever stands around, so those bodies are encoded word by word with the
library, each distinct word once a worker (bounded store). The scan decides the pieces around every cut, and all pieces
of chunks without a word start. Decoding is a gather over the vocabulary's bytes, chunk by chunk.

Cases: null and empty texts have no ids and decode to the empty text; the mark that stands for a blank decodes to a
blank, as in the library; characters outside the vocabulary become bytes; a text without blanks is one long word, whose
matrices are full; repeated rows and repeated or null ids stay documents of their own; extra columns are ignored.
"""

from __future__ import annotations

import zlib
from collections.abc import Callable, Iterator
from itertools import chain, groupby
from operator import itemgetter

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from trendwatch.llm.common import Workspace, keyed, partitions_for
from trendwatch.llm.piece_lattice import _WORD, BLANK, Pieces, product
from trendwatch.llm.tokens import ChunkStore, give_back, slices, spread, told_apart

CHUNK = 16_384
FAN = 256
CACHE_UNITS = 300_000
CACHE_BYTES = 24 << 20
_UNSAFE = f"  | \n|^ |^$|{BLANK}"
_codecs: dict[str, Codec] = {}


class Codec(Pieces):
    """The lattice with a bounded store of encoded words."""

    def __init__(self, path: str):
        super().__init__(path)
        self.store = ChunkStore(np.uint16 if len(self.name) <= 1 << 16 else np.uint32)
        self.cuts_lines = not any("\n" in p for p in self.ids) and 10 in self.byte

    def _learn(self, fresh: list[str]) -> None:
        """Words stand for themselves with the blank before them; one that begins with a line feed has none."""
        found = [f[1:] if w[:1] == "\n" else f or [self.ids[BLANK]] for w, f in zip(fresh, self.sp.encode(fresh, num_threads=1))]
        sizes = np.fromiter(map(len, found), np.int32, len(found))
        self.store.add(fresh, sizes, np.fromiter(chain.from_iterable(found), np.uint32, int(sizes.sum())))

    def encode_texts(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """(ids of all texts in order, number of ids of each): as the library encodes them."""
        odd = pc.match_substring_regex(texts, _UNSAFE).to_numpy(zero_copy_only=False)
        if not self.cuts_lines:
            odd |= pc.match_substring(texts, "\n").to_numpy(zero_copy_only=False)
        size, parts = np.zeros(len(texts), np.int64), []
        if not odd.all():
            plain = texts.filter(pa.array(~odd)) if odd.any() else texts
            names, which, off = told_apart(pc.replace_substring(plain, "\n", " \n"))
            self.store.next_turn(CACHE_UNITS, CACHE_BYTES)
            fresh = [w for w in names if w not in self.store.index]
            if fresh:
                self._learn(fresh)
            ids, edge = self.store.gather(self.store.find(names)[which])
            parts.append((np.flatnonzero(~odd), ids, np.diff(edge[off])))
        if odd.any():
            found = self.sp.encode(texts.filter(pa.array(odd)).to_pylist(), num_threads=1)
            n = np.fromiter(map(len, found), np.int64, len(found))
            parts.append((np.flatnonzero(odd), np.fromiter(chain.from_iterable(found), np.int64, int(n.sum())), n))
        for rows, _, n in parts:
            size[rows] = n
        out, first = np.empty(int(size.sum()), np.int32), np.cumsum(size) - size
        for rows, ids, n in parts:
            out[spread(first[rows], np.append(0, np.cumsum(n)))] = ids
        return out, size

    def body(self, text: str) -> list[int]:
        """Ids of a normalised text that begins at a word start."""
        return self.encode_texts(pa.array([text[1:].replace(BLANK, " ")]))[0].tolist() if len(text) > 1 else [self.ids[BLANK]] * len(text)

    def ends(self, left: str, own: str) -> tuple[int, int] | None:
        """First and last word start of a chunk (in left + own), or None."""
        at = [m.start() for m in _WORD.finditer(left + own, max(0, len(left) - 1)) if m.start() >= len(left)]
        return (at[0], at[-1]) if at else None

    def matrix(self, left: str, own: str, right: str, first: bool) -> tuple[int, list[int]]:
        """(number of in-states, transfer matrix) of a chunk between margins."""
        text, start, stop = left + own + right, len(left), len(left) + len(own)
        ins = [None] if first else self.crossing(text, start)
        outs = self.crossing(text, stop)
        if not right:
            outs = [e for e in outs if e[1] == stop]
        sources = [(0, None, 1)] if first else [(e[1], e, 1 << k) for k, e in enumerate(ins)]
        inner = self.ends(left, own)
        if inner is None:
            at = self.forward(text, sources, stop)
            return len(ins), [at.get(e[1], {}).get(e, 0) for e in outs]
        at = self.forward(text, sources, inner[0])
        head = 0
        for bits in at.get(inner[0], {}).values():
            head |= bits
        tail = self.forward(text, [(inner[1], None, 1)], stop)
        return len(ins), [head if tail.get(e[1], {}).get(e) else 0 for e in outs]

    def around(self, left: str, own: str, right: str, first: bool, i: int, j: int) -> tuple[list[int], str, list[int]]:
        """Ids before a chunk's body, the body's normalised text, and ids after it, given the states at both ends."""
        text, start, stop = left + own + right, len(left), len(left) + len(own)
        source = (0, None) if first else (lambda e: (e[1], e))(self.crossing(text, start)[i])
        outs = self.crossing(text, stop)
        if not right:
            outs = [e for e in outs if e[1] == stop]
        inner = self.ends(left, own)
        if inner is None:
            if source[0] >= stop and outs[j] == source[1]:
                return [], "", []
            return self.expand(text, self.path(text, source, outs[j], stop)), "", []
        head = self.path(text, source, inner[0], inner[0])
        tail = self.path(text, (inner[1], None), outs[j], stop)
        return self.expand(text, head), text[inner[0] : inner[1]], self.expand(text, tail)

    def trace(self, left: str, own: str, right: str, first: bool, i: int, j: int) -> list[int]:
        """Ids of the pieces that start in the chunk, given the states at both ends."""
        head, body, tail = self.around(left, own, right, first, i, j)
        return head + self.body(body) + tail


def codec(path: str) -> Codec:
    if path not in _codecs:
        _codecs[path] = Codec(path)
    return _codecs[path]


def _normal(text: str) -> str:
    return BLANK + text.replace(" ", BLANK)


_ROWS = "rk long, doc_id long, k int, n_tokens long, ids_crc32 long, decoded_chars long, decoded_bytes long, decoded_crc32 long, ids array<int>, part string"
_DIGESTS = ["doc_id", "n_tokens", "ids_crc32", "decoded_chars", "decoded_bytes", "decoded_crc32"]
_KINDS = [("rk", pa.int64()), ("doc_id", pa.int64()), ("k", pa.int32()), ("n_tokens", pa.int64()), ("ids_crc32", pa.int64()), ("decoded_chars", pa.int64()), ("decoded_bytes", pa.int64()), ("decoded_crc32", pa.int64()), ("ids", pa.list_(pa.int32())), ("part", pa.string())]


def _coded_rows(c: Codec, rk, doc, k, ids: np.ndarray, sizes: np.ndarray, with_ids: bool) -> pa.RecordBatch:
    """One row a chunk: ids, their decoded text (the blank that the encoder put first goes) and digests of both."""
    edge = np.append(0, np.cumsum(sizes))
    raw, at = c.decode(ids)
    first = np.asarray(k) == 0
    chars = np.append(0, np.cumsum((raw & 0xC0) != 0x80))
    start, stop = at[edge[:-1]], at[edge[1:]]
    start = np.where(first & (stop > start), start + 1, start)
    flat, view = np.ascontiguousarray(ids, "<u4").view(np.uint8), memoryview(raw)
    crc = [zlib.crc32(flat[4 * a : 4 * z]) for a, z in zip(edge[:-1].tolist(), edge[1:].tolist())]
    text = [zlib.crc32(view[a:z]) for a, z in zip(start.tolist(), stop.tolist())]
    n = len(sizes)
    lists = pa.ListArray.from_arrays(pa.array(edge, pa.int32()), pa.array(ids, pa.int32())) if with_ids else pa.nulls(n, pa.list_(pa.int32()))
    parts = pa.array([bytes(view[a:z]).decode("utf-8", "replace") for a, z in zip(start.tolist(), stop.tolist())], pa.string()) if with_ids else pa.nulls(n, pa.string())
    return pa.RecordBatch.from_arrays([rk, doc, pa.array(k, pa.int32()), pa.array(sizes, pa.int64()), pa.array(crc, pa.int64()), pa.array(chars[stop] - chars[start], pa.int64()), pa.array(stop - start, pa.int64()), pa.array(text, pa.int64()), lists, parts], [x for x, _ in _KINDS])


def _whole(model: str, with_ids: bool):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        c = codec(model)
        for b in batches:
            for s in slices(b, "_text"):
                ids, n = c.encode_texts(s.column("_text"))
                yield _coded_rows(c, s.column("_rk"), s.column("_id"), np.zeros(s.num_rows, np.int32), ids, n, with_ids)
        give_back()

    return run


def _chunks(model: str, chunk: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = codec(model).longest
        kinds = [pa.int64(), pa.int64(), pa.int32(), pa.string(), pa.string(), pa.string()]
        for b in batches:
            for rk, doc, text in zip(*(b.column(k).to_pylist() for k in ("_rk", "_id", "_text"))):
                t = _normal(text)
                rows = [(rk, doc, k, t[max(0, s - m) : s], t[s : s + chunk], t[s + chunk : s + chunk + m]) for k, s in enumerate(range(0, len(t), chunk))]
                for lo in range(0, len(rows), 256):
                    yield pa.RecordBatch.from_arrays([pa.array(v, p) for v, p in zip(zip(*rows[lo : lo + 256]), kinds)], ["rk", "doc_id", "k", "left", "own", "right"])

    return run


def _matrices(model: str):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        c = codec(model)
        for b in batches:
            rows = []
            for rk, k, left, own, right in zip(*(b.column(x).to_pylist() for x in ("rk", "k", "left", "own", "right"))):
                _, m = c.matrix(left, own, right, k == 0)
                rows.append((rk, k, ["%x" % bits for bits in m]))
            if rows:
                yield pa.RecordBatch.from_arrays([pa.array(x, t) for x, t in zip(zip(*rows), [pa.int64(), pa.int32(), pa.list_(pa.string())])], ["rk", "k", "m"])

    return run


def resolve(matrices: list[list[int]], i: int = 0, j: int | None = None) -> list[int]:
    """The state at every cut (and at the end) on the one path of weight 0 from in-state ``i`` (to out-state ``j``)."""
    ahead = [1 << i]  # states reached at each cut
    for m in matrices:
        ahead.append(sum(1 << s for s, bits in enumerate(m) if bits & ahead[-1]))
    good, out = ahead[-1] if j is None else ahead[-1] & 1 << j, []
    for m, reached in zip(reversed(matrices), reversed(ahead[:-1])):
        s = good.bit_length() - 1
        if s < 0:
            raise ValueError("no segmentation")
        out.append(s)
        good = m[s] & reached
    return out[::-1]


def _by_group(solve: Callable[[list[dict]], list[tuple]], kinds: list[pa.DataType], names: list[str]):
    """Over rows sorted by (rk, block): each group's rows to ``solve``; groups are FAN rows at most."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows = chain.from_iterable(b.to_pylist() for b in batches)
        out: list[tuple] = []
        for _, group in groupby(rows, key=itemgetter("rk", "block")):
            out += solve(list(group))
            if len(out) >= 4096:
                yield pa.RecordBatch.from_arrays([pa.array(x, t) for x, t in zip(zip(*out), kinds)], names)
                out = []
        if out:
            yield pa.RecordBatch.from_arrays([pa.array(x, t) for x, t in zip(zip(*out), kinds)], names)

    return run


def _bits(m: list[str]) -> list[int]:
    return [int(x, 16) for x in m]


def _multiply(rows: list[dict]) -> list[tuple]:
    total = _bits(rows[0]["m"])
    for r in rows[1:]:
        total = product(total, _bits(r["m"]))
    return [(rows[0]["rk"], rows[0]["block"], ["%x" % x for x in total])]


def _place(rows: list[dict]) -> list[tuple]:
    i, j = rows[0]["i"] or 0, rows[0]["j"]
    ends = resolve([_bits(r["m"]) for r in rows], i, j)
    return [(r["rk"], r["k"], a, z) for r, a, z in zip(rows, [i, *ends], ends)]


def cut_states(matrices: DataFrame, ws: Workspace, parts: int, fan: int = FAN) -> DataFrame:
    """``rk, k, i, j``: the states before and after every chunk, from ``rk, k, m``. Up the tree by products of ``fan``
    neighbours, down again from one matrix a document."""
    dealt = lambda df: df.repartition(parts, "rk", "block").sortWithinPartitions("rk", "block", "k")
    blocked = lambda df: df.withColumn("block", F.expr(f"cast(k div {fan} as int)"))
    levels = [matrices]
    most = matrices.agg(F.max("k")).first()[0] or 0
    while most >= fan:
        up = dealt(blocked(levels[-1])).mapInArrow(_by_group(_multiply, [pa.int64(), pa.int32(), pa.list_(pa.string())], ["rk", "k", "m"]), "rk long, k int, m array<string>")
        levels.append(ws.save(up, "products"))
        most //= fan
    states = None
    for level in reversed(levels):
        rows = blocked(level)
        if states is None:
            rows = rows.withColumns({"i": F.lit(None).cast("int"), "j": F.lit(None).cast("int")})
        else:
            rows = rows.join(states.withColumnRenamed("k", "block"), ["rk", "block"])
        down = dealt(rows).mapInArrow(_by_group(_place, [pa.int64(), pa.int32(), pa.int32(), pa.int32()], ["rk", "k", "i", "j"]), "rk long, k int, i int, j int")
        states = ws.save(down, "states")
    return states


def _traced(model: str, with_ids: bool):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        c = codec(model)
        for b in batches:
            for lo in range(0, b.num_rows, 512):
                s = b.slice(lo, 512)
                k = s.column("k").to_numpy()
                found = [c.around(left, own, right, x == 0, i, j) for x, left, own, right, i, j in zip(k, *(s.column(x).to_pylist() for x in ("left", "own", "right", "i", "j")))]
                single = c.ids[BLANK]  # a body of one blank is one id; other bodies lose their first blank to the library's own
                ids, n = c.encode_texts(pa.array([body[1:].replace(BLANK, " ") for _, body, _ in found], pa.string()))
                edge = np.append(0, np.cumsum(n))
                parts = [np.concatenate([np.array(h, np.int32), [single] if body == BLANK else ids[edge[r] : edge[r + 1]], np.array(t, np.int32)]).astype(np.int32) for r, (h, body, t) in enumerate(found)]
                sizes = np.fromiter(map(len, parts), np.int64, len(parts))
                if len(parts):
                    yield _coded_rows(c, s.column("rk"), s.column("doc_id"), k, np.concatenate(parts), sizes, with_ids)

    return run


def _coded(docs: DataFrame, ws: Workspace, model: str, id_col: str, text_col: str, chunk: int, with_ids: bool, fan: int) -> tuple[DataFrame, DataFrame]:
    """Rows of documents of one chunk, and of the chunks of longer ones."""
    rows = keyed(docs, ws, id_col, text_col)
    parts = partitions_for(docs)
    short = rows.filter(F.char_length("_text") < chunk).select("_rk", "_id", "_text").mapInArrow(_whole(model, with_ids), _ROWS)
    cut = rows.filter(F.char_length("_text") >= chunk).mapInArrow(_chunks(model, chunk), "rk long, doc_id long, k int, left string, own string, right string")
    cut = ws.save(cut.repartition(parts, "rk", "k"), "chunks")
    matrices = ws.save(cut.mapInArrow(_matrices(model), "rk long, k int, m array<string>"), "matrices")
    states = cut_states(matrices, ws, parts, fan)
    return short, cut.join(states, ["rk", "k"]).mapInArrow(_traced(model, with_ids), _ROWS)


def encode_pieces(docs: DataFrame, ws: Workspace, model: str, id_col: str = "doc_id", text_col: str = "text", chunk: int = CHUNK, fan: int = FAN) -> DataFrame:
    """A row for each chunk (``k`` from 0 on) of each document: ``rk`` (the row's own key), ``doc_id, k, n_tokens, ids_crc32,
    decoded_chars, decoded_bytes, decoded_crc32, ids, part``; ``part`` is the decoded text of the chunk's ids."""
    short, long = _coded(docs, ws, model, id_col, text_col, chunk, True, fan)
    return short.unionByName(long)


def encode_digests(docs: DataFrame, ws: Workspace, model: str, id_col: str = "doc_id", text_col: str = "text", chunk: int = CHUNK, fan: int = FAN) -> DataFrame:
    """Per document ``doc_id, n_tokens, ids_crc32, decoded_chars, decoded_bytes, decoded_crc32``."""
    short, long = _coded(docs, ws, model, id_col, text_col, chunk, False, fan)
    return short.select(*_DIGESTS).unionByName(document_digests(long))


# ---- crc32 of joined parts from the parts' own: moving a crc over n following bytes is linear over its bits ----


def _steps() -> list[list[int]]:
    """For each power of two of bytes, what each bit of a crc becomes behind that many zero bytes."""
    square = lambda m: [_times(m, v) for v in m]
    bit = [0xEDB88320] + [1 << k for k in range(31)]  # one zero bit, polynomial of crc32
    byte = square(square(square(bit)))
    out = [byte]
    for _ in range(47):
        out.append(square(out[-1]))
    return out


def _times(m: list[int], v: int) -> int:
    total, k = 0, 0
    while v:
        if v & 1:
            total ^= m[k]
        v, k = v >> 1, k + 1
    return total


_SHIFTS: list[list[int]] = []


def crc_behind(crc: int, following: int) -> int:
    """The share of a part's crc32 in that of the whole, ``following`` bytes before its end (shares are joined by xor)."""
    if not _SHIFTS:
        _SHIFTS.extend(_steps())
    for k in range(following.bit_length()):
        if following >> k & 1:
            crc = _times(_SHIFTS[k], crc)
    return crc


def _shares(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for b in batches:
        out = [b.column(k) for k in ("rk", "doc_id", "n_tokens", "decoded_chars", "decoded_bytes")]
        for crc, after in (("ids_crc32", "ids_after"), ("decoded_crc32", "text_after")):
            out.append(pa.array([crc_behind(c, n) for c, n in zip(b.column(crc).to_pylist(), b.column(after).to_pylist())], pa.int64()))
        yield pa.RecordBatch.from_arrays(out, ["rk", "doc_id", "n_tokens", "decoded_chars", "decoded_bytes", "ids_crc32", "decoded_crc32"])


def document_digests(pieces: DataFrame) -> DataFrame:
    """Per document ``doc_id, n_tokens, ids_crc32, decoded_chars, decoded_bytes, decoded_crc32``, from its chunks' rows."""
    back = Window.partitionBy("rk").orderBy(F.col("k").desc()).rowsBetween(Window.unboundedPreceding, -1)
    after = lambda c: F.coalesce(F.sum(c).over(back), F.lit(0).cast("long"))
    rows = pieces.drop("ids", "part").withColumns({"ids_after": after(F.col("n_tokens") * 4), "text_after": after("decoded_bytes")})
    shares = rows.mapInArrow(_shares, "rk long, doc_id long, n_tokens long, decoded_chars long, decoded_bytes long, ids_crc32 long, decoded_crc32 long")
    total = shares.groupBy("rk").agg(F.max("doc_id").alias("doc_id"), *[F.sum(c).alias(c) for c in ("n_tokens", "decoded_chars", "decoded_bytes")], *[F.bit_xor(c).alias(c) for c in ("ids_crc32", "decoded_crc32")])
    return total.select(*_DIGESTS)
