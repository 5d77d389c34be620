import collections
import json
import random
import sys
import zlib

import numpy as np
import pyarrow as pa
import pytest
from tokenizers import Tokenizer

sys.path.insert(0, __file__.rsplit("/", 1)[0])
import fixtures as fx  # noqa: E402

from trendwatch.llm import simple8b, tokens  # noqa: E402
from trendwatch.llm.common import Workspace  # noqa: E402
from trendwatch.llm.packing import hilbert, pack, tail_cuts  # noqa: E402
from trendwatch.llm.piece_codec import Codec, crc_behind, encode_digests, encode_pieces, resolve  # noqa: E402
from trendwatch.llm.piece_lattice import BLANK, product  # noqa: E402
from trendwatch.llm.queries import tokenizer_file  # noqa: E402
from trendwatch.llm.token_files import pack_file, read_token_files, unpack_file, write_token_files  # noqa: E402

WORDS, BYTES, PIECES = (tokenizer_file(n) for n in ("word_bpe_49k.json", "byte_bpe_50k.json", "piece_bpe_32k.model"))
ODD = ["", " ", "  a b", "a  b", "a \n b\n\n c ", "\ta b\t", "it's <|endoftext|> x", "a\xa0 b", "İ Σ Á b", "x \x1c y", " lead", "tail ", "\0 x \0y", "don't!! WE'RE%%% a1b2... (x)", "▁x ▁", "日本☃ x\r\n y"]


def crc(ids):
    return zlib.crc32(np.array(ids, "<u4").tobytes())


def fresh(path):
    """The library's own object, as loaded."""
    return Tokenizer.from_file(path)


@pytest.mark.parametrize(("path", "kind"), [(WORDS, "words"), (BYTES, "bytes")])
def test_encoder_equals_the_library(path, kind, monkeypatch):
    monkeypatch.setattr(tokens, "CACHE_CHUNKS", 200)  # chunks are forgotten and met again
    enc, rng = tokens.Encoder(path), random.Random(4)
    assert enc.kind == kind
    bits = ["a", "the", "The", ".", ",", "'s", "'", " ", " ", " ", "\n", "é", "É", "5", "☃", "é", "\u0301", "_", "ß", "ﬁ", "Σ", "<|endoftext|>"]
    every = [t or "" for t in fx.texts()] + ODD + ["".join(rng.choice(bits) for _ in range(rng.randrange(1, 40))) for _ in range(800)]
    for lo in range(0, len(every), 7):
        part = every[lo : lo + 7]
        ids, sizes = enc.encode(pa.array(part, pa.string()), 5)
        want = [e.ids + [5] for e in fresh(path).encode_batch(part, add_special_tokens=False)] if lo == 0 else [e.ids + [5] for e in enc.tok.encode_batch(part, add_special_tokens=False)]
        assert ids.tolist() == [i for w in want for i in w] and sizes.tolist() == list(map(len, want))


@pytest.mark.parametrize("path", [WORDS, BYTES])
def test_special_token_texts(path):
    text = "one <|endoftext|> two<|endoftext|>"
    lib = fresh(path)
    loaded = lib.encode(text, add_special_tokens=False).ids
    lib.encode_special_tokens = True
    plain = lib.encode(text, add_special_tokens=False).ids
    assert loaded != plain
    assert tokens.Encoder(path).encode(pa.array([text]), 5)[0].tolist() == loaded + [5]
    assert tokens.Encoder(path, plain_specials=True).encode(pa.array([text]), 5)[0].tolist() == plain + [5]


def test_another_file_is_never_cut():
    spec = json.loads(fresh(WORDS).to_str())
    assert tokens.kind_of(spec) == "words"
    spec["normalizer"]["normalizers"].pop()
    assert tokens.kind_of(spec) == "whole"
    other = json.loads(fresh(BYTES).to_str())
    other["pre_tokenizer"]["add_prefix_space"] = True
    assert tokens.kind_of(other) == "whole"


def test_store_is_bounded_in_bytes(monkeypatch):
    monkeypatch.setattr(tokens, "CACHE_BYTES", 20_000)
    enc, lib = tokens.Encoder(BYTES), fresh(BYTES)
    for k in range(6):
        text = f"{k}" + "x7" * 30_000  # no blank at all
        assert enc.encode(pa.array([text]), 5)[0].tolist() == lib.encode(text, add_special_tokens=False).ids + [5]
    assert enc.store.weight <= 80_000


def test_simple8b_round_trips():
    rng = np.random.default_rng(0)
    for n in (0, 1, 59, 60, 255, 256, 257, 5000):
        for top in (0, 1, 2, 200, 1 << 16, 1 << 33, (1 << 60) - 1, 1 << 61, (1 << 64) - 1):
            v = rng.integers(0, top, n, dtype=np.uint64, endpoint=True)
            v[::3] >>= np.uint64(9)
            words, offsets = simple8b.encode(v)
            assert (simple8b.decode(words, offsets, n) == v).all()
    ids, sizes = np.arange(700, dtype=np.uint32), np.array([300, 0, 400])
    docs, n, back = unpack_file(b"".join(pack_file([7, None, -3], sizes, ids)))
    assert docs == [7, None, -3] and n.tolist() == sizes.tolist() and (back == ids).all()


@pytest.mark.parametrize("per_file", [1 << 20, 500])
def test_token_files(spark, per_file):
    data = fx.rows()
    got = {r["doc_id"]: r for r in read_token_files(write_token_files(fx.documents(spark, data), Workspace(spark, "t"), BYTES, file_ids=per_file)).collect()}
    lib, start = fresh(BYTES), 0
    for i, t, *_ in sorted(data):
        ids = lib.encode(t or "", add_special_tokens=False).ids + [2]
        assert tuple(got[i])[1:] == (start, len(ids), crc(ids))
        start += len(ids)
    hard = read_token_files(write_token_files(fx.documents(spark, fx.hard_rows()), Workspace(spark, "t"), BYTES))
    assert hard.count() == len(fx.hard_rows())
    assert read_token_files(write_token_files(fx.empty(spark), Workspace(spark, "t"), BYTES)).count() == 0


def test_hilbert_curve_visits_neighbours():
    cells = np.array([[a, b, c] for a in range(8) for b in range(8) for c in range(8)])
    key = hilbert(cells, 3)
    assert sorted(key) == list(range(512)) and (np.abs(np.diff(cells[np.argsort(key)], axis=0)).sum(1) == 1).all()


@pytest.mark.parametrize("data", [fx.rows(), fx.hard_rows()])
def test_packing(spark, data):
    got = pack(fx.documents(spark, data), Workspace(spark, "t"), WORDS).collect()
    lib = fresh(WORDS)
    want = collections.defaultdict(list)
    for i, t, *_ in data:
        want[i].append(lib.encode(t or "", add_special_tokens=False).ids + [1])
    have = collections.Counter()
    for r in got:
        assert any(len(ids) == r["doc_tokens"] and crc(ids[r["start"] : r["start"] + r["length"]]) == r["ids_crc32"] for ids in want[r["doc_id"]])
        have[r["doc_id"]] += r["length"]
    assert have == {i: sum(map(len, v)) for i, v in want.items()}
    seqs = collections.defaultdict(list)
    for r in got:
        seqs[r["sequence_id"]].append((r["offset"], r["length"]))
    for s in seqs.values():
        at = 0
        for offset, length in sorted(s):
            assert offset == at
            at += length
        assert at <= 2048 and at & (at - 1) == 0  # full or a power of two: nothing is padded
    assert pack(fx.empty(spark), Workspace(spark, "t"), WORDS).count() == 0 and tail_cuts(1337) == [1024, 256, 32, 16, 8, 1]


def test_scan_of_chunks_equals_the_library():
    c, rng = Codec(PIECES), random.Random(1)
    every = [t for t in [(x or "")[:1500] for x in fx.texts()] + ODD if t]
    every += ["".join(rng.choice(["a", "e", "the", "ing", " ", "  ", "\n", "é", "☃", "in", "on", "▁", "THE"]) for _ in range(150)) for _ in range(12)] + ["".join(rng.choice("etaoinshrdlu") for _ in range(120))]
    m = c.longest
    for t in every:
        n, want = BLANK + t.replace(" ", BLANK), c.sp.encode(t)
        assert c.body(n) == want
        for size in (7, 61):
            parts = [(n[max(0, s - m) : s], n[s : s + size], n[s + size : s + size + m]) for s in range(0, len(n), size)]
            j = resolve([c.matrix(*p, k == 0)[1] for k, p in enumerate(parts)])
            assert [i for k, p in enumerate(parts) for i in c.trace(*p, k == 0, ([0] + j)[k], j[k])] == want


def test_products_are_associative():
    rng = random.Random(0)
    a, b, c = ([rng.randrange(1 << n) for _ in range(k)] for n, k in ((4, 5), (5, 6), (6, 3)))
    assert product(product(a, b), c) == product(a, product(b, c))


@pytest.mark.parametrize("fan", [256, 3])
def test_encode_and_decode(spark, fan):
    data = fx.hard_rows() + [(9_000, "giant " * 9_000 + "x" * 3_000, "en", "s", 1)]
    got = encode_digests(fx.documents(spark, data), Workspace(spark, "t"), PIECES, chunk=1000, fan=fan).collect()
    c = Codec(PIECES)
    want = collections.Counter((i, len(ids := c.sp.encode(t or "")), crc(ids), len(t or ""), len((t or "").encode()), zlib.crc32((t or "").encode())) for i, t, *_ in data)
    assert collections.Counter(map(tuple, got)) == want
    pieces = collections.defaultdict(list)
    for r in encode_pieces(fx.documents(spark, data), Workspace(spark, "t"), PIECES, chunk=1000, fan=fan).collect():
        pieces[r["rk"]].append(r)
    texts = collections.Counter((p[0]["doc_id"], "".join(r["part"] for r in sorted(p, key=lambda r: r["k"]))) for p in pieces.values())
    assert texts == collections.Counter((i, t or "") for i, t, *_ in data)
    assert all(crc(r["ids"]) == r["ids_crc32"] for p in pieces.values() for r in p)
    assert encode_digests(fx.empty(spark), Workspace(spark, "t"), PIECES).count() == 0


def test_crc_of_parts():
    parts = [b"abc", b"", b"x" * 1000, bytes(range(256))]
    total = 0
    for k, p in enumerate(parts):
        total ^= crc_behind(zlib.crc32(p), sum(map(len, parts[k + 1 :])))
    assert total == zlib.crc32(b"".join(parts))
