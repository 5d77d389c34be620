import collections
import hashlib
import sys

import numpy as np
import pytest

sys.path.insert(0, __file__.rsplit("/", 1)[0])
import fixtures as fx  # noqa: E402

from trendwatch.llm import columnwise  # noqa: E402
from trendwatch.llm.common import Workspace, range_bucket  # noqa: E402
from trendwatch.llm.components import connected_components  # noqa: E402
from trendwatch.llm.exact_dedup import exact_dedup  # noqa: E402
from trendwatch.llm.repeat_removal import remove_repeats  # noqa: E402
from trendwatch.llm.simhash import covering_masks, fingerprint, simhash_components  # noqa: E402


@pytest.mark.parametrize(("block", "bits"), [(8192, 128), (128, 128), (128, 3)])  # 3 bits: digests collide, contents decide
def test_exact_dedup(spark, block, bits):
    data = fx.hard_rows()
    got = exact_dedup(fx.documents(spark, data), Workspace(spark, "t"), block_bytes=block, digest_bits=bits).collect()
    groups = collections.defaultdict(list)
    for i, t, *_ in data:
        groups[fx.fold(t)].append(-1 if i is None else i)
    assert len(got) == len(data)
    want = collections.Counter((-1 if i is None else i, max(groups[fx.fold(t)]), len(groups[fx.fold(t)]), hashlib.sha256(fx.fold(t).encode()).hexdigest()) for i, t, *_ in data)
    nul = lambda v: -1 if v is None else v
    assert collections.Counter((nul(r["doc_id"]), nul(r["keep_id"]), r["group_size"], r["text_sha256"]) for r in got) == want
    assert collections.Counter(r["text_sha256"] for r in got if r["kept"]) == collections.Counter(hashlib.sha256(g.encode()).hexdigest() for g in groups)
    assert all(r["doc_id"] == r["keep_id"] for r in got if r["kept"])


def brute_repeats(data, length, whole=False):
    """(bytes, removed, spans, sha-256 of what is left), or with ``whole`` what is left."""
    raw = [(t or "").encode() for _, t, *_ in data]
    count = collections.Counter(b[s : s + length] for b in raw for s in range(len(b) - length + 1))
    out = []
    for b in raw:
        cover = bytearray(len(b))
        for s in range(len(b) - length + 1):
            if count[b[s : s + length]] > 1:
                cover[s : s + length] = b"\1" * length
        kept = bytes(x for x, c in zip(b, cover) if not c)
        spans = sum(1 for k in range(len(b)) if cover[k] and (k == 0 or not cover[k - 1]))
        out.append(kept if whole else (len(b), sum(cover), spans, hashlib.sha256(kept).hexdigest()))
    return out


@pytest.mark.parametrize(("cap", "block"), [(65_536, 16_384), (3, 50)])  # 3: hot anchors go the other way
def test_remove_repeats(spark, cap, block):
    data = fx.hard_rows()
    out = remove_repeats(fx.documents(spark, data), Workspace(spark, "t"), group_cap=cap, block=block)
    got = collections.Counter((r["doc_id"], r["n_bytes"], r["n_removed"], r["n_spans"], r["kept_sha256"]) for r in out.collect())
    assert got == collections.Counter((d[0], *b) for d, b in zip(data, brute_repeats(data, 400)))
    assert any(r["n_removed"] for r in out.collect()) and all(r["kept_text"] is not None for r in out.collect())


def test_least_words_of_a_removed_run(spark):
    """Long repeated runs go, short ones stay; either is found by short strings."""
    import random

    rng = random.Random(3)
    say = lambda n: " ".join(f"w{rng.randrange(10**6)}" for _ in range(n))
    long, short = say(60), say(30)
    data = [(k, say(40) + f"|{k} " + (long if k % 2 else short) + f" {k}|" + say(40), "en", "s", 0) for k in range(20)]
    got = {r["doc_id"]: r["kept_text"] for r in remove_repeats(fx.documents(spark, data), Workspace(spark, "t"), length=160, min_words=51).collect()}
    assert all(long not in got[k] if k % 2 else got[k] == data[k][1] for k in range(20))
    all_gone = remove_repeats(fx.documents(spark, data), Workspace(spark, "t"), length=160).collect()
    assert not any(short in r["kept_text"] or long in r["kept_text"] for r in all_gone)


@pytest.mark.parametrize("length", [8, 40, 160])
def test_other_lengths(spark, length):
    data = fx.rows()[:25]
    out = remove_repeats(fx.documents(spark, data), Workspace(spark, "t"), length=length).collect()
    got = collections.Counter((r["doc_id"], r["n_bytes"], r["n_removed"], r["n_spans"], r["kept_sha256"]) for r in out)
    assert got == collections.Counter((d[0], *b) for d, b in zip(data, brute_repeats(data, length)))


def test_shared_strings_against_brute_force():
    rng = np.random.default_rng(0)
    L, group, lead, texts = 6, [], [], []
    for g in range(30):
        base = rng.integers(65, 68, 40).astype(np.uint8)
        for _ in range(rng.integers(1, 6)):
            t = base.copy()
            t[rng.integers(0, 40, 2)] = rng.integers(65, 68, 2)
            a, z = rng.integers(0, 5), rng.integers(30, 40)
            group.append(g)
            lead.append(12 - a)
            texts.append(t[a:z].tobytes())
    group, lead = np.array(group), np.array(lead)
    hit = columnwise.shared_strings(group, lead, texts, L)
    most = lead.max()
    for r in range(most + 1):
        strings = [texts[i][r - (most - lead[i]) :][:L] if r >= most - lead[i] else b"" for i in range(len(texts))]
        n = collections.Counter((g, s) for g, s in zip(group, strings) if len(s) == L)
        for i, s in enumerate(strings):
            assert hit[r, i] == (len(s) == L and n[group[i], s] > 1)


def brute_components(data, words=4, radius=4):
    fp = []
    for _, t, *_ in data:
        w = [x for x in fx.fold(t).replace("\n", " ").replace("\t", " ").split(" ") if x]
        shingles = [" ".join(w[i : i + words]) for i in range(max(1, len(w) - words + 1))] if w else []
        import xxhash

        hs = [xxhash.xxh64_intdigest(s.encode(), 42) for s in shingles]
        fp.append(sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hs) > len(hs)))
    label = list(range(len(fp)))
    changed = True
    while changed:
        changed = False
        for i in range(len(fp)):
            for j in range(len(fp)):
                if (fp[i] ^ fp[j]).bit_count() <= radius and label[j] > label[i]:
                    label[j], changed = label[i], True
    least = collections.defaultdict(lambda: None)
    for lab, (i, *_) in zip(label, data):
        if i is not None:
            least[lab] = i if least[lab] is None else min(least[lab], i)
    return [(i, f, least[lab]) for (i, *_), f, lab in zip(data, fp, label)]


@pytest.mark.parametrize("cap", [4096, 2])  # 2: buckets are covered again, twice
def test_simhash(spark, cap):
    data = fx.hard_rows()
    got = simhash_components(fx.documents(spark, data), Workspace(spark, "t"), bucket_cap=cap).collect()
    assert collections.Counter((r["doc_id"], r["fp"] % (1 << 64), r["component_id"]) for r in got) == collections.Counter(brute_components(data))
    assert fingerprint(b" \n") == 0


def test_masks_cover_every_pair_within_the_radius():
    masks = [m % (1 << 64) for m in covering_masks(list(range(64)), 4)]
    rng = np.random.default_rng(1)
    assert len(masks) == 31
    for _ in range(3000):
        diff = sum(1 << int(b) for b in rng.choice(64, rng.integers(0, 5), replace=False))
        assert any(not diff & m for m in masks)


def test_components_of_a_long_path_and_a_star(spark):
    pairs = [(i, i + 1) for i in range(1, 60)] + [(1000, 1000 + i) for i in range(1, 80)] + [(5, 5)]
    got = {r["node"]: r["root"] for r in connected_components(spark.createDataFrame(pairs, "a long, b long"), Workspace(spark, "t")).collect()}
    assert got == {i: 1 for i in range(1, 61)} | {1000 + i: 1000 for i in range(80)}


def test_range_bucket(spark):
    from pyspark.sql import functions as F

    for bounds in ([], [5], [1, 4, 9], list(range(0, 300, 3))):
        df = spark.range(-2, 310).withColumn("b", range_bucket(F.col("id"), bounds))
        assert all(r["b"] == sum(x <= r["id"] for x in bounds) for r in df.collect())


def test_a_hot_key_is_dealt_over_ranges(spark):
    from pyspark.sql import functions as F

    from trendwatch.llm.common import in_ranges

    rows = spark.range(3000).select(F.when(F.col("id") < 900, F.lit(None)).when(F.col("id") < 1900, F.lit(7)).otherwise(F.col("id") - 1900).alias("k"), "id")
    ranged, n = in_ranges(rows, "k", F.xxhash64("id"), 12)
    got = sorted((r["range"], r["_o"], r["_tie"]) for r in ranged.collect())
    assert [x[1:] for x in got] == sorted(x[1:] for x in got)  # ranges follow the order
    sizes = collections.Counter(x[0] for x in got)
    assert n == 12 and max(sizes.values()) < 600 and len({x[0] for x in got if x[1] == 7}) >= 4


def test_empty_tables(spark):
    e = fx.empty(spark)
    assert exact_dedup(e, Workspace(spark, "t")).count() == 0
    assert remove_repeats(e, Workspace(spark, "t")).count() == 0
    assert simhash_components(e, Workspace(spark, "t")).count() == 0
