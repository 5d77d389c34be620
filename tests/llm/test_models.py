import collections
import hashlib
import sys
import zlib

import numpy as np
import pytest
import xxhash

sys.path.insert(0, __file__.rsplit("/", 1)[0])
import fixtures as fx  # noqa: E402

from trendwatch.llm import queries as q  # noqa: E402
from trendwatch.llm.language import CLASSES, FILTERS, WIDTHS, LanguageModel, cut_windows, identify_languages  # noqa: E402
from trendwatch.llm.multiset_hash import Fingerprint, fingerprint_edits  # noqa: E402
from trendwatch.llm.quality import fit_quality, score_quality  # noqa: E402

DIR = "/root/testdata/sf0.01"


def test_fingerprint_algebra():
    a, b, c = "first line here\nsecond", "third paragraph of some more words than five", "second\nfirst line here"
    assert Fingerprint.of(a) == Fingerprint.of(c) and Fingerprint.of(a).near(Fingerprint.of(c)) == 1.0
    both = Fingerprint.of(a) + Fingerprint.of(b)
    assert both == Fingerprint.of(a + "\n" + b) and both - Fingerprint.of(b) == Fingerprint.of(a)
    assert not (Fingerprint.of(a) == Fingerprint.of(b)) and Fingerprint.parse(both.text()) == both


def test_likeness_of_very_repetitive_texts():
    long = Fingerprint.of("word " * 70_000)
    assert np.abs(long.sketch).max() == 69_996 and Fingerprint.parse(long.text()) == long
    half = Fingerprint.of("word " * 35_000)
    assert half.near(long) == pytest.approx(1 - (69_996 - 34_996) ** 2 / (69_996**2 + 34_996**2))
    whole = Fingerprint.of("word " * 65_540)  # 65,536 shingles: a lane of 16 bits is zero again
    assert whole.near(long) > 0.99 and half - half == Fingerprint()


@pytest.mark.parametrize("data", [fx.rows(), fx.hard_rows(), fx.rows()[:1]])
def test_edits(spark, data):
    got = fingerprint_edits(fx.documents(spark, data)).collect()
    assert len(got) == len(data)
    if len({d[0] for d in data}) < len(data):
        return  # which of two rows with one id comes first is settled by a hash
    order = sorted(data)
    rows = {r["doc_id"]: r for r in got}
    for k, (i, t, *_) in enumerate(order):
        t, nxt = t or "", order[(k + 1) % len(order)][1] or ""
        half = len(t) // 2
        edited = t[: len(t) - half] + nxt[:half]
        r = rows[i]
        assert (r["n_chars"], r["edited_sha256"]) == (len(t), hashlib.sha256(edited.encode()).hexdigest())
        assert r["fingerprint"] == Fingerprint.of(t).text() and r["edited_fingerprint"] == Fingerprint.of(edited).text()
        assert r["near_next"] == Fingerprint.of(t).near(Fingerprint.of(nxt)) and 0 <= r["near_edited"] <= 1


def test_edits_of_rows_that_share_an_id(spark):
    """Very many rows under few ids, dealt over ranges: every row still meets its next one, and the last the first."""
    data = [(None if k % 3 == 0 else 5, f"text number {k} of many " * (1 + k % 4), "en", "s", 0) for k in range(240)] + [(9, "last one", "en", "s", 0)]
    spark.conf.set("spark.sql.shuffle.partitions", "16")
    try:
        got = fingerprint_edits(fx.documents(spark, data)).collect()
    finally:
        spark.conf.set("spark.sql.shuffle.partitions", "4")
    rank = lambda t: xxhash.xxh64_intdigest(t.encode(), 42)
    signed = lambda h: h - (1 << 64) if h >> 63 else h
    order = sorted(data, key=lambda d: (d[0] is not None, d[0] or 0, signed(rank(d[1]))))
    want = collections.Counter()
    for k, (i, t, *_) in enumerate(order):
        nxt = order[(k + 1) % len(order)][1]
        half = len(t) // 2
        want[i, hashlib.sha256((t[: len(t) - half] + nxt[:half]).encode()).hexdigest()] += 1
    assert collections.Counter((r["doc_id"], r["edited_sha256"]) for r in got) == want


def test_likeness_against_true_shingles(spark):
    """Estimates against counted shingles: one less the squared distance of counts over the sum of their squares."""
    import collections as c

    data = sorted(fx.rows())

    def counted(t):
        out = c.Counter()
        for p in (t or "").split("\n"):
            w = p.encode().split()
            out.update(tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4)))
        return out

    def likeness(a, b):
        x, y = counted(a), counted(b)
        both = sum(v * v for v in x.values()) + sum(v * v for v in y.values())
        return max(0.0, 1 - sum((x[k] - y[k]) ** 2 for k in x | y) / both)

    rows = {r["doc_id"]: r for r in fingerprint_edits(fx.documents(spark, data)).collect()}
    gaps = []
    for k, (i, t, *_) in enumerate(data):
        t, nxt = t or "", data[(k + 1) % len(data)][1] or ""
        half = len(t) // 2
        edited = t[: len(t) - half] + nxt[:half]
        for got, other in ((rows[i]["near_next"], nxt), (rows[i]["near_edited"], edited)):
            gaps.append(abs(got - likeness(t, other)))
    assert np.mean(gaps) < 0.05 and max(gaps) < 0.3  # 256 lanes: a standard error of about 1/16 at most


def test_fast_pass_equals_the_plain_one():
    rng = np.random.default_rng(2)
    model = LanguageModel(["a", "b", "c"], [rng.normal(size=(w, CLASSES, FILTERS)) for w in WIDTHS], rng.normal(size=(len(WIDTHS) * FILTERS + 1, 3)))
    w = cut_windows(np.frombuffer("Été à Ωmega, кириллица и 日本語 text 12!".encode() * 60, np.uint8))
    assert np.allclose(model.fast_pooled(model.pair_tables(), w), model.pooled(w)[0], atol=1e-4)


def test_languages_of_other_scripts(spark):
    rng = np.random.default_rng(0)
    words = {"ru": "и в не на что он как это по но", "el": "και το να της που με για είναι σε από", "he": "של את על הוא לא זה עם כי יש גם", "en": "the of and to in is that it was for", "ja": "これ は です する ます から こと ある"}
    data = []
    for k in range(400):
        lang = list(words)[k % 5]
        data.append((k, " ".join(rng.choice(words[lang].split(), 40)), lang, "s", 0))
    got = {r["doc_id"]: r for r in identify_languages(fx.documents(spark, data)).collect()}
    assert all(got[i]["lang_pred"] == lang for i, _, lang, *_ in data)


def test_language_held_out(spark):
    got = {r["doc_id"]: r for r in q.op4_language_id(spark, DIR).collect()}
    docs = spark.read.parquet(f"{DIR}/documents.parquet").select("doc_id", "lang").collect()
    held = [d for d in docs if zlib.crc32(str(d["doc_id"]).encode()) % 4 == 2]
    assert all(got[d["doc_id"]]["held_out"] for d in held)
    assert np.mean([got[d["doc_id"]]["lang_pred"] == d["lang"] for d in held]) > 0.98


def test_language_cases(spark):
    data = [(1, None, "en", "s", 0), (2, "", "en", "s", 0), (3, "123 !?", None, "s", 0), (4, "the and of", None, "s", 0), (5, "le la que", "fr", "s", 0), (None, "le la que", "fr", "s", 0), (6, "the and of it", "en", "s", 0), (7, "the of and it", "en", "s", 0)]
    got = collections.defaultdict(list)
    for r in identify_languages(fx.documents(spark, data)).collect():
        got[r["doc_id"]].append(r)
    assert [got[i][0]["lang_pred"] for i in (1, 2, 3)] == ["und"] * 3 and all(0 <= r["score"] <= 1 for g in got.values() for r in g)
    assert sum(map(len, got.values())) == len(data)
    none = identify_languages(fx.documents(spark, [(1, "abc", None, "s", 0)])).collect()
    assert none[0]["lang_pred"] == "und" and identify_languages(fx.empty(spark)).count() == 0


def test_quality_held_out(spark):
    got = {r["doc_id"]: r for r in q.op7_quality_classifier(spark, DIR).collect()}
    labels = [x for x in spark.read.parquet(f"{DIR}/labels.parquet").collect() if zlib.crc32(str(x["doc_id"]).encode()) % 5 == 0]
    assert labels and all(got[x["doc_id"]]["held_out"] for x in labels)
    assert np.mean([got[x["doc_id"]]["predicted"] == x["quality"] for x in labels]) > 0.9
    assert all((r["score"] >= 0.3) == bool(r["predicted"]) for r in got.values())


def test_quality_scores_by_hand(spark):
    """Compressed sizes and the curve, worked out again from the model's parts."""
    import zstandard

    docs = spark.read.parquet(f"{DIR}/documents.parquet")
    model = fit_quality(docs, spark.read.parquet(f"{DIR}/labels.parquet"))
    make = lambda d: zstandard.ZstdCompressor(level=3, dict_data=zstandard.ZstdCompressionDict(d) if d else None, write_content_size=False, write_checksum=False, write_dict_id=False)
    some = docs.orderBy("doc_id").limit(40).select("doc_id", "text")
    for r in score_quality(some, model, text_col="text").collect():
        raw = (r["text"] or "").encode()
        g, b, p = (sum(len(make(d).compress(raw[i : i + 512])) - 4 for i in range(0, len(raw), 512)) for d in (model.good, model.bad, b""))
        x = [((b - g) / (b + g + 200) - model.center[0]) / model.scale[0], ((p + 100) / (len(raw) + 200) - model.center[1]) / model.scale[1]]
        z = sum(w * v for w, v in zip(model.weights, [1, x[0], x[1], x[0] ** 2, x[1] ** 2, x[0] * x[1]]))
        assert r["score"] == pytest.approx(1 / (1 + np.exp(-z)))


def test_quality_cases(spark):
    labels = lambda rows: spark.createDataFrame(rows, "doc_id long, quality int, toxic int")
    docs = fx.documents(spark, fx.hard_rows())
    for y in ([], [(i, 1, 0) for i in range(100, 130)], [(i, i % 2, None) for i in range(100, 150)] + [(None, 1, 0), (101, None, 0), (102, 7, 0)]):
        model = fit_quality(docs, labels(y))
        got = score_quality(docs.select("doc_id", "text"), model, text_col="text").collect()
        assert len(got) == len(fx.hard_rows()) and all(0 <= r["score"] <= 1 for r in got)
    assert score_quality(fx.empty(spark).select("doc_id", "text"), model, text_col="text").count() == 0
