import collections
import hashlib

import pytest

from trendwatch.llm.common import Workspace
from trendwatch.llm.warc import read_warc, write_warc

TRAP = "text WARC/1.0\r\nWARC-Type: response\r\nContent-Length: 30\r\n\r\nfalse record inside a payload\r\n\r\nWARC/1.0\r\nContent-Length: 5\r\n\r\nhello\r\n\r\n"
BIG = "é<p>WARC/1.0\r\n" + "same payload " * 100


def pages(spark, rows):
    return spark.createDataFrame([(*r, "x", "y") for r in rows], "page_id long, url string, html string, digest string, bytes string").repartition(2)


ROWS = [(1, "u1", BIG), (9, "u9", BIG), (4, None, BIG), (2, "a\r\nb", TRAP), (3, "c", TRAP), (5, "d", None), (6, "e", ""), (7, "f", "short"), (8, "g", "short"), (10, "h", "x" * 999), (11, "i", "x" * 999), (12, "j", "y" * 1000), (13, "k", "y" * 1000), (14, "l", TRAP * 300), (15, "m", "WARC/1.0\r\n" * 500)]


@pytest.mark.parametrize("size", [64, 1000, 16 << 20])  # ranges far smaller than a record, and larger than the file
def test_round_trip(spark, size):
    ws = Workspace(spark, "t")
    got = {r["page_id"]: r for r in read_warc(spark, write_warc(pages(spark, ROWS), ws), ws, range_bytes=size).collect()}
    assert len(got) == len(ROWS)
    best = collections.defaultdict(int)
    for i, _, h in ROWS:
        best[h] = max(best[h], i)
    for i, u, h in ROWS:
        raw = (h or "").encode()
        again = len(raw) >= 1000 and i != best[h]
        r = got[i]
        assert (r["payload_bytes"], r["payload_digest"]) == (len(raw), hashlib.sha1(raw).hexdigest())
        assert (r["record_type"], r["refers_to"]) == (("revisit", best[h]) if again else ("response", None))
        assert again or r["payload"] == (h or "")


def test_hard_cases(spark):
    ws = Workspace(spark, "t")
    rows = [(None, "u", BIG), (None, "u", BIG), (3, "v", BIG), (3, "v", BIG), (3, "w", "small")]
    got = read_warc(spark, write_warc(pages(spark, rows), ws), ws).collect()
    assert sorted((r["page_id"] or 0, r["record_type"]) for r in got) == [(0, "revisit"), (0, "revisit"), (3, "response"), (3, "response"), (3, "response")]
    none = pages(spark, ROWS[:1]).limit(0)
    assert read_warc(spark, write_warc(none, ws), ws).count() == 0


@pytest.mark.parametrize("size", [1000, 16 << 20])
def test_urls_longer_than_a_read(spark, size):
    ws = Workspace(spark, "t")
    rows = [(1, "a", "first"), (2, "u" * 200_000, "second"), (3, "data:WARC/1.0", "third"), (4, "v" * 70_000, BIG), (5, "w", BIG)]
    got = {r["page_id"]: (r["url"], r["record_type"]) for r in read_warc(spark, write_warc(pages(spark, rows).coalesce(1), ws), ws, range_bytes=size).collect()}
    assert got == {i: (u, "revisit" if i == 4 else "response") for i, u, _ in rows}


@pytest.mark.parametrize("size", [64, 16 << 20])
def test_broken_chain_is_an_error_and_a_cut_record_is_not(spark, tmp_path, size):
    one = b"WARC/1.0\r\nWARC-Type: response\r\nWARC-Record-ID: <urn:x-page:1>\r\nContent-Length: 23\r\n\r\nHTTP/1.1 200 OK\r\n\r\ntext\r\n\r\n"
    for k, (rest, n) in enumerate([(b"", 1), (one[:60], 1), (one[:5], 1), (one[:-9], 1), (one, 2), (b"junk" * 50, None)]):
        folder = tmp_path / str(k)
        folder.mkdir()
        (folder / "part-0").write_bytes(one + rest)
        run = lambda: read_warc(spark, f"file://{folder}", Workspace(spark, "t"), range_bytes=size).collect()
        if n is None:
            with pytest.raises(Exception, match="no record at offset"):
                run()
        else:
            assert len(run()) == n
