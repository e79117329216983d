"""Archives read back byte for byte, the two-level index, revisits."""

import gzip
import hashlib
import os

import pytest

from reachwork.llm import warc_index as W


def pages(spark, rows):
    return spark.createDataFrame(rows, "page_id long, url string, html string")


def test_keys():
    assert W.url_key("http://www.Blog.Example.org:80/x/y?q=1#top") == "org,example,blog)/x/y?q=1"
    assert W.url_key("https://a.b:8080") == "b,a:8080)/"
    assert W.url_key("") == ")/" and W.url_key(None) == ")/"


def test_record_round_trip():
    raw = W.record("response", "7", "http://a/\nb", b"x\r\n\r\ny\x00", "d", 7)
    r = W.parse_record(raw)
    assert r["payload"] == b"x\r\n\r\ny\x00" and r["headers"]["WARC-Target-URI"] == "http://a/%0Ab"


def test_read_back_and_lookup(spark):
    big, other = "é" * 700, "z" * 1000
    rows = [(k, f"http://h{k % 3}.example.org/p{k}", f"page {k} " * (k % 40)) for k in range(200)]
    rows += [(900, "http://x.org/a", big), (901, "http://x.org/b", big), (905, "http://x.org/a b%20c", big), (910, "http://y.org", other), (911, "http://y.org", other), (950, None, None), (951, "http://same.org", "s" * 10), (952, "http://same.org", "s" * 10)]
    captures, index, root = W.archive(pages(spark, rows))
    got = {r.page_id: r for r in W.read_back(index, root).collect()}
    top = {big: 905, other: 911}
    for p, u, h in rows:
        b = (h or "").encode()
        t = top.get(h, p)
        assert (got[p].payload_bytes, got[p].payload_digest) == (len(b), hashlib.sha1(b).hexdigest())
        assert (got[p].record_type, got[p].refers_to) == (("response", None) if t == p or len(b) < 1000 else ("revisit", t))
    directory = W.Directory(W.build_index(captures, block_lines=7), root)
    for p, u, h in rows:
        found = [x for x in directory.lookup(u or "") if x["page_id"] == p]
        assert len(found) == 1 and (found[0]["kind"] == "revisit" or found[0]["payload"] == (h or "").encode())
    assert directory.lookup("http://nowhere.test/") == []
    # an archive is a plain sequence of gzip members
    base = root.removeprefix("file://").removeprefix("file:")
    text = b"".join(gzip.open(f"{base}/{f}").read() for f in os.listdir(base) if f.endswith(".gz"))
    assert text.count(b"WARC/1.1\r\n") == len(rows)


def test_edges(spark):
    _, index, root = W.archive(pages(spark, []))
    assert W.read_back(index, root).count() == 0
    x = "q" * 2000
    rows = [(1, "u", x), (1, "u", x), (None, "v", "short"), (2, "w" * 5000, "y" * 300_000)]
    _, index, root = W.archive(pages(spark, rows))
    got = sorted((r.page_id or -1, r.record_type, r.payload_bytes) for r in W.read_back(index, root).collect())
    assert got == [(-1, "response", 5), (1, "response", 2000), (1, "response", 2000), (2, "response", 300_000)]


def test_lookup_of_every_capture(spark):
    hot = [(k, "http://hot.example.org/", f"hot {k} " * (k % 9)) for k in range(150)]  # one key over many blocks and partitions
    rows = hot + [(k, f"https://www.h{k % 5}.org/{k} x%20y" + "\n" * (k % 2), "z" * (900 + k)) for k in range(150, 260)]
    rows += [(7, "http://other.org", "twice"), (7, "http://other.org", "twice"), (None, "http://hot.example.org", "no id"), (8, None, None), (300, "é", "y" * 1500), (301, "z", "y" * 1500)]
    df = pages(spark, rows)
    captures, index, root = W.archive(df)
    small = W.build_index(captures, block_lines=7)
    plain = sorted(map(tuple, W.read_back(index, root).collect()), key=str)
    assert len(plain) == len(rows)
    for i in (index, small):
        assert sorted(map(tuple, W.fetch(W.lookup_all(i, df), root).collect()), key=str) == plain
    some = df.where("page_id % 10 = 3")
    assert sorted(r.page_id for r in W.fetch(W.lookup_all(small, some), root).collect()) == sorted(r[0] for r in rows if r[0] is not None and r[0] % 10 == 3)
    other = pages(spark, [(5, "http://nowhere.test", None), (99_999, "http://hot.example.org/", None), (3, "http://aaa", None)])
    assert W.lookup_all(small, other).count() == 0
    assert W.lookup_all(index.where("false"), df).count() == 0


def test_revisits_need_their_response(spark):
    df = pages(spark, [(1, "a", "q" * 1000), (2, "b\r\nc", "q" * 1000), (3, "d", "short")])
    _, index, root = W.archive(df)
    records = W.fetch(W.lookup_all(index, df), root)
    assert {(r.page_id, r.record_type, r.refers_to, r.refers_url) for r in W.check_revisits(records).collect()} == {(1, "revisit", 2, "b%0D%0Ac"), (2, "response", None, None), (3, "response", None, None)}
    with pytest.raises(ValueError, match="no response"):
        W.check_revisits(records.where("page_id <> 2"))
