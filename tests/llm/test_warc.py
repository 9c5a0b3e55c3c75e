import hashlib
import io

import pytest

from postpress.llm import warc
from postpress.llm.common import fresh_path


def brute(rows):
    out = []
    keep = {}
    for d, _, h in rows:
        data = (h or "").encode()
        if len(data) >= 1000 and d is not None:
            keep[data] = max(keep.get(data, d), d)
    for d, _, h in rows:
        data = (h or "").encode()
        k = keep.get(data)
        other = k is not None and k != d
        out.append((d, len(data), hashlib.sha1(data).hexdigest(), "revisit" if other else "response", k if other else None))
    return sorted(out, key=repr)


def run(pages):
    return sorted(((r.page_id, r.payload_bytes, r.payload_digest, r.record_type, r.refers_to) for r in warc.round_trip(pages).collect()), key=repr)


def test_pages(spark, sf):
    pages = spark.read.parquet(f"{sf}/pages.parquet")
    assert run(pages) == brute([(r.page_id, r.url, r.html) for r in pages.collect()])


def test_edges(spark):
    big = "é" * 700
    rows = [(1, "u", None), (2, "u", ""), (3, None, big), (4, "a\r\nb", big), (5, "u", "x" * 999), (6, "u", "x" * 999), (7, "u", "y" * 1000), (8, "u", "y" * 1000), (8, "u", "y" * 1000), (None, "u", "y" * 1000), (None, "u", "short"), (10, "u", "\r\n\r\n" * 300_000)]
    pages = spark.createDataFrame([(*r, "extra") for r in rows], "page_id long, url string, html string, payload_digest string")
    assert run(pages) == brute(rows)
    assert run(pages.where("false")) == []


def test_payloads_come_back(spark):
    pages = spark.createDataFrame([(1, "u", "abc"), (2, "v", "déf\x00")], "page_id long, url string, html string")
    got = {r.page_id: bytes(r.payload).decode() for r in warc.read_archives(warc.write_archives(pages, fresh_path(spark, "w")), with_payload=True).collect()}
    assert got == {1: "abc", 2: "déf\x00"}


def test_small_pieces_and_damage():
    parts = [warc.member(k, "u", b"p" * k, hashlib.sha1(b"p" * k).hexdigest(), None) for k in (0, 1, 5000)]
    data = b"".join(parts)
    for piece in (1, 7, 4096):
        assert [warc.verified(x)["payload_bytes"] for x in warc.read_members(io.BytesIO(data), piece)] == [0, 1, 5000]
    with pytest.raises(EOFError):
        list(warc.read_members(io.BytesIO(data[:-3])))
    wrong = warc.member(1, "u", b"abc", hashlib.sha1(b"abd").hexdigest(), None)
    with pytest.raises(warc.DigestError):
        warc.verified(next(warc.read_members(io.BytesIO(wrong))))
