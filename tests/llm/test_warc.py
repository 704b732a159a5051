from __future__ import annotations

import glob
import hashlib

from seqdist.llm import warc
from seqdist.llm.shared import shared_dir


def test_round_trip_with_magic_in_payloads(spark):
    fake = "WARC/1.0\r\nWARC-Type: response\r\nWARC-Record-ID: <urn:page:99>\r\nContent-Length: 5\r\n\r\nhello\r\n\r\n"
    texts = ["", None, "short", "é" * 2000, "é" * 2000, "é" * 2000, "x" + fake * 3 + "y" * 1000, fake * 2, "WARC/1.0\r\n", "a\r\n\r\nb" + "WARC/1.0\r\n" * 5, "z" * 999, "z" * 999]
    texts += [f"page {i} " * 300 + (fake if i % 7 == 0 else "") for i in range(120)]
    pages = spark.createDataFrame([(i, f"http://x/{i}\r\nWARC/1.0", t, "clash", 1) for i, t in enumerate(texts)], "page_id long, url string, html string, record_type string, off int")
    path = shared_dir(spark)
    spark.conf.set("spark.sql.files.maxPartitionBytes", "20000")  # many blocks a file
    try:
        warc.write_archive(pages.coalesce(2), path)
        assert len(glob.glob(f"{path.removeprefix('file:')}/part*")) <= 2
        got = {int(r.record[10:-1]): r for r in warc.read_archive(spark, path).collect()}
    finally:
        spark.conf.unset("spark.sql.files.maxPartitionBytes")
    assert set(got) == set(range(len(texts)))
    for i, t in enumerate(texts):
        raw, r = (t or "").encode(), got[i]
        again = i in (3, 4)
        assert (r.record_type == "revisit") == again and (r.refers == "<urn:page:5>") == again
        assert r.stated == "sha1:" + hashlib.sha1(raw).hexdigest() and r.stated_bytes == len(raw)
        if not again:
            assert (r.payload_bytes, r.digest) == (len(raw), hashlib.sha1(raw).hexdigest()), i


def test_no_pages(spark):
    path = shared_dir(spark)
    warc.write_archive(spark.createDataFrame([], "page_id long, url string, html string"), path)
    assert warc.read_archive(spark, path).count() == 0
