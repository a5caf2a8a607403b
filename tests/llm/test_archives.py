"""WARC archives: segments in the registered setting, one gzip member a record."""

import base64
import gzip
import hashlib

import pytest

from silofd.llm import queries, warc


def test_most_pages_are_segmented(spark, sf, tmp_path):
    pages = queries.table(spark, sf, "pages")
    warc.write_archives(pages, str(tmp_path / "w"))
    kinds = [r["value"].strip() for r in spark.read.text(str(tmp_path / "w")).where("value like 'WARC-Segment-Number: 1%'").collect()]
    assert kinds.count("WARC-Segment-Number: 1") > pages.select("html").distinct().count() / 2
    assert warc.read_archives(spark, str(tmp_path / "w")).count() == pages.count()


def test_one_page_id_with_two_long_payloads(spark, tmp_path):
    texts = ["a" * 100_000, "b" * 90_000, "c" * 80_000, "d" * 70_000]
    df = spark.createDataFrame(list(zip([1, 1, None, None], ["u"] * 4, texts, strict=True)), "page_id long, url string, html string")
    got = {(r["page_id"], r["payload_digest"]) for r in warc.archived(df, str(tmp_path / "w")).collect()}
    assert got == {(i, base64.b32encode(hashlib.sha1(t.encode()).digest()).decode()) for i, t in zip([1, 1, None, None], texts, strict=True)}


def test_one_member_a_record(spark, tmp_path):
    payloads = {str(i): b"x%d" % i * 50_000 for i in range(5)}
    members = [gzip.compress(r) for i, p in payloads.items() for r in warc.page_records(i, "u", p, warc.payload_digest(p), None, False)]
    (tmp_path / "w").mkdir()
    (tmp_path / "w" / "part-0.gz").write_bytes(b"".join(members))
    got = {r["page_id"]: bytes(r["payload"]) for r in warc.read_archives(spark, str(tmp_path / "w"), with_payload=True).collect()}
    assert got == payloads
    for bad in (members[0] + b"junk", members[0] + members[1][:-9]):
        with pytest.raises(warc.DamagedArchive):
            warc.unzipped(bad)
    assert warc.unzipped(b"") == b""
