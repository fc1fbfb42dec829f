"""Sizes of archive files, links between records, and edge cases."""

import glob
import os

from neardup.llm import warc

SCHEMA = "page_id long, url string, html string"


def test_files_are_bounded_by_bytes(spark, tmp_path):
    rows = [(i, f"http://a.org/{i}", str(i) + "x" * n) for i, n in enumerate([100] * 40 + [20_000] * 20 + [300_000] * 6 + [5_000_000] * 2)]
    warc.write_archives(spark.createDataFrame(rows, SCHEMA).coalesce(1), f"file://{tmp_path}/a", file_bytes=1 << 20)
    sizes = [os.path.getsize(f) for f in glob.glob(f"{tmp_path}/a/class=*/part-*")]
    assert all(n < 1.1 * (1 << 20) for n in sizes if n < 5_000_000) and sum(n > 5_000_000 for n in sizes) == 2
    got = {r.page_id: r.payload_bytes for r in warc.assemble(warc.read_archives(spark, f"file://{tmp_path}/a")).select("metadata.page_id", "response.payload_bytes").collect()}
    assert got == {i: len(h) for i, _, h in rows}


def test_revisits_name_the_record(spark, tmp_path):
    rows = [(1, "u1", "same"), (2, "u2", "same"), (3, None, "other"), (None, "u4", "same")]
    warc.write_archives(spark.createDataFrame(rows, SCHEMA), f"file://{tmp_path}/a")
    records = {(r.type, r.record_id): r for r in warc.read_archives(spark, f"file://{tmp_path}/a").collect()}
    revisits = [r for (kind, _), r in records.items() if kind == "revisit"]
    assert len(revisits) == 2 and all(records["response", r.refers_to].uri == "u2" for r in revisits)


def test_empty_and_further_columns(spark):
    assert warc.round_trip(spark.createDataFrame([], SCHEMA)).count() == 0
    rows = [(1, "u", "a", "x", 1), (2, "u", "a", "y", 2), (3, "u", "\r\n\r\nWARC/1.1\r\n", None, None)]
    got = {r.page_id: (r.record_type, r.refers_to) for r in warc.round_trip(spark.createDataFrame(rows, SCHEMA + ", hex string, target int")).collect()}
    assert got == {1: ("revisit", 2), 2: ("response", None), 3: ("response", None)}
