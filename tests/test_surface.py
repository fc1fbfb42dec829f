import collections

import pytest

from neardup.plans.registry import ORACLES, QUERIES
from neardup.session import table


@pytest.mark.parametrize("name", ["r_approx_top_k", "r_count_min"])
def test_sketches_stay_within_their_bounds(spark, sf, name):
    row = QUERIES[name](spark, sf).first().asDict()
    assert all(v is True for k, v in row.items() if k != "keys")


def test_archive_returns_what_was_written(spark, sf):
    got = {r.page_id: (r.url, r.n_chars) for r in QUERIES["r_python_source"](spark, sf).collect()}
    assert got == {r.page_id: (r.url, len(r.html)) for r in table(spark, sf, "pages").collect()}


def test_output_modes_agree(spark, sf):
    want = {(r.event_type, r["count"]) for r in table(spark, sf, "events").groupBy("event_type").count().collect()}
    got = collections.defaultdict(set)
    for r in QUERIES["s_modes"](spark, sf).collect():
        got[r.mode].add((r.event_type, r.n))
    assert got == {m: want for m in ("append", "complete", "update")}


def test_restart_takes_each_row_once(spark, sf):
    n = table(spark, sf, "events").count()
    assert tuple(QUERIES["s_restart"](spark, sf).first()) == (n, n)
    assert "s_restart" in ORACLES
