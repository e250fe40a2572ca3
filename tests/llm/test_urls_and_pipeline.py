"""URL filters against brute force, native plans, and the pipeline's stages."""

from __future__ import annotations

import datetime as dt
import re

import pytest

from ontomerge.llm import queries as Q
from ontomerge.llm import urlfilter

SF = "/root/testdata/sf0.001"


def brute_url(url, at, entries):
    m = re.match(r"[A-Za-z][A-Za-z0-9+.-]*://(?:[^/?#@]*@)?([^/?#:]+)", url or "")
    if not m or at is None:
        return None
    host = m[1].lower()
    labels = host.split(".")
    keys = [".".join(labels[-n:]) for n in range(2, max(2, len(labels)) + 1)]
    seg = re.match(r"[^:]*://[^/?#]+/([^/?#]+)", url)
    keys += [f"{host}/{seg[1]}"] if seg else []
    for key in reversed(keys):
        mine = sorted((d, a) for k, a, d in entries if k is not None and k.lower() == key and d <= at.date())
        if mine and mine[-1][1] != "clear":
            return key, mine[-1][1], str(mine[-1][0])
    return None


def test_url_filter_equals_brute_force(spark):
    day = lambda n: dt.date(2024, 1, 1) + dt.timedelta(n)
    entries = [("b.com", "block", day(10)), ("b.com", "clear", day(40)), ("b.com", "block", day(90)), ("a.b.com", "allow", day(20)), ("A.b.com/x", "block", day(15)), ("a.b.com", "block", day(20)), ("b.com", "allow", day(200)), (None, "block", day(1)), ("z.org", "block", day(400)), ("localhost", "block", day(0))]
    entries += [("old.net", "block", dt.date(1990, 5, 5)), ("far.net", "allow", dt.date(2024, 1, 1)), ("far.net", "block", dt.date(2150, 2, 28))]
    urls = ["http://a.b.com/x/1", "https://A.B.com:80/y", "ftp://u@b.com", "http://c.d.b.com?q", "nothing", None, "", "http://other.org/", "http://localhost/x"]
    rows = [(k, u, dt.datetime(2024, 1, 1) + dt.timedelta(days=n)) for k, (u, n) in enumerate((u, n) for u in urls for n in (0, 9, 10, 15, 20, 39, 40, 89, 90, 91, 199, 200, 360))] + [(0, urls[0], None), (5, urls[0], dt.datetime(2024, 1, 12)), (5, urls[0], dt.datetime(2024, 1, 12))]
    rows += [(900, "http://old.net", dt.datetime(1990, 5, 4)), (901, "http://old.net", dt.datetime(1990, 5, 5, 12)), (902, "http://old.net", dt.datetime(2025, 7, 1)), (903, "http://far.net/p", dt.datetime(2151, 1, 1)), (904, urls[0], dt.datetime(1970, 1, 1)), (905, urls[0], dt.datetime(2031, 1, 1)), (906, "http://old.net/" + "p" * 2_000_000, dt.datetime(2000, 1, 1))]
    captures = spark.createDataFrame([(*r, "x", "y", 1) for r in rows], "page_id bigint, url string, fetched_at timestamp, action string, `a.b` string, month int")
    listed = spark.createDataFrame(entries, "key string, action string, listed_on date")
    got = urlfilter.judged(captures, listed).collect()
    want = []
    for page, url, at in rows:
        b = brute_url(url, at, entries)
        want.append((page, *(b or (None, None, None)), not b or b[1] == "allow"))
    assert sorted(map(str, ((r.page_id, r.key, r.action, r.listed_on, r.allowed) for r in got))) == sorted(map(str, want))
    assert urlfilter.judged(captures.limit(0), listed).count() == 0
    assert urlfilter.judged(captures, listed.limit(0)).where("not allowed").count() == 0


@pytest.mark.parametrize("name", ["op1_sharding", "op7_url_filter"])
def test_native_plans(spark, name):
    plan = Q.queries()[name](spark, SF)._jdf.queryExecution().toString()
    assert not re.search("Python|Pandas|ArrowEval|CartesianProduct|BroadcastNestedLoop", plan)


def test_pipeline(spark):
    import corpus_pipeline as P
    from test_text_operators import brute_contamination, brute_groups, brute_lines, brute_statistics

    assert [n for n, _ in P.STAGES] == ["quality_rules", "line_dedup", "near_dedup", "decontamination", "packing"]
    docs = Q.table(spark, SF, "documents")
    items = [tuple(r) for r in Q.table(spark, SF, "benchmark").collect()]
    before = docs
    for name, stage in P.STAGES[:-1]:
        after = stage(spark, before, SF)
        rows = [tuple(r) for r in after.select("doc_id", "text").collect()]
        old = dict(tuple(r) for r in before.select("doc_id", "text").collect())
        assert after.columns == docs.columns and set(dict(rows)) <= set(old)
        if name == "quality_rules":
            assert all(brute_statistics(t)[0] >= 10 for _, t in rows)
        elif name == "line_dedup":
            gone = brute_lines(list(old.items()))
            want = {i: "\n".join(x for k, x in enumerate(t.split("\n")) if k not in gone[i]) for i, t in old.items() if len(gone[i]) < len(t.split("\n"))}
            assert dict(rows) == want
        elif name == "near_dedup":
            assert set(dict(rows)) == {i for i, g in brute_groups(list(old.items())).items() if g[2]}
        else:
            assert set(dict(rows)) == {i for i, t in old.items() if not brute_contamination(t, items)[4]}
        before = spark.createDataFrame(after.collect(), after.schema)
    pieces = P.STAGES[-1][1](spark, before, SF)
    assert {r.doc_id for r in pieces.collect()} == {r.doc_id for r in before.collect()}
    assert P.run(spark, SF).count() > 0
