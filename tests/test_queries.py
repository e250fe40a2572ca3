"""Queries against a second engine, plans, streams, and the package without its optional part."""

from __future__ import annotations

import re
import subprocess
import sys
from pathlib import Path

import duckdb
import pytest

import __spark_entry__ as entry

ROOT = Path(__file__).resolve().parent.parent
SF = "/root/testdata/sf0.001"
CHECKED = ("q_external_triples", "q_concepts_entropy", "q_relations", "q_learned_pages", "q_metrics", "q_preferences", "q_gate", "q_align_edit", "q_align_extensional", "q_align_structural", "q_negotiate_argue", "q_one_to_one", "q_justifications", "q_merge_master", "q_cycles", "q_disjoint_inst", "q_conflict_log", "q_conflict_summary", "q_augment_inst", "q_rank", "q_suggestions", "q_votes", "q_placement", "q_w8_by_class", "q_w9_surveillance", "q_stream_tumbling", "q_stream_learn", "q_op_asof", "q_asof_version", "q_op_xml_roundtrip", "q_op_ntriples_roundtrip")


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    for p in Path(SF).glob("*.parquet"):
        con.sql(f"create view {p.stem} as select * from '{p}'")
    return con


def plain(v):
    return round(v, 6) + 0.0 if isinstance(v, float) else tuple(map(plain, v)) if isinstance(v, list) else v


@pytest.mark.parametrize("name", CHECKED)
def test_query_equals_sql(spark, duck, name):
    df = entry.queries()[name](spark, SF)
    cols = sorted(df.columns)
    got = sorted((tuple(plain(r[c]) for c in cols) for r in df.collect()), key=str)
    rel = duck.sql(entry.oracle_sql()[name])
    assert sorted(rel.columns) == cols
    assert got == sorted((tuple(plain(r[rel.columns.index(c)]) for c in cols) for r in rel.fetchall()), key=str)


@pytest.mark.parametrize("name", ["q_align_equal", "q_align_edit", "q_merge_master", "q_additions", "q_augment_inst", "q_score"])
def test_no_cross_product_and_no_python(spark, name):
    plan = entry.queries()[name](spark, SF)._jdf.queryExecution().executedPlan().toString()
    assert not re.search("CartesianProduct|BroadcastNestedLoop|Python|Pandas", plan)


def test_filter_reaches_the_scan(spark):
    from ontomerge.operators.learn import keep_confident
    from ontomerge.plans.queries import catalogs

    plan = keep_confident(catalogs(spark, SF)[1].axioms, 0.5)._jdf.queryExecution().executedPlan().toString()
    assert "PushedFilters: [Or(IsNull(confidence),GreaterThanOrEqual(confidence,0.5))]" in plan


def test_stream_sessions_are_batch_sessions(spark):
    q = entry.queries()
    batch = {tuple(r) for r in q["q_batch_sessions"](spark, SF).collect()}
    closed = {tuple(r) for r in q["q_stream_sessions"](spark, SF).collect()}
    assert closed and closed <= batch


def test_entry(spark):
    assert entry.entry(spark).count() > 0


def test_without_the_optional_part():
    code = "import sys; sys.modules['ontomerge.llm'] = None; import __spark_entry__ as e; assert e.llm is None and 'q_score' in e.queries() and 'op1_sharding' not in e.queries()"
    subprocess.run([sys.executable, "-c", code], cwd=ROOT, check=True, timeout=120)
    files = [p for p in ROOT.glob("ontomerge/**/*.py") if "llm" not in p.parts]
    assert not any("ontomerge.llm" in p.read_text() for p in files)


def test_pages_are_read_once(spark, monkeypatch):
    """The entities that pages name are stored, as their axioms are: no step works them out again."""
    from types import SimpleNamespace

    from ontomerge.plans import workloads

    given = []
    monkeypatch.setattr(workloads, "vocabulary", lambda *_: None)
    monkeypatch.setattr(workloads.integration, "integrate", lambda master, learned, opts: given.append(learned) or SimpleNamespace(ranked=spark.createDataFrame([], "s string, p string, o string, score double, rnk bigint")))
    workloads.q_w11_pages(spark, SF)
    assert all("/entities-" in f for f in given[0].entities.inputFiles()) and given[0].entities.count() > 0
