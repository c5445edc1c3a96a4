"""Registered queries against their SQL twins in DuckDB on the smallest tables, and the workload's known answers."""

import math
import os
import subprocess
import sys

import duckdb
import pytest

import __spark_entry__ as entry_module
from shapegraph.plans.workload import EXPECTED
from shapegraph.queries import oracle_sql, queries
from shapegraph.sources.tables import TABLES

ROOT = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))
PICKED = ["label_frequencies", "altered_graph", "blocks_scoped", "blocks_depth1", "shape_edges_scoped", "shape_matches_C13", "classes_CT", "base_wide_C13", "base_merge_C5", "six_lookup", "scope_tradeoff", "join_range", "join_asof", "agg_pivot", "win_range_frame", "except_all", "fn_string", "reach_recursive", "stream_session", "stream_join", "stream_maintain", "udaf_pandas", "io_ntriples"]


def plain(v):
    return round(v, 6) if isinstance(v, float) and not math.isnan(v) else v


@pytest.mark.parametrize("name", PICKED)
def test_query_equals_its_sql(spark, sf, name):
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"create view {t} as select * from '{sf}/{t}.parquet'")
    got = con.execute(oracle_sql()[name])
    columns = [c[0] for c in got.description]
    want = sorted(repr([plain(v) for v in r]) for r in got.fetchall())
    assert sorted(repr([plain(v) for v in r]) for r in queries()[name](spark, sf).select(*columns).collect()) == want


def test_full_join_of_whole_tables(spark, sf):
    """Every row of both tables takes part, and both sides keep unmatched rows."""
    test_query_equals_its_sql(spark, sf, "join_full")
    got = queries()["join_full"](spark, sf).toPandas()
    assert got.page_id.nunique() == spark.read.parquet(f"{sf}/pages.parquet").count() and got.doc_id.nunique() == spark.read.parquet(f"{sf}/labels.parquet").count()
    assert got.doc_id.isna().any() and got.page_id.isna().any() and (got.doc_id == got.page_id).any()


@pytest.mark.parametrize("name", ["C3", "C10", "C13", "CT", "K6", "K12", "K14", "Z0"])
def test_workload_answers(spark, sf, name):
    assert queries()[f"q_{name}"](spark, sf).count() == EXPECTED[name][0]


def test_entry_and_keys(spark):
    assert entry_module.entry(spark).count() == 4
    assert set(entry_module.oracle_sql()) <= set(entry_module.queries())


def test_imports_without_the_optional_part(tmp_path):
    """The rest stands without the llm folder and the pipeline."""
    for name in os.listdir(ROOT):
        if name not in ("corpus_pipeline.py", "shapegraph", ".git"):
            os.symlink(f"{ROOT}/{name}", tmp_path / name)
    os.mkdir(tmp_path / "shapegraph")
    for name in os.listdir(f"{ROOT}/shapegraph"):
        if name != "llm":
            os.symlink(f"{ROOT}/shapegraph/{name}", tmp_path / "shapegraph" / name)
    out = subprocess.run([sys.executable, "-c", "import __spark_entry__ as e; n = e.queries(); e.oracle_sql(); print(len(n), any(k.startswith('op1_') for k in n))"], cwd=tmp_path, capture_output=True, text=True, env={**os.environ, "PYTHONPATH": str(tmp_path)})
    assert out.returncode == 0 and out.stdout.split()[1] == "False" and int(out.stdout.split()[0]) > 150, out.stderr


def test_approximate_aggregates_keep_their_bounds(spark, sf):
    """A relative error of 0.02 (three deviations) of distinct counts; a middle whose rank is within 1 in 10,000 of a half."""
    lines = spark.read.parquet(f"{sf}/lineitem.parquet").toPandas()
    for r in queries()["agg_approx_distinct"](spark, sf).collect():
        exact = lines[lines.l_returnflag == r["l_returnflag"]].l_partkey.nunique()
        assert abs(r["parts"] - exact) <= 3 * 0.02 * exact
    for r in queries()["agg_approx_percentile"](spark, sf).collect():
        own = lines[lines.l_returnflag == r["l_returnflag"]].l_extendedprice
        assert (own < r["middle"]).mean() <= 0.5 + 1e-4 + 1 / len(own) and (own <= r["middle"]).mean() >= 0.5 - 1e-4 - 1 / len(own)


def test_range_frame_rounds_seconds_as_its_sql(spark, tmp_path):
    """A day apart by whole seconds cut off, but not by rounded ones, and the other way round; halves go to the even second."""
    from shapegraph.operators import relational

    duckdb.sql("select i as event_id, 1 as user_id, timestamp '2024-01-01 00:00:00' + to_microseconds(us) as ts from (values (1, 400000), (2, 86400600000), (3, 1600000), (4, 86401400000), (5, 500000), (6, 2500000), (7, 86402500000)) as v(i, us)").write_parquet(str(tmp_path / "events.parquet"))
    f, sql = relational.OPERATORS["win_range_frame"]
    want = duckdb.sql(sql.replace("from events", f"from '{tmp_path}/events.parquet'")).fetchall()
    assert sorted(tuple(r) for r in f(lambda t: spark.read.parquet(f"{tmp_path}/{t}.parquet")).collect()) == sorted(want)
