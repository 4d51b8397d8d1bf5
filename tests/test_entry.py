from __future__ import annotations

import os
import subprocess
import sys

import duckdb
import pytest

import __spark_entry__
from hubspan.plans import queries

SF = "/root/testdata/sf0.001"
#: One of each kind; the driver compares all of them.
SOME = ["edges_org", "edges_attr", "dist_selfjoin_k8", "dist_hub_k12", "hub_pairs_distance", "set_distances", "set_distances_pairs", "set_distances_shuffle", "score_beliefs", "find_near_w7", "find_near_w9", "find_near_w12", "boolean_and", "closure_sql", "keyword_set", "delta_bytes", "asof_events", "interval_events", "events_session", "knn_edges", "cube_scores"]


def rows(table):
    names = sorted(table.column_names)
    return sorted(tuple(f"{x:.6f}" if isinstance(x, float) else str(x) for x in r) for r in zip(*(table[n].to_pylist() for n in names), strict=True))


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    for f in os.listdir(SF):
        con.execute(f"create view {f.split('.')[0]} as select * from '{SF}/{f}'")
    return con


def test_entry(spark):
    df = __spark_entry__.entry(spark)
    assert df.columns == ["oid", "label", "key", "score", "rank", "score_int"] and df.count() == 25


def test_every_oracle_has_a_query():
    assert set(__spark_entry__.oracle_sql()) <= set(__spark_entry__.queries())
    assert set(queries.ORACLES) <= set(queries.QUERIES) and len(queries.QUERIES) > 110


@pytest.mark.parametrize("name", SOME)
def test_query_equals_sql(spark, duck, name):
    got = __spark_entry__.queries()[name](spark, SF).toArrow()
    want = duck.sql(__spark_entry__.oracle_sql()[name]).to_arrow_table()
    assert sorted(got.column_names) == sorted(want.column_names)
    assert rows(got) == rows(want)


def test_plans(spark):
    """Scans read only what is asked for, filters reach them, and a round of the self-join shuffles its list once for both sides."""
    from hubspan.operators.index import joined, zapped
    from hubspan.plans.engines import held_graph
    from pyspark.sql import functions as F

    plan = queries.QUERIES["filter_parts"](spark, SF)._jdf.queryExecution().toString()
    assert "PushedFilters: [" in plan and "GreaterThanOrEqual(p_size,10)" in plan and "p_retailprice" not in plan.split("== Physical Plan ==")[1]
    now = held_graph(spark, SF, "org").edges.withColumns({"hu": F.lit(False), "hv": F.lit(False), "changed": F.lit(True)})
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    spark.conf.set("spark.sql.adaptive.enabled", "false")
    try:
        plan = zapped(now, joined(now, 8, 4.0, 1, "cap", "merge", True, False))._jdf.queryExecution().executedPlan().toString()
    finally:
        spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")
        spark.conf.unset("spark.sql.adaptive.enabled")
    assert "Cartesian" not in plan and "NestedLoop" not in plan
    # One exchange for both sides of the join, and one for the minimum (the reused one is named once more).
    assert plan.count("ReusedExchange") == 1 and plan.count("Exchange hashpartitioning") == 3


def test_works_without_the_optional_part(tmp_path):
    """The entry point imports, and lists the rest, when the training-data operators are gone."""
    for name in os.listdir("."):
        if name not in ("hubspan", "corpus_pipeline.py", ".git"):
            (tmp_path / name).symlink_to(os.path.abspath(name))
    (tmp_path / "hubspan").mkdir()
    for name in os.listdir("hubspan"):
        if name != "llm":
            (tmp_path / "hubspan" / name).symlink_to(os.path.abspath(f"hubspan/{name}"))
    code = "import __spark_entry__ as e; q = e.queries(); assert len(q) > 110 and 'pipeline' not in q and not [n for n in q if n.startswith('op')]; e.oracle_sql()"
    env = {k: v for k, v in os.environ.items() if k != "PYTHONPATH"}
    subprocess.run([sys.executable, "-c", code], cwd=tmp_path, check=True, env=env)
