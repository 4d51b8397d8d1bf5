from __future__ import annotations

import math
from collections import Counter

import pytest
from pyspark.sql import functions as F

from hubspan.operators import compress, counting, keywords, measures
from hubspan.operators import hubs as hub_choice
from hubspan.operators.index import build_distance_index
from hubspan.operators.keywords import Engine
from hubspan.plans.queries import QUERIES
from hubspan.plans.sql import register_engine
from hubspan.sources.graph import normalize_edges
from tests.graphs import random_graphs, true_distances

K = 8.0


def with_twins():
    """Random graphs, each with leaves of two weights on some vertices, a pair that hangs on nothing else, and a star."""
    rows = random_graphs(6, 9, 5)
    for u in (0, 1001, 2002, 5003):
        rows += [(u, u + 100 + i, 2.0 if i % 2 else 3.0) for i in range(7)]
    rows += [(3500, 3501, 1.0)]
    rows += [(4500, 4501 + i, 4.0) for i in range(30)]
    return rows


def histogram_of(rows):
    return Counter((u % 16, v % 16, round(w, 6)) for (u, v), w in true_distances(rows, K).items())


@pytest.fixture(scope="module")
def edges(spark):
    return normalize_edges(spark.createDataFrame(with_twins(), "u long, v long, w double")).cache()


@pytest.mark.parametrize("tuples", [0, 2, 1000])
def test_histogram_counts_every_pair(spark, edges, monkeypatch, tuples):
    monkeypatch.setattr(counting, "TUPLES", tuples)
    f = counting.folded_index(edges, K)
    found = {(r["kind_u"], r["kind_v"], round(r["w"], 6)): r["n"] for r in counting.pair_histogram(f).collect()}
    assert found == histogram_of(with_twins())
    some = {u for u, _ in true_distances(with_twins(), K) if u % 3 == 0}
    found = {(r["kind_u"], r["kind_v"], round(r["w"], 6)): r["n"] for r in counting.pair_histogram(f, spark.createDataFrame([(x,) for x in some], "oid long")).collect()}
    assert found == Counter((u % 16, v % 16, round(w, 6)) for (u, v), w in true_distances(with_twins(), K).items() if u in some and v in some)


def test_classes_of_a_star_are_few(spark):
    """Thousands of vertices on one hub, each with two of its own: the index's rows grow with the vertices, not with their pairs."""
    n = 3000
    rows = [(1, 16 * i, 4.0) for i in range(1, n + 1)] + [(16 * i, 16 * (n * j + i), 4.0) for i in range(1, n + 1) for j in (1, 2)]
    f = counting.folded_index(normalize_edges(spark.createDataFrame(rows, "u long, v long, w double")), 12.0)
    assert f.index.dist.count() <= 8 * n
    found = {r["w"]: r["n"] for r in counting.histogram(f).collect()}
    assert found == {4.0: 6 * n, 8.0: n * (n - 1) + 4 * n + 2 * n, 12.0: 4 * n * (n - 1)}


@pytest.mark.parametrize("how", [{"join": "list"}, {"join": "merge"}, {"build": compress.index_from_blobs}])
def test_each_way_of_joining_counts_the_same(edges, monkeypatch, how):
    monkeypatch.setattr(counting, "TUPLES", 2)
    f = counting.folded_index(edges, K, **how)
    found = {(r["kind_u"], r["kind_v"], round(r["w"], 6)): r["n"] for r in counting.pair_histogram(f).collect()}
    assert f.index.hubs.count() and found == histogram_of(with_twins())


def test_memory_of_many_hubs_is_counted(spark, edges, monkeypatch):
    """With more hubs than one matrix takes, their distances are counted and not made."""
    hubs = edges.select(F.col("u").alias("oid")).distinct().where("oid % 2 = 0")
    monkeypatch.setattr(hub_choice, "LOCAL_HUBS", 3)
    index = build_distance_index(edges, K, hubs)
    want = sum(u % 2 == 0 and v % 2 == 0 for u, v in true_distances(with_twins(), K)) + hubs.count()
    assert index.links is not None and callable(index.closure)
    assert measures.hub_memory(index)["sparse_bytes"] == 24 * want and callable(index.closure)
    assert measures.hub_memory_of(edges, hubs, K) == measures.hub_memory(index)


def scores_of(find, near):
    d = {**true_distances(with_twins(), K), **{(x, x): 0.0 for x in find}}
    best = {}
    for f, rf in find.items():
        b = [rf * rn / (d[f, n] ** 2 if d[f, n] else 1.0) for n, rn in near.items() if (f, n) in d]
        if b:
            best[f] = round(sum(b), 9)
    return best


@pytest.mark.parametrize("tuples", [0, 2])
def test_scores_by_class_are_those_of_each_object(spark, edges, monkeypatch, tuples):
    monkeypatch.setattr(counting, "TUPLES", tuples)
    f = counting.folded_index(edges, K)
    ids = sorted({x for row in with_twins() for x in row[:2]})
    find, near = {x: 1.0 if x % 5 else 0.5 for x in ids if x % 7}, {x: 1.0 / (1 + x % 3) for x in ids if x % 3 == 0}
    sets = [spark.createDataFrame(list(x.items()), "oid long, rank double") for x in (find, near)]
    assert {r["f"]: round(r["score"], 9) for r in counting.scored(f, *sets).collect()} == pytest.approx(scores_of(find, near), abs=1e-8)


@pytest.mark.parametrize("tuples", [0, 2])
@pytest.mark.parametrize("how", ["additive", "maximum", "beliefs"])
def test_search_on_a_folded_graph_makes_no_pairs(spark, edges, monkeypatch, how, tuples):
    """The scores of a search are those of each pair's bond, but no distance of a pair of the sets is made."""
    monkeypatch.setattr(counting, "TUPLES", tuples)
    monkeypatch.setattr(keywords, "set_distances", None)
    monkeypatch.setattr(keywords, "set_distances_online", None)
    monkeypatch.setattr(counting.scores, "bonds", None)
    f = counting.folded_index(edges, K)
    ids = sorted({x for row in with_twins() for x in row[:2]})
    find, near = {x: 0.5 if x % 5 else 0.25 for x in ids if x % 7}, {x: 1.0 / (1 + x % 3) for x in ids if x % 3 < 2}
    d = {**true_distances(with_twins(), K), **{(x, x): 0.0 for x in find}}
    make = {"additive": sum, "maximum": max, "beliefs": lambda b: 1 - math.prod(1 - x for x in b)}[how]
    bonds = {x: [rf * rn / (d[x, n] ** 2 or 1.0) for n, rn in near.items() if (x, n) in d] for x, rf in find.items()}
    objects = spark.createDataFrame([(x, "vertex", str(x)) for x in ids], "oid long, label string, key string")
    sets = [spark.createDataFrame(list(x.items()), "oid long, rank double") for x in (find, near)]
    found = keywords.find_near(Engine(objects, edges, None, K, folded=f), *sets, how, k_top=None)
    assert {r["oid"]: r["score"] for r in found.collect()} == pytest.approx({x: make(b) if b else 0.0 for x, b in bonds.items()}, abs=1e-8)


def test_objects_with_near_ones_of_their_own_are_counted(spark):
    """Each of many vertices on one hub has a Near object of its own: rows grow with the vertices, not with the pairs of both sets."""
    n = 400
    rows = [(1, 16 * i, 4.0) for i in range(1, n + 1)] + [(16 * i, 16 * (n + i) + 2, 4.0) for i in range(1, n + 1)]
    f = counting.folded_index(normalize_edges(spark.createDataFrame(rows, "u long, v long, w double")), 12.0)
    find, near = (spark.range(1, n + 1).select((16 * F.col("id") + at).alias("oid"), F.lit(1.0).alias("rank")) for at in (0, 16 * n + 2))
    made, of = [], counting._near_counts
    with pytest.MonkeyPatch.context() as m:
        m.setattr(counting, "_near_counts", lambda *x: made.append(of(*x)) or made[0])
        found = {r["f"]: r["score"] for r in counting.scored(f, find, near, "beliefs").collect()}
    assert found == pytest.approx({16 * i: 1 - (15 / 16) * (143 / 144) ** (n - 1) for i in range(1, n + 1)})
    assert made[0].count() <= 3 * n


def test_sql_functions_over_a_folded_graph(spark, edges):
    ids = sorted({x for row in with_twins() for x in row[:2]})
    objects = spark.createDataFrame([(x, "a" if x % 3 else "b", str(x)) for x in ids], "oid long, label string, key string")
    f = counting.folded_index(edges, K)
    register_engine(spark, Engine(objects, edges, None, K), folded=f)
    d = {**true_distances(with_twins(), K), **{(x, x): 0.0 for x in ids}}
    for find, near in (("a", "b"), ("a", "a")):
        got = {(r["f"], r["n"]): r["d"] for r in spark.sql(f"select * from set_distances('{find}', '{near}', null)").collect()}
        assert got == {(u, v): w for (u, v), w in d.items() if ("a" if u % 3 else "b") == find and ("a" if v % 3 else "b") == near}


def test_worked_examples_read_the_tables(spark, sf, tmp_path):
    """The chain is that of the customers given: without any there is none."""
    for name in ("region", "nation", "customer"):
        rows = spark.read.parquet(f"{sf}/{name}.parquet")
        (rows.limit(0) if name == "customer" else rows).write.parquet(f"{tmp_path}/{name}.parquet")
    found = {r["name"]: r["value"] for r in QUERIES["worked_examples"](spark, str(tmp_path)).collect()}
    assert found["chain up to 8"] == -1.0 and found["across two cuts"] is None and found["two at 2"] == 0.5


def test_graph_edges_are_columnar(spark, sf):
    """The edges of a named graph are kept as Parquet, which takes less disk than a checkpoint's rows."""
    from hubspan.plans.engines import held_graph

    assert all(f.endswith(".parquet") for f in held_graph(spark, sf, "org").edges.inputFiles()) and held_graph(spark, sf, "org").edges.inputFiles()


@pytest.mark.parametrize("tuples", [0, 2, 1000])
def test_pairs_are_made_of_lists(spark, edges, monkeypatch, tuples):
    """Every pair once, at its distance, with lists cut into small blocks; the plan has no aggregate or join after the pairs are made."""
    monkeypatch.setattr(counting, "TUPLES", tuples)
    monkeypatch.setattr(counting, "BLOCK", 4)
    monkeypatch.setattr(counting, "TASK_PAIRS", 100)
    found = counting.expanded(counting.folded_index(edges, K))
    rows = found.collect()
    assert len(rows) == len({(r["u"], r["v"]) for r in rows})
    assert {(r["u"], r["v"]): round(r["w"], 6) for r in rows} == {p: round(w, 6) for p, w in true_distances(with_twins(), K).items()}


def test_rows_of_small_caps_are_stored_nowhere(spark, sf):
    """The only exchange moves lists; pairs come after it."""
    plan = QUERIES["dist_hub_k8"](spark, sf)._jdf.queryExecution().executedPlan().toString()
    assert "Aggregate" not in plan and "Join" not in plan and plan.count("Exchange") == 1 and plan.index("Generate") < plan.index("Exchange")


def test_an_index_leaves_no_round_behind(spark):
    """Of what the rounds store only the index itself stays."""
    import os

    from hubspan.scratch import shared_dir

    rows = [(16 * (i % 7) + 2, 16 * i + 3, 4.0) for i in range(60)] + [(16 * (i % 60) + 3, 16 * i + 6, 4.0) for i in range(200)]
    edges = normalize_edges(spark.createDataFrame(rows, "u long, v long, w double"))
    assert edges.count() == 2 * len(set(rows))
    tables = lambda: {os.path.join(at, d) for at, ds, _ in os.walk(shared_dir(spark).removeprefix("file:")) for d in ds if d.startswith("rdd-") or "-" in d and "=" not in d}
    before = tables()
    index = build_distance_index(edges, 12.0, spark.createDataFrame([(16 * i + 2,) for i in range(7)], "oid long"))
    left = {os.path.basename(x).split("-")[0] for x in tables() - before}
    assert left == {"dist"}
    assert index.dist.count() and index.hubs_dist.count() == 7


def test_coded_lists_are_sized_without_the_pairs(spark, monkeypatch):
    """Entries and bytes of the plain index's coded lists, with many hubs, few and none; weights that are not whole, twins, a part apart."""
    import random

    from hubspan.operators import compress, counting
    from hubspan.operators.index import build_distance_index
    from hubspan.sources.graph import normalize_edges

    rng = random.Random(4)
    pairs = [(16 * i + 3, 16 * rng.randrange(3) + 2, 4.0) for i in range(20)] + [(16 * i + 6, 16 * rng.randrange(20) + 3, rng.choice([2.0, 3.5])) for i in range(60)]
    pairs += [(2, 18, 3.0), (18, 34, 100.0), (16 * 500 + 6, 16 * 501 + 6, 1.5), (16 * 501 + 6, 16 * 90 + 3, 70.0)]
    edges = normalize_edges(spark.createDataFrame(pairs, "u long, v long, w double"))
    plain = build_distance_index(edges, 80).dist
    wanted = plain.count(), compress.compressed_bytes(plain)
    for tuples in (0.2, 2, 1000):
        monkeypatch.setattr(counting, "TUPLES", tuples)
        assert counting.list_bytes(counting.folded_index(edges, 80)) == wanted
    monkeypatch.undo()
    short = build_distance_index(edges, 9).dist
    monkeypatch.setattr(counting, "TUPLES", 2)
    assert counting.list_bytes(counting.folded_index(edges, 9)) == (short.count(), compress.compressed_bytes(short))


def test_report_of_coded_lists_makes_no_plain_index(spark, sf, monkeypatch):
    from hubspan.plans import queries

    monkeypatch.setattr(queries, "held_index", lambda *a: (_ for _ in ()).throw(AssertionError("a plain index")))
    assert queries.QUERIES["compression_report"](spark, sf).count() == 5


def test_long_lists_of_classes_are_never_read_in_batches(spark, monkeypatch):
    """What is stored as Parquet has the lists of twins; those of classes would come in batches of thousands that a task must hold."""
    n, longest, of = 60, [], counting.stored

    def watched(df, name):
        made = of(df, name)
        longest.extend(made.agg(F.max(F.size(c))).first()[0] or 0 for c, kind in made.dtypes if kind.startswith("array"))
        return made

    rows = [(1, 16 * i, 4.0) for i in range(1, n + 1)] + [(16 * i, 16 * (n * j + i), 4.0) for i in range(1, n + 1) for j in (1, 2)]
    f = counting.folded_index(normalize_edges(spark.createDataFrame(rows, "u long, v long, w double")), 8.0)
    monkeypatch.setattr(counting, "BLOCK", 16)
    monkeypatch.setattr(counting, "stored", watched)
    found = counting.expanded(f)
    assert {r["w"]: r["count"] for r in found.groupBy("w").count().collect()} == {4.0: 6 * n, 8.0: n * (n - 1) + 4 * n + 2 * n}
    assert max(longest) == 2
