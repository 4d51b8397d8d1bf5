from __future__ import annotations

import random
import warnings

import pytest
from pyspark.sql import functions as F

from hubspan.operators import baselines, hubs, index, query
from hubspan.sources.graph import normalize_edges
from hubspan.sources.tables import edges_from_rows
from tests.graphs import random_graphs, true_distances

INF = float("inf")


def rows(df):
    return {(r[0], r[1]): round(r[2], 9) for r in df.collect()}


@pytest.fixture(scope="module")
def many(spark):
    raw = random_graphs(24, 9, 5)
    return raw, normalize_edges(edges_from_rows(spark, raw)).cache()


def hub_choice(raw, seed):
    """0, 1, 2, 3 or all vertices of each graph."""
    rng = random.Random(seed)
    names: dict[int, set[int]] = {}
    for u, v, _ in raw:
        names.setdefault(u // 1000, set()).update((u, v))
    return sorted(x for g, vs in names.items() for x in rng.sample(sorted(vs), min(len(vs), (0, 1, 2, 3, 9)[g % 5])))


def ids(spark, some):
    return spark.createDataFrame([(x,) for x in some], "oid long")


def test_normalize(spark):
    edges = normalize_edges(edges_from_rows(spark, [(1, 2, 3), (2, 1, 2), (1, 1, 5), (2, 3, 20)]), 12)
    assert rows(edges) == {(1, 2): 2, (2, 1): 2}
    with pytest.raises(Exception, match="at least 1"):
        normalize_edges(edges_from_rows(spark, [(1, 2, 0.5)])).collect()


def test_chain_of_five_and_three(spark):
    edges = normalize_edges(edges_from_rows(spark, [(1, 2, 5), (2, 3, 3)]))
    assert rows(index.build_distance_index(edges, 8).dist)[1, 3] == 8
    assert (1, 3) not in rows(index.build_distance_index(edges, 7).dist)
    found = index.lookup(index.build_distance_index(edges, 7).dist, spark.createDataFrame([(1, 3), (1, 2), (2, 2)], "u long, v long"))
    assert {(r.u, r.v): r.d for r in found.collect()} == {(1, 3): INF, (1, 2): 5, (2, 2): 0}


@pytest.mark.parametrize(("weights", "k"), [((2, 4, 2), 8), ((3, 6, 3), 12)])
def test_heavy_middle_needs_the_cap_rule(spark, weights, k):
    edges = normalize_edges(edges_from_rows(spark, [(i, i + 1, w) for i, w in enumerate(weights)]))
    assert rows(index.build_distance_index(edges, k).dist)[0, 3] == k
    with pytest.warns(UserWarning, match="doubling"):
        assert (0, 3) not in rows(index.build_distance_index(edges, k, prune="doubling").dist)


def test_doubling_is_exact_for_unit_weights(spark):
    raw = random_graphs(8, 9, 3, weights=(1,))
    edges = normalize_edges(edges_from_rows(spark, raw))
    assert rows(index.build_distance_index(edges, 6, prune="doubling").dist) == true_distances(raw, 6)


def test_rounds():
    assert [index.rounds(k, w) for k, w in ((12, 4), (8, 4), (7, 4), (12, 1), (7.5, 1.5), (1, 1))] == [2, 1, 0, 4, 3, 0]


@pytest.mark.parametrize("k", [7.5, 12])
@pytest.mark.parametrize("join", ["auto", "merge", "shuffle_hash", "sql", "list"])
def test_plain_index_is_exact(many, join, k):
    raw, edges = many
    if join in ("merge", "shuffle_hash", "sql") and k == 12:
        pytest.skip("one k is enough for these")
    found = index.build_distance_index(edges, k, join=join, delta=join != "merge")
    assert rows(found.dist) == true_distances(raw, k)


@pytest.mark.parametrize("seed", [1, 2])
@pytest.mark.parametrize("trim", [True, False])
def test_hub_index_equals_plain_index(spark, many, seed, trim):
    raw, edges = many
    truth = true_distances(raw, 12)
    chosen = ids(spark, hub_choice(raw, seed))
    built = index.build_distance_index(edges, 12, hubs=chosen, trim_hub_rows=trim, stats=True)
    assert rows(query.expand_neighbourhoods(built)) == truth
    names = sorted({x for p in truth for x in p})
    rng = random.Random(seed)
    pairs = [(a, b) for a in names for b in rng.sample([x for x in names if x // 1000 == a // 1000], 3)]
    got = {(r.u, r.v): r.d for r in query.pair_distances(built, spark.createDataFrame(pairs, "u long, v long")).collect()}
    assert got == {p: 0 if p[0] == p[1] else truth.get(p, INF) for p in pairs}
    for plan in ("pairs", "buffered", "factorised", "shuffle"):
        f, n = names[:40], names[30:60]
        got = rows(query.set_distances(built, ids(spark, f), ids(spark, n), plan))
        assert got == {(a, b): 0 if a == b else truth[a, b] for a in f for b in n if a == b or (a, b) in truth}, plan


def test_hubs_by_joins_and_in_memory_agree(spark, many):
    raw, edges = many
    chosen = ids(spark, hub_choice(raw, 4))
    a = index.build_distance_index(edges, 12, hubs=chosen, hub_mode="local")
    b = index.build_distance_index(edges, 12, hubs=chosen, hub_mode="distributed")
    assert rows(a.hubs_dist) == rows(b.hubs_dist)
    assert all(rows(a.hubs_dist)[h.oid, h.oid] == 0 for h in chosen.collect())


def test_all_vertices_as_hubs_store_nothing_but_edges(spark, many):
    raw, edges = many
    built = index.build_distance_index(edges, 12, hubs="all")
    assert built.dist.count() == edges.count()
    assert rows(query.expand_neighbourhoods(built)) == true_distances(raw, 12)


@pytest.mark.parametrize("linked", [True, False])
def test_two_cuts(spark, linked):
    """Two sides joined only by p and q: no pair across is stored, and answers agree with the plain index."""
    p, q, a, b = 1, 2, [10, 11, 12], [20, 21, 22]
    raw = [(h, x, float(1 + (x + h) % 3)) for h in (p, q) for x in a + b] + ([(p, q, 1.0)] if linked else [])
    edges = normalize_edges(edges_from_rows(spark, raw))
    built = index.build_distance_index(edges, 12, hubs=ids(spark, [p, q]))
    assert not [1 for u, v in rows(built.dist) if (u in a and v in b) or (u in b and v in a)]
    assert rows(query.expand_neighbourhoods(built)) == rows(index.build_distance_index(edges, 12).dist)
    way = query.explain_pair(built, 10, 20)
    assert way["way"] == "hubs" and way["d"] == query.pair_distance(built, 10, 20)
    assert query.explain_pair(built, 1, 10)["d"] == query.pair_distance(built, 1, 10)
    cases = {(r.u, r.v): (r.case, r.probes) for r in query.case_of(built, spark.createDataFrame([(1, 2), (1, 10), (10, 1), (10, 20)], "u long, v long")).collect()}
    assert cases == {(1, 2): ("both", 0), (1, 10): ("left", 1), (10, 1): ("right", 1), (10, 20): ("neither", 2)}


def test_edge_over_the_cap_is_absent(spark):
    edges = normalize_edges(edges_from_rows(spark, [(1, 2, 20), (2, 3, 2)]))
    assert rows(index.build_distance_index(edges, 12).dist) == {(2, 3): 2, (3, 2): 2}


def test_empty_graph(spark):
    edges = normalize_edges(edges_from_rows(spark, []))
    assert index.build_distance_index(edges, 12).dist.count() == 0


def test_baselines_agree(spark, many):
    raw, edges = many
    truth = true_distances(raw, 8)
    some = sorted({u for u, _ in truth})[:12]
    want = {(s, v): truth[s, v] for s in some for v in {b for a, b in truth if a == s}} | {(s, s): 0 for s in some}
    best = baselines.sssp_bounded(edges, ids(spark, some), 8)
    assert rows(best) == want
    assert best.agg(F.min("reads")).first()[0] > 0
    assert rows(baselines.multi_source(edges, ids(spark, some), 8)) == want
    assert rows(baselines.closure_sql(edges.where("u < 3000 and v < 3000"), ids(spark, [x for x in some if x < 3000]), 5)) == {p: w for p, w in want.items() if p[0] < 3000 and w <= 5}
    assert {p: w for p, w in rows(baselines.all_pairs(edges)).items() if w <= 8} == truth
    online = rows(baselines.set_distances_online(edges, ids(spark, some), ids(spark, [x + 1 for x in some]), 8))
    assert online == {(a, b): 0 if a == b else truth[a, b] for a in some for b in [x + 1 for x in some] if a == b or (a, b) in truth}


def test_hub_choices(spark, many):
    raw, edges = many
    deg: dict[int, int] = {}
    for u, v in {(u, v) for u, v, _ in raw} | {(v, u) for u, v, _ in raw}:
        deg[u] = deg.get(u, 0) + 1
    top = [r.oid for r in hubs.select_hubs(edges, memory_entries=100).collect()]
    assert sorted(top) == sorted(sorted(deg, key=lambda x: (-deg[x], x))[:10])
    assert hubs.select_hubs(edges, fraction=0.1, by="random").count() == int(len(deg) * 0.1)
    assert hubs.select_hubs(edges, memory_entries=25, by="sampled_paths", samples=6).count() == 5
    left = {r.oid for r in hubs.select_hubs(edges, by="budget", budget=400).collect()}
    assert sum(d * d for x, d in deg.items() if x not in left) <= 400
    assert hubs.select_hubs(edges, by="given", given=ids(spark, [1, 1, 2])).count() == 2


def test_path_counts_on_a_path(spark):
    edges = normalize_edges(edges_from_rows(spark, [(i, i + 1, 1) for i in range(4)]))
    got = {r.oid: r.paths for r in hubs.path_counts(edges, 12, samples=5).collect()}
    assert got == {1: 6, 2: 8, 3: 6}


def test_stats(spark, many):
    _, edges = many
    built = index.build_distance_index(edges, 12, stats=True)
    assert built.stats.input_rows == edges.count()
    assert built.stats.temp_ratio >= built.stats.final_ratio > 1


def test_save_and_load(spark, many, tmp_path):
    raw, edges = many
    built = index.build_distance_index(edges, 12, hubs=ids(spark, hub_choice(raw, 1)))
    clusters = edges.select(F.col("u").alias("oid"), F.when(F.col("u") % 2 == 0, "even").otherwise("odd").alias("cluster")).distinct()
    index.save_index(built, "saved_index", clusters=clusters)
    try:
        assert index.read_cluster(spark, "saved_index", "even").where("u % 2 = 1").count() == 0
        again = index.load_index(spark, "saved_index", 12)
        assert rows(again.dist) == rows(built.dist)
        assert rows(again.hubs_dist) == rows(built.hubs_dist)
        hubs.save_hubs(built.hubs_dist, str(tmp_path / "h"))
        assert rows(hubs.load_hubs(spark, str(tmp_path / "h"))) == rows(built.hubs_dist)
    finally:
        spark.sql("drop table if exists saved_index")
        spark.sql("drop table if exists saved_index_hubs")


def test_no_warning_for_unit_weights(spark):
    with warnings.catch_warnings():
        warnings.simplefilter("error", UserWarning)
        index.build_distance_index(normalize_edges(edges_from_rows(spark, [(1, 2, 1), (2, 3, 1)])), 4, prune="doubling")
