"""Search in SQL: views of a graph and its index, and table functions over them."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf

from hubspan.operators.counting import Folded
from hubspan.operators.keywords import Engine


def register_engine(spark: SparkSession, engine: Engine, t: float = 2.0, folded: Folded | None = None) -> None:
    """Views objects, edges, dist, hubs_dist, leaves, and the functions set_distances(find_label, near_label, near_key) and find_near(find_label, near_label, near_key, k_top).

    They are plain SQL over the views (additive scores, ranks 1), so the planner sees through them. A null near_key means all objects of the label.
    With `folded` (the engine's graph) the index is that of the folded graph, whose few hubs have few distances between them, and leaves has the representatives of twins.
    """
    index = folded.index if folded is not None else engine.index
    if index is None or index.hubs is None:
        raise ValueError("the functions need an index with hubs")
    leaves = folded.leaves.select("oid", "rep", "w") if folded is not None else spark.createDataFrame([], "oid long, rep long, w double")
    for name, df in (("prox_objects", engine.objects), ("prox_edges", engine.edges), ("prox_dist", index.dist), ("prox_hubs_dist", index.hubs_dist), ("prox_leaves", leaves)):
        df.createOrReplaceTempView(name)
    k = float(index.k)
    spark.sql("drop temporary function if exists find_near")
    spark.sql("drop temporary function if exists set_distances")
    spark.sql(
        f"""
        create temporary function set_distances(find_label string, near_label string, near_key string)
        returns table (f bigint, n bigint, d double)
        return
            with finds as (select o.oid, coalesce(l.rep, o.oid) as rep, l.w as tw from (select distinct oid from prox_objects where label = find_label) o left join prox_leaves l on l.oid = o.oid),
                 nears as (select o.oid, coalesce(l.rep, o.oid) as rep from (select distinct oid from prox_objects where label = near_label and (near_key is null or key = near_key)) o left join prox_leaves l on l.oid = o.oid),
                 find_ids as (select distinct rep as oid from finds),
                 near_ids as (select distinct rep as oid from nears),
                 hub_ids as (select distinct h as oid from prox_hubs_dist),
                 legs as (select u as x, v as h, w from prox_dist where v in (select oid from hub_ids) union all select oid, oid, double(0) from hub_ids),
                 near_legs as (select legs.x as n, b.h as h, min(legs.w + b.w) as w from legs join near_ids on legs.x = near_ids.oid join prox_hubs_dist b on b.g = legs.h where legs.w + b.w <= {k!r} group by legs.x, b.h),
                 ways as (
                    select find_ids.oid as f, prox_dist.v as n, prox_dist.w as d from prox_dist join find_ids on u = find_ids.oid where v in (select oid from near_ids)
                    union all select oid, oid, double(0) from find_ids where oid in (select oid from near_ids)
                    union all select legs.x, near_legs.n, legs.w + near_legs.w from legs join find_ids on legs.x = find_ids.oid join near_legs on near_legs.h = legs.h where legs.w + near_legs.w <= {k!r}
                 ),
                 least_ways as (select f, n, min(d) as d from ways group by f, n)
            select finds.oid, nears.oid, case when finds.oid = nears.oid then double(0) when finds.rep = nears.rep then 2 * tw else d end
            from least_ways join finds on finds.rep = least_ways.f join nears on nears.rep = least_ways.n where finds.oid = nears.oid or finds.rep <> nears.rep or 2 * tw <= {k!r}
        """
    )
    spark.sql(
        f"""
        create temporary function find_near(find_label string, near_label string, near_key string, k_top int)
        returns table (oid bigint, label string, key string, score double, rank int, score_int int)
        return
            with bonds as (select f, case when d = 0 then double(1) else 1 / pow(d, {float(t)!r}) end as b from set_distances(find_label, near_label, near_key)),
                 found as (select f, sum(b) as score from bonds group by f),
                 scored as (select o.oid, round(coalesce(found.score, double(0)), 9) as score from (select distinct oid from prox_objects where label = find_label) o left join found on found.f = o.oid),
                 ranked as (select *, row_number() over (order by score desc, oid) as rank, max(score) over () as best from scored)
            select r.oid, o.label, o.key, r.score, r.rank, int(case when best > 0 then floor(r.score / best * 100 + 0.5) else 0 end)
            from ranked r left join prox_objects o on o.oid = r.oid where r.rank <= k_top
        """
    )


def near_objects_function(edges_by_vertex: dict[int, list[tuple[int, float]]]):
    """A table function near_objects(u, k) in Python over a small graph held by each task, for lateral joins."""
    import heapq

    @udtf(returnType="v long, d double")
    class NearObjects:
        def eval(self, u: int, k: float) -> Iterator[tuple[int, float]]:
            best, queue, done = {u: 0.0}, [(0.0, u)], set()
            while queue:
                d, x = heapq.heappop(queue)
                if x in done:
                    continue
                done.add(x)
                yield x, d
                for y, w in edges_by_vertex.get(x, ()):
                    if d + w <= k and d + w < best.get(y, float("inf")):
                        best[y] = d + w
                        heapq.heappush(queue, (d + w, y))

    return NearObjects
