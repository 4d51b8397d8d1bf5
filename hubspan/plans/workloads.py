"""The experiment workloads, each as one search: graph, Find set, Near set, cap, scoring."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from hubspan.operators.keywords import Engine, find_near
from hubspan.plans import oracle
from hubspan.plans.engines import engine, of_kind


@dataclass(frozen=True)
class Search:
    """Find and Near are (label, filter) of objects, or a tuple of keywords; `count` is the most edges of a path within k."""

    graph: str
    find: tuple
    near: tuple
    k: float
    count: int
    how: str = "additive"
    t: float = 2.0
    k_top: int = 10
    online: bool = False
    about: str = ""
    plan: str = "auto"
    #: Scores come from the folded graph's index, without the pairs of both sets.
    folded: bool = False

    def sets(self, e: Engine) -> tuple[DataFrame, DataFrame]:
        return tuple(of_kind(e, *side[1:]) if side[0] == "label" else e.terms(list(side[1:])) for side in (self.find, self.near))

    def run(self, spark: SparkSession, sf_dir: str) -> DataFrame:
        e = engine(spark, sf_dir, self.graph, self.k, online=self.online, folded=self.folded)
        find, near = self.sets(e)
        return find_near(e, find, near, self.how, self.t, self.k_top, self.plan)

    def sql(self) -> str:
        sides = [oracle.label_set(*side[1:]) if side[0] == "label" else oracle.term_set(*side[1:]) for side in (self.find, self.near)]
        return oracle.search(self.graph, *sides, self.k, self.count, self.how, self.t, self.k_top)


def label(name: str, where: str = "true") -> tuple:
    return ("label", name, where)


def words(*terms: str) -> tuple:
    return ("words", *terms)


SEARCHES: dict[str, Search] = {
    "find_near_w1": Search("trade", label("order"), label("supplier", "key in ('3', '7')"), 12, 3, k_top=25, online=True, about="objects near two others: those tied to both lead, indirect ones follow"),
    "find_near_w1_parts": Search("trade", label("part"), label("supplier", "key in ('3', '7')"), 8, 2, k_top=25, online=True, about="a large Find set near two objects"),
    "find_near_w2": Search("trade", label("part"), label("supplier"), 8, 2, k_top=25, online=True, about="a large Find set near a hundred objects"),
    "find_near_w3": Search("trade", label("customer"), label("supplier", "key = '3'"), 8, 2, k_top=25, online=True, about="a large Find set near one object"),
    "find_near_w1_hubs": Search("trade", label("part"), label("supplier", "key in ('3', '7')"), 8, 2, k_top=25, about="a large Find set near two objects, by the index"),
    "find_near_w2_hubs": Search("trade", label("part"), label("supplier"), 8, 2, k_top=25, about="a large Find set near a hundred objects, by the index"),
    "find_near_w3_hubs": Search("trade", label("customer"), label("supplier", "key = '3'"), 8, 2, k_top=25, about="a large Find set near one object, by the index"),
    "find_near_w3_clustered": Search("trade", label("customer"), label("supplier", "key = '3'"), 8, 2, k_top=25, plan="clustered", about="the same, the Find side read as a whole cluster"),
    "find_near_w4": Search("attr", label("order"), words("NATION_7"), 12, 5, k_top=25, online=True, about="objects near a place word"),
    "find_near_w5_region": Search("attr", words("HOUSEHOLD"), words("AFRICA"), 12, 6, online=True, about="a value word near a value word"),
    "find_near_w5_part": Search("attr", words("ring"), words("red"), 4, 4, k_top=25, online=True, about="names with one word near names with another"),
    "find_near_w6": Search("trade", label("supplier"), label("order"), 4, 1, k_top=25, online=True, about="ranked by the number of nearby objects"),
    "find_near_w7": Search("org", label("order"), label("nation", "key = '7'"), 8, 2, k_top=25, about="reached over two links"),
    "find_near_w7_one_link": Search("org", label("order"), label("nation", "key = '7'"), 4, 1, k_top=25, about="the same within one link: nothing is reached"),
    "find_near_w8": Search("org", label("order"), label("customer", "key = '5'"), 12, 3, k_top=25, about="one's own first, then those of others in the same place"),
    "find_near_w9": Search("org", label("order"), ("label", "customer", "key in ('5', '30')"), 12, 3, k_top=25, about="near two anchors: joint ones first"),
    "find_near_w10": Search("attr", label("customer"), words("1997-09"), 5, 2, k_top=25, online=True, about="members near a month"),
    "find_near_w13": Search("org", label("customer"), label("order", "cast(key as int) % 50 = 0"), 12, 3, how="beliefs", k_top=25, folded=True, about="beliefs that an object is affected by those near it"),
    "find_near_w20_additive": Search("org", label("order"), label("nation", "key in ('3', '7')"), 8, 2, k_top=25, about="all Near objects alike, for comparison with and"),
}


def both_kinds(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Orders near one customer and one supplier: joint first."""
    e = engine(spark, sf_dir, "trade", 8, online=True)
    near = of_kind(e, "customer", "key = '5'").unionByName(of_kind(e, "supplier", "key = '3'"))
    return find_near(e, of_kind(e, "order"), near, k_top=25)


BOTH_KINDS_SQL = oracle.search("trade", oracle.label_set("order"), oracle.label_set("customer", "key = '5'") + " UNION ALL " + oracle.label_set("supplier", "key = '3'"), 8, 2, k_top=25)


def document_words(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Documents near a word that occurs as a token, as a source and not at all, at different depths."""
    e = engine(spark, sf_dir, "doc", 8, online=True)
    return find_near(e, of_kind(e, "document"), e.terms(["src3", "license"]), k_top=25)


def lost_parcel(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Everything of any kind near one record, by how close it is."""
    e = engine(spark, sf_dir, "act", 8, online=True)
    return find_near(e, e.objects.select("oid").distinct().withColumn("rank", F.lit(1.0)), of_kind(e, "event", "key = '17'"), k_top=25)


LOST_PARCEL_SQL = f"""
WITH raw AS (SELECT {oracle.oid('event_id', 'event')} AS u, {oracle.oid('user_id', 'user')} AS v, 4.0::DOUBLE AS w FROM events
             UNION ALL SELECT {oracle.oid('event_id', 'event')}, {oracle.signature("'event_type'", 'event_type')}, 1.0 FROM events),
e AS (SELECT u, v, min(w) AS w FROM (SELECT u, v, w FROM raw UNION ALL SELECT v, u, w FROM raw) GROUP BY u, v),
objects AS (SELECT {oracle.oid('event_id', 'event')} AS oid, 'event' AS label, CAST(event_id AS VARCHAR) AS key, CAST(NULL AS VARCHAR) AS value FROM events
            UNION ALL SELECT DISTINCT {oracle.oid('user_id', 'user')}, 'user', CAST(user_id AS VARCHAR), NULL FROM events
            UNION ALL SELECT DISTINCT {oracle.signature("'event_type'", 'event_type')}, 'event_type', event_type, event_type FROM events),
find_set AS (SELECT oid, 1.0::DOUBLE AS rank FROM objects), near_set AS ({oracle.label_set('event', "key = '17'")}),
{oracle.hops(8, 8)}, {oracle.pairs()}, {oracle.scored('additive', 2.0)}, {oracle.ranked(25)}
"""


def sound_alike(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Parts whose name sounds like a word, near one order."""
    e = engine(spark, sf_dir, "trade", 12, online=True)
    parts = spark.read.parquet(f"{sf_dir}/part.parquet").select("p_partkey", "p_name")
    alike = parts.where(F.exists(F.split("p_name", " "), lambda x: F.levenshtein(x, F.lit("rink")) <= 1)).select((F.col("p_partkey") * 16 + 5).alias("oid"), F.lit(1.0).alias("rank"))
    return find_near(e, alike, of_kind(e, "order", "key = '1'"), k_top=25)


SOUND_ALIKE_SQL = oracle.search(
    "trade", f"SELECT {oracle.oid('p_partkey', 'part')} AS oid, 1.0::DOUBLE AS rank FROM part WHERE len(list_filter(string_split(p_name, ' '), lambda x : levenshtein(x, 'rink') <= 1)) > 0", oracle.label_set("order", "key = '1'"), 12, 3, k_top=25
)


def near_pages(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pages near those of a language and an anchor word."""
    e = engine(spark, sf_dir, "web", 8, online=True)
    return find_near(e, of_kind(e, "page"), e.terms(["de"]), k_top=25)


def turns_near_role(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The second, small data set: turns near the first conversation."""
    e = engine(spark, sf_dir, "conv", 8)
    return find_near(e, of_kind(e, "turn"), of_kind(e, "conversation", "key = '0'"), k_top=25)


def faulty_vectors(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Beliefs over nearest-neighbour links: vectors near those of one class, whose ranks say how sure their class is."""
    e = engine(spark, sf_dir, "vec", 4)
    near = of_kind(e, "vector", "value = '0'").select("oid", F.lit(0.8).alias("rank"))
    return find_near(e, of_kind(e, "vector"), near, how="beliefs", k_top=25)


def _search(graph: str, find: str, near: str, k: float, count: int, how: str = "additive") -> str:
    return oracle.search(graph, find, near, k, count, how, k_top=25)


SMALL_SQL = {
    "find_near_w11": _search("doc", oracle.label_set("document"), oracle.term_set("src3", "license"), 8, 4),
    "find_near_pages": _search("web", oracle.label_set("page"), oracle.term_set("de"), 8, 4),
    "find_near_w19": _search("conv", oracle.label_set("turn"), oracle.label_set("conversation", "key = '0'"), 8, 8),
    "find_near_w13_vectors": _search("vec", oracle.label_set("vector"), "SELECT oid, 0.8::DOUBLE AS rank FROM objects WHERE label = 'vector' AND value = '0'", 4, 4, "beliefs"),
}
