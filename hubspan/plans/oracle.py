"""DuckDB SQL for the registered queries, put together from the same rules as the graphs: edges, sets, distances hop by hop, bonds, scores, ranks."""

from __future__ import annotations

from hubspan.sources.graph import KINDS

#: Links of the graphs as (table, left key, left kind, right key, right kind).
ORG = [("nation", "n_nationkey", "nation", "n_regionkey", "region"), ("customer", "c_custkey", "customer", "c_nationkey", "nation"), ("supplier", "s_suppkey", "supplier", "s_nationkey", "nation"), ("orders", "o_orderkey", "order", "o_custkey", "customer")]
TRADE = [*ORG, ("lineitem", "l_orderkey", "order", "l_partkey", "part"), ("lineitem", "l_orderkey", "order", "l_suppkey", "supplier")]
#: Attribute values as (table, key, kind, column).
VALUES = [("region", "r_regionkey", "region", "r_name"), ("nation", "n_nationkey", "nation", "n_name"), ("customer", "c_custkey", "customer", "c_mktsegment"), ("customer", "c_custkey", "customer", "c_name"), ("supplier", "s_suppkey", "supplier", "s_name"), ("orders", "o_orderkey", "order", "o_orderpriority"), ("orders", "o_orderkey", "order", "o_orderstatus"), ("part", "p_partkey", "part", "p_name"), ("part", "p_partkey", "part", "p_brand"), ("part", "p_partkey", "part", "p_type")]
ENTITIES = [("region", "r_regionkey", "region"), ("nation", "n_nationkey", "nation"), ("customer", "c_custkey", "customer"), ("supplier", "s_suppkey", "supplier"), ("orders", "o_orderkey", "order"), ("part", "p_partkey", "part")]


def oid(column: str, kind: str) -> str:
    return f"(CAST({column} AS BIGINT) * 16 + {KINDS[kind]})"


def signature(*parts: str) -> str:
    text = " || chr(31) || ".join(parts)
    return f"(CAST('0x' || substr(md5({text}), 1, 15) AS BIGINT) // 8 * 16 + {KINDS['value']})"


def link_rows(links) -> list[str]:
    return [f"SELECT {oid(a, ka)} AS u, {oid(b, kb)} AS v, 4.0::DOUBLE AS w FROM {t}" for t, a, ka, b, kb in links]


def value_rows() -> list[str]:
    rows = [f"SELECT {oid(k, kind)} AS u, {signature(repr(c), c)} AS v, 1.0::DOUBLE AS w FROM {t} WHERE {c} IS NOT NULL" for t, k, kind, c in VALUES]
    return [*rows, f"SELECT {oid('o_orderkey', 'order')} AS u, {signature(repr('o_month'), 'strftime(o_orderdate, ' + repr('%Y-%m') + ')')} AS v, 1.0::DOUBLE AS w FROM orders"]


LABELLED = signature("label", "value")
WORD = r"[a-z0-9\x{80}-\x{10FFFF}]+"

#: CTEs before the edges, rows of edges, and rows of objects of the graphs on documents, pages, conversations and vectors.
OTHER = {
    "doc": (
        f"""tok AS (SELECT DISTINCT doc_id, unnest(regexp_extract_all(lower(coalesce(text, '')), '{WORD}')) AS term FROM documents),
            vals AS (SELECT doc_id, 'source' AS label, source AS value FROM documents WHERE source IS NOT NULL UNION ALL SELECT doc_id, 'lang', lang FROM documents WHERE lang IS NOT NULL
                     UNION ALL SELECT doc_id, 'token', term FROM tok), """,
        f"SELECT {oid('doc_id', 'document')} AS u, {LABELLED} AS v, CASE WHEN label = 'token' THEN 2.0 ELSE 4.0 END::DOUBLE AS w FROM vals",
        f"SELECT {oid('doc_id', 'document')} AS oid, 'document' AS label, CAST(doc_id AS VARCHAR) AS key, CAST(NULL AS VARCHAR) AS value FROM documents UNION ALL SELECT DISTINCT {LABELLED}, label, value, value FROM vals",
    ),
    "web": (
        """vals AS (SELECT * FROM (SELECT page_id, 'host' AS label, regexp_extract(coalesce(url, ''), '^[a-z]+://([^/:]+)', 1) AS value FROM pages
                    UNION ALL SELECT page_id, 'page_lang', regexp_extract(coalesce(html, ''), '<html lang="([a-z]+)"', 1) FROM pages
                    UNION ALL SELECT page_id, 'anchor', unnest(list_distinct(regexp_extract_all(coalesce(html, ''), '<a href="/([^"]*)"', 1))) FROM pages) WHERE value <> ''), """,
        f"SELECT {oid('page_id', 'page')} AS u, {LABELLED} AS v, CASE WHEN label = 'anchor' THEN 2.0 ELSE 4.0 END::DOUBLE AS w FROM vals",
        f"SELECT {oid('page_id', 'page')} AS oid, 'page' AS label, CAST(page_id AS VARCHAR) AS key, url AS value FROM pages UNION ALL SELECT DISTINCT {LABELLED}, label, value, value FROM vals",
    ),
    "conv": (
        "turns AS (SELECT conv_id, turn, role, (conv_id * 1048576 + turn) * 16 + 12 AS t, conv_id * 16 + 15 AS c FROM conversations), ",
        f"SELECT c AS u, t AS v, 4.0::DOUBLE AS w FROM turns UNION ALL SELECT t, t - 16, 2.0 FROM turns WHERE turn > 0 UNION ALL SELECT t, {signature(repr('role'), 'role')}, 1.0 FROM turns WHERE role IS NOT NULL",
        f"SELECT t AS oid, 'turn' AS label, conv_id || '/' || turn AS key, CAST(NULL AS VARCHAR) AS value FROM turns UNION ALL SELECT DISTINCT c, 'conversation', CAST(conv_id AS VARCHAR), NULL FROM turns UNION ALL SELECT DISTINCT {signature(repr('role'), 'role')}, 'role', role, role FROM turns WHERE role IS NOT NULL",
    ),
    "vec": (
        """x AS (SELECT vec_id, list_transform(embedding, lambda x : x::DOUBLE) AS e FROM embeddings),
           c AS (SELECT a.vec_id, b.vec_id AS other, round(list_cosine_similarity(a.e, b.e), 9) AS cosine FROM x a JOIN x b ON a.vec_id <> b.vec_id),
           knn AS (SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY vec_id ORDER BY cosine DESC, other) AS rank FROM c) WHERE rank <= 5), """,
        f"SELECT {oid('vec_id', 'vector')} AS u, {oid('other', 'vector')} AS v, greatest(1.0, round(1 + 4 * (1 - cosine), 6))::DOUBLE AS w FROM knn",
        f"SELECT {oid('vec_id', 'vector')} AS oid, 'vector' AS label, CAST(vec_id AS VARCHAR) AS key, CAST(label AS VARCHAR) AS value FROM embeddings",
    ),
}


def edges(name: str) -> str:
    """CTEs that end in `e` (u, v, w), both directions."""
    if name in OTHER:
        return f"{OTHER[name][0]}raw AS ({OTHER[name][1]}), e AS (SELECT u, v, min(w) AS w FROM (SELECT u, v, w FROM raw UNION ALL SELECT v, u, w FROM raw) WHERE u <> v GROUP BY u, v)"
    rows = {"sites": lambda: link_rows([ORG[0], ORG[2]]), "org": lambda: link_rows(ORG), "trade": lambda: link_rows(TRADE), "attr": lambda: [*link_rows(ORG), *value_rows()]}[name]()
    return f"raw AS ({' UNION ALL '.join(rows)}), e AS (SELECT u, v, min(w) AS w FROM (SELECT u, v, w FROM raw UNION ALL SELECT v, u, w FROM raw) WHERE u <> v GROUP BY u, v)"


def objects(name: str) -> str:
    """CTE `objects` (oid, label, key, value)."""
    if name in OTHER:
        return f"objects AS ({OTHER[name][2]})"
    kinds = ENTITIES if name != "org" else ENTITIES[:-1]
    rows = [f"SELECT {oid(k, kind)} AS oid, '{kind}' AS label, CAST({k} AS VARCHAR) AS key, CAST(NULL AS VARCHAR) AS value FROM {t}" for t, k, kind in kinds]
    if name == "attr":
        rows += [f"SELECT DISTINCT {signature(repr(c), c)}, '{c}', {c}, {c} FROM {t} WHERE {c} IS NOT NULL" for t, k, kind, c in VALUES]
        month = "strftime(o_orderdate, '%Y-%m')"
        rows.append(f"SELECT DISTINCT {signature(repr('o_month'), month)}, 'o_month', {month}, {month} FROM orders")
    return f"objects AS ({' UNION ALL '.join(rows)})"


def hops(k: float, count: int, start: str = "near_set") -> str:
    """CTE `reach` (s, v, d): least distances up to k from the start set over at most `count` edges."""
    parts = [f"h0 AS (SELECT oid AS s, oid AS v, 0.0::DOUBLE AS d FROM {start})"]
    for i in range(1, count + 1):
        parts.append(f"h{i} AS (SELECT s, e.v AS v, min(d + w) AS d FROM h{i - 1} JOIN e ON h{i - 1}.v = e.u WHERE d + w <= {k} GROUP BY s, e.v)")
    union = " UNION ALL ".join(f"SELECT s, v, d FROM h{i}" for i in range(count + 1))
    return ", ".join([*parts, f"reach AS (SELECT s, v, min(d) AS d FROM ({union}) GROUP BY s, v)"])


def bond(t: float, rf: str = "f.rank", rn: str = "n.rank", d: str = "d") -> str:
    return f"CASE WHEN {d} = 0 THEN {rf} * {rn} ELSE {rf} * {rn} / pow({d}, {t}) END"


AGGREGATES = {"additive": "sum(b)", "maximum": "max(b)", "beliefs": "1 - product(1 - b)"}


def pairs() -> str:
    return "pairs AS (SELECT f.oid AS f, n.oid AS n, d, f.rank AS rf, n.rank AS rn FROM reach JOIN find_set f ON f.oid = reach.v JOIN near_set n ON n.oid = reach.s)"


def scored(how: str, t: float) -> str:
    return f"bonds AS (SELECT f, {bond(t, 'rf', 'rn')} AS b FROM pairs), scores AS (SELECT f.oid AS f, coalesce(x.score, 0.0) AS score FROM find_set f LEFT JOIN (SELECT f, {AGGREGATES[how]} AS score FROM bonds GROUP BY f) x ON x.f = f.oid)"


def ranked(k_top: int | None, columns: str = "r.oid, label, key, score, rank, score_int") -> str:
    limit = f"WHERE rank <= {k_top}" if k_top is not None else ""
    return (
        "rounded AS (SELECT f AS oid, round(score, 9) AS score FROM scores), "
        "r AS (SELECT oid, score, CAST(row_number() OVER (ORDER BY score DESC, oid) AS INTEGER) AS rank, CASE WHEN max(score) OVER () > 0 THEN CAST(floor(score / max(score) OVER () * 100 + 0.5) AS INTEGER) ELSE 0 END AS score_int FROM rounded) "
        f"SELECT {columns} FROM r LEFT JOIN objects o ON o.oid = r.oid {limit}"
    )


def search(graph: str, find: str, near: str, k: float, count: int, how: str = "additive", t: float = 2.0, k_top: int | None = 10) -> str:
    """The whole search; find and near are SELECTs of (oid, rank)."""
    return f"WITH {edges(graph)}, {objects(graph)}, find_set AS ({find}), near_set AS ({near}), {hops(k, count)}, {pairs()}, {scored(how, t)}, {ranked(k_top)}"


def label_set(label: str, where: str = "true") -> str:
    return f"SELECT DISTINCT oid, 1.0::DOUBLE AS rank FROM objects WHERE label = '{label}' AND {where}"


def term_set(*terms: str) -> str:
    some = ", ".join(f"'{t.lower()}'" for t in terms)
    words = r"regexp_extract_all(lower(value), '[a-z0-9_#\x{80}-\x{10FFFF}-]+')"
    return f"SELECT DISTINCT oid, 1.0::DOUBLE AS rank FROM objects WHERE lower(label) IN ({some}) OR lower(value) IN ({some}) OR list_has_any({words}, [{some}])"
