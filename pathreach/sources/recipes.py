"""Path collections on the given tables, as SQL that lists their raw steps.

A recipe yields (path_id, node, o1, o2, ...): one row per occurrence, with a total
order of a path's rows. Where Spark and DuckDB spell a function differently there
are two texts. What is built on the rows is DataFrame code here and plain SQL in the
oracles; only the listing of rows is shared.
"""

from __future__ import annotations

from dataclasses import dataclass


@dataclass(frozen=True)
class Recipe:
    name: str
    tables: tuple[str, ...]
    sql: str
    order: int  # number of order columns
    duck: str = ""
    dealt: bool = False  # paths hardly repeat a node: their rows are dealt by path, once

    def text(self, duck: bool = False) -> str:
        return self.duck if duck and self.duck else self.sql

    def order_by(self) -> str:
        return ", ".join(f"o{i + 1}" for i in range(self.order))


_LINE = "l_linenumber AS o1, l_shipdate AS o2, l_partkey AS o3, l_suppkey AS o4 FROM {lineitem}"


def _words(name: str, table: str, key: str, text: str) -> Recipe:
    spark = f"SELECT path_id, w AS node, i AS o1 FROM (SELECT {key} AS path_id, posexplode(split(lower({text}), ' ')) AS (i, w) FROM {{{table}}}) WHERE w <> ''"
    duck = (
        f"SELECT path_id, w AS node, i AS o1 FROM (SELECT {key} AS path_id, unnest(string_split(lower({text}), ' ')) AS w, "
        f"generate_subscripts(string_split(lower({text}), ' '), 1) - 1 AS i FROM {{{table}}}) WHERE w <> ''"
    )
    return Recipe(name, (table,), spark, 1, duck)


def _json_k(duck: bool) -> str:
    return "CAST(json_extract_string(props, '$.k') AS BIGINT)" if duck else "CAST(get_json_object(props, '$.k') AS BIGINT)"


def _session(duck: bool) -> str:
    micros = "epoch_us(ts)" if duck else "unix_micros(CAST(ts AS TIMESTAMP))"
    return f"""
SELECT user_id * 100000 + s AS path_id, k AS node, m AS o1, event_id AS o2 FROM (
  SELECT *, sum(CASE WHEN before IS NULL OR m - before > 1800000000 THEN 1 ELSE 0 END)
    OVER (PARTITION BY user_id ORDER BY m, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS s
  FROM (SELECT user_id, event_id, {micros} AS m, {_json_k(duck)} AS k,
    lag({micros}) OVER (PARTITION BY user_id ORDER BY {micros}, event_id) AS before FROM {{events}}))"""


_LINEAGE = """
WITH x AS (
  SELECT l_orderkey * 1000 + row_number() OVER (PARTITION BY l_orderkey
      ORDER BY l_linenumber, l_shipdate, l_partkey, l_suppkey, l_quantity, l_extendedprice) AS path_id,
    r_regionkey, n_nationkey, c_custkey, o_orderkey, l_partkey
  FROM {lineitem} JOIN {orders} ON l_orderkey = o_orderkey JOIN {customer} ON o_custkey = c_custkey
  JOIN {nation} ON c_nationkey = n_nationkey JOIN {region} ON n_regionkey = r_regionkey
)
SELECT path_id, concat('r', r_regionkey) AS node, 1 AS o1 FROM x
UNION ALL SELECT path_id, concat('n', n_nationkey), 2 FROM x
UNION ALL SELECT path_id, concat('c', c_custkey), 3 FROM x
UNION ALL SELECT path_id, concat('o', o_orderkey), 4 FROM x
UNION ALL SELECT path_id, concat('p', l_partkey), 5 FROM x"""

_GEO = """
SELECT s_suppkey AS path_id, concat('r', n_regionkey) AS node, 1 AS o1 FROM {supplier} JOIN {nation} ON s_nationkey = n_nationkey
UNION ALL SELECT s_suppkey, concat('n', s_nationkey), 2 FROM {supplier}
UNION ALL SELECT s_suppkey, concat('s', s_suppkey), 3 FROM {supplier}"""

_FACETS = """
SELECT p_partkey AS path_id, concat('b:', p_brand) AS node, 1 AS o1 FROM {part}
UNION ALL SELECT p_partkey, concat('t:', p_type), 2 FROM {part}
UNION ALL SELECT p_partkey, concat('p:', p_partkey), 3 FROM {part}"""

_LINES = "SELECT doc_id * 100000 + n AS path_id, line FROM (SELECT doc_id, posexplode(split(text, '\n')) AS (n, line) FROM {documents})"
_LINES_DUCK = "SELECT doc_id * 100000 + n - 1 AS path_id, line FROM (SELECT doc_id, unnest(string_split(text, chr(10))) AS line, generate_subscripts(string_split(text, chr(10)), 1) AS n FROM {documents})"


def _doc_words() -> Recipe:
    one = _words("doc_words", "lines", "path_id", "line")
    return Recipe("doc_words", ("documents",), one.sql.replace("{lines}", f"({_LINES})"), 1, one.duck.replace("{lines}", f"({_LINES_DUCK})"))


_HREF = """'href="([^"]+)"'"""

#: Like the running example, on a table that is the same at all sizes: eleven paths over its 25
#: nations, those of a region by key, those of five keys in turn backwards, and one that leads back.
_NATIONS = """
SELECT CAST(n_regionkey AS BIGINT) AS path_id, n_name AS node, n_nationkey AS o1 FROM {nation}
UNION ALL SELECT CAST(10 + floor(n_nationkey / 5) AS BIGINT), n_name, -n_nationkey FROM {nation}
UNION ALL SELECT CAST(20 AS BIGINT), n_name, -n_nationkey FROM {nation} WHERE n_nationkey % 6 = 0"""

#: The running example: five paths over eleven nodes.
FIG1 = {1: "ABCDJ", 2: "AFDNBT", 3: "NLM", 4: "DNBFK", 5: "AFK"}
_FIG1 = "SELECT * FROM (VALUES " + ", ".join(f"({p}, '{n}', {i + 1})" for p, ns in FIG1.items() for i, n in enumerate(ns)) + ") AS t(path_id, node, o1)"

RECIPES = {
    r.name: r
    for r in (
        Recipe("order_part", ("lineitem",), f"SELECT l_orderkey AS path_id, l_partkey AS node, {_LINE}", 4),
        Recipe("order_part_sparse", ("lineitem",), f"SELECT l_orderkey AS path_id, l_partkey AS node, {_LINE} WHERE l_orderkey % 20 = 0", 4),
        Recipe("order_supp", ("lineitem",), f"SELECT l_orderkey AS path_id, l_suppkey AS node, {_LINE}", 4),
        Recipe("order_supp_10", ("lineitem",), f"SELECT l_orderkey AS path_id, l_suppkey AS node, {_LINE} WHERE l_orderkey % 10 = 0", 4),
        Recipe(
            "cust_part",
            ("lineitem", "orders"),
            "SELECT o_custkey AS path_id, l_partkey AS node, o_orderdate AS o1, o_orderkey AS o2, l_linenumber AS o3, l_shipdate AS o4, l_partkey AS o5, l_suppkey AS o6 "
            "FROM {lineitem} JOIN {orders} ON l_orderkey = o_orderkey",
            6,
            dealt=True,
        ),
        Recipe("user_k", ("events",), f"SELECT user_id AS path_id, {_json_k(False)} AS node, ts AS o1, event_id AS o2 FROM {{events}}", 2, f"SELECT user_id AS path_id, {_json_k(True)} AS node, ts AS o1, event_id AS o2 FROM {{events}}"),
        Recipe(
            "user_typek",
            ("events",),
            f"SELECT user_id AS path_id, concat(event_type, '-', {_json_k(False)}) AS node, ts AS o1, event_id AS o2 FROM {{events}}",
            2,
            f"SELECT user_id AS path_id, concat(event_type, '-', {_json_k(True)}) AS node, ts AS o1, event_id AS o2 FROM {{events}}",
        ),
        Recipe("session_k", ("events",), _session(False), 2, _session(True)),
        Recipe("lineage", ("lineitem", "orders", "customer", "nation", "region"), _LINEAGE, 1),
        Recipe("emb_label", ("embeddings",), "SELECT CAST(label AS BIGINT) AS path_id, vec_id AS node, vec_id AS o1 FROM {embeddings} WHERE label IS NOT NULL", 1),
        _words("conv_words", "conversations", "conv_id * 1000 + turn", "text"),
        _doc_words(),
        Recipe(
            "page_links",
            ("pages",),
            f"SELECT path_id, w AS node, i AS o1 FROM (SELECT page_id AS path_id, posexplode(regexp_extract_all(html, {_HREF}, 1)) AS (i, w) FROM {{pages}})",
            1,
            f"SELECT page_id AS path_id, unnest(regexp_extract_all(html, {_HREF}, 1)) AS node, generate_subscripts(regexp_extract_all(html, {_HREF}, 1), 1) AS o1 FROM {{pages}}",
        ),
        _words("bench_words", "benchmark", "item_id", "text"),
        Recipe("geo_tree", ("supplier", "nation"), _GEO, 1),
        Recipe("part_facets", ("part",), _FACETS, 1),
        Recipe("label_docs", ("labels",), "SELECT CAST(2 * quality + toxic AS BIGINT) AS path_id, doc_id AS node, doc_id AS o1 FROM {labels}", 1),
        Recipe("nation_walks", ("nation",), _NATIONS, 1),
        Recipe("fig1", (), _FIG1, 1),
    )
}


def duck_steps(name: str) -> str:
    """SQL for DuckDB: the collection's (path_id, pos, node, len)."""
    r = RECIPES[name]
    raw = r.text(True).format(**{t: t for t in r.tables})
    return f"""
SELECT CAST(path_id AS BIGINT) AS path_id, CAST(row_number() OVER (PARTITION BY path_id ORDER BY f) AS INTEGER) AS pos, node,
       CAST(count(*) OVER (PARTITION BY path_id) AS INTEGER) AS len
FROM (SELECT path_id, node, min(i) AS f FROM (
  SELECT path_id, node, row_number() OVER (PARTITION BY path_id ORDER BY {r.order_by()}) AS i FROM ({raw})) WHERE node IS NOT NULL
  GROUP BY path_id, node)"""
