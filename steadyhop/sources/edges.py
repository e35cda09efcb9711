"""Edge views over the given tables. SQL is written in what Spark and DuckDB share; ``{name}`` stands for a table."""

from __future__ import annotations

import re

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from steadyhop.operators.sets import Through
from steadyhop.operators.succession import successors

LEAD = "SELECT DISTINCT src, dst FROM (SELECT {value} AS src, lead({value}) OVER (PARTITION BY {group} ORDER BY {order}) AS dst, {keep} AS gives FROM {table}) x WHERE dst IS NOT NULL AND gives"


def _lead(table: str, value: str, group: str, order: str, where: str = "true") -> str:
    """Value of a row that fulfils ``where`` -> value of the next row of its group."""
    return LEAD.format(value=value, group=group, order=order, table="{" + table + "}", keep=where)


def _ring(table: str, key: str, n: int) -> str:
    return f"SELECT CAST({key} AS BIGINT) AS src, CAST(({key} + 1) % {n} AS BIGINT) AS dst FROM {{{table}}} UNION SELECT CAST({key} AS BIGINT), CAST(1 AS BIGINT) FROM {{{table}}} WHERE {key} = {n - 1}"


_TRADE = """SELECT DISTINCT CAST(s_nationkey AS BIGINT) AS src, CAST(c_nationkey AS BIGINT) AS dst
FROM {lineitem} JOIN {orders} ON l_orderkey = o_orderkey JOIN {customer} ON o_custkey = c_custkey JOIN {supplier} ON l_suppkey = s_suppkey"""

VIEWS: dict[str, str] = {
    "part_parent": "SELECT p_partkey AS src, CAST(floor(p_partkey / 10) AS BIGINT) AS dst FROM {part} WHERE p_partkey >= 10",
    "part_child": "SELECT CAST(floor(p_partkey / 10) AS BIGINT) AS src, p_partkey AS dst FROM {part} WHERE p_partkey >= 10",
    "order_next": _lead("orders", "o_orderkey", "o_custkey", "o_orderdate, o_orderkey"),
    "cust_next": _lead("orders", "o_custkey", "o_orderpriority", "o_orderdate, o_orderkey"),
    "user_next": _lead("events", "user_id", "event_type", "ts, event_id", "value > 100"),
    "type_next": _lead("events", "event_type", "user_id", "ts, event_id"),
    "role_next": _lead("conversations", "role", "conv_id", "turn"),
    "nation_trade": _TRADE,
    "nation_trade_noloop": _TRADE + " WHERE s_nationkey <> c_nationkey",
    "region_ring": _ring("region", "r_regionkey", 5),
    "nation_ring": _ring("nation", "n_nationkey", 25),
    "nation_cycles": """SELECT CAST(n_nationkey AS BIGINT) AS src, CAST(CASE n_nationkey WHEN 3 THEN 1 WHEN 8 THEN 4 WHEN 15 THEN 9 WHEN 23 THEN 16 ELSE n_nationkey + 1 END AS BIGINT) AS dst
FROM {nation} WHERE n_nationkey BETWEEN 1 AND 23 UNION SELECT CAST(0 AS BIGINT), CAST(n_nationkey AS BIGINT) FROM {nation} WHERE n_nationkey IN (1, 4, 9, 16)""",
    "supp_next": _lead("lineitem", "l_suppkey", "l_orderkey", "l_linenumber, l_partkey, l_suppkey, l_shipdate", "l_quantity >= 49"),
    "supp_part": """SELECT 'S' || CAST(l_suppkey AS STRING) AS src, 'P' || CAST(l_partkey AS STRING) AS dst FROM {lineitem} WHERE l_partkey % 20 = 0 AND l_suppkey % 5 = 0
UNION SELECT 'P' || CAST(l_partkey AS STRING), 'S' || CAST(l_suppkey AS STRING) FROM {lineitem} WHERE l_partkey % 20 = 0 AND l_suppkey % 5 = 0""",
    "trade_triangle": """SELECT 'C' || CAST(o_custkey AS STRING) AS src, 'O' || CAST(o_orderkey AS STRING) AS dst FROM {orders} WHERE o_orderkey % 50 = 0
UNION SELECT 'O' || CAST(l_orderkey AS STRING), 'S' || CAST(l_suppkey AS STRING) FROM {lineitem} WHERE l_orderkey % 50 = 0
UNION SELECT 'S' || CAST(s_suppkey AS STRING), 'C' || CAST(c_custkey AS STRING) FROM {supplier} JOIN {customer} ON s_nationkey = c_nationkey WHERE c_custkey % 7 = 0""",
    "doc_next": _lead("documents", "doc_id", "source, lang", "doc_id"),
    "label_next": """SELECT vec_id AS src, coalesce(lead(vec_id) OVER (PARTITION BY label ORDER BY vec_id), first_value(vec_id) OVER (PARTITION BY label ORDER BY vec_id)) AS dst FROM {embeddings}
UNION SELECT CAST(-1 AS BIGINT), min(vec_id) FROM {embeddings} GROUP BY label""",
}
#: Views whose groups are few, so that a window would gather each in one task: (table, which rows give an edge, group, order, value).
FEW_GROUPS = {
    "cust_next": ("orders", "true", ["o_orderpriority"], ["o_orderdate", "o_orderkey"], "o_custkey"),
    "user_next": ("events", "value > 100", ["event_type"], ["ts", "event_id"], "user_id"),
    "doc_next": ("documents", "true", ["source", "lang"], ["doc_id"], "doc_id"),
}
#: Views of which a part links all nodes of a group to all of another, a number of pairs that grows with the square of the tables:
#: SQL of the other edges, and of the two halves, to the group and from it.
HALVES = {
    "trade_triangle": (
        """SELECT 'C' || CAST(o_custkey AS STRING) AS src, 'O' || CAST(o_orderkey AS STRING) AS dst FROM {orders} WHERE o_orderkey % 50 = 0
UNION SELECT 'O' || CAST(l_orderkey AS STRING), 'S' || CAST(l_suppkey AS STRING) FROM {lineitem} WHERE l_orderkey % 50 = 0""",
        "SELECT 'S' || CAST(s_suppkey AS STRING) AS src, s_nationkey AS via FROM {supplier}",
        "SELECT c_nationkey AS via, 'C' || CAST(c_custkey AS STRING) AS dst FROM {customer} WHERE c_custkey % 7 = 0"),
}
#: Pages and the links they share, as a graph of two kinds of nodes: a page, a link it holds, a page that holds it too. Its size is that of the
#: pages, whatever the number of pages with one link. The dialects name the functions alike, but not the flattening.
PAGE_LINK = "SELECT DISTINCT 'P' || CAST(page_id AS STRING) AS src, token AS dst FROM t UNION SELECT DISTINCT token, 'P' || CAST(page_id AS STRING) FROM t"
PAGE_LINK_DUCK = "WITH t AS (SELECT DISTINCT page_id, unnest(regexp_extract_all(html, 'href=\"(/[^\"]+)\"', 1)) AS token FROM pages) " + PAGE_LINK


def tables_of(sql: str) -> list[str]:
    return sorted(set(re.findall(r"\{(\w+)\}", sql)))


def run_sql(spark: SparkSession, sf_dir: str, sql: str) -> DataFrame:
    return spark.sql(sql, **{t: spark.read.parquet(f"{sf_dir}/{t}.parquet") for t in tables_of(sql)})


def duck(sql: str) -> str:
    return re.sub(r"\{(\w+)\}", r"\1", sql)


def user_next(threshold: float) -> str:
    """Name of the view of users with the same type of event, of events over a value."""
    return f"user_next>{threshold:g}"


def view_sql(view: str) -> str:
    """A view's SQL by its name; SQL stands for itself."""
    if view.startswith("user_next>"):
        return VIEWS["user_next"].replace("value > 100", f"value > {view.removeprefix('user_next>')}")
    return VIEWS.get(view, view)


def _rings(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Vectors of a label in a ring by their ids, and a node -1 before the first of each."""
    vectors = spark.read.parquet(f"{sf_dir}/embeddings.parquet").select("label", "vec_id")
    ends = vectors.groupBy("label").agg(F.min("vec_id").alias("low"), F.max("vec_id").alias("high"))
    chain = successors(vectors, ["label"], ["vec_id"], "vec_id")
    return chain.union(ends.select(F.col("high").alias("src"), F.col("low").alias("dst"))).union(ends.select(F.lit(-1).cast("long").alias("src"), F.col("low").alias("dst"))).distinct()


def edges(spark: SparkSession, sf_dir: str, view: str) -> DataFrame:
    """The edges of a named view, or of SQL."""
    if view in FEW_GROUPS or view.startswith("user_next>"):
        table, where, group, order, value = FEW_GROUPS[view.split(">")[0]]
        where = f"value > {view.removeprefix('user_next>')}" if ">" in view else where
        return successors(spark.read.parquet(f"{sf_dir}/{table}.parquet"), group, order, value, where)
    if view == "label_next":
        return _rings(spark, sf_dir)
    if view == "page_link":
        pages = spark.read.parquet(f"{sf_dir}/pages.parquet")
        t = pages.selectExpr("page_id", "explode(regexp_extract_all(html, 'href=\"(/[^\"]+)\"', 1)) AS token").distinct()
        return spark.sql(PAGE_LINK.replace("FROM t", "FROM {t}"), t=t)
    return run_sql(spark, sf_dir, view_sql(view))


def halves(spark: SparkSession, sf_dir: str, view: str) -> Through:
    """The edges of a view of ``HALVES``; middles that lack a side go."""
    plain, into, out = (run_sql(spark, sf_dir, sql).dropna().distinct() for sql in HALVES[view])
    return Through(plain, into.join(out, "via", "left_semi"), out.join(into, "via", "left_semi"))


def read_edge_text(spark: SparkSession, path: str, separator: str = r"\s+", kind: str = "string") -> DataFrame:
    """Edges from lines of text, two nodes a line; lines that start with # and lines without two nodes of the kind are passed over."""
    parts = F.split(F.trim("value"), separator, 3)
    lines = spark.read.text(path).where(~F.trim("value").startswith("#") & (F.size(parts) >= 2))
    return lines.select(F.get(parts, F.lit(0)).try_cast(kind).alias("src"), F.get(parts, F.lit(1)).try_cast(kind).alias("dst")).dropna().distinct()


def write_edge_text(edges: DataFrame, path: str) -> None:
    edges.select(F.concat_ws("\t", F.col("src").cast("string"), F.col("dst").cast("string")).alias("value")).write.text(path)
