"""Operators around the methods: from tables to edges, from answers to reports. Each key comes with the SQL that checks it."""

from __future__ import annotations

import uuid
from collections.abc import Callable

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.functions import pandas_udf

from steadyhop.durable import new_path
from steadyhop.sources.edges import VIEWS, duck, edges, read_edge_text, write_edge_text

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}


def register(sql: str | None = None) -> Callable[[Query], Query]:
    def add(f: Query) -> Query:
        QUERIES[f.__name__] = f
        if sql:
            ORACLES[f.__name__] = sql
        return f

    return add


def read(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


CUST_NEXT = duck(VIEWS["cust_next"])


@register("SELECT p_partkey, p_name, p_retailprice FROM part WHERE p_size BETWEEN 10 AND 20 AND regexp_matches(p_type, '^(LARGE|SMALL)')")
def op_scan_project_filter(spark, sf_dir):
    return read(spark, sf_dir, "part").where(F.col("p_size").between(10, 20) & F.col("p_type").rlike("^(LARGE|SMALL)")).select("p_partkey", "p_name", "p_retailprice")


@register(duck(VIEWS["order_next"]))
def op_edges_from_window(spark, sf_dir):
    return edges(spark, sf_dir, "order_next")


@register(f"SELECT DISTINCT dst AS node FROM ({CUST_NEXT}) e WHERE src % 20 = 0")
def op_semi_hop(spark, sf_dir):
    from steadyhop.operators.sets import hop

    front = read(spark, sf_dir, "customer").where("c_custkey % 20 = 0").select(F.col("c_custkey").alias("node"))
    return hop(front, edges(spark, sf_dir, "cust_next"))


@register(f"SELECT DISTINCT dst AS node FROM ({CUST_NEXT}) e WHERE src % 20 = 0 AND dst % 20 <> 0")
def op_anti_delta(spark, sf_dir):
    seen = read(spark, sf_dir, "customer").where("c_custkey % 20 = 0").select(F.col("c_custkey").alias("node"))
    return op_semi_hop(spark, sf_dir).join(seen, "node", "left_anti")


_JOIN = "SELECT c_mktsegment, count(*) AS n, count(DISTINCT o_custkey) AS customers FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY c_mktsegment"


def _hinted(hint: str) -> Query:
    def run(spark, sf_dir):
        o, c = read(spark, sf_dir, "orders"), read(spark, sf_dir, "customer").hint(hint)
        return o.join(c, o.o_custkey == c.c_custkey).groupBy("c_mktsegment").agg(F.count("*").alias("n"), F.countDistinct("o_custkey").alias("customers"))

    return run


def _outer(how: str) -> Query:
    def run(spark, sf_dir):
        c = read(spark, sf_dir, "customer").select("c_custkey")
        o = read(spark, sf_dir, "orders").select("o_orderkey", "o_custkey")
        return c.join(o, c.c_custkey == o.o_custkey, how)

    return run


for _h, _n in (("broadcast", "broadcast"), ("merge", "merge"), ("shuffle_hash", "shuffle_hash")):
    QUERIES[f"op_join_{_n}"], ORACLES[f"op_join_{_n}"] = _hinted(_h), _JOIN
for _w in ("left", "right", "full"):
    QUERIES[f"op_join_{_w}_outer"] = _outer(_w)
    ORACLES[f"op_join_{_w}_outer"] = f"SELECT c_custkey, o_orderkey, o_custkey FROM customer c {_w.upper()} JOIN orders o ON c_custkey = o_custkey"


@register("SELECT a.p_partkey AS a, b.p_partkey AS b FROM part a JOIN part b ON b.p_partkey BETWEEN a.p_partkey + 1 AND a.p_partkey + 3 AND a.p_brand = b.p_brand")
def op_join_range_band(spark, sf_dir):
    """Range join as equi-joins: every key meets the bucket of its own and of the next band."""
    p = read(spark, sf_dir, "part").select("p_partkey", "p_brand")
    a = p.select(F.col("p_partkey").alias("a"), "p_brand", F.explode(F.array_distinct(F.array(F.expr("(p_partkey + 1) div 4"), F.expr("(p_partkey + 3) div 4")))).alias("band"))
    b = p.select(F.col("p_partkey").alias("b"), "p_brand", F.expr("p_partkey div 4").alias("band"))
    return a.join(b, ["p_brand", "band"]).where("b between a + 1 and a + 3").select("a", "b")


@register("SELECT e.event_id AS error_id, x.event_id AS later_id FROM events e JOIN events x ON e.user_id = x.user_id AND x.ts > e.ts AND x.ts <= e.ts + INTERVAL 10 MINUTE WHERE e.event_type = 'error'")
def op_join_interval(spark, sf_dir):
    e = read(spark, sf_dir, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    bucket = lambda c: F.floor(F.unix_seconds(c) / 600)
    err = e.where("event_type = 'error'").select(F.col("event_id").alias("error_id"), "user_id", F.col("ts").alias("t0"), F.explode(F.array(bucket(F.col("ts")), bucket(F.col("ts")) + 1)).alias("b"))
    later = e.select(F.col("event_id").alias("later_id"), "user_id", "ts", bucket(F.col("ts")).alias("b"))
    return err.join(later, ["user_id", "b"]).where("ts > t0 and ts <= t0 + interval 10 minutes").select("error_id", "later_id")


@register("""SELECT c.event_id AS click_id, (SELECT max_by(p.event_id, (p.ts, p.event_id)) FROM events p WHERE p.event_type = 'purchase' AND p.user_id = c.user_id AND (p.ts < c.ts OR (p.ts = c.ts AND p.event_id < c.event_id))) AS purchase_id
FROM events c WHERE c.event_type = 'click'""")
def op_join_asof(spark, sf_dir):
    """As-of join as one window over the union: the last purchase before each click of the same user."""
    e = read(spark, sf_dir, "events").where("event_type in ('click', 'purchase')")
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1)
    last = F.last(F.when(F.col("event_type") == "purchase", F.col("event_id")), ignorenulls=True).over(w)
    return e.select("event_type", F.col("event_id").alias("click_id"), last.alias("purchase_id")).where("event_type = 'click'").select("click_id", "purchase_id")


@register("SELECT a.n_nationkey AS a, b.n_nationkey AS b FROM nation a JOIN nation b ON a.n_regionkey < b.n_regionkey AND a.n_nationkey > b.n_nationkey")
def op_join_theta(spark, sf_dir):
    n = read(spark, sf_dir, "nation")
    a, b = n.select(F.col("n_nationkey").alias("a"), F.col("n_regionkey").alias("ra")), n.select(F.col("n_nationkey").alias("b"), F.col("n_regionkey").alias("rb"))
    return a.join(b, (F.col("ra") < F.col("rb")) & (F.col("a") > F.col("b"))).select("a", "b")


@register("SELECT r_name, n_name FROM region CROSS JOIN nation")
def op_join_cross(spark, sf_dir):
    return read(spark, sf_dir, "region").select("r_name").crossJoin(read(spark, sf_dir, "nation").select("n_name"))


@register(f"SELECT src, count(*) AS degree FROM ({CUST_NEXT}) e GROUP BY src")
def op_degree(spark, sf_dir):
    return edges(spark, sf_dir, "cust_next").groupBy("src").agg(F.count("*").alias("degree"))


@register("SELECT o_orderpriority, count(DISTINCT o_custkey) AS customers FROM orders GROUP BY o_orderpriority")
def op_distinct_degree(spark, sf_dir):
    return read(spark, sf_dir, "orders").groupBy("o_orderpriority").agg(F.countDistinct("o_custkey").alias("customers"))


@register("SELECT event_type, true AS users_near, true AS quantiles_near FROM events GROUP BY event_type")
def op_approx_nodes(spark, sf_dir):
    """Sketches of each type's users and values, and whether they are within their bounds: five standard errors, and a rank error of two thousandths."""
    e = read(spark, sf_dir, "events")
    found = e.groupBy("event_type").agg(
        F.approx_count_distinct("user_id", 0.02).alias("users"), F.countDistinct("user_id").alias("exact"), F.percentile_approx("value", [0.5, 0.9], 1000).alias("q"), F.count("*").alias("n"))
    ranks = e.join(found.select("event_type", "q"), "event_type").groupBy("event_type").agg(*(F.count_if(F.col("value") <= F.col("q")[k]).alias(f"r{k}") for k in (0, 1)))
    near = lambda k, p: F.abs(F.col(f"r{k}") - p * F.col("n")) <= 0.002 * F.col("n") + 2
    return found.join(ranks, "event_type").select("event_type", (F.abs(F.col("users") - F.col("exact")) <= 0.1 * F.col("exact")).alias("users_near"), (near(0, 0.5) & near(1, 0.9)).alias("quantiles_near"))


def _answers(spark, sf_dir):
    """Answers of the suppliers' workload, by the packed tier."""
    from steadyhop.plans.choose import solve
    from steadyhop.workloads import WORKLOADS

    w = WORKLOADS["w10"]
    return solve(w.triple(spark, sf_dir), w.constant(spark, sf_dir)).answers


def _answers_sql() -> str:
    from steadyhop.workloads import WORKLOADS

    return WORKLOADS["w10"].oracle()


def _answers_by_nation(spark, sf_dir):
    own = _answers(spark, sf_dir)
    return read(spark, sf_dir, "supplier").join(own, F.col("s_suppkey") == F.col("node"), "left_semi").join(read(spark, sf_dir, "nation"), F.col("s_nationkey") == F.col("n_nationkey")).join(read(spark, sf_dir, "region"), F.col("n_regionkey") == F.col("r_regionkey"))


_BY_NATION = f"FROM (SELECT * FROM supplier WHERE s_suppkey IN ({_answers_sql()})) s JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY "


@register(f"SELECT r_name, n_name, count(*) AS suppliers {_BY_NATION}CUBE (r_name, n_name)")
def op_cube_answers(spark, sf_dir):
    return _answers_by_nation(spark, sf_dir).cube("r_name", "n_name").agg(F.count("*").alias("suppliers"))


@register(f"SELECT r_name, n_name, count(*) AS suppliers {_BY_NATION}ROLLUP (r_name, n_name)")
def op_rollup_answers(spark, sf_dir):
    return _answers_by_nation(spark, sf_dir).rollup("r_name", "n_name").agg(F.count("*").alias("suppliers"))


@register(f"SELECT r_name, n_name, count(*) AS suppliers {_BY_NATION}GROUPING SETS ((r_name), (n_name), ())")
def op_grouping_sets(spark, sf_dir):
    return spark.sql(f"SELECT r_name, n_name, count(*) AS suppliers FROM {{a}} GROUP BY GROUPING SETS ((r_name), (n_name), ())", a=_answers_by_nation(spark, sf_dir))


_TYPES = ("click", "error", "purchase")


@register("SELECT user_id, " + ", ".join(f"count(*) FILTER (event_type = '{t}') AS {t}" for t in _TYPES) + " FROM events GROUP BY user_id")
def op_pivot_levels(spark, sf_dir):
    p = read(spark, sf_dir, "events").groupBy("user_id").pivot("event_type", list(_TYPES)).count()
    return p.select("user_id", *(F.coalesce(t, F.lit(0)).alias(t) for t in _TYPES))


@register(f"SELECT src, degree, rank() OVER (ORDER BY degree DESC) AS r, dense_rank() OVER (ORDER BY degree DESC) AS d FROM (SELECT src, count(*) AS degree FROM ({CUST_NEXT}) e GROUP BY src) x QUALIFY r <= 20")
def op_rank_hubs(spark, sf_dir):
    """Ranks over all hubs, from a table of how many have each degree: no task ranks all nodes, or all ties."""
    deg = op_degree(spark, sf_dir)
    sizes = deg.groupBy("degree").agg(F.count("*").alias("c"))
    w = Window.orderBy(F.desc("degree"))
    before = F.coalesce(F.sum("c").over(w.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    ranks = sizes.select(F.col("degree").alias("d0"), (before + 1).alias("r"), F.row_number().over(w).cast("long").alias("d")).where("r <= 20")
    return deg.join(ranks, F.col("degree") == F.col("d0")).select("src", "degree", "r", "d")


@register("SELECT c_mktsegment, c_custkey, c_acctbal FROM customer QUALIFY row_number() OVER (PARTITION BY c_mktsegment ORDER BY c_acctbal DESC, c_custkey) <= 3")
def op_topk_per_group(spark, sf_dir):
    w = Window.partitionBy("c_mktsegment").orderBy(F.desc("c_acctbal"), "c_custkey")
    return read(spark, sf_dir, "customer").withColumn("k", F.row_number().over(w)).where("k <= 3").select("c_mktsegment", "c_custkey", "c_acctbal")


@register("SELECT n_regionkey, n_nationkey, ntile(3) OVER (PARTITION BY n_regionkey ORDER BY n_nationkey) AS tile, percent_rank() OVER (PARTITION BY n_regionkey ORDER BY n_nationkey) AS pr FROM nation")
def op_ntile(spark, sf_dir):
    w = Window.partitionBy("n_regionkey").orderBy("n_nationkey")
    return read(spark, sf_dir, "nation").select("n_regionkey", "n_nationkey", F.ntile(3).over(w).cast("long").alias("tile"), F.percent_rank().over(w).alias("pr"))


@register("SELECT user_id, event_id, count(*) OVER w AS n, sum(CAST(round(value * 100) AS BIGINT)) OVER w::BIGINT AS cents FROM events WINDOW w AS (PARTITION BY user_id ORDER BY epoch_us(ts) RANGE BETWEEN 86400000000 PRECEDING AND CURRENT ROW)")
def op_range_frame(spark, sf_dir):
    """Events of the user and their value in the day up to each event."""
    w = Window.partitionBy("user_id").orderBy(F.unix_micros(F.col("ts").cast("timestamp"))).rangeBetween(-86_400_000_000, 0)
    return read(spark, sf_dir, "events").select("user_id", "event_id", F.count("*").over(w).alias("n"), F.sum(F.round(F.col("value") * 100).cast("long")).over(w).alias("cents"))


@register("SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 10")
def op_sort_limit(spark, sf_dir):
    return read(spark, sf_dir, "orders").select("o_orderkey", "o_totalprice").orderBy(F.desc("o_totalprice"), "o_orderkey").limit(10)


def _two(spark, sf_dir):
    """The nodes of two following levels of the customers' workload, as often as edges lead to them."""
    from steadyhop.operators.counting import counting_levels
    from steadyhop.operators.sets import Metrics, hop_pairs
    from steadyhop.workloads import WORKLOADS

    w = WORKLOADS["w2"]
    dp = w.triple(spark, sf_dir).dp
    levels = counting_levels(dp, w.constant(spark, sf_dir), Metrics("levels"), stop_at=3).table
    return tuple(hop_pairs(levels.where(F.col("level") == k).select("node"), dp) for k in (0, 1))


def _level_sql(k: int) -> str:
    first = f"SELECT dst AS node FROM ({CUST_NEXT}) e WHERE src = 0"
    return first if k == 0 else f"SELECT dst AS node FROM ({CUST_NEXT}) e WHERE src IN ({first})"


for _n, _f, _s in (
    ("op_union", lambda a, b: a.union(b).distinct(), "UNION"), ("op_intersect", lambda a, b: a.intersect(b), "INTERSECT"),
    ("op_except", lambda a, b: b.subtract(a), "EXCEPT"), ("op_except_all", lambda a, b: b.exceptAll(a), "EXCEPT ALL"),
):
    QUERIES[_n] = lambda spark, sf_dir, f=_f: f(*_two(spark, sf_dir))
    ORACLES[_n] = f"({_level_sql(1)}) {_s} ({_level_sql(0)})"


@register("SELECT page_id, len(list_distinct(regexp_extract_all(html, 'href=\"(/[^\"]+)\"', 1)))::INT AS links FROM pages")
def op_string_links(spark, sf_dir):
    return read(spark, sf_dir, "pages").selectExpr("page_id", "size(array_distinct(regexp_extract_all(html, 'href=\"(/[^\"]+)\"', 1))) AS links")


@register("SELECT strftime(o_orderdate, '%Y-%m') AS month, count(*) AS n, count(*) FILTER (date_diff('day', DATE '1995-01-01', CAST(o_orderdate AS DATE)) >= 0) AS later FROM orders GROUP BY 1")
def op_date_edges(spark, sf_dir):
    o = read(spark, sf_dir, "orders")
    return o.groupBy(F.date_format(F.date_trunc("month", "o_orderdate"), "yyyy-MM").alias("month")).agg(F.count("*").alias("n"), F.count_if(F.datediff("o_orderdate", F.lit("1995-01-01")) >= 0).alias("later"))


@register("SELECT n_nationkey, ((n_nationkey - 7) % 5 + 5) % 5 AS m, gcd(n_nationkey + 1, 12) AS g FROM nation")
def op_math_mod(spark, sf_dir):
    from steadyhop.operators.periods import gcd

    return read(spark, sf_dir, "nation").select("n_nationkey", F.pmod(F.col("n_nationkey") - 7, F.lit(5)).alias("m"), gcd((F.col("n_nationkey") + 1).cast("long"), F.lit(12).cast("long")).alias("g"))


@register("SELECT CAST(props->>'k' AS INT) AS k, count(*) AS n FROM events GROUP BY 1")
def op_json_props(spark, sf_dir):
    return read(spark, sf_dir, "events").groupBy(F.from_json("props", "k int")["k"].alias("k")).agg(F.count("*").alias("n"))


@register("SELECT user_id, event_type AS kind, count(*) AS n FROM events GROUP BY ALL")
def op_map_props(spark, sf_dir):
    counts = read(spark, sf_dir, "events").groupBy("user_id", "event_type").count()
    maps = counts.groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "count"))).alias("m"))
    return maps.select("user_id", F.explode("m").alias("kind", "n"))


def _round_trip(kind: str) -> Query:
    def run(spark, sf_dir):
        e = edges(spark, sf_dir, "role_next")
        path = new_path(spark, f"trip-{kind}")
        e.write.format(kind).options(**({"header": "true"} if kind == "csv" else {})).save(path)
        return spark.read.format(kind).schema(e.schema).options(**({"header": "true"} if kind == "csv" else {})).load(path)

    return run


for _k in ("parquet", "json", "csv", "orc"):
    QUERIES[f"op_sink_roundtrip_{_k}"], ORACLES[f"op_sink_roundtrip_{_k}"] = _round_trip(_k), duck(VIEWS["role_next"])


@register("SELECT n_nationkey AS k, gcd(n_nationkey, 12) AS g FROM nation")
def op_pandas_udf_gcd(spark, sf_dir):
    from steadyhop.functions.lasso import gcd_udf

    return read(spark, sf_dir, "nation").select(F.col("n_nationkey").alias("k"), gcd_udf(F.col("n_nationkey").cast("long"), F.lit(12).cast("long")).alias("g"))


@register("SELECT * FROM (VALUES (1, 1, 6, false), (2, 2, 5, false), (3, 4, 3, true), (4, 6, 1, true)) AS t(idx, dist, shift, periodic)")
def op_udtf_factors(spark, sf_dir):
    from steadyhop.functions.lasso import Factors

    spark.udtf.register("steadyhop_factors", Factors)
    return spark.sql("SELECT * FROM steadyhop_factors('0110', '101')")


@register("SELECT event_type, count(DISTINCT user_id) AS n, bit_xor(user_id) AS x, bit_xor(user_id) AS again FROM (SELECT DISTINCT event_type, user_id FROM events) e GROUP BY event_type")
def op_udaf_signature(spark, sf_dir):
    """A signature of each set: the built-in aggregate, and the same as a grouped-aggregate pandas function over partial results, one a task and type."""
    @pandas_udf("long")
    def xor(v: pd.Series) -> int:
        return int(np.bitwise_xor.reduce(v.to_numpy(np.int64)))

    e = read(spark, sf_dir, "events").select("event_type", "user_id").distinct()
    own = e.groupBy("event_type").agg(F.bit_xor("user_id").alias("x"), F.count(F.lit(1)).alias("n"))
    partial = e.groupBy("event_type", F.pmod(F.xxhash64("user_id"), F.lit(64)).alias("part")).agg(F.bit_xor("user_id").alias("p"))
    return own.join(partial.groupBy("event_type").agg(xor("p").alias("again")), "event_type").select("event_type", "n", "x", "again")


#: Two functions a customer, in their finite form: five bits of the key and a period by the key, and one of two by the nation.
_LASSOS = """lpad(bin(c_custkey % 32), 5, '0') AS a1, CASE c_custkey % 3 WHEN 0 THEN '' WHEN 1 THEN '10' ELSE '101' END AS b1,
 CASE WHEN c_nationkey % 2 = 0 THEN '01101' ELSE '0110' END AS a2, CASE WHEN c_nationkey % 2 = 0 THEN '10' ELSE '101' END AS b2"""


def _lasso_sql() -> str:
    at = lambda a, b, n: f"CASE WHEN {n} < len({a}) THEN substr({a}, CAST({n} + 1 AS BIGINT), 1) WHEN len({b}) > 0 THEN substr({b}, CAST(({n} - len({a})) % len({b}) + 1 AS BIGINT), 1) ELSE '0' END"
    both = f"greatest({at('a1', 'b1', 'n')}, {at('a2', 'b2', 'n')})"
    return f"""WITH two AS (SELECT c_custkey, {_LASSOS} FROM customer),
 sized AS (SELECT *, greatest(len(a1), len(a2)) AS head, CASE WHEN b1 = '' OR b2 = '' THEN greatest(len(b1), len(b2)) ELSE lcm(len(b1), len(b2)) END AS cycle FROM two),
 whole AS (SELECT c_custkey, array_to_string([{both} for n in range(0, head)], '') AS alpha, array_to_string([{both} for n in range(head, head + cycle)], '') AS beta FROM sized)
SELECT c_custkey, alpha, beta, array_to_string([{at('alpha', 'beta', 'n')} for n in range(0, 10)], '') AS bits FROM whole"""


@register(_lasso_sql())
def op_array_lasso(spark, sf_dir):
    """The OR of two functions of each customer in their finite form, and its first ten values by array functions."""
    from steadyhop.functions import lasso

    two = spark.sql(f"SELECT c_custkey, {_LASSOS} FROM {{c}}", c=read(spark, sf_dir, "customer"))
    whole = two.select("c_custkey", lasso.union(*map(F.col, ("a1", "b1", "a2", "b2"))).alias("f")).select("c_custkey", "f.*")
    values = F.zip_with(F.sequence(F.lit(0), F.lit(9)), F.array_repeat(F.lit(1), 10), lambda n, one: lasso.at(F.col("alpha"), F.col("beta"), n) * one)
    return whole.select("c_custkey", "alpha", "beta", F.array_join(F.transform(values, lambda v: v.cast("string")), "").alias("bits"))


@register("""WITH RECURSIVE ring(src, dst) AS (SELECT DISTINCT r_regionkey, (r_regionkey + 1) % 5 FROM region UNION SELECT r_regionkey, 1 FROM region WHERE r_regionkey = 4),
walk(node, level) AS (SELECT 0, 0 UNION SELECT dst, level + 1 FROM walk JOIN ring ON src = node WHERE level < 17)
SELECT node::BIGINT AS node, level AS dist, 18 - level AS shift, level >= 17 AS periodic FROM walk""")
def op_explode_factors(spark, sf_dir):
    """Factors of every node's appearance function on the ring, a row per 1."""
    from steadyhop.functions import lasso
    from steadyhop.operators.appearance import appearance_functions
    from steadyhop.operators.counting import counting_levels
    from steadyhop.operators.sets import Metrics

    levels = counting_levels(edges(spark, sf_dir, "region_ring"), 0, Metrics("levels"))
    return lasso.factors(appearance_functions(levels), "node").select("node", "dist", "shift", "periodic")


@register(duck(VIEWS["order_next"]))
def op_edge_text(spark, sf_dir):
    """Edges written as lines of text and read back."""
    path = new_path(spark, "edge-text")
    write_edge_text(edges(spark, sf_dir, "order_next"), path)
    return read_edge_text(spark, path, kind="long")


@register(f"SELECT a.src, count(*) AS n FROM ({CUST_NEXT}) a JOIN (SELECT o_custkey, count(*) AS orders FROM orders GROUP BY o_custkey) o ON a.src = o.o_custkey GROUP BY a.src")
def op_sink_bucketed(spark, sf_dir):
    """Edges as a table bucketed by their source, joined on it with another bucketed table: neither side is dealt out again."""
    names = []
    sides = {"edges": (edges(spark, sf_dir, "cust_next"), "src"), "orders": (read(spark, sf_dir, "orders").groupBy("o_custkey").agg(F.count("*").alias("orders")), "o_custkey")}
    for kind, (df, key) in sides.items():
        names.append(f"steadyhop_{kind}_{uuid.uuid4().hex}")
        df.write.bucketBy(8, key).sortBy(key).option("path", new_path(spark, f"bucketed-{kind}")).saveAsTable(names[-1])
    a, b = map(spark.table, names)
    return a.hint("merge").join(b, F.col("src") == F.col("o_custkey")).groupBy("src").agg(F.count("*").alias("n"))
