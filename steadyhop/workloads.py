"""The experiment workloads: three relations and a constant over the given tables, with the DuckDB SQL that checks them."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession

from steadyhop.durable import stored
from steadyhop.operators.sets import Through, Triple, kept
from steadyhop.sources.edges import HALVES, VIEWS, duck, edges, halves, run_sql, view_sql


@dataclass(frozen=True)
class Workload:
    """``source`` is SQL for one value; ``dp``, ``ep`` and ``ip`` name views or are SQL."""

    source: str
    dp: str
    ep: str
    ip: str

    def triple(self, spark: SparkSession, sf_dir: str) -> Triple:
        made: dict[str, DataFrame | Through] = {}
        for view in (self.dp, self.ep, self.ip):
            if view in HALVES and view not in made:
                made[view] = kept(halves(spark, sf_dir, view), "edges")
            elif view not in made:
                made[view] = stored(edges(spark, sf_dir, view).select("src", "dst").dropna().distinct(), "edges")[0]
        return Triple(made[self.dp], made[self.ep], made[self.ip])

    def constant(self, spark: SparkSession, sf_dir: str):
        return run_sql(spark, sf_dir, SHORTER.get(self.source, self.source)).first()[0]

    def ctes(self) -> str:
        own = {k: duck(view_sql(v)) for k, v in (("dp", self.dp), ("ep", self.ep), ("ip", self.ip))}
        return ", ".join(f"{k} AS ({v})" for k, v in own.items()) + f", s(c) AS ({duck(self.source)})"

    def oracle(self, select: str = "SELECT DISTINCT y AS node FROM pairs JOIN s ON x = c") -> str:
        """All pairs that follow, as a set, so that recursion ends on cycles too."""
        return f"""WITH RECURSIVE {self.ctes()},
magic(n) AS (SELECT c FROM s UNION SELECT dst FROM dp JOIN magic ON src = n),
pairs(x, y) AS (SELECT src, dst FROM ep WHERE src IN (SELECT n FROM magic)
  UNION SELECT dp.src, ip.dst FROM pairs JOIN dp ON dp.dst = x JOIN ip ON ip.src = y WHERE dp.src IN (SELECT n FROM magic))
{select}"""


def _identity(sql: str) -> str:
    return f"SELECT DISTINCT k AS src, k AS dst FROM ({sql}) x"


_TRADERS = "SELECT CAST(min(s_nationkey) AS BIGINT) FROM {supplier}"
_NATIONS = _identity("SELECT CAST(n_nationkey AS BIGINT) AS k FROM {nation}")
_ZERO = "SELECT CAST(0 AS BIGINT)"

WORKLOADS: dict[str, Workload] = {
    "w1": Workload("SELECT CAST(157 AS BIGINT)", "part_parent", _identity("SELECT p_partkey AS k FROM {part} WHERE p_partkey < 10"), "part_child"),
    "w2": Workload(_ZERO, "cust_next", "SELECT o_custkey AS src, min(o_orderkey) AS dst FROM {orders} WHERE o_custkey % 50 = 0 GROUP BY o_custkey", "order_next"),
    "w3": Workload(_ZERO, "order_next", "SELECT o_orderkey AS src, o_custkey AS dst FROM {orders}", "cust_next"),
    "w4": Workload(_ZERO, "user_next", _identity("SELECT user_id AS k FROM {events} WHERE user_id % 10 = 0"), "user_next"),
    "w5": Workload("SELECT 'user'", "role_next", _identity("SELECT role AS k FROM {conversations}"), "role_next"),
    "w6": Workload(_ZERO, "region_ring", _identity("SELECT CAST(r_regionkey AS BIGINT) AS k FROM {region} WHERE r_regionkey = 0"), "region_ring"),
    "w7": Workload(_TRADERS, "nation_trade_noloop", _NATIONS, "nation_ring"),
    "w8": Workload(_TRADERS, "nation_trade", _NATIONS, "nation_ring"),
    "w8_types": Workload("SELECT 'click'", "type_next", _identity("SELECT event_type AS k FROM {events}"), "type_next"),
    "w9": Workload(_ZERO, "nation_cycles", _identity("SELECT CAST(n_nationkey AS BIGINT) AS k FROM {nation} WHERE n_nationkey IN (1, 9)"), "nation_cycles"),
    "w10": Workload(_ZERO, "supp_next", _identity("SELECT s_suppkey AS k FROM {supplier} WHERE s_suppkey % 10 = 1"), "supp_next"),
    "w16": Workload("SELECT 'S0'", "supp_part", _identity("SELECT 'S' || CAST(l_suppkey AS STRING) AS k FROM {lineitem} WHERE l_partkey % 20 = 0 AND l_suppkey % 5 = 0"), "supp_part"),
    "w17": Workload(
        f"SELECT min(src) FROM ({VIEWS['trade_triangle']}) x WHERE src LIKE 'C%' AND src IN (SELECT dst FROM ({VIEWS['trade_triangle']}) y)",
        "trade_triangle", _identity("SELECT 'S' || CAST(s_suppkey AS STRING) AS k FROM {supplier}"), "trade_triangle"),
    "pages": Workload("SELECT 'P' || CAST(min(page_id) AS STRING) FROM {pages}", "page_link", _identity("SELECT 'P' || CAST(page_id AS STRING) AS k FROM {pages} WHERE page_id % 10 = 0"), "page_link"),
    "labels": Workload("SELECT CAST(-1 AS BIGINT)", "label_next", _identity("SELECT vec_id AS k FROM {embeddings} WHERE vec_id % 25 = 0"), "label_next"),
    "docs": Workload(_ZERO, "doc_next", "SELECT doc_id AS src, doc_id AS dst FROM {documents}", "doc_next"),
}

#: SQL that finds the same constant without joining all pairs of a group: whether a customer has suppliers is asked of the nations.
SHORTER = {WORKLOADS["w17"].source: """SELECT min('C' || CAST(o_custkey AS STRING)) FROM {orders} JOIN {customer} ON o_custkey = c_custkey
WHERE o_orderkey % 50 = 0 AND c_custkey % 7 = 0 AND c_nationkey IN (SELECT s_nationkey FROM {supplier})"""}


def densities(thresholds=(0, 60, 100, 130, 150, 170)) -> dict[str, Workload]:
    """The density sweep: the fewer edges, the more rounds until levels repeat."""
    from steadyhop.sources.edges import user_next

    own = _identity("SELECT user_id AS k FROM {events} WHERE user_id % 10 = 0")
    return {f"w13_{t}": Workload(_ZERO, user_next(t), own, user_next(t)) for t in thresholds}


def ring(n: int) -> list[tuple[int, int]]:
    """A ring with one chord: as sparse as a cycle of two lengths can be."""
    return [(k, (k + 1) % n) for k in range(n)] + [(n - 1, 1)]


def complete(n: int, loops: bool = False) -> list[tuple[int, int]]:
    return [(a, b) for a in range(n) for b in range(n) if loops or a != b]


# The small relations of the worked example and of the counterexample, pairs written as two letters; in the repaired
# ones, pairs that the text contradicts are mended.
EXAMPLE_DP = "ab bc bd cb ce fe"
EXAMPLE_EP = {"printed": "ab di ej", "repaired": "ah di ej"}
EXAMPLE_IP = "im ip ji kj lj lm mn nl no ph"
COUNTER_DP, COUNTER_EP = "ab bc cd db ae", "bh ej"
COUNTER_IP = {"printed": "ki in jk jl jn ki jk ml nm", "repaired": "hi in jk jl jn ki lk ml nm"}


def pairs(text: str) -> list[tuple[str, str]]:
    return [(p[0], p[1]) for p in text.split()]


FIXTURES: dict[str, tuple[str, str, str]] = {
    **{f"example_{k}": (EXAMPLE_DP, e, EXAMPLE_IP) for k, e in EXAMPLE_EP.items()},
    **{f"counterexample_{k}": (COUNTER_DP, COUNTER_EP, i) for k, i in COUNTER_IP.items()},
}


def fixture(spark: SparkSession, name: str) -> Triple:
    return Triple(*(spark.createDataFrame(pairs(x), "src string, dst string") for x in FIXTURES[name])).clean()


def fixture_workload(name: str) -> Workload:
    """A fixture as SQL, so that the same check applies."""
    rows = lambda x: "SELECT DISTINCT src, dst FROM (VALUES " + ", ".join(f"('{a}', '{b}')" for a, b in pairs(x)) + ") AS t(src, dst)"
    return Workload("SELECT 'a'", *(rows(x) for x in FIXTURES[name]))


def shaped_workload(name: str) -> Workload:
    """A fixture's relations over the customers: each ten (or more) of them in order stand for the edges of one copy of the shape, whose
    nodes carry the copy's number. The constant lies in the first copy."""
    parts = [pairs(x) for x in FIXTURES[name]]
    size = max(map(len, parts))
    copy = f"CAST(CAST(floor(c_custkey / {size}) AS BIGINT) AS STRING)"
    end = lambda rows, k: f"CASE c_custkey % {size} " + " ".join(f"WHEN {n} THEN '{e[k]}'" for n, e in enumerate(rows)) + f" END || {copy}"
    return Workload("SELECT 'a0'", *(f"SELECT DISTINCT {end(rows, 0)} AS src, {end(rows, 1)} AS dst FROM {{customer}} WHERE c_custkey % {size} < {len(rows)}" for rows in parts))
