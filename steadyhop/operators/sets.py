"""Sets of nodes as DataFrames: the hop, set comparison and signatures."""

from __future__ import annotations

from dataclasses import dataclass, field
from functools import reduce

from py4j.protocol import Py4JJavaError
from pyspark.sql import Column, DataFrame, Observation, SparkSession
from pyspark.sql import functions as F

NODE = "node"


@dataclass
class Triple:
    """The three relations of a query: walked from the constant, crossed once, walked back as many steps. Columns src, dst."""

    dp: DataFrame | StoredEdges | Through
    ep: DataFrame
    ip: DataFrame | StoredEdges | Through

    def stored(self, buckets: int = 62) -> Triple:
        """The walked relations in prunable form; worth it where they are far larger than the sets."""
        down = StoredEdges.write(self.dp, buckets)
        return Triple(down, self.ep, down if self.ip is self.dp else StoredEdges.write(self.ip, buckets))

    def frames(self) -> Triple:
        """The relations as plain frames, for methods that do not prune."""
        down = frame(self.dp)
        return Triple(down, self.ep, down if self.ip is self.dp else frame(self.ip))

    def walks(self) -> Triple:
        """The relations for methods that hop over halves of edges, but do not prune."""
        down = walked(self.dp)
        return Triple(down, self.ep, down if self.ip is self.dp else walked(self.ip))

    def clean(self) -> Triple:
        """Relations are sets of pairs: no nulls, no repeats, node types agree."""
        kinds = {d for e in (self.dp, self.ep, self.ip) for _, d in e.select("src", "dst").dtypes}
        if len(kinds) != 1:
            raise TypeError(f"nodes must have one type, not {sorted(kinds)}")
        return Triple(*(e.select("src", "dst").dropna().distinct() for e in (self.dp, self.ep, self.ip)))


@dataclass
class Metrics:
    """Counters of one run; every value comes from actions that the run needs anyway."""

    method: str
    values: dict[str, int] = field(default_factory=dict)
    trace: list[tuple[str, int, int, int]] = field(default_factory=list)
    pending: list[Observation] = field(default_factory=list)

    def add(self, name: str, n: int = 1) -> None:
        self.values[name] = self.values.get(name, 0) + int(n)

    def put(self, name: str, n: int) -> None:
        self.values[name] = int(n)

    def step(self, phase: str, round_: int, size: int, tuples: int = 0) -> None:
        self.trace.append((phase, round_, int(size), int(tuples)))

    def watch(self, matched: DataFrame) -> DataFrame:
        """Counts the rows of ``matched``, the tuples that a hop retrieves, in the job that computes them anyway."""
        seen = Observation()
        self.pending.append(seen)
        return matched.observe(seen, F.count(F.lit(1)).alias("n"))

    def settle(self) -> int:
        """Adds up what was watched, once the job has run."""
        n = 0
        for x in self.pending:
            try:
                n += x.get["n"]
            except Py4JJavaError:  # the optimizer dropped this part of the plan because nothing comes into it
                self.add("unobserved")
        self.pending.clear()
        self.add("tuples", n)
        return n

    def to_df(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame([(self.method, k, v) for k, v in sorted(self.values.items())], "method string, metric string, value long")

    def trace_df(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame(self.trace, "phase string, round int, size long, tuples long")


@dataclass
class Result:
    answers: DataFrame
    metrics: Metrics
    extra: dict = field(default_factory=dict)


class StoredEdges:
    """Edges in partitions by a hash of ``src``, sorted inside, so that a hop reads only the partitions its set can meet.

    Which these are is a word of at most 62 bits, observed while the set is written: no extra job, and nothing that grows.
    """

    def __init__(self, table: DataFrame, buckets: int):
        self.table, self.buckets, self.sparkSession = table, buckets, table.sparkSession
        self.schema = table.select("src", "dst").schema

    @classmethod
    def write(cls, edges: DataFrame, buckets: int = 62, path: str | None = None) -> StoredEdges:
        from steadyhop.durable import new_path

        if not 1 <= buckets <= 62:
            raise ValueError("a word holds up to 62 buckets")
        path = path or new_path(edges.sparkSession, "edge-store")
        cut = edges.select("src", "dst").dropna().distinct().withColumn("bucket", bucket_of(F.col("src"), buckets))
        # a bucket is several files where it is large: rows are dealt by bucket and by ranges of src inside it
        cut.repartitionByRange(F.col("bucket"), F.col("src")).sortWithinPartitions("bucket", "src").write.partitionBy("bucket").parquet(path)
        return cls(edges.sparkSession.read.schema(cut.schema).parquet(path), buckets)

    def met_by(self, word: int | None) -> DataFrame:
        """The edges of the buckets in the word; all of them without one."""
        table = self.table if word is None else self.table.where(F.col("bucket").isin([b for b in range(self.buckets) if word >> b & 1]))
        return table.select("src", "dst")


class Through:
    """Edges of which some lead from every node of a group to every node of another: these are kept as two halves, to a middle
    (src, via) and from it (via, dst), whose size is that of the nodes and not of their pairs. ``plain`` holds the others."""

    def __init__(self, plain: DataFrame, into: DataFrame, out: DataFrame):
        self.plain, self.into, self.out, self.sparkSession = plain.select("src", "dst"), into.select("src", "via"), out.select("via", "dst"), plain.sparkSession
        self.schema = self.plain.schema

    def whole(self) -> DataFrame:
        return self.plain.union(self.into.join(self.out, "via").select("src", "dst")).distinct()

    def among(self, nodes: DataFrame) -> Through:
        """The edges that start at one of the nodes."""
        of = lambda e: e.join(nodes, e["src"] == nodes[NODE], "left_semi")
        return Through(of(self.plain), of(self.into), self.out)

    def turned(self) -> Through:
        flip = lambda e, a, b: e.select(F.col(a).alias("src"), F.col(b).alias("dst"))
        return Through(flip(self.plain, "dst", "src"), self.out.select(F.col("dst").alias("src"), "via"), self.into.select("via", F.col("src").alias("dst")))

    def ends(self) -> DataFrame:
        """All nodes that edges touch."""
        into, out = self.into.join(self.out, "via", "left_semi"), self.out.join(self.into, "via", "left_semi")
        return self.plain.select(F.explode(F.array("src", "dst")).alias(NODE)).union(into.select("src")).union(out.select("dst")).distinct()

    def matched(self, front: DataFrame, keys: tuple[str, ...]) -> DataFrame:
        """The hop before repeats go; a middle is met once by each key."""
        if not keys:
            of = lambda e: e.join(front, e["src"] == front[NODE], "left_semi")
            mids = of(self.into).select("via").distinct()
            return of(self.plain).select(F.col("dst").alias(NODE)).union(self.out.join(mids, "via", "left_semi").select(F.col("dst").alias(NODE)))
        near = front.join(self.plain, front[NODE] == self.plain["src"]).select(*keys, F.col("dst").alias(NODE))
        mids = front.join(self.into, front[NODE] == self.into["src"]).select(*keys, "via").distinct()
        return near.union(mids.join(self.out, "via").select(*keys, F.col("dst").alias(NODE)))


def edge_tables(edges: DataFrame | Through) -> dict[str, DataFrame]:
    return {"plain": edges.plain, "into": edges.into, "out": edges.out} if isinstance(edges, Through) else {"plain": frame(edges).select("src", "dst")}


def ends(edges: DataFrame | StoredEdges | Through) -> DataFrame:
    """All nodes that edges touch, once each."""
    return edges.ends() if isinstance(edges, Through) else frame(edges).select(F.explode(F.array("src", "dst")).alias(NODE)).distinct()


def among(edges: DataFrame | Through, nodes: DataFrame) -> DataFrame | Through:
    """The edges that start at one of the nodes."""
    return edges.among(nodes) if isinstance(edges, Through) else edges.join(nodes, edges["src"] == nodes[NODE], "left_semi")


def kept(edges: DataFrame | Through, name: str) -> DataFrame | Through:
    """Edges written once, each half by itself."""
    from steadyhop.durable import stored

    parts = {k: stored(e, name)[0] for k, e in edge_tables(edges).items()}
    return Through(**parts) if isinstance(edges, Through) else parts["plain"]


def bucket_of(node: Column, buckets: int) -> Column:
    return F.pmod(F.xxhash64(node), F.lit(buckets)).cast("int")


def frame(edges: DataFrame | StoredEdges | Through) -> DataFrame:
    if isinstance(edges, Through):
        return edges.whole()
    return edges.met_by(None) if isinstance(edges, StoredEdges) else edges


def walked(edges: DataFrame | StoredEdges | Through) -> DataFrame | Through:
    """Edges to hop over without pruning."""
    return edges if isinstance(edges, Through) else frame(edges)


def met(edges: DataFrame | StoredEdges, facts: dict) -> DataFrame:
    """The edges that a set can meet, by what was observed of it."""
    return edges.met_by(facts.get("buckets")) if isinstance(edges, StoredEdges) else edges


def buckets_met(edges: DataFrame | StoredEdges) -> dict[str, Column]:
    """The aggregate to observe of a set that will hop over these edges."""
    if not isinstance(edges, StoredEdges):
        return {}
    return {"buckets": F.bit_or(F.call_function("shiftleft", F.lit(1).cast("long"), bucket_of(F.col(NODE), edges.buckets)))}


class CyclicInput(ValueError):
    """A method that needs acyclic data met a cycle."""


class BudgetExceeded(ValueError):
    """Phase I did not repeat within its rounds."""


def seed(like: DataFrame, source) -> DataFrame:
    """The set of one node, of the edges' node type."""
    return like.sparkSession.range(1).select(F.lit(source).cast(like.schema["src"].dataType).alias(NODE))


def hop(front: DataFrame, edges: DataFrame, keys: tuple[str, ...] = ()) -> DataFrame:
    """Semi-join with the set, then the other attribute; with keys every key's set hops for itself."""
    if isinstance(edges, Through):
        return edges.matched(front, keys).distinct()
    edges = frame(edges)
    if not keys:
        return edges.join(front, edges["src"] == front[NODE], "left_semi").select(F.col("dst").alias(NODE)).distinct()
    return front.join(edges, front[NODE] == edges["src"]).select(*keys, F.col("dst").alias(NODE)).distinct()


def hop_pairs(front: DataFrame, edges: DataFrame, keys: tuple[str, ...] = ()) -> DataFrame:
    """The hop before repeats go: a row per matched edge."""
    if isinstance(edges, Through):
        return edges.matched(front, keys)
    edges = frame(edges)
    if not keys:
        return edges.join(front, edges["src"] == front[NODE], "left_semi").select(F.col("dst").alias(NODE))
    return front.join(edges, front[NODE] == edges["src"]).select(*keys, F.col("dst").alias(NODE))


def signature() -> dict[str, Column]:
    """Aggregates that equal sets share and different sets all but surely do not: 128 bits and the size."""
    return {"h1": F.bit_xor(F.xxhash64(NODE)), "h2": F.bit_xor(F.xxhash64(F.col(NODE), F.lit(1)))}


def same_set(a: DataFrame, b: DataFrame) -> bool:
    return a.join(b, NODE, "left_anti").isEmpty() and b.join(a, NODE, "left_anti").isEmpty()


def subset(a: DataFrame, b: DataFrame) -> bool:
    return a.join(b, NODE, "left_anti").isEmpty()


def union_all(parts: list[DataFrame]) -> DataFrame:
    return reduce(DataFrame.unionByName, parts)
