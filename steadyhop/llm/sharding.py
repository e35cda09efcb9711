"""Hierarchical weighted hash tree: rows descend region, rack and shard by weighted hash draws.

Each child of a node draws ``-ln(u) / weight`` with ``u`` hashed from the row's key and the child's name;
the least draw wins, so a child is chosen with a chance in proportion to its weight. A draw depends on nothing
but the key, the child and its weight: when weights change below one node, rows move only into or out of the
subtrees whose weights have changed. A shard that is added to a built tree opens a region of its own with one rack,
so it takes rows only into itself.

Native: the draws are expressions over literal children, no join and no Python.
Defined cases: a null key is drawn like any other key; a null text has no bytes; repeated rows get the same shard and
different slots; an empty table gives no rows; other columns are neither read nor returned.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

#: Bytes that a row takes besides its text; parts in which a shard's rows are numbered.
ROW_OVERHEAD, CHUNKS = 16, 256


@dataclass(frozen=True)
class Leaf:
    """A shard and where it stands."""

    region: str
    rack: str
    shard: int
    weight: float = 1.0


def built_tree(shards: int, built: int = 40, racks: int = 2, per_rack: int = 5) -> list[Leaf]:
    """``built`` shards in regions of ``racks`` x ``per_rack``; each further shard is a region of its own."""
    leaves = []
    for s in range(shards):
        if s < built:
            region = s // (racks * per_rack)
            leaves.append(Leaf(f"r{region}", f"r{region}/k{s % (racks * per_rack) // per_rack}", s))
        else:
            leaves.append(Leaf(f"x{s}", f"x{s}/k0", s))
    return leaves


def _draw(key: list[Column], children: Column) -> Column:
    """Name of the child with the least weighted draw; ties go to the smaller name."""

    def score(c: Column) -> Column:
        u = (F.shiftrightunsigned(F.xxhash64(*key, c["node"]), 11) + 0.5) / F.lit(float(1 << 53))
        return F.struct((-F.ln(u) / c["weight"]).alias("s"), c["node"].alias("node"))

    return F.array_min(F.transform(children, score))["node"]


def _children(weights: dict[str, float]) -> Column:
    return F.array(*(F.struct(F.lit(n).alias("node"), F.lit(float(w)).alias("weight")) for n, w in sorted(weights.items())))


def shard_of(key: Column, tree: list[Leaf]) -> Column:
    """The shard of a key under a tree, as an int."""
    regions: dict[str, float] = {}
    racks: dict[str, dict[str, float]] = {}
    shards: dict[str, dict[str, float]] = {}
    for leaf in tree:
        if leaf.weight <= 0:
            continue
        regions[leaf.region] = regions.get(leaf.region, 0) + leaf.weight
        under = racks.setdefault(leaf.region, {})
        under[leaf.rack] = under.get(leaf.rack, 0) + leaf.weight
        shards.setdefault(leaf.rack, {})[str(leaf.shard)] = leaf.weight
    if not regions:
        raise ValueError("a tree needs a shard of positive weight")

    def below(levels: dict[str, dict[str, float]], node: Column) -> Column:
        return F.element_at(F.create_map(*(x for n, c in sorted(levels.items()) for x in (F.lit(n), _children(c)))), node)

    region = _draw([key, F.lit("region")], _children(regions))
    rack = _draw([key, F.lit("rack")], below(racks, region))
    return _draw([key, F.lit("shard")], below(shards, rack)).cast("int")


def shard(docs: DataFrame, shards: int, key: str = "doc_id", text: str = "text", built: int = 40) -> DataFrame:
    """Placement of every row: key, size, crc of the text, shard, gapless slot in its shard, and the shard after growth by one.

    Slots come in two steps, so no shard is gathered in one task: rows are numbered within (shard, chunk), a chunk being a hash of key
    and text, so that an id which many rows have is spread too, and the counts of a shard's earlier chunks are added.
    """
    k = F.col(f"`{key}`")
    body = F.coalesce(F.col(f"`{text}`").cast("string"), F.lit(""))
    at = shard_of(k, built_tree(shards, built))
    chunk = F.pmod(F.xxhash64(k, F.crc32(body.cast("binary")), F.lit("chunk")), F.lit(CHUNKS)).cast("int")
    placed = docs.select(
        k.alias("doc_id"), (F.octet_length(body) + ROW_OVERHEAD).cast("long").alias("size"), F.crc32(body.cast("binary")).alias("text_crc32"),
        at.alias("shard"), shard_of(k, built_tree(shards + 1, built)).alias("grown_shard"), chunk.alias("chunk"),
    )
    counts = docs.select(at.alias("shard"), chunk.alias("chunk")).groupBy("shard", "chunk").count()
    earlier = Window.partitionBy("shard").orderBy("chunk").rowsBetween(Window.unboundedPreceding, -1)
    base = counts.select("shard", "chunk", F.coalesce(F.sum("count").over(earlier), F.lit(0)).alias("base"))
    within = Window.partitionBy("shard", "chunk").orderBy(F.col("doc_id").asc_nulls_first(), "text_crc32", "size")
    return (
        placed.withColumn("rank", F.row_number().over(within)).join(base, ["shard", "chunk"])
        .select("doc_id", "size", "text_crc32", F.lit("key").alias("law"), "shard", (F.col("base") + F.col("rank") - 1).cast("long").alias("slot"), "grown_shard")
    )
