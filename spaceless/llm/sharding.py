"""Hierarchical weighted hash tree: region, rack and shard are drawn level by level.

At each level every child of the chosen node makes a weighted exponential draw from the key; the
smallest draw wins. A weight change therefore moves keys only into (or out of) the subtree that
holds it. A shard added as a region of its own takes keys only into itself.
"""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

RECORD_OVERHEAD = 16


@dataclass(frozen=True)
class ShardTree:
    """weights[region][rack][shard]; shards are numbered in reading order."""

    weights: tuple[tuple[tuple[float, ...], ...], ...]

    @staticmethod
    def uniform(shards: int, per_rack: int = 5, racks: int = 2) -> ShardTree:
        row = [1.0] * shards
        rack = [tuple(row[i : i + per_rack]) for i in range(0, shards, per_rack)]
        return ShardTree(tuple(tuple(rack[i : i + racks]) for i in range(0, len(rack), racks)))

    def grown(self, weight: float = 1.0) -> ShardTree:
        """One more shard in a new region: it takes the next number and no other node's weight changes."""
        return ShardTree((*self.weights, ((weight,),)))

    @property
    def size(self) -> int:
        return sum(len(rack) for region in self.weights for rack in region)


def _lookup(values: list, *path: Column) -> Column:
    """A nested list as an array literal, looked up by zero-based columns."""

    def literal(x) -> Column:
        return F.array(*map(literal, x)) if isinstance(x, list) else F.lit(x)

    return reduce(F.get, path, literal(values))


def _draw_child(key: Column, seed: int, level: int, parents: tuple[Column, ...], weights: Column) -> Column:
    """Index of the child with the least exponential draw; children of weight 0 don't take part."""

    def draw(weight: Column, child: Column) -> Column:
        bits = F.shiftrightunsigned(F.xxhash64(key, F.lit(seed), F.lit(level), *parents, child), 11)
        value = -F.log((bits + F.lit(0.5)) * F.lit(2.0**-53)) / weight
        return F.when(weight > 0, F.struct(value.alias("draw"), child.alias("child")))

    return F.array_min(F.transform(weights, draw))["child"]


def place(df: DataFrame, key: Column, tree: ShardTree, into: str, seed: int = 7) -> DataFrame:
    """Add int column ``into``: the shard of ``key``. A null key counts as one key of its own.

    Nodes of weight 0 get nothing. Equal keys go to equal shards whatever else the rows hold.
    """
    region, rack, leaf = f"{into}__region", f"{into}__rack", f"{into}__leaf"
    of_region = [float(sum(sum(rack) for rack in racks)) for racks in tree.weights]
    of_rack = [[float(sum(shards)) for shards in racks] for racks in tree.weights]
    of_leaf = [[list(map(float, shards)) for shards in racks] for racks in tree.weights]
    sizes = [[len(shards) for shards in racks] for racks in tree.weights]
    flat = [n for racks in sizes for n in racks]
    starts, at = [], 0
    for racks in sizes:
        starts.append([sum(flat[: at + k]) for k in range(len(racks))])
        at += len(racks)
    r, k = F.col(region), F.col(rack)
    df = df.withColumn(region, _draw_child(key, seed, 1, (), _lookup(of_region)))
    df = df.withColumn(rack, _draw_child(key, seed, 2, (r,), _lookup(of_rack, r)))
    df = df.withColumn(leaf, _draw_child(key, seed, 3, (r, k), _lookup(of_leaf, r, k)))
    return df.withColumn(into, (_lookup(starts, r, k) + F.col(leaf)).cast("int")).drop(region, rack, leaf)


def slots(df: DataFrame, shard: str, order: list[str], into: str = "slot", buckets: int = 1024) -> DataFrame:
    """Add long column ``into``: 0, 1, 2 … without gaps in each shard.

    Rows are ranked in ``buckets`` hash buckets of each shard and shifted by the counts of the
    buckets before, so that no task sorts a whole shard. Rows alike in all of ``order`` are
    interchangeable. The broadcast offsets have at most shards x ``buckets`` rows.
    """
    df = df.withColumn("__bucket", F.pmod(F.xxhash64(F.lit("slot"), F.col(order[0])), F.lit(buckets)).cast("int"))
    before = Window.partitionBy(shard).orderBy("__bucket").rowsBetween(Window.unboundedPreceding, -1)
    offsets = df.groupBy(shard, "__bucket").agg(F.count(F.lit(1)).alias("__n")).select(shard, "__bucket", F.coalesce(F.sum("__n").over(before), F.lit(0)).alias("__before"))
    within = Window.partitionBy(shard, "__bucket").orderBy(*order)
    ranked = df.withColumn("__rank", F.row_number().over(within) - 1)
    return ranked.join(F.broadcast(offsets), [shard, "__bucket"]).withColumn(into, F.col("__before") + F.col("__rank")).drop("__bucket", "__before", "__rank")


def shard_documents(docs: DataFrame, tree: ShardTree, key: str = "doc_id", text: str = "text") -> DataFrame:
    """Law ``key``: doc_id, size, text_crc32, law, shard, slot, grown_shard of every row.

    A null or empty text has size 16 and checksum 0; a repeated key keeps its shard, each row its
    own slot; an empty table gives an empty result; other columns are ignored.
    """
    rows = docs.select(
        F.col(key).alias("doc_id"),
        (F.coalesce(F.octet_length(text), F.lit(0)) + RECORD_OVERHEAD).cast("long").alias("size"),
        F.coalesce(F.crc32(F.col(text).cast("binary")), F.lit(0)).cast("long").alias("text_crc32"),
        F.lit("key").alias("law"),
    )
    placed = place(place(rows, F.col("doc_id"), tree, "shard"), F.col("doc_id"), tree.grown(), "grown_shard")
    return slots(placed, "shard", ["doc_id", "text_crc32", "size"]).select("doc_id", "size", "text_crc32", "law", "shard", F.col("slot").cast("long").alias("slot"), "grown_shard")
