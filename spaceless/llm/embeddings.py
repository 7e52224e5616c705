"""Embedding near-duplicates: sign hashing by random hyperplanes, exact cosines, connected components.

Copies of a vector are one node with a weight. Nodes are hashed in several tables; the number of bits
follows the number of nodes, and the number of tables follows from the bits and the allowed chance
of missing a pair at the threshold. Buckets are compared in blocks by matrix products in double
precision; a pair counts in the first table where it shares a bucket.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import written
from .components import connected_components

COSINE, MISS, SEED, BLOCK = 0.98, 1e-7, 4711, 1024
#: Nodes that a bucket would hold on average if vectors of one label were spread evenly.
FILL = 48


def plan(nodes: int, least: float = COSINE, miss: float = MISS) -> tuple[int, int]:
    """Bits of a table, and tables, for so many nodes of a label."""
    bits = min(24, max(2, round(math.log2(max(1, nodes) / FILL))))
    agree = (1 - math.acos(least) / math.pi) ** bits
    return bits, max(1, math.ceil(math.log(miss) / math.log1p(-agree)))


def _matrix(column: pa.Array, size: int) -> np.ndarray:
    return column.flatten().to_numpy(zero_copy_only=False).reshape(-1, size).astype(np.float64)


def _codes(vectors: np.ndarray, bits: int, tables: int) -> np.ndarray:
    planes = np.random.default_rng([SEED, vectors.shape[1]]).standard_normal((vectors.shape[1], bits * tables))
    signs = (vectors @ planes >= 0).reshape(len(vectors), tables, bits)
    return signs @ (1 << np.arange(bits, dtype=np.int64))


def _hashed(nodes: DataFrame, bits: int, tables: int) -> DataFrame:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            sizes = batch.column(2).value_lengths().to_numpy(zero_copy_only=False)
            codes: list = [None] * batch.num_rows
            for size in np.unique(sizes):
                at = np.flatnonzero(sizes == size)
                for i, c in zip(at, _codes(_matrix(batch.column(2).take(pa.array(at)), int(size)), bits, tables), strict=True):
                    codes[i] = c
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(codes, pa.list_(pa.int64()))], names=["node", "label", "vector", "copies", "codes"])

    return nodes.select("node", "label", "vector", "copies").mapInArrow(run, "node long, label string, vector array<double>, copies long, codes array<long>")


def _compare(group: pa.Table, least: float) -> list[tuple[int, int, int]]:
    """(node, copies linked, least node linked within the group) of nodes with links."""
    table, one_block = group.column("t")[0].as_py(), group.column("lo")[0].as_py() == group.column("hi")[0].as_py()
    node, copies, own = (group.column(c).to_numpy() for c in ("node", "copies", "own"))
    flat = group.combine_chunks()
    x = _matrix(flat.column("vector").chunk(0), len(flat.column("vector")[0]))
    codes = flat.column("codes").chunk(0).flatten().to_numpy(zero_copy_only=False).reshape(len(node), -1)
    x = x / np.abs(x).max(axis=1, keepdims=True)
    x = x / np.sqrt((x * x).sum(axis=1, keepdims=True))
    linked = x @ x.T >= least
    np.fill_diagonal(linked, False)
    if not one_block:
        linked &= own[:, None] != own[None, :]
    for before in range(table):
        linked &= codes[:, before][:, None] != codes[:, before][None, :]
    count = linked @ copies
    some = np.flatnonzero(linked.any(axis=1))
    if not len(some):
        return []
    linked, ids = linked[np.ix_(some, some)], node[some]
    root = ids.copy()
    while True:
        least_near = np.minimum(root, np.where(linked, root[None, :], np.iinfo(np.int64).max).min(axis=1))
        if (least_near == root).all():
            break
        root = least_near
    return list(zip(ids.tolist(), count[some].tolist(), root.tolist(), strict=True))


def near_duplicates(vectors: DataFrame, key: str = "vec_id", vector: str = "embedding", label: str = "label", least: float = COSINE) -> DataFrame:
    """vec_id, n_links, component_id, kept of every row.

    Rows are linked when their labels are equal and not null and their cosine is at least ``least``.
    Vectors that are null, empty, zero or hold null or non-finite components, and vectors of another
    length, link with nothing (n_links 0, their own component, kept). Equal vectors are linked with each other.
    Different vectors that repeat a vec_id are vectors of their own, with links and components of their own. A
    null vec_id links with nothing. An empty table gives an empty result; further columns are ignored.
    """
    rows = vectors.select(F.col(key).cast("long").alias("vec_id"), F.col(vector).cast("array<double>").alias("vector"), F.col(label).cast("string").alias("label"))
    finite = F.forall("vector", lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < F.lit(float("inf"))))
    usable = F.col("label").isNotNull() & F.col("vec_id").isNotNull() & F.coalesce(finite & F.exists("vector", lambda x: x != 0), F.lit(False))
    exact = F.transform("vector", lambda x: x + F.lit(0.0))  # -0.0 and 0.0 are one value
    rows = rows.withColumn("k1", F.when(usable, F.xxhash64(exact))).withColumn("k2", F.when(usable, F.xxhash64(F.lit("second"), exact)))
    copies = rows.where("k1 is not null").groupBy("label", "k1", "k2").agg(F.min("vec_id").alias("first"), F.count(F.lit(1)).alias("copies"), F.any_value("vector").alias("vector"))
    copies = written(copies.withColumn("node", F.monotonically_increasing_id()), "vectors")
    most = copies.groupBy("label").count().agg(F.max("count")).first()[0] or 0
    bits, tables = plan(most, least)
    hashed = written(_hashed(copies, bits, tables), "hashed")
    bucket = ["label", "t", "size", "code"]
    entry = hashed.select("node", "label", "copies", F.size("vector").alias("size"), F.posexplode("codes").alias("t", "code"))
    sizes = entry.groupBy(*bucket).agg(F.count(F.lit(1)).alias("n")).where("n > 1").select(*bucket, F.ceil(F.col("n") / BLOCK).cast("int").alias("blocks"))
    own = F.pmod(F.xxhash64(F.lit("block"), "node"), F.col("blocks")).cast("int")
    full = hashed.select("*", F.size("vector").alias("size"), F.posexplode("codes").alias("t", "code")).join(sizes, bucket)
    full = full.withColumn("own", own).withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
    full = full.withColumn("lo", F.least("own", "other")).withColumn("hi", F.greatest("own", "other"))

    def run(group: pa.Table) -> pa.Table:
        out = _compare(group, least)
        return pa.table([pa.array([r[i] for r in out], pa.int64()) for i in range(3)], names=["node", "links", "root"])

    found = full.select(*bucket, "lo", "hi", "own", "node", "copies", "vector", "codes").groupBy(*bucket, "lo", "hi").applyInArrow(run, "node long, links long, root long")
    found = written(found, "found")
    links = found.groupBy("node").agg(F.sum("links").alias("links"))
    classes = connected_components(found.select(F.col("node").alias("a"), F.col("root").alias("b")))
    near = copies.select("label", "k1", "k2", "node", "first", "copies").join(links, "node", "left").join(classes, "node", "left")
    near = near.select("label", "k1", "k2", "first", (F.coalesce("links", F.lit(0)) + F.col("copies") - 1).alias("n_links"), F.coalesce("component", "node").alias("root"))
    least_id = near.groupBy("root").agg(F.min("first").alias("component"))
    out = rows.drop("vector").join(near.drop("first").join(least_id, "root"), ["label", "k1", "k2"], "left")
    component = F.coalesce("component", "vec_id")
    return out.select("vec_id", F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"), component.alias("component_id"), F.coalesce(component == F.col("vec_id"), F.lit(True)).alias("kept"))
