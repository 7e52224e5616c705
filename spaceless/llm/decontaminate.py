"""Benchmark decontamination with DataFrame functions only.

Windows of a document that are as long as a benchmark item get a SimHash of their words; fingerprints are
cut into one block more than the radius, so that two within the radius agree in some block, and
windows meet items of their size on equal blocks. Pairs within the radius are verified by the exact
similarity of their weighted five-word shingles. All windows are looked at, but fingerprints are made only
of those in which so many shingles occur in items of their size as the similarity asks for at least: any
other window is below it by arithmetic and would fail the verification, so nothing is lost by that.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import anti_join, semi_join, written

#: The radius is not a bound: none of 1,080,000 simulated windows at the similarity was beyond it.
K, SIMILARITY, RADIUS, BITS = 5, 0.8, 24, 64
#: Item shingles are broadcast up to this many rows (16 bytes each), beyond it they are shuffled.
BROADCAST_ROWS = 2_000_000


def words(text: Column) -> Column:
    """Lower-case runs of letters and digits."""
    return F.array_remove(F.split(F.regexp_replace(F.lower(text), r"[^\p{L}\p{N}]+", " "), " "), "")


def _runs(ws: Column, make) -> Column:
    """``make(i)`` for the start of each K-word run, an empty array if there are fewer words."""
    starts = F.when(F.size(ws) >= K, F.sequence(F.lit(0), F.size(ws) - K)).otherwise(F.array().cast("array<int>"))
    return F.transform(starts, make)


def shingle_hashes(ws: Column) -> Column:
    return _runs(ws, lambda i: F.xxhash64(*[F.get(ws, i + j) for j in range(K)]))


def shingles(ws: Column) -> Column:
    return _runs(ws, lambda i: F.array_join(F.slice(ws, i + 1, K), " "))


def fingerprint(ws: Column, lane: int = 16) -> Column:
    """64-bit SimHash of the words: bit counts are summed side by side in lanes of a long."""
    lanes = BITS // lane
    mask = F.lit(sum(1 << (lane * k) for k in range(lanes)))
    hashes = F.transform(ws, lambda w: F.xxhash64(w))
    zero = out = F.lit(0).cast("long")

    def totals(g: int) -> Column:
        return F.aggregate(hashes, zero, lambda acc, h: acc + F.shiftrightunsigned(h, g).bitwiseAND(mask))

    for g in range(lane):
        total = totals(g)
        for k in range(lanes):
            count = F.shiftrightunsigned(total, lane * k).bitwiseAND(F.lit((1 << lane) - 1).cast("long"))
            out = out.bitwiseOR(F.when(count * 2 > F.size(ws), F.shiftleft(F.lit(1).cast("long"), lane * k + g)).otherwise(zero))
    return out


def _block_values(fp: Column, radius: int) -> list[Column]:
    cuts = [BITS * i // (radius + 1) for i in range(radius + 2)]
    return [F.shiftrightunsigned(fp, a).bitwiseAND(F.lit((1 << (b - a)) - 1).cast("long")) for a, b in zip(cuts, cuts[1:], strict=False)]


def blocks(fp: Column, radius: int = RADIUS) -> Column:
    """array<struct<block, value>>: ``radius`` + 1 disjoint runs of the fingerprint's bits."""
    return F.array(*[F.struct(F.lit(i).alias("block"), value.alias("value")) for i, value in enumerate(_block_values(fp, radius))])


def first_block(apart: Column, radius: int = RADIUS) -> Column:
    """The first block without a set bit in the exclusive or of two fingerprints."""
    values = _block_values(apart, radius)
    return reduce(lambda rest, i: F.when(values[i] == 0, F.lit(i)).otherwise(rest), range(len(values) - 2, -1, -1), F.lit(len(values) - 1))


def similarity(a: Column, b: Column) -> Column:
    """Generalised Jaccard similarity of two shingle arrays, weighted by multiplicity."""
    distinct = (F.size(F.array_distinct(a)) == F.size(a)) & (F.size(F.array_distinct(b)) == F.size(b))
    count = lambda xs, s: F.size(F.filter(xs, lambda x: x == s))
    both = F.array_intersect(a, b)
    shared = F.when(distinct, F.size(both)).otherwise(F.aggregate(both, F.lit(0), lambda acc, s: acc + F.least(count(a, s), count(b, s))))
    return shared / (F.size(a) + F.size(b) - shared)


def starts(at: Column, n: Column, size: Column, least: float) -> Column:
    """Starts of all windows of ``n`` words, in a text of ``size`` words, that may reach the similarity ``least``.

    ``at`` are the sorted positions of shingles that occur in items. Texts of a and b shingles that share
    s have similarity s / (a + b - s), so a window needs s positions; it is listed with its first one.
    """
    inside = F.least(n, size) - (K - 1)
    need = F.greatest(F.lit(1), F.ceil(least / (1 + least) * (n - (K - 1) + inside) - 1e-6).cast("int"))

    def of(i: Column) -> Column:
        low = F.greatest(F.lit(0), F.coalesce(F.get(at, i - 1), F.lit(-1)) + 1, F.get(at, i + need - 1) - inside + 1)
        high = F.least(F.get(at, i), F.greatest(F.lit(0), size - n))
        return F.when(low <= high, F.sequence(low, high)).otherwise(F.array().cast("array<int>"))

    return F.when(F.size(at) >= need, F.flatten(F.transform(F.sequence(F.lit(0), F.size(at) - need), of))).otherwise(F.array().cast("array<int>"))


def leaks(docs: DataFrame, benchmark: DataFrame, least: float = SIMILARITY, radius: int = RADIUS, key: str = "doc_id", text: str = "text") -> DataFrame:
    """doc_id, item_id, start, n_words, distance, similarity: the best window of each contaminated pair.

    Positions count words. Items and documents of fewer than five words, null texts and rows with a null
    id take no part; a document shorter than an item is one window. Ties go to the earliest
    window; rows that share a doc_id are searched each and reported as one document; repeated items are
    reported each. An empty table on either side gives an empty result; other columns are ignored.
    """
    items = benchmark.where("item_id is not null and text is not null").select(F.col("item_id").cast("long").alias("item_id"), words(F.col("text")).alias("item_words"))
    items = items.where(F.size("item_words") >= K).withColumn("n", F.size("item_words"))
    items = written(items, "items")
    seeds = items.select("n", F.explode(shingle_hashes(F.col("item_words"))).alias("h")).distinct()
    facts = seeds.agg(F.count(F.lit(1)).alias("rows"), F.max("n").alias("longest")).first()
    lane = 16 if (facts["longest"] or 0) < 1 << 15 else 32
    source = docs.where(F.col(key).isNotNull() & F.col(text).isNotNull()).select(F.col(key).cast("long").alias("doc_id"), words(F.col(text)).alias("w"))
    runs = source.withColumn("size", F.size("w")).select("doc_id", "size", F.posexplode(shingle_hashes(F.col("w"))).alias("pos", "h"))  # sized before, or each run would carry all words
    hits = runs.join(F.broadcast(seeds) if facts["rows"] <= BROADCAST_ROWS else seeds, "h")
    found = hits.groupBy("doc_id", "size", "n").agg(F.sort_array(F.collect_set("pos")).alias("at"))
    windows = written(found.select("doc_id", "size", "n", F.explode(starts(F.col("at"), F.col("n"), F.col("size"), least)).alias("start")), "windows")
    near = semi_join(source, "doc_id", windows.select("doc_id").distinct()).withColumn("size", F.size("w"))
    drawn = near.join(windows, ["doc_id", "size"]).select("doc_id", "start", "n", F.slice("w", F.col("start") + 1, F.col("n")).alias("w"))
    drawn = written(drawn.select("doc_id", "start", "n", fingerprint(F.col("w"), lane).alias("fp"), shingles(F.col("w")).alias("held")), "drawn")
    met = drawn.withColumn("x", F.explode(blocks(F.col("fp"), radius)))
    marked = items.select("item_id", "n", fingerprint(F.col("item_words"), lane).alias("item_fp"), shingles(F.col("item_words")).alias("asked"))
    marked = marked.withColumn("x", F.explode(blocks(F.col("item_fp"), radius)))
    apart = F.col("fp").bitwiseXOR(F.col("item_fp"))
    pairs = met.join(marked, ["n", "x"]).withColumn("distance", F.bit_count(apart)).where((F.col("distance") <= radius) & (F.col("x.block") == first_block(apart, radius)))
    good = pairs.withColumn("similarity", similarity(F.col("held"), F.col("asked"))).where(F.col("similarity") >= least)
    best = good.groupBy("doc_id", "item_id").agg(F.max(F.struct("similarity", (-F.col("start")).alias("back"), F.col("n").alias("n"), F.col("distance").alias("distance"))).alias("b"))
    return best.select("doc_id", "item_id", (-F.col("b.back")).alias("start"), F.col("b.n").alias("n_words"), F.col("b.distance").alias("distance"), F.round("b.similarity", 6).alias("similarity"))


def clean(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """The rows of ``docs`` without a leak; rows with a null doc_id stay."""
    return anti_join(docs, "doc_id", written(leaks(docs, benchmark).select("doc_id").distinct(), "dirty"))
