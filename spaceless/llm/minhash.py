"""Near duplicates by Order MinHash with banded alignment.

A text is the sequence of its lower-cased words; its k-mers are runs of five words, labelled with the
number of earlier occurrences. A sketch component keeps the two k-mers of least hash under its own
permutation, in text order. Texts that agree in all components of a band are candidates. A candidate
pair is verified by aligning the two k-mer sequences within a band: the similarity is the aligned
k-mers over all k-mers of both, which for texts in the same order is their Jaccard similarity.
"""

from __future__ import annotations

from bisect import bisect_left
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import anti_join, remove, semi_join, written
from .components import connected_components

K, SIMILARITY, BANDS, ROWS = 5, 0.8, 20, 3
SEED, WORD_CACHE, CELLS = 20_240_117, 150_000, 1 << 20
#: Nodes and k-mers that a block holds on average at most, and columns of a matrix product.
BLOCK, BLOCK_KMERS, COLUMNS = 512, 1 << 19, 4096
_BASE = np.uint64(0x9E3779B97F4A7C15)


class _Words(dict):
    """Word to 64-bit hash, emptied when it gets large."""

    def __missing__(self, word: str) -> int:
        if len(self) >= WORD_CACHE:
            self.clear()
        self[word] = h = xxhash.xxh3_64_intdigest(word)
        return h


_WORDS = _Words()


def words(text: str | None) -> list[str]:
    return text.lower().split() if text else []


def _mix(x: np.ndarray) -> np.ndarray:
    x = x ^ (x >> np.uint64(31))
    x = x * np.uint64(0xBF58476D1CE4E5B9)
    return x ^ (x >> np.uint64(29))


def kmers(ws: list[str], k: int = K) -> np.ndarray:
    """Hashes of the k-mers in text order, labelled by occurrence and so distinct; a shorter text is one k-mer."""
    if not ws:
        return np.empty(0, dtype=np.uint64)
    h = np.fromiter(map(_WORDS.__getitem__, ws), dtype=np.uint64, count=len(ws))
    n, width = max(1, len(ws) - k + 1), min(k, len(ws))
    out = np.zeros(n, dtype=np.uint64)
    for j in range(width):
        out = (out + h[j : j + n]) * _BASE
        out ^= out >> np.uint64(32)
    out = _mix(out)
    order = np.argsort(out, kind="stable")
    ranked = out[order]
    same = np.flatnonzero(ranked[1:] == ranked[:-1]) + 1
    if len(same):
        starts = np.flatnonzero(np.concatenate([[True], ranked[1:] != ranked[:-1]]))
        number = np.arange(n) - np.repeat(starts, np.diff(np.append(starts, n)))
        label = np.empty(n, dtype=np.uint64)
        label[order] = number.astype(np.uint64)
        out = np.where(label > 0, _mix(out + label * _BASE), out)
    return out


def _permutations(count: int) -> tuple[np.ndarray, np.ndarray]:
    rng = np.random.default_rng(SEED)
    return rng.integers(0, 1 << 63, count, dtype=np.uint64), rng.integers(0, 1 << 62, count, dtype=np.uint64) * np.uint64(2) + np.uint64(1)


def sketch(mers: np.ndarray, bands: int = BANDS, rows: int = ROWS) -> np.ndarray:
    """One 64-bit key for each band: its components' two least k-mers in text order."""
    add, times = _permutations(bands * rows)
    out = np.empty(bands * rows, dtype=np.uint64)
    step = max(1, CELLS // max(1, len(mers)))
    for i in range(0, len(out), step):
        x = (mers[None, :] + add[i : i + step, None]) * times[i : i + step, None]
        x ^= x >> np.uint64(32)
        at = np.arange(len(x))
        first = x.argmin(axis=1)
        x[at, first] = np.iinfo(np.uint64).max
        second = x.argmin(axis=1)
        a, b = mers[np.minimum(first, second)], mers[np.maximum(first, second)]
        out[i : i + step] = _mix(a * _BASE + _mix(b))
    keys = np.full(bands, 0, dtype=np.uint64)
    for j in range(rows):
        keys = _mix(keys * _BASE + out[j::rows])
    return _mix(keys + np.arange(bands, dtype=np.uint64) * _BASE)


def aligned(a: np.ndarray, b: np.ndarray, least: float = SIMILARITY) -> float:
    """Aligned k-mers over all k-mers of both, or 0.0 where that can't reach ``least``.

    To reach it at most (1 - least) / (1 + least) of all k-mers stay unaligned, which bounds how far
    an aligned pair can be off the diagonal. k-mers are distinct, so the best alignment is the longest
    increasing run of positions among the shared k-mers of that band.
    """
    la, lb = len(a), len(b)
    total = la + lb
    need = least * total / (1 + least)
    if not la or not lb or min(la, lb) < need - 1e-9:
        return 0.0
    shared, i, j = np.intersect1d(a, b, assume_unique=True, return_indices=True)
    if len(shared) < need - 1e-9:
        return 0.0
    width = total - 2 * need + 1
    keep = np.abs(i - j) <= width
    i, j = i[keep], j[keep]
    j = j[np.argsort(i)]
    if len(j) and (np.diff(j) > 0).all():
        best = len(j)
    else:
        tails: list[int] = []
        for x in j.tolist():
            at = bisect_left(tails, x)
            tails[at : at + 1] = [x]
        best = len(tails)
    return best / (total - best) if best >= need - 1e-9 else 0.0


def _keyed(docs: DataFrame, key: str, text: str) -> DataFrame:
    """doc_id, th, text: an id and the hash of its text tell rows apart that share the id."""
    return docs.select(F.col(key).cast("long").alias("doc_id"), F.xxhash64(text).alias("th"), F.col(text).cast("string").alias("text"))


def sketches(keyed: DataFrame, bands: int = BANDS, rows: int = ROWS) -> DataFrame:
    """doc_id, th, k1, k2 (128-bit hash of the words; null for a null text), size (words), bands (null without a full k-mer)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for start in range(0, batch.num_rows, 500):
                part, ks, sizes, out = batch.slice(start, 500), [], [], []
                for value in part.column(2):
                    t = value.as_py()
                    ws = words(t)
                    ks.append(None if t is None else xxhash.xxh3_128_digest("\x1f".join(ws)))
                    sizes.append(len(ws))
                    out.append(sketch(kmers(ws), bands, rows).view(np.int64) if len(ws) >= K else None)
                two = [(None, None) if x is None else np.frombuffer(x, dtype=np.int64).tolist() for x in ks]
                columns = [pa.array([x for x, _ in two], pa.int64()), pa.array([x for _, x in two], pa.int64()), pa.array(sizes, pa.int64()), pa.array(out, pa.list_(pa.int64()))]
                yield pa.RecordBatch.from_arrays([part.column(0), part.column(1), *columns], names=["doc_id", "th", "k1", "k2", "size", "bands"])

    return keyed.mapInArrow(run, "doc_id long, th long, k1 long, k2 long, size long, bands array<long>")


def verified(pairs: DataFrame, texts: DataFrame, least: float = SIMILARITY) -> DataFrame:
    """The pairs (a, b) whose texts align; ``texts``: node, text. Texts are read once per pair."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            known, out = (None, None), []
            for i in range(batch.num_rows):
                a, b = batch.column(0)[i].as_py(), batch.column(1)[i].as_py()
                if known[0] != a:
                    known = (a, kmers(words(batch.column(2)[i].as_py())))
                if aligned(known[1], kmers(words(batch.column(3)[i].as_py())), least) >= least:
                    out.append((a, b))
            yield pa.RecordBatch.from_arrays([pa.array([x for x, _ in out], pa.int64()), pa.array([x for _, x in out], pa.int64())], names=["a", "b"])

    left = texts.select(F.col("node").alias("a"), F.col("text").alias("text_a"))
    right = texts.select(F.col("node").alias("b"), F.col("text").alias("text_b"))
    return pairs.join(right, "b").join(left, "a").select("a", "b", "text_a", "text_b").mapInArrow(run, "a long, b long")


def _remaining(member: DataFrame, texts: DataFrame, least: float) -> DataFrame:
    """Links (a, b) that join the components still apart in a bucket; ``member``: bucket, node, size, component.

    Of buckets with equal members one is taken. Nodes outside a bucket's largest component are dealt
    into blocks, and so are those inside, by numbers of nodes and of k-mers; a pair of blocks that are not
    both inside is a group of bounded size whose shared k-mers are counted by matrix products, and only
    pairs of different components that share enough are aligned.
    """
    h = F.xxhash64("node")
    parts = member.groupBy("bucket", "component").agg(F.count(F.lit(1)).alias("n"), F.sum("size").alias("kmers"), F.bit_xor(h).alias("s1"), F.sum(h.bitwiseAND(F.lit((1 << 40) - 1))).alias("s2"))
    facts = parts.groupBy("bucket").agg(
        F.count(F.lit(1)).alias("components"), F.sum("n").alias("n"), F.sum("kmers").alias("kmers"), F.bit_xor("s1").alias("s1"), F.sum("s2").alias("s2"),
        F.max(F.struct("n", (-F.col("component")).alias("back"), "kmers")).alias("most"),
    )
    number = lambda n, kmers: F.greatest(F.ceil(n / BLOCK), F.ceil(kmers / BLOCK_KMERS)).cast("int")
    outside, inside = number(F.col("n") - F.col("most.n"), F.col("kmers") - F.col("most.kmers")), number(F.col("most.n"), F.col("most.kmers"))
    chosen = facts.where("components > 1").groupBy("n", "s1", "s2").agg(F.min(F.struct("bucket", outside.alias("outside"), inside.alias("inside"), (-F.col("most.back")).alias("largest"))).alias("x")).select("x.*")
    within = F.col("component") == F.col("largest")
    own = F.when(within, F.col("outside")).otherwise(F.lit(0)) + F.pmod(F.xxhash64(F.lit("block"), "node"), F.when(within, F.col("inside")).otherwise(F.col("outside"))).cast("int")
    others = F.col("outside") + F.when(within, F.lit(0)).otherwise(F.col("inside"))
    rows = member.join(chosen, "bucket").withColumn("own", own).withColumn("other", F.explode(F.sequence(F.lit(0), others - 1)))
    rows = rows.select("bucket", F.least("own", "other").alias("lo"), F.greatest("own", "other").alias("hi"), "own", "node", "component")
    rows = rows.join(texts, "node").select("bucket", "lo", "hi", "own", "node", "component", "text")

    def run(group: pa.Table) -> pa.Table:
        out = _cross_links(*(group.column(c).to_pylist() for c in ("own", "node", "component", "text")), group.column("lo")[0].as_py() == group.column("hi")[0].as_py(), least)
        return pa.table([pa.array([a for a, _ in out], pa.int64()), pa.array([b for _, b in out], pa.int64())], names=["a", "b"])

    return rows.groupBy("bucket", "lo", "hi").applyInArrow(run, "a long, b long")


def _cross_links(own: list[int], node: list[int], component: list[int], text: list[str], same_block: bool, least: float) -> list[tuple[int, int]]:
    mers = [kmers(words(t)) for t in text]
    size = np.array([len(m) for m in mers], dtype=np.float64)
    row = np.repeat(np.arange(len(mers)), size.astype(np.int64))
    _, column, df = np.unique(np.concatenate(mers), return_inverse=True, return_counts=True)
    often = df > 1
    number = np.cumsum(often) - 1
    row, column = row[often[column]], number[column[often[column]]]
    order = np.argsort(column, kind="stable")
    row, column = row[order], column[order]
    shared = np.zeros((len(mers), len(mers)), dtype=np.float32)
    for c in range(0, int(often.sum()), COLUMNS):
        a, b = np.searchsorted(column, [c, c + COLUMNS])
        part = np.zeros((len(mers), COLUMNS), dtype=np.float32)
        part[row[a:b], column[a:b] - c] = 1
        shared += part @ part.T
    comp, side = np.array(component), np.array(own)
    enough = shared >= least * (size[:, None] + size[None, :]) / (1 + least) - 1e-3
    enough &= (comp[:, None] != comp[None, :]) & (np.arange(len(mers))[:, None] < np.arange(len(mers))[None, :])
    if not same_block:
        enough &= side[:, None] != side[None, :]
    parent: dict[int, int] = {}

    def find(x: int) -> int:
        while (up := parent.get(x, x)) != x:
            parent[x] = parent.get(up, up)
            x = up
        return x

    out = []
    for i, j in zip(*map(np.ndarray.tolist, np.nonzero(enough)), strict=True):
        x, y = find(component[i]), find(component[j])
        if x != y and aligned(mers[i], mers[j], least) >= least:
            parent[x] = y
            out.append((node[i], node[j]))
    return out


def _classes(docs: DataFrame, key: str, text: str, least: float) -> DataFrame:
    """doc_id, th, class_id, first_th of every row: its class's least doc_id, and the least text hash among that id's texts there."""
    keyed = _keyed(docs, key, text)
    drawn = written(sketches(keyed), "sketches")
    copies = drawn.where("k1 is not null and doc_id is not null").groupBy("k1", "k2")
    nodes = copies.agg(F.min(F.struct("doc_id", "th")).alias("first"), F.any_value("size").alias("size"), F.any_value("bands").alias("bands"))
    nodes = written(nodes.select(F.monotonically_increasing_id().alias("node"), "k1", "k2", "first.doc_id", "first.th", "size", "bands"), "nodes")
    entries = nodes.where("bands is not null").select(F.explode("bands").alias("bucket"), "node", "size")
    leaders = entries.groupBy("bucket").agg(F.min("node").alias("a"), F.max("node").alias("most")).where("a < most").select("bucket", "a")
    shared = written(entries.join(leaders, "bucket").select("bucket", "a", F.col("node").alias("b"), "size"), "buckets")
    stars = written(shared.where("a < b").select("a", "b").distinct(), "stars")
    involved = stars.select(F.col("a").alias("node")).unionByName(stars.select(F.col("b").alias("node"))).distinct()
    wanted = written(nodes.select("node", "doc_id", "th").join(involved, "node", "left_semi"), "involved")
    texts = semi_join(keyed, "doc_id", wanted.select("doc_id").distinct()).join(wanted, ["doc_id", "th"])
    texts = written(texts.select("node", "text").dropDuplicates(["node"]), "texts")
    links = written(verified(stars, texts, least), "links")
    first = connected_components(links)
    member = shared.select("bucket", F.col("b").alias("node"), "size").join(first, "node", "left").select("bucket", "node", "size", F.coalesce("component", "node").alias("component"))
    member = written(member, "members")
    links = links.unionByName(written(_remaining(member, texts, least), "links"))
    components = connected_components(links)
    remove(shared, stars, wanted, texts, member)
    placed = nodes.select("node", "k1", "k2", "doc_id", "th").join(components, "node", "left").select("k1", "k2", "doc_id", "th", F.coalesce("component", "node").alias("component"))
    of = placed.groupBy("component").agg(F.min(F.struct("doc_id", "th")).alias("first"))
    rep = placed.join(of, "component").select("k1", "k2", F.col("first.doc_id").alias("class_id"), F.col("first.th").alias("first_th"))
    rows = drawn.select("doc_id", "th", "k1", "k2").join(rep, ["k1", "k2"], "left")
    own = F.col("class_id").isNull() | F.col("doc_id").isNull()
    return rows.select("doc_id", "th", F.when(own, F.col("doc_id")).otherwise(F.col("class_id")).alias("class_id"), F.when(own, F.col("th")).otherwise(F.col("first_th")).alias("first_th"))


def near_duplicates(docs: DataFrame, key: str = "doc_id", text: str = "text", least: float = SIMILARITY) -> DataFrame:
    """doc_id, class_id, kept: one row per row of ``docs``; the least doc_id of a class is kept.

    Texts of equal words are one node, so copies are never paired. In each bucket every node is first
    verified against the least one; then the nodes of a bucket that are still in different
    components are compared block by block, so that no candidate pair's link is lost. Null texts are alone
    (class: their doc_id), texts without words are copies of each other, and a text of fewer than five
    words has only copies. Rows that share a doc_id are told apart by their texts: each is in the class of
    its own text, and classes with the same least doc_id share their id. Rows with a null doc_id are alone, have
    no class_id and are kept. An empty table gives an empty result; further columns are ignored.
    """
    out = _classes(docs, key, text, least)
    return out.select("doc_id", "class_id", F.coalesce(F.col("class_id") == F.col("doc_id"), F.lit(True)).alias("kept"))


def deduplicated(docs: DataFrame, key: str = "doc_id", text: str = "text", least: float = SIMILARITY) -> DataFrame:
    """The rows of ``docs`` that stand for their class: one row of each, with all its columns.

    It is a row of the least doc_id, of that id's texts in the class the one of least hash, and of rows alike
    in both one. Rows with a null doc_id stay.
    """
    dropped = _classes(docs, key, text, least).where("doc_id <> class_id or th <> first_th").select("doc_id", "th").distinct()
    rows = docs.withColumn("__th", F.xxhash64(text))
    kept = anti_join(rows, [key, "__th"], written(dropped, "copies"))
    repeated = written(rows.where(F.col(key).isNotNull()).groupBy(key, "__th").count().where("count > 1").select(key, "__th"), "repeated")
    once = semi_join(kept, [key, "__th"], repeated).dropDuplicates([key, "__th"])
    return anti_join(kept, [key, "__th"], repeated).unionByName(once).drop("__th")
