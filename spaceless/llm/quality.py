"""Quality filter: interpolated modified Kneser-Ney perplexity against trusted text.

The model is one of character n-grams, one for each language, trained on labelled trusted documents. A text
is its tokens, each followed by one space; n-grams run over token borders. Letters are UTF-16 units, so an
n-gram of up to four is a 64-bit number. A pass over the corpus cuts it into chunks of bounded size and keeps,
for each chunk, its distinct tokens and borders, their distinct n-grams with trusted counts, and each document
as packed numbers of tokens and borders. Counts, discounts and back-off weights are tables sharded by n-gram; a
chunk asks for the probabilities of its own n-grams by joins, and its documents are scored from the answers.
A fifth of the trusted documents is held out of the fit; a document is rejected if its smoothed perplexity is
above a quantile of its language's held-out ones.
"""

from __future__ import annotations

import random
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import SMALL_ROWS, anti_join, bucketed, order_statistic, remove, written

#: Units of an n-gram, at most four; the unit that fills the context before a text's first token, and the space.
ORDER, START, SPACE = 4, 2, 32
#: Flags of trusted documents, 64 to a row, are broadcast up to this many rows (16 bytes each), beyond it they are shuffled.
BROADCAST_ROWS = 1_000_000
#: Letters of a chunk; a task gathers at most twice as many over all languages.
CHUNK_CHARS = 6_000_000
#: Quantile of held-out trusted documents, predictions at the language's mean that smooth a document's, one in so many is held out.
QUANTILE, PRIOR, HOLD_OUT = 0.99, 50.0, 5
C_SCHEMA = "chunk long, lang string, tokens string, borders binary, grams array<long>, counts array<long>, doc_ids array<long>, held array<boolean>, sizes array<int>, packed binary, packed_borders binary"
C_NAMES = [f.split()[0] for f in C_SCHEMA.split(", ")]
C_TYPES = [pa.int64(), pa.string(), pa.string(), pa.binary(), pa.list_(pa.int64()), pa.list_(pa.int64()), pa.list_(pa.int64()), pa.list_(pa.bool_()), pa.list_(pa.int32()), pa.binary(), pa.binary()]


def pack(numbers: np.ndarray, sizes: np.ndarray) -> bytes:
    """Groups of non-negative numbers, sorted in their group, as variable-length differences."""
    group = np.repeat(np.arange(len(sizes), dtype=np.int64), sizes)
    x = np.sort((group << 32) | numbers.astype(np.int64)) & 0xFFFFFFFF
    d = np.diff(x, prepend=0)
    first = np.cumsum(sizes) - sizes
    first = first[sizes > 0]
    d[first] = x[first]
    size = 1 + (d >= 1 << 7).astype(np.int64) + (d >= 1 << 14) + (d >= 1 << 21) + (d >= 1 << 28)
    ends = np.cumsum(size)
    out = np.zeros(int(ends[-1]) if len(ends) else 0, dtype=np.uint8)
    for k in range(5):
        at = size > k
        out[(ends - size)[at] + k] = ((d[at] >> (7 * k)) & 127).astype(np.uint8) | np.where(size[at] > k + 1, 128, 0).astype(np.uint8)
    return out.tobytes()


def unpack(data: bytes, sizes: np.ndarray) -> np.ndarray:
    raw = np.frombuffer(data, dtype=np.uint8)
    last = np.flatnonzero(raw < 128)
    if not len(last):
        return np.empty(0, dtype=np.int64)
    begin = np.concatenate([[0], last[:-1] + 1])
    d = (raw[begin] & 127).astype(np.int64)
    width = last - begin
    for k in range(1, int(width.max()) + 1):
        at = width >= k
        d[at] |= (raw[begin[at] + k] & 127).astype(np.int64) << (7 * k)
    upto = np.cumsum(d)
    first = np.cumsum(sizes) - sizes
    before = np.where(first > 0, upto[np.maximum(first, 1) - 1], 0)
    return upto - np.repeat(before, sizes)


def _units(text: str) -> np.ndarray:
    return np.frombuffer(text.encode("utf-16-le", "surrogatepass"), dtype="<u2")


class _Vocabulary:
    """The n-grams of distinct tokens (joined by spaces) and of borders between them."""

    def __init__(self, joined: str, order: int):
        self.order, self.mask = order, np.uint64((1 << (16 * order)) - 1)
        self.units = np.concatenate([np.array([SPACE], dtype=np.uint64), _units(joined + " ").astype(np.uint64) if joined else np.empty(0, dtype=np.uint64)])
        space = np.flatnonzero(self.units == SPACE)
        self.starts, self.ends = space[:-1] + 1, space[1:]

    def border(self, before: np.ndarray, token: np.ndarray) -> np.ndarray:
        """Last two units of the token before (-1: none) and first two of the token, packed."""
        u, s, e = self.units, self.starts, self.ends
        none = before < 0
        x2, x1 = (np.where(none, np.uint64(START), u[e[before] - k]) for k in (2, 1))
        return (x2 << np.uint64(48)) | (x1 << np.uint64(32)) | (u[s[token]] << np.uint64(16)) | u[s[token] + 1]

    def token_grams(self) -> tuple[np.ndarray, np.ndarray]:
        """n-grams that predict each token's units from the third on and its space, and how many each token has."""
        u, count = self.units, self.ends - self.starts - 1
        grams = np.zeros(max(0, len(u) - 3), dtype=np.uint64)
        for k in range(4):
            grams = (grams << np.uint64(16)) | u[k : k + len(grams)]
        at = np.repeat(self.starts + 2 - 3 - (np.cumsum(count) - count), count) + np.arange(int(count.sum()))
        return (grams[at] & self.mask).view(np.int64), count

    def border_grams(self, borders: np.ndarray) -> np.ndarray:
        """The two n-grams of each border, one after the other: those that predict a token's first two units."""
        space, low = np.uint64(SPACE), np.uint64(0xFFFF)
        first = (borders >> np.uint64(32) << np.uint64(32)) | (space << np.uint64(16)) | ((borders >> np.uint64(16)) & low)
        second = (((borders >> np.uint64(32)) & low) << np.uint64(48)) | (space << np.uint64(32)) | (borders & np.uint64(0xFFFFFFFF))
        return (np.stack([first, second], axis=1).ravel() & self.mask).view(np.int64)


class _Numbers(dict):
    """Token to number, in order of first sight."""

    def __missing__(self, token: str) -> int:
        self[token] = n = len(self)
        return n


class _Chunk:
    """Documents of one language, gathered until they are large enough."""

    def __init__(self):
        self.number = _Numbers()
        self.docs: list[tuple[int | None, bool, bool, np.ndarray]] = []
        self.size = 0

    def add(self, doc_id: int | None, fit: bool, held: bool, text: str) -> None:
        tokens = text.split()
        self.docs.append((doc_id, fit, held, np.fromiter(map(self.number.__getitem__, tokens), dtype=np.int32, count=len(tokens))))
        self.size += len(text) + 64

    def row(self, lang: str, order: int) -> tuple:
        sizes = np.array([len(c) for *_, c in self.docs], dtype=np.int64)
        codes = np.concatenate([c for *_, c in self.docs]) if self.docs else np.empty(0, dtype=np.int32)
        fit = np.repeat(np.array([f for _, f, _, _ in self.docs], dtype=bool), sizes)
        names = list(self.number)
        self.number.clear()
        by_count = np.argsort(-np.bincount(codes, minlength=len(names)), kind="stable")  # frequent tokens get small numbers
        rank = np.empty(len(names), dtype=np.int64)
        rank[by_count] = np.arange(len(names))
        tokens, codes = " ".join([names[i] for i in by_count.tolist()]), rank[codes]
        del names
        words = _Vocabulary(tokens, order)
        before = np.concatenate([[-1], codes[:-1]]) if len(codes) else codes
        first = np.cumsum(sizes) - sizes
        before[first[sizes > 0]] = -1
        borders, bcodes = np.unique(words.border(before, codes), return_inverse=True)
        (tgrams, tcount), bgrams = words.token_grams(), words.border_grams(borders)
        grams, at = np.unique(np.concatenate([tgrams, bgrams]), return_inverse=True)
        weight = np.concatenate([np.repeat(np.bincount(codes[fit], minlength=len(tcount)), tcount), np.repeat(np.bincount(bcodes[fit], minlength=len(borders)), 2)])
        counts = np.bincount(at, weights=weight, minlength=len(grams)).astype(np.int64)
        return (
            random.getrandbits(63), lang, tokens, borders.tobytes(), grams, counts, [d for d, *_ in self.docs], [h for _, _, h, _ in self.docs],
            sizes.astype(np.int32), pack(codes, sizes), pack(bcodes, sizes),
        )


def chunked(docs: DataFrame, order: int = ORDER, chars: int = CHUNK_CHARS) -> DataFrame:
    """C_SCHEMA rows from doc_id, lang, text, fit, held; random chunk numbers, so write it before use."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        chunks: dict[str, _Chunk] = {}

        def out(lang: str) -> pa.RecordBatch:
            return pa.RecordBatch.from_arrays([pa.array([v], t) for v, t in zip(chunks.pop(lang).row(lang, order), C_TYPES, strict=True)], names=C_NAMES)

        for batch in batches:
            for i in range(batch.num_rows):
                doc_id, lang, text, fit, held = (batch.column(k)[i].as_py() for k in range(5))
                chunks.setdefault(lang, _Chunk()).add(doc_id, fit, held, text)
                if chunks[lang].size >= chars:
                    yield out(lang)
                elif len(chunks) > 1 and sum(c.size for c in chunks.values()) >= 2 * chars:
                    yield out(max(chunks, key=lambda x: chunks[x].size))
        for lang in list(chunks):
            yield out(lang)

    return docs.select("doc_id", "lang", "text", "fit", "held").mapInArrow(run, C_SCHEMA)


def _discounts(counts: DataFrame) -> DataFrame:
    """d1, d2, d3 of each language from its counts of counts; defaults where these are too few."""
    n = [F.sum(F.when(F.col("n") == i, 1).otherwise(0)).cast("double").alias(f"n{i}") for i in (1, 2, 3, 4)]
    y = F.try_divide(F.col("n1"), F.col("n1") + 2 * F.col("n2"))
    d = [F.coalesce(F.when((F.col(f"n{i}") > 0) & (F.col(f"n{i + 1}") > 0) & y.isNotNull(), F.greatest(F.lit(0.05), F.least(F.lit(i - 0.05), i - (i + 1) * y * F.col(f"n{i + 1}") / F.col(f"n{i}")))), F.lit(0.5 * i)).alias(f"d{i}") for i in (1, 2, 3)]
    return counts.groupBy("lang").agg(*n).select("lang", *d)


def _by_lang(df: DataFrame, few: bool) -> DataFrame:
    """A table with one row for each language, broadcast if the languages have been counted and are ``few``."""
    return F.broadcast(df) if few else df


def _context(gram: str) -> Column:
    return F.shiftrightunsigned(gram, 16)


def _suffix(gram: str, k: int) -> Column:
    return F.col(gram).bitwiseAND(F.lit((1 << (16 * k)) - 1).cast("long")) if k < 4 else F.col(gram)


def _order_tables(counts: DataFrame, few: bool) -> tuple[DataFrame, DataFrame]:
    """(lang, gram, alpha) and (lang, context, gamma) of an order from its (lang, gram, n)."""
    cut = F.when(F.col("n") == 1, F.col("d1")).when(F.col("n") == 2, F.col("d2")).otherwise(F.col("d3"))
    rows = counts.join(_by_lang(_discounts(counts), few), "lang").withColumn("context", _context("gram")).withColumn("cut", cut)
    contexts = rows.groupBy("lang", "context").agg(F.sum("n").alias("total"), F.sum("cut").alias("cuts"))
    alpha = rows.join(contexts, ["lang", "context"]).select("lang", "gram", ((F.col("n") - F.col("cut")) / F.col("total")).alias("alpha"))
    return alpha, contexts.select("lang", "context", (F.col("cuts") / F.col("total")).alias("gamma"))


def lower_counts(counts: DataFrame, k: int) -> DataFrame:
    """lang, gram, n of order ``k`` from those of order ``k`` + 1: distinct left extensions, and where the n-gram begins a text, how often."""
    short = counts.select("lang", _suffix("gram", k).alias("gram"), "n")
    n = F.when(F.shiftrightunsigned("gram", 16 * (k - 1)) == START, F.sum("n")).otherwise(F.count(F.lit(1)))
    return short.groupBy("lang", "gram").agg(n.alias("n"))


def probabilities(counts: DataFrame, asked: DataFrame, order: int = ORDER, few: bool = False) -> DataFrame:
    """lang, gram, logp of every asked n-gram under the model of ``counts`` (lang, gram, n), a written table.

    Lower orders count distinct left extensions, or occurrences where only the start of a text can
    stand before. An unseen context hands all its mass down; a letter that the language's model has not
    seen gets the order-one mass of unseen letters.
    """
    by_order = {order: counts}
    for k in range(order - 1, 0, -1):
        by_order[k] = written(lower_counts(by_order[k + 1], k), f"counts{k}")
    letters = by_order[1].groupBy("lang").agg((F.count(F.lit(1)) + 1).alias("letters"))
    alpha, gamma = _order_tables(by_order[1], few)
    level = asked.select("lang", _suffix("gram", 1).alias("gram")).distinct()
    known = level.join(alpha, ["lang", "gram"], "left").join(_by_lang(gamma.select("lang", "gamma").join(letters, "lang"), few), "lang", "left")
    known = known.select("lang", "gram", (F.coalesce("alpha", F.lit(0.0)) + F.coalesce("gamma", F.lit(1.0)) / F.coalesce("letters", F.lit(256))).alias("p"))
    for k in range(2, order + 1):
        alpha, gamma = _order_tables(by_order[k], few)
        level = asked.select("lang", _suffix("gram", k).alias("gram")).distinct() if k < order else asked
        level = level.withColumn("context", _context("gram")).withColumn("lower", _suffix("gram", k - 1))
        step = level.join(known.select("lang", F.col("gram").alias("lower"), F.col("p").alias("below")), ["lang", "lower"])
        step = step.join(alpha, ["lang", "gram"], "left").join(gamma, ["lang", "context"], "left")
        known = written(step.select("lang", "gram", (F.coalesce("alpha", F.lit(0.0)) + F.coalesce("gamma", F.lit(1.0)) * F.col("below")).alias("p")), f"p{k}")
    return known.select("lang", "gram", F.log("p").alias("logp"))


def _scored(chunks: DataFrame, order: int) -> DataFrame:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i in range(batch.num_rows):
                one = lambda name, i=i, batch=batch: batch.column(name)[i]
                sizes = one("sizes").values.to_numpy().astype(np.int64)
                grams, logp = one("grams").values.to_numpy(), (one("logp").values.to_numpy() if one("logp").is_valid else np.empty(0))
                cost = lambda g, grams=grams, logp=logp: -logp[np.searchsorted(grams, g)].astype(np.float64)
                words = _Vocabulary(one("tokens").as_py(), order)
                borders = np.frombuffer(one("borders").as_py(), dtype=np.uint64)
                tgrams, tcount = words.token_grams()
                own = np.repeat(np.arange(len(tcount)), tcount)
                token = np.bincount(own, weights=cost(tgrams), minlength=len(tcount))
                border = cost(words.border_grams(borders)).reshape(-1, 2).sum(axis=1)
                doc = np.repeat(np.arange(len(sizes)), sizes)
                at = unpack(one("packed").as_py(), sizes)
                nll = np.bincount(doc, weights=token[at], minlength=len(sizes)) + np.bincount(doc, weights=border[unpack(one("packed_borders").as_py(), sizes)], minlength=len(sizes))
                n = np.bincount(doc, weights=tcount[at] + 2, minlength=len(sizes)).astype(np.int64)
                lang = pa.array([one("lang").as_py()] * len(sizes), pa.string())
                yield pa.RecordBatch.from_arrays([one("doc_ids").values, lang, one("held").values, pa.array(nll, pa.float64()), pa.array(n, pa.int64())], names=["doc_id", "lang", "held", "nll", "n"])

    columns = ["lang", "tokens", "borders", "grams", "doc_ids", "held", "sizes", "packed", "packed_borders", "logp"]
    return chunks.select(*columns).mapInArrow(run, "doc_id long, lang string, held boolean, nll double, n long")


def trusted_ids(labels: DataFrame) -> DataFrame:
    """doc_id of all trusted documents; a document with any bad label is not trusted."""
    ids = labels.where("doc_id is not null").groupBy(F.col("doc_id").cast("long").alias("doc_id")).agg(F.min("quality").alias("q"), F.max(F.coalesce("toxic", F.lit(0))).alias("t"))
    return ids.where("q = 1 and t = 0").select("doc_id")


def flagged(rows: DataFrame, labels: DataFrame, hold_out: int = HOLD_OUT) -> DataFrame:
    """``rows`` with booleans fit and held: trusted documents that the model is fitted on, and the one in ``hold_out`` that it is not.

    Ids meet exactly, as bits of 64-id words, so that the texts need no shuffle.
    """
    word = F.shiftright("doc_id", 6)
    bits = trusted_ids(labels).groupBy(word.alias("__word")).agg(F.expr("bit_or(shiftleft(1L, cast(doc_id & 63 as int)))").alias("__bits"))
    bits = written(bits, "trusted")
    out = rows.withColumn("__word", word).join(F.broadcast(bits) if bits.count() <= BROADCAST_ROWS else bits, "__word", "left")
    trusted = F.expr("coalesce(shiftrightunsigned(__bits, cast(doc_id & 63 as int)) & 1, 0) = 1")
    held = F.pmod(F.xxhash64(F.lit("held out"), "doc_id"), F.lit(hold_out)) == 0
    return out.withColumn("fit", trusted & ~held).withColumn("held", trusted & held).drop("__word", "__bits")


def score(docs: DataFrame, labels: DataFrame, order: int = ORDER, quantile: float = QUANTILE, prior: float = PRIOR) -> DataFrame:
    """doc_id, lang, n_predictions, perplexity, smoothed_perplexity, limit, kept: one row per row of ``docs``.

    Null texts count as empty, null languages as the language ''. A text without tokens predicts
    nothing: null perplexity, kept. A language without held-out trusted documents has no limit: kept. A
    null doc_id is never trusted. Repeated rows are scored each; an empty table gives an empty result;
    further columns are ignored.
    """
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce("lang", F.lit("")).alias("lang"), F.coalesce("text", F.lit("")).alias("text"))
    chunks = bucketed(chunked(flagged(rows, labels), order), "chunks", "chunk")
    counts = chunks.select("lang", F.explode(F.arrays_zip("grams", "counts")).alias("x")).where("x.counts > 0")
    counts = written(counts.groupBy("lang", F.col("x.grams").alias("gram")).agg(F.sum("x.counts").alias("n")), "counts")
    requests = chunks.select("chunk", "lang", F.explode("grams").alias("gram"))
    asked = written(requests.select("lang", "gram").distinct(), "asked")
    few = asked.select("lang").distinct().count() <= SMALL_ROWS
    known = probabilities(counts, asked, order, few)
    answers = requests.join(known, ["lang", "gram"]).select("chunk", F.struct("gram", F.col("logp").cast("float").alias("logp")).alias("x"))
    answers = answers.groupBy("chunk").agg(F.transform(F.sort_array(F.collect_list("x")), lambda x: x["logp"]).alias("logp"))
    scored = written(_scored(chunks.join(answers.hint("shuffle_hash"), "chunk", "left"), order), "scored")
    remove(chunks, counts, asked)
    mean = scored.where("held and n > 0").groupBy("lang").agg((F.sum("nll") / F.sum("n")).alias("mean"))
    smooth = F.exp((F.col("nll") + prior * F.col("mean")) / (F.col("n") + prior))
    at = order_statistic(scored.where("held and n > 0").join(_by_lang(mean, few), "lang").withColumn("smooth", smooth), "lang", "smooth", quantile)
    limits = written(mean.join(at.withColumnRenamed("at", "limit"), "lang"), "limits")
    out = scored.join(_by_lang(limits, few), "lang", "left").withColumn("smooth", smooth)
    kept = F.coalesce((F.col("n") == 0) | (F.col("smooth") <= F.col("limit") * (1 + 1e-9)), F.lit(True))
    return out.select("doc_id", "lang", F.col("n").alias("n_predictions"), F.when(F.col("n") > 0, F.exp(F.col("nll") / F.col("n"))).alias("perplexity"), F.col("smooth").alias("smoothed_perplexity"), "limit", kept.alias("kept"))


def keep_good(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """The rows of ``docs`` whose document is kept; rows with a null doc_id stay."""
    rejected = score(docs, labels).where("not kept and doc_id is not null").select("doc_id").distinct()
    return anti_join(docs, "doc_id", written(rejected, "rejected"))
