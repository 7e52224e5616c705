"""Accuracy: words and boundaries matched between a gold cut and an output cut, and error classes."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from spaceless.functions.scripts import spans


def pairs_of(words: Column) -> Column:
    return F.transform(spans(words), lambda s: F.struct(s["b"].alias("b"), s["e"].alias("e")))


def match_counts(both: DataFrame, gold: str = "words", out: str = "output") -> DataFrame:
    """The rows with std, sys and matched: words of the gold cut, of the output, and with equal spans (in-row, no shuffle)."""
    same = F.size(F.array_intersect(pairs_of(F.col(gold)), pairs_of(F.col(out))))
    return both.withColumn("std", F.size(gold).cast("long")).withColumn("sys", F.size(out).cast("long")).withColumn("matched", same.cast("long"))


def f_measure(p: Column, r: Column, beta: float = 1.0) -> Column:
    b = beta * beta
    return F.when((p == 0) & (r == 0), F.lit(0.0)).otherwise((b + 1.0) * p * r / (b * p + r))


def accuracy(counts: DataFrame, by: tuple[str, ...] = (), beta: float = 1.0) -> DataFrame:
    """std, sys, matched, recall, precision, f over all sentences of each group."""
    total = counts.groupBy(*by).agg(*[F.sum(c).alias(c) for c in ("std", "sys", "matched")])
    r, p = (F.coalesce(F.try_divide(F.col("matched"), F.col(c)), F.lit(0.0)) for c in ("std", "sys"))
    return total.where("std is not null").select(*by, "std", "sys", "matched", F.round(r, 6).alias("recall"), F.round(p, 6).alias("precision"), F.round(f_measure(p, r, beta), 6).alias("f"))


def boundary_accuracy(both: DataFrame, gold: str = "words", out: str = "output") -> DataFrame:
    """One row: inner boundaries of the gold cut, of the output, and common ones."""
    inner = lambda c: F.transform(F.slice(spans(F.col(c)), F.lit(2), F.greatest(F.size(c) - 1, F.lit(0))), lambda s: s["b"])
    rows = both.select(inner(gold).alias("g"), inner(out).alias("o"))
    return rows.agg(F.sum(F.size("g")).alias("gold_cuts"), F.sum(F.size("o")).alias("output_cuts"), F.sum(F.size(F.array_intersect("g", "o"))).alias("common_cuts"))


def exploded_spans(rows: DataFrame, words: str, *keys: str) -> DataFrame:
    """keys, b, e, w of every word of the cut."""
    return rows.select(*keys, F.inline(spans(F.col(words)))).drop("k")


def recall_by_listed(both: DataFrame, lexicon: DataFrame, gold: str = "words", out: str = "output") -> DataFrame:
    """listed, std, matched: gold words in and outside the list, and how many of them were found."""
    keys = ("doc_id", "sent_id")
    g, o = exploded_spans(both, gold, *keys), exploded_spans(both, out, *keys).select(*keys, "b", "e", F.lit(1).alias("hit"))
    marked = g.join(o, [*keys, "b", "e"], "left").join(lexicon.select("w", F.lit(1).alias("known")), "w", "left")
    return marked.groupBy(F.col("known").isNotNull().alias("listed")).agg(F.count(F.lit(1)).alias("std"), F.count("hit").alias("matched"))


def inconsistent_gold(sents: DataFrame, top: int | None = None) -> DataFrame:
    """w, whole, divided: strings that the gold cut keeps whole in some places and divides in two in others."""
    whole = sents.select(F.explode("words").alias("w")).groupBy("w").agg(F.count(F.lit(1)).alias("whole"))
    pairs = sents.where(F.size("words") > 1).select(F.explode(F.expr("transform(sequence(0, size(words) - 2), i -> concat(words[i], words[i + 1]))")).alias("w"))
    divided = pairs.groupBy("w").agg(F.count(F.lit(1)).alias("divided"))
    return whole.join(divided, "w")


def broken_unknowns(both: DataFrame, lexicon: DataFrame) -> DataFrame:
    """doc_id, sent_id, b, e, w: unlisted gold words that the output divides, with a listed part."""
    keys = ["doc_id", "sent_id"]
    g, o = exploded_spans(both, "words", *keys), exploded_spans(both, "output", *keys)
    listed = o.join(lexicon.select("w"), "w", "left_semi").select(*keys, F.col("b").alias("b2"), F.col("e").alias("e2"))
    unknown = g.join(lexicon.select("w"), "w", "left_anti")
    inside = (F.col("b2") >= F.col("b")) & (F.col("e2") <= F.col("e")) & (F.col("e2") - F.col("b2") < F.col("e") - F.col("b"))
    return unknown.alias("g").join(listed.alias("o"), keys).where(inside).select(*keys, "b", "e", "w").distinct()


def false_longest(both: DataFrame) -> DataFrame:
    """doc_id, sent_id, b, e, w, gold_words: output words that overlap two or more gold words."""
    keys = ["doc_id", "sent_id"]
    g = exploded_spans(both, "words", *keys).select(*keys, F.col("b").alias("b2"), F.col("e").alias("e2"))
    o = exploded_spans(both, "output", *keys)
    crossed = o.join(g, keys).where("b2 < e and e2 > b")
    return crossed.groupBy(*keys, "b", "e", "w").agg(F.count(F.lit(1)).alias("gold_words")).where("gold_words > 1")


def _regions(rows: DataFrame, before: str, after: str, gold: str | None = None) -> DataFrame:
    """keys, region, x, y, gain: minimal stretches between common boundaries, words of both cuts in them, gold words gained.

    A stretch begins where both cuts have a boundary; the last common boundary at or before a word is an
    as-of lookup by a running maximum.
    """
    keys = ["doc_id", "sent_id"]
    a, b = exploded_spans(rows, before, *keys).withColumn("side", F.lit(1)), exploded_spans(rows, after, *keys).withColumn("side", F.lit(2))
    every = a.unionByName(b)
    if gold:
        every = every.join(exploded_spans(rows, gold, *keys).select(*keys, "b", "e", F.lit(1).alias("hit")), [*keys, "b", "e"], "left")
    else:
        every = every.withColumn("hit", F.lit(0))
    common = every.groupBy(*keys, "b").agg(F.count_distinct("side").alias("sides"))
    order = Window.partitionBy(*keys).orderBy("b").rangeBetween(Window.unboundedPreceding, Window.currentRow)
    placed = every.join(common, [*keys, "b"]).withColumn("cut", F.when(F.col("sides") == 2, F.col("b")))
    count = lambda side: F.sum(F.when(F.col("side") == side, 1).otherwise(0))
    gain = F.sum(F.coalesce("hit", F.lit(0)) * F.when(F.col("side") == 2, 1).otherwise(-1))
    return placed.withColumn("region", F.max("cut").over(order)).groupBy(*keys, "region").agg(count(1).alias("x"), count(2).alias("y"), gain.alias("gain"))


def _change() -> Column:
    return F.when((F.col("x") == 1) & (F.col("y") == 1), "same").when(F.col("x") == F.col("y"), "moved").when(F.col("x") < F.col("y"), "subdivided").otherwise("merged")


def classify_changes(rows: DataFrame, before: str, after: str) -> DataFrame:
    """change, n: minimal stretches between common cuts whose words differ (moved, subdivided, merged) or don't (same)."""
    return _regions(rows, before, after).groupBy(_change().alias("change")).agg(F.count(F.lit(1)).alias("n"))


def judge_changes(rows: DataFrame, before: str, after: str, gold: str = "words") -> DataFrame:
    """change, verdict, n of the stretches that differ: good where more of their words are gold words after, bad where fewer."""
    verdict = F.when(F.col("gain") > 0, "good").when(F.col("gain") < 0, "bad").otherwise("neutral")
    changed = _regions(rows, before, after, gold).withColumn("change", _change()).where("change <> 'same'")
    return changed.groupBy("change", verdict.alias("verdict")).agg(F.count(F.lit(1)).alias("n"))


def prefers_split(freq: DataFrame) -> DataFrame:
    """w, a, b, n: listed words whose two listed parts beat them: C(a) C(b) > N C(ab)."""
    total = freq.agg(F.sum("n").alias("total"))
    cut = freq.where(F.length("w") > 1).select("w", "n", F.explode(F.sequence(F.lit(1), F.length("w") - 1)).alias("at"))
    parts = cut.select("w", "n", F.substr("w", F.lit(1), F.col("at")).alias("a"), F.substr("w", F.col("at") + 1, F.length("w")).alias("b"))
    a, b = (freq.select(F.col("w").alias(x), F.col("n").alias(f"n{x}")) for x in "ab")
    rows = parts.join(a, "a").join(b, "b").crossJoin(F.broadcast(total))
    big = lambda c: F.col(c).cast("decimal(19,0)")
    return rows.where(big("na") * big("nb") > big("total") * big("n")).select("w", "a", "b", "n")


def prefers_boundary(freq: DataFrame) -> DataFrame:
    """ab, c, a, bc, first: for ab|c against a|bc with all four listed, whether the first has the larger product of counts."""
    halves = freq.where(F.length("w") > 1).select("w", "n", F.explode(F.sequence(F.lit(1), F.length("w") - 1)).alias("at"))
    halves = halves.select("w", "n", F.substr("w", F.lit(1), F.col("at")).alias("left"), F.substr("w", F.col("at") + 1, F.length("w")).alias("right"))
    one = halves.select(F.col("w").alias("ab"), F.col("n").alias("n_ab"), F.col("left").alias("a"), F.col("right").alias("mid"))
    two = halves.select(F.col("w").alias("bc"), F.col("n").alias("n_bc"), F.col("left").alias("mid"), F.col("right").alias("c"))
    single = lambda x: freq.select(F.col("w").alias(x), F.col("n").alias(f"n_{x}"))
    rows = one.join(single("a"), "a").join(two.join(single("c"), "c"), "mid")
    big = lambda c: F.col(c).cast("decimal(19,0)")
    return rows.select("ab", "c", "a", "bc", (big("n_ab") * big("n_c") > big("n_a") * big("n_bc")).alias("first"))
