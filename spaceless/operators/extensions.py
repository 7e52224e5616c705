"""Cited alternatives and the next step: affix rules, a word classifier, and decoding with word bigrams."""

from __future__ import annotations

import math
import uuid
from collections.abc import Iterator

import pyarrow as pa
from pyspark.ml import Pipeline, PipelineModel
from pyspark.ml.classification import LogisticRegression
from pyspark.ml.feature import HashingTF
from pyspark.sql import DataFrame, Observation
from pyspark.sql import functions as F

from spaceless.operators import decode
from spaceless.operators.model import MICRO, Model


def affix_rules(lexicon: DataFrame, rules: DataFrame) -> DataFrame:
    """w, base, suffix, replacement: words that productive rules (suffix, replacement) make of listed ones and that aren't listed.

    The rules are a small table by nature; Spark broadcasts them if they are.
    """
    made = lexicon.select(F.col("w").alias("base")).crossJoin(rules).where(F.endswith("base", "suffix") & (F.length("base") > F.length("suffix")))
    made = made.withColumn("w", F.concat(F.substr("base", F.lit(1), F.length("base") - F.length("suffix")), "replacement"))
    return made.where("w <> base and w <> ''").select("w", "base", "suffix", "replacement").distinct().join(lexicon.select("w"), "w", "left_anti")


def _with_grams(rows: DataFrame) -> DataFrame:
    """Character n-grams of one to three letters of the word between marks."""
    parts = [F.expr(f"transform(sequence(1, greatest(length(w) + 3 - {k}, 1)), i -> substr(concat('^', w, '$'), i, {k}))") for k in (1, 2, 3)]
    return rows.withColumn("grams", F.concat(*parts))


def word_classifier(labelled: DataFrame, features: int = 1 << 14) -> PipelineModel:
    """A logistic model of (w, label): word or not, from hashed character n-grams."""
    stages = [HashingTF(inputCol="grams", outputCol="features", numFeatures=features), LogisticRegression(maxIter=20, regParam=0.01)]
    return Pipeline(stages=stages).fit(_with_grams(labelled).select("grams", F.col("label").cast("double").alias("label")))


def classify(fitted: PipelineModel, candidates: DataFrame) -> DataFrame:
    """The candidates with ``is_word``."""
    return fitted.transform(_with_grams(candidates)).withColumn("is_word", F.col("prediction") == 1.0).drop("grams", "features", "rawPrediction", "probability", "prediction")


def best_bigram_cut(text: str, edges: list[list[tuple[int, int]]], pairs: dict[tuple[str, str], int], singles: dict[str, int], weight: float) -> tuple[int, list[int]]:
    """Cheapest cut where a word's probability mixes its unigram and its share after the word before; ties as elsewhere."""
    m = len(text)
    best: list[dict[int, tuple[int, int]]] = [{} for _ in range(m + 1)]
    best[0] = {-1: (0, -2)}
    for e in range(1, m + 1):
        for c, b in edges[e]:
            w, alone = text[b:e], math.exp(-c / MICRO)
            found = None
            for b0, (cost, _) in best[b].items():
                before = text[b0:b] if b0 >= 0 else ""
                share = pairs.get((before, w), 0) / singles[before] if before in singles else 0.0
                total = cost + math.floor(-math.log((1 - weight) * alone + weight * share) * MICRO + 0.5)
                found = min(found, (total, b0)) if found else (total, b0)
            if found:
                best[e][b] = found
    cost, b = min((c, b) for b, (c, _) in best[m].items())
    out, e = [b], m
    while b > 0:
        b, e = best[e][b][1], b
        out.append(b)
    return cost, out[::-1]


def nearby_bigrams(cuts: DataFrame, texts: DataFrame) -> DataFrame:
    """w, following, n of neighbouring words of ``cuts`` (w null at the start), as far as :func:`segment_bigram` asks for them in a few texts.

    Pairs that don't stand in the texts are one row for each first word, with nothing following, so that its total stays
    whole; first words that don't stand there are left out. What is counted is shuffled, not every pair.
    """
    pairs = F.expr("transform(sequence(1, size(words)), i -> struct(if(i = 1, cast(null as string), words[i - 2]) as w, words[i - 1] as following))")
    rows = cuts.where(F.size("words") > 0).select(F.inline(pairs))
    some = [r["text"] for r in texts.select("text").where("text <> ''").distinct().collect()]
    first = decode.FIRST_LETTERS
    held = cuts.sparkSession.sparkContext.broadcast((some, {t[i : i + k] for t in some for k in range(first + 1) for i in range(len(t) - k + 1)}))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known: dict[str, bool] = {}
        some, heads = held.value

        def here(w: str) -> bool:
            if w[:first] not in heads:  # most pairs; the texts themselves are searched for the others only
                return False
            found = known.get(w)
            if found is None:
                if len(known) > 1_000_000:
                    known.clear()
                found = known[w] = any(w in t for t in some)
            return found

        for batch in batches:
            kept = [(w, f if here((w or "") + f) else "") for w, f in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True) if here(w or "")]
            yield pa.RecordBatch.from_arrays([pa.array([x[i] for x in kept], pa.string()) for i in range(2)], names=["w", "following"])

    return rows.mapInArrow(run, "w string, following string").groupBy("w", "following").agg(F.count(F.lit(1)).alias("n"))


def segment_bigram(texts: DataFrame, model: Model, bigrams: DataFrame, weight: float = 0.5) -> DataFrame:
    """text, cost, words under a bigram model seeded from earlier cuts (``bigrams``: w, following, n; null at the start).

    The texts are few, as the test sentences are: what doesn't stand in them is not frozen. Both tables stay within
    the decoder's checked bound.
    """
    ice = decode.frozen(model, texts)
    rows = bigrams.where("following is not null").select(F.coalesce("w", F.lit("")).alias("before"), "following", "n")
    totals = rows.groupBy("before").agg(F.sum("n").alias("total"))
    here = decode.occurring(rows.withColumn("w", F.concat("before", "following")), texts).drop("w").join(totals, "before").limit(decode.FROZEN_WORDS + 1).collect()
    if ice is None or len(here) > decode.FROZEN_WORDS:
        raise ValueError(f"more than {decode.FROZEN_WORDS} words or pairs; prune them by count first")
    pairs = {(r["before"], r["following"]): r["n"] for r in here}
    singles = {r["before"]: r["total"] for r in here}
    held = texts.sparkSession.sparkContext.broadcast((ice, pairs, singles))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ice, pairs, singles = held.value
            out = []
            for t in batch.column(0).to_pylist():
                cost, starts = best_bigram_cut(t, ice.edges(t), pairs, singles, weight)
                out.append((t, cost, [t[a:b] for a, b in zip(starts, [*starts[1:], len(t)], strict=True)]))
            yield pa.RecordBatch.from_arrays([pa.array([x[0] for x in out], pa.string()), pa.array([x[1] for x in out], pa.int64()), pa.array([x[2] for x in out], pa.list_(pa.string()))], names=["text", "cost", "words"])

    return texts.select("text").where("text <> ''").distinct().mapInArrow(run, "text string, cost long, words array<string>")


def observed(cuts: DataFrame, what: str = "decoded") -> tuple[DataFrame, Observation]:
    """``cuts`` (text, words), and what an action on them counts on its way: texts, letters, words (``DataFrame.observe``)."""
    seen = Observation(f"{what}-{uuid.uuid4().hex}")
    return cuts.observe(seen, F.count(F.lit(1)).alias("texts"), F.sum(F.length("text")).alias("letters"), F.sum(F.size("words")).alias("words")), seen
