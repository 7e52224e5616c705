"""Word unigram model with a length-and-spelling model for unlisted words; all costs in integer micro-nats."""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

MICRO, DELTA, LONGEST_UNLISTED, LEAST_MEAN = 1_000_000, 0.5, 8, 1.01


def micro(p: Column) -> Column:
    """-ln p in micro-nats."""
    return F.round(-F.log(p) * MICRO).cast("long")


def char_counts(texts: DataFrame) -> DataFrame:
    """ch, n of raw text; a text counts as often as it occurs."""
    letters = texts.select("mult", F.explode(F.split("text", "")).alias("ch")).where("ch <> ''")
    return letters.groupBy("ch").agg(F.sum("mult").alias("n"))


def char_costs(counts: DataFrame) -> DataFrame:
    """ch, n, cost with one added to every letter and one place for unseen letters."""
    facts = counts.agg(F.sum("n").alias("t"), F.count(F.lit(1)).alias("a"))
    return counts.crossJoin(F.broadcast(facts)).select("ch", "n", micro((F.col("n") + 1) / (F.col("t") + F.col("a") + 1)).alias("cost"))


def mean_word_length(freq: DataFrame, only: str | None = None) -> DataFrame:
    """One row: lam, the token-weighted mean length (``hapax``: of words seen once)."""
    rows = freq.where("n = 1") if only == "hapax" else freq
    return rows.agg((F.sum(F.length("w") * F.col("n")) / F.sum("n")).alias("lam"))


def length_probability(lam: Column, k: Column) -> Column:
    """Shifted Poisson share of length k; a mean of 1 leaves single letters only. k at most 21."""
    m = F.greatest(lam, F.lit(LEAST_MEAN)) - 1
    return F.exp(-m + (k - 1) * F.log(m) - F.log(F.factorial(k - 1).cast("double")))


def facts_of(freq: DataFrame, by: tuple[str, ...] = (), delta: float = DELTA, unk: float | None = None) -> DataFrame:
    """n_tokens, n_words, unk (mass of unlisted words), lam for each group of ``by``.

    The mass is that of the listed words seen at most once, at least one and at most half of all, or ``unk``.
    """
    rare, letters = F.sum(F.when(F.col("n") <= 1, 1).otherwise(0)), F.sum(F.length("w") * F.col("n"))
    return freq.groupBy(*by).agg(*facts_from(F.sum("n"), F.count(F.lit(1)), rare, letters, unk))


def facts_from(n: Column, words: Column, rare: Column, letters: Column, unk: float | None = None) -> list[Column]:
    """The facts from sums: of tokens, of words, of words seen at most once, of letters of all tokens."""
    rare = F.greatest(rare, F.lit(1))
    mass = F.lit(float(unk)) if unk is not None else F.least(F.lit(0.5), rare / (n + rare))
    lam = F.greatest(F.coalesce(F.try_divide(letters, n), F.lit(LEAST_MEAN)), F.lit(LEAST_MEAN))
    return [n.alias("n_tokens"), words.alias("n_words"), mass.alias("unk"), lam.alias("lam")]


def word_costs(freq: DataFrame, facts: DataFrame, by: tuple[str, ...] = (), delta: float = DELTA) -> DataFrame:
    """``by``, w, n, cost: additive smoothing within the mass that unlisted words leave."""
    rows = freq.join(facts, list(by)) if by else freq.crossJoin(F.broadcast(facts))
    p = (1 - F.col("unk")) * (F.col("n") + delta) / (F.col("n_tokens") + delta * F.col("n_words"))
    return rows.select(*by, "w", "n", micro(p).alias("cost"))


def heldout_mass(lexicon: DataFrame, held: DataFrame) -> DataFrame:
    """One row: mass, the share of the held-out tokens (``words``) that the list lacks."""
    tokens = held.select(F.explode("words").alias("w")).groupBy("w").agg(F.count(F.lit(1)).alias("c"))
    marked = tokens.join(lexicon.select("w", F.lit(1).alias("known")), "w", "left")
    return marked.agg((F.sum(F.when(F.col("known").isNull(), F.col("c")).otherwise(0)) / F.sum("c")).alias("mass"))


def unseen_cost(letters: int, alphabet: int) -> int:
    """Cost of a letter that raw text of so many letters over such an alphabet did not show."""
    return math.floor(math.log(letters + alphabet + 1) * MICRO + 0.5)


@dataclass
class Model:
    """Costs of a decoder. ``words``: w, cost; ``letters``: ch, cost; ``lengths[k-1]``: of an unlisted word of k letters."""

    words: DataFrame
    letters: DataFrame
    lengths: list[int]
    unlisted: int
    unseen: int

    def span(self, k: int) -> int:
        return self.unlisted + self.lengths[k - 1]


def length_costs(lam: float, longest: int = LONGEST_UNLISTED) -> list[int]:
    m = max(lam, LEAST_MEAN) - 1
    return [math.floor((m - (k - 1) * math.log(m) + math.lgamma(k)) * MICRO + 0.5) for k in range(1, longest + 1)]


def build(freq: DataFrame, counts: DataFrame, delta: float = DELTA, unk: float | None = None, lam: float | None = None, longest: int = LONGEST_UNLISTED) -> Model:
    """The model of a frequency table and letter counts; two rows of totals reach the driver."""
    facts = facts_of(freq, delta=delta, unk=unk)
    f = facts.first()
    t = counts.agg(F.coalesce(F.sum("n"), F.lit(0)).alias("t"), F.count(F.lit(1)).alias("a")).first()
    mass = f["unk"] if f["unk"] is not None else 0.5
    cost = lambda p: math.floor(-math.log(p) * MICRO + 0.5)
    return Model(word_costs(freq, facts, delta=delta).select("w", "cost"), char_costs(counts).select("ch", "cost"), length_costs(lam or f["lam"] or LEAST_MEAN, longest), cost(mass), unseen_cost(t["t"], t["a"]))
