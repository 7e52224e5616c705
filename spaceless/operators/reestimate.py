"""Re-estimation: decode the raw text, count the words of the best cuts, repeat."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from spaceless.operators import decode, model
from spaceless.operators.estimate import maximal_match_frequency
from spaceless.session import written


@dataclass
class Stage:
    number: int
    freq: DataFrame
    tokens: int
    types: int


def recount(cuts: DataFrame, texts: DataFrame) -> DataFrame:
    """w, n of the words of the cuts, each as often as its text occurs (which the cuts may carry along)."""
    rows = cuts if "mult" in cuts.columns else cuts.join(texts, "text")
    return rows.select("mult", F.explode("words").alias("w")).groupBy("w").agg(F.sum("mult").alias("n"))


def reestimate_once(texts: DataFrame, freq: DataFrame, letters: DataFrame, engine: str = "arrow", **options) -> DataFrame:
    """Words without a count leave the list, unlisted words of best cuts enter it; mean length and unlisted mass follow."""
    return recount(decode.segment(texts, model.build(freq, letters, **options), engine, keep=("mult",)), texts)


def reestimate(texts: DataFrame, freq: DataFrame, letters: DataFrame | None = None, passes: int = 3, tolerance: float = 1e-3, **options) -> list[Stage]:
    """Stages 0 … of at most ``passes`` passes; ends when tokens and types change by ``tolerance`` at most (below 0: never earlier).

    Each stage is a written table, so lineage does not grow and an interrupted run can go on.
    """
    letters = letters if letters is not None else model.char_counts(texts)
    letters = written(letters, "letters")

    def stage(number: int, df: DataFrame) -> Stage:
        table = written(df.select("w", F.col("n").cast("long").alias("n")), f"freq{number}")
        row = table.agg(F.coalesce(F.sum("n"), F.lit(0)), F.count(F.lit(1))).first()
        return Stage(number, table, row[0], row[1])

    out = [stage(0, freq)]
    for i in range(1, passes + 1):
        out.append(stage(i, reestimate_once(texts, out[-1].freq, letters, **options)))
        a, b = out[-2:]
        if abs(a.tokens - b.tokens) <= tolerance * max(1, a.tokens) and abs(a.types - b.types) <= tolerance * max(1, a.types):
            break
    return out


def turnover(before: DataFrame, after: DataFrame) -> DataFrame:
    """change, words: words that entered, left or stayed between two stages."""
    a, b = before.where("n > 0").select("w", F.lit(1).alias("x")), after.where("n > 0").select("w", F.lit(1).alias("y"))
    kind = F.when(F.col("x").isNull(), "entered").when(F.col("y").isNull(), "left").otherwise("stayed")
    return a.join(b, "w", "full_outer").groupBy(kind.alias("change")).agg(F.count(F.lit(1)).alias("words"))


def reestimate_halves(texts: DataFrame, freq: DataFrame, letters: DataFrame, rounds: int = 2) -> DataFrame:
    """Alternate: decode each half of the text with the counts of the other; the halves' counts are added."""
    first = F.md5(F.col("text").cast("binary")) < "8"
    parts = [texts.where(first), texts.where(~first)]
    counts = [freq, freq]
    for _ in range(rounds):
        counts = [written(reestimate_once(parts[i], counts[1 - i], letters), f"half{i}") for i in (0, 1)]
    return counts[0].unionByName(counts[1]).groupBy("w").agg(F.sum("n").alias("n"))


def seeded_frequency(seed: DataFrame, texts: DataFrame, lexicon: DataFrame) -> DataFrame:
    """w, n: gold counts of a small seed where it has the word, else maximal matches in raw text."""
    gold = seed.select(F.explode("words").alias("w")).groupBy("w").agg(F.count(F.lit(1)).alias("seeded"))
    return maximal_match_frequency(texts, lexicon).join(gold, "w", "left").select("w", F.coalesce("seeded", "n").alias("n"))


def frequency_from_segments(cuts: DataFrame) -> DataFrame:
    """w, n of any segmenter's output (rows with ``words``)."""
    return cuts.select(F.explode("words").alias("w")).groupBy("w").agg(F.count(F.lit(1)).alias("n"))


def bigram_counts(cuts: DataFrame) -> DataFrame:
    """w, following, n of neighbouring words, with null at both ends of a sentence."""
    pairs = F.expr("transform(sequence(0, size(words)), i -> struct(if(i = 0, cast(null as string), words[i - 1]) as w, if(i = size(words), cast(null as string), words[i]) as following))")
    return cuts.select(F.inline(pairs)).groupBy("w", "following").agg(F.count(F.lit(1)).alias("n"))


def audit_hypotheses(found: DataFrame, gold: DataFrame, after: DataFrame) -> DataFrame:
    """is_word, kept, hypotheses: harvested strings that are gold words or not, in the later list or not."""
    words = gold.select(F.explode("words").alias("w")).distinct().withColumn("is_word", F.lit(True))
    later = after.where("n > 0").select("w", F.lit(True).alias("kept"))
    rows = found.select("w").join(words, "w", "left").join(later, "w", "left")
    return rows.groupBy(F.coalesce("is_word", F.lit(False)).alias("is_word"), F.coalesce("kept", F.lit(False)).alias("kept")).agg(F.count(F.lit(1)).alias("hypotheses"))
