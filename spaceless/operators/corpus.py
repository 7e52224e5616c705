"""Corpora with gold cuts, experiment splits, word lists, and their statistics."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from spaceless.functions import scripts

TEST_SENTENCES, FUNCTION_WORDS = 100, 30
#: Tokens of a sentence; a longer one is wrapped at token borders into pieces that are sentences of their own.
WRAP = 100
#: Distance between the numbers of a sentence's pieces.
PIECE = 1 << 32
THRESHOLDS = (1, 2, 5, 10, 50, 100, 200)


def split_of(doc_id: Column) -> Column:
    """train0, train1 or the pool that test sentences are drawn from."""
    r = doc_id % 20
    return F.when(r < 9, "train0").when(r < 18, "train1").otherwise("pool")


def token_sentences(docs: DataFrame, lang: str | None = "en") -> DataFrame:
    """doc_id, lang, sent_id, split, raw, tokens of every sentence with a token."""
    rows = docs.where(F.col("text").isNotNull())
    rows = rows.where(F.col("lang") == lang) if lang else rows
    cut = rows.select("doc_id", "lang", F.posexplode(scripts.sentences(F.col("text"))).alias("sent_id", "raw"))
    return cut.withColumn("split", split_of(F.col("doc_id"))).withColumn("tokens", scripts.gold_tokens(F.col("raw"))).where(F.size("tokens") > 0)


def function_words(tokens: DataFrame, count: int = FUNCTION_WORDS) -> DataFrame:
    """One row: the array of the most frequent lower-cased words of train0."""
    words = tokens.where("split = 'train0'").select(F.explode("tokens").alias("w")).where(F.col("w").rlike(r"^\p{L}+$"))
    top = words.groupBy(F.lower("w").alias("w")).count().orderBy(F.desc("count"), "w").limit(count)
    return top.agg(F.collect_list("w").alias("function_words"))


def wrapped(rows: DataFrame, wrap: int | None = WRAP) -> DataFrame:
    """Rows with arrays of at most ``wrap`` tokens: the first piece keeps the sentence's number, the k-th is PIECE * k further on. No token is lost."""
    rows = rows.withColumn("sent_id", F.col("sent_id").cast("long"))
    if not wrap:
        return rows
    pieces = F.transform(F.sequence(F.lit(0), F.floor((F.size("tokens") - 1) / wrap).cast("int")), lambda i: F.slice("tokens", i * wrap + 1, wrap))
    others = [c for c in rows.columns if c not in ("sent_id", "tokens")]
    return rows.select(*others, "sent_id", F.posexplode(pieces).alias("piece", "tokens")).withColumn("sent_id", F.col("sent_id") + F.col("piece") * F.lit(PIECE)).drop("piece")


def corpus(docs: DataFrame, lang: str = "en", projected: bool = True, wrap: int | None = WRAP) -> DataFrame:
    """doc_id, sent_id, split, words (gold), text (no spaces) of all sentences; long ones are :func:`wrapped`."""
    rows = token_sentences(docs, lang)
    functions = function_words(rows) if projected else None
    rows = wrapped(rows.drop("raw", "lang"), wrap)
    words = F.col("tokens")
    if projected:
        rows = rows.crossJoin(F.broadcast(functions))
        words = F.transform("tokens", lambda w: scripts.project(w, F.col("function_words")))
    return rows.select("doc_id", "sent_id", "split", words.alias("words")).withColumn("text", F.concat_ws("", "words"))


def test_sentences(sents: DataFrame, count: int = TEST_SENTENCES) -> DataFrame:
    """The pool's sentences of least md5, and no order among them is kept."""
    return sents.where("split = 'pool'").orderBy(F.md5(F.concat_ws("-", "doc_id", "sent_id").cast("binary")), "doc_id", "sent_id").limit(count)


def collapse(sents: DataFrame) -> DataFrame:
    """text, mult: equal sentences once. Exact for every count that is a sum over sentences."""
    return sents.groupBy("text").agg(F.count(F.lit(1)).alias("mult"))


def word_counts(sents: DataFrame, words: str = "words") -> DataFrame:
    return sents.select(F.explode(words).alias("w")).groupBy("w").agg(F.count(F.lit(1)).alias("n"))


def base_list(sents: DataFrame, least: int = 1) -> DataFrame:
    """w, n0 of the gold words of train0 seen at least ``least`` times."""
    return word_counts(sents.where("split = 'train0'")).where(F.col("n") >= least).select("w", F.col("n").alias("n0"))


def threshold_lists(sents: DataFrame, thresholds: tuple[int, ...] = THRESHOLDS) -> DataFrame:
    """k, w, n0: a row for each list that holds the word (a range join with a literal of the thresholds)."""
    ks = sents.sparkSession.createDataFrame([(k,) for k in thresholds], "k int")
    base = base_list(sents)
    return base.join(F.broadcast(ks), F.col("n0") >= F.col("k")).select("k", "w", "n0")


def oov_rate(test: DataFrame, lists: DataFrame) -> DataFrame:
    """k, words, tokens, unlisted, oov: the share of test tokens that a list lacks."""
    tokens = test.select(F.explode("words").alias("w")).groupBy("w").agg(F.count(F.lit(1)).alias("c"))
    sizes = lists.groupBy("k").agg(F.count(F.lit(1)).alias("words"))
    listed = lists.join(tokens, "w").groupBy("k").agg(F.sum("c").alias("listed"))
    total = tokens.agg(F.sum("c").alias("tokens"))
    out = sizes.join(listed, "k", "left").crossJoin(F.broadcast(total)).withColumn("unlisted", F.col("tokens") - F.coalesce("listed", F.lit(0)))
    return out.select("k", "words", "tokens", "unlisted", F.round(F.col("unlisted") / F.col("tokens"), 6).alias("oov"))


def corpus_statistics(sents: DataFrame) -> DataFrame:
    """Sentences, word tokens, word types and letters of each split."""
    tokens = sents.select("split", F.explode("words").alias("w")).groupBy("split").agg(F.count(F.lit(1)).alias("tokens"), F.count_distinct("w").alias("types"))
    lines = sents.groupBy("split").agg(F.count(F.lit(1)).alias("sentences"), F.sum(F.length("text").cast("long")).alias("letters"))
    return lines.join(tokens, "split").select("split", "sentences", "tokens", "types", "letters")


def coverage_curve(freq: DataFrame, top: int = 200) -> DataFrame:
    """rank, w, n, covered: share of all tokens in the ``top`` most frequent words up to each rank."""
    head = freq.orderBy(F.desc("n"), "w").limit(top)
    order = Window.orderBy(F.desc("n"), "w")
    total = freq.agg(F.sum("n").alias("total"))
    ranked = head.withColumn("rank", F.row_number().over(order)).withColumn("upto", F.sum("n").over(order))
    return ranked.crossJoin(F.broadcast(total)).select("rank", "w", "n", F.round(F.col("upto") / F.col("total"), 6).alias("covered"))


def length_distribution(sents: DataFrame, hapax: bool = False, longest: int = 15) -> DataFrame:
    """k, n, actual, model: share of word lengths and the shifted Poisson share for the mean length."""
    counts = word_counts(sents)
    counts = counts.where("n = 1") if hapax else counts
    lengths = counts.groupBy(F.length("w").alias("k")).agg(F.sum("n").alias("n"))
    facts = lengths.agg(F.sum("n").alias("total"), (F.sum(F.col("n") * F.col("k")) / F.sum("n")).alias("lam"))
    m = F.col("lam") - 1
    model = F.exp(-m) * F.pow(m, F.col("k") - 1) / F.factorial(F.col("k") - 1)
    return lengths.where(F.col("k") <= longest).crossJoin(F.broadcast(facts)).select("k", "n", F.round(F.col("n") / F.col("total"), 6).alias("actual"), F.round(model, 6).alias("model"))


def length_distances(tokens: DataFrame, longest: int = 15) -> DataFrame:
    """lang, kind (all, hapax), mean, distance: total variation between word lengths and the shifted Poisson of their mean."""
    counts = tokens.select("lang", F.explode("tokens").alias("w")).groupBy("lang", "w").agg(F.count(F.lit(1)).alias("n"))
    of = lambda rows, kind: rows.groupBy("lang", F.lit(kind).alias("kind"), F.length("w").alias("k")).agg(F.sum("n").cast("double").alias("n"))
    lengths = of(counts, "all").unionByName(of(counts.where("n = 1"), "hapax"))
    facts = lengths.groupBy("lang", "kind").agg(F.sum("n").alias("total"), (F.sum(F.col("n") * F.col("k")) / F.sum("n")).alias("mean"))
    cells = facts.select("*", F.explode(F.sequence(F.lit(1), F.lit(longest))).alias("k")).join(lengths, ["lang", "kind", "k"], "left")
    m = F.col("mean") - 1
    cells = cells.withColumn("share", F.coalesce("n", F.lit(0.0)) / F.col("total")).withColumn("p", F.exp(-m) * F.pow(m, F.col("k") - 1) / F.factorial(F.col("k") - 1))
    apart = 0.5 * (F.sum(F.abs(F.col("share") - F.col("p"))) + F.abs(F.sum("p") - F.sum("share")))
    return cells.groupBy("lang", "kind", "mean").agg(apart.alias("distance")).select("lang", "kind", F.round("mean", 6).alias("mean"), F.round("distance", 6).alias("distance"))


def split_overlap(sents: DataFrame) -> DataFrame:
    """split_a, split_b, texts: distinct sentences that two splits share."""
    texts = sents.select("split", "text").distinct()
    a, b = texts.select(F.col("split").alias("split_a"), "text"), texts.select(F.col("split").alias("split_b"), "text")
    return a.join(b, "text").where("split_a < split_b").groupBy("split_a", "split_b").agg(F.count(F.lit(1)).alias("texts"))
