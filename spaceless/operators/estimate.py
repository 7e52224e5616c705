"""Initial word frequencies from raw text: greedy longest match, string frequency, maximal match; word harvest."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from spaceless.functions import scripts
from spaceless.operators import matcher
from spaceless.operators.corpus import collapse, word_counts
from spaceless.session import spread, written


#: Letters that are looked up first: where no longer word begins with them, none is probed.
HEAD = 5


def dictionary_matches(texts: DataFrame, lexicon: DataFrame, keep: tuple[str, ...] = (), head: int = HEAD) -> DataFrame:
    """text, mult, b, e, w and ``keep`` of the lexicon: every place where a listed word stands.

    At each place only lengths are probed that the list has: all up to ``head`` letters, and of the longer
    ones those of words that begin with the ``head`` letters that stand there. The short lengths are one
    joined row; heads and list are joined as Spark chooses by their sizes, in one pipeline.
    """
    sized = lexicon.select("w", F.length("w").alias("k"))
    short = sized.where(F.col("k") <= head).agg(F.sort_array(F.collect_set("k")).alias("short"))
    heads = sized.where(F.col("k") > head).groupBy(F.substring("w", 1, head).alias("head")).agg(F.sort_array(F.collect_set("k")).alias("more"))
    starts = texts.withColumn("size", F.length("text")).crossJoin(F.broadcast(short)).select("text", "mult", "size", "short", F.explode(F.sequence(F.lit(0), F.greatest(F.col("size") - 1, F.lit(0)))).alias("b"))
    starts = starts.withColumn("head", F.substr("text", F.col("b") + 1, F.lit(head))).join(heads, "head", "left")
    lengths = F.when(F.col("more").isNull(), F.col("short")).otherwise(F.concat("short", "more"))
    probes = starts.select("text", "mult", "size", "b", F.explode(lengths).alias("k")).where("b + k <= size")
    probes = probes.select("text", "mult", "b", (F.col("b") + F.col("k")).alias("e"), F.substr("text", F.col("b") + 1, F.col("k")).alias("w"))
    return probes.join(lexicon.select("w", *keep), "w").select("text", "mult", "b", "e", "w", *keep)


def _counted(rows: DataFrame, lexicon: DataFrame, by: tuple[str, ...] = ()) -> DataFrame:
    """Summed multiplicities, with 0 for listed words that don't occur."""
    counts = rows.groupBy(*by, "w").agg(F.sum("mult").alias("n"))
    return lexicon.select(*by, "w").join(counts, [*by, "w"], "left").select(*by, "w", F.coalesce("n", F.lit(0)).cast("long").alias("n"))


def _by_blocks(texts: DataFrame, lexicon: DataFrame, rule: str) -> DataFrame | None:
    """w, n by one rule of :func:`matcher.word_totals`, with 0 for listed words that don't occur; None beyond its bound."""
    counts = matcher.word_totals(texts, lexicon, (rule,))
    return None if counts is None else lexicon.select("w").join(counts, "w", "left").select("w", F.coalesce("n", F.lit(0)).cast("long").alias("n"))


def match_totals(texts: DataFrame, lexicon: DataFrame) -> DataFrame:
    """w, places, n, sum_b, sum_e of the listed words that occur: their places, as often as the texts occur, and sums of starts and ends."""
    lexicon = written(lexicon, "list")
    counts = matcher.word_totals(texts, lexicon, ("places",))
    if counts is not None:
        return counts.select("w", "places", "n", "sum_b", "sum_e")
    found = dictionary_matches(texts, lexicon)
    return found.groupBy("w").agg(F.count(F.lit(1)).alias("places"), F.sum("mult").alias("n"), F.sum("b").alias("sum_b"), F.sum("e").alias("sum_e"))


def string_frequency(texts: DataFrame, lexicon: DataFrame) -> DataFrame:
    """w, n: occurrences of each listed string, words or not."""
    lexicon = written(lexicon, "list")
    counts = _by_blocks(texts, lexicon, "sf")
    return counts if counts is not None else _counted(dictionary_matches(texts, lexicon), lexicon)


def maximal(matches: DataFrame, by: tuple[str, ...] = ()) -> DataFrame:
    """Matches that lie inside no longer match: the longest at its start that ends beyond all earlier ones."""
    at = Window.partitionBy(*by, "text", "b")
    earlier = Window.partitionBy(*by, "text").orderBy("b").rangeBetween(Window.unboundedPreceding, -1)
    longest = matches.withColumn("far", F.max("e").over(at)).where("e = far").drop("far")
    return longest.withColumn("before", F.max("e").over(earlier)).where("before is null or e > before").drop("before")


def maximal_antijoin(matches: DataFrame) -> DataFrame:
    """The same by set difference: matches minus those within a longer one (the reference form)."""
    other = matches.select("text", F.col("b").alias("b2"), F.col("e").alias("e2")).distinct()
    inside = (F.col("b2") <= F.col("b")) & (F.col("e") <= F.col("e2")) & (F.col("e2") - F.col("b2") > F.col("e") - F.col("b"))
    return matches.join(other.withColumnRenamed("text", "t2"), (F.col("text") == F.col("t2")) & inside, "left_anti")


def maximal_match_frequency(texts: DataFrame, lexicon: DataFrame, method: str = "running") -> DataFrame:
    """w, n: occurrences of listed words outside occurrences of longer listed words."""
    lexicon = written(lexicon, "list")
    counts = _by_blocks(texts, lexicon, "lsf") if method == "running" else None
    if counts is not None:
        return counts
    matches = dictionary_matches(texts, lexicon)
    return _counted(maximal(matches) if method == "running" else maximal_antijoin(matches), lexicon)


def greedy(matches: DataFrame, by: tuple[str, ...] = (), direction: str = "ltr") -> DataFrame:
    """text, mult, w: the words of the greedy cut; a letter where no word starts is skipped, uncounted.

    From the left the longest word at the point is taken and the cut goes on after it; from the right
    likewise with ends and starts exchanged.
    """
    if direction == "ltr":
        item, last = F.struct(F.col("b").alias("at"), F.col("e").alias("to"), "w"), F.max_by("x", "e")
    else:
        item, last = F.struct((-F.col("e")).alias("at"), (-F.col("b")).alias("to"), "w"), F.max_by("x", -F.col("b"))
    point = "b" if direction == "ltr" else "e"
    longest = matches.withColumn("x", item).groupBy(*by, "text", "mult", point).agg(last.alias("x"))
    rows = longest.groupBy(*by, "text", "mult").agg(F.sort_array(F.collect_list("x")).alias("xs"))
    start = F.struct(F.lit(-(2**30)).alias("next"), F.array().cast("array<string>").alias("ws"))
    step = lambda acc, x: F.when(x["at"] >= acc["next"], F.struct(x["to"].alias("next"), F.array_append(acc["ws"], x["w"]).alias("ws"))).otherwise(acc)
    return rows.select(*by, "text", "mult", F.explode(F.aggregate("xs", start, step, lambda acc: acc["ws"])).alias("w"))


def greedy_longest_match(texts: DataFrame, lexicon: DataFrame, direction: str = "ltr") -> DataFrame:
    """w, n: counts of the words of the greedy cut (``both``: of the direction with fewer words, left on ties)."""
    lexicon = written(lexicon, "list")
    counts = _by_blocks(texts, lexicon, direction)
    if counts is not None:
        return counts
    matches = dictionary_matches(texts, lexicon)
    if direction != "both":
        return _counted(greedy(matches, direction=direction), lexicon)
    cuts = [greedy(matches, direction=d).groupBy("text", "mult").agg(F.collect_list("w").alias("ws")).withColumn("d", F.lit(d)) for d in ("ltr", "rtl")]
    best = cuts[0].unionByName(cuts[1]).groupBy("text", "mult").agg(F.min_by("ws", F.struct(F.size("ws"), "d")).alias("ws"))
    return _counted(best.select("text", "mult", F.explode("ws").alias("w")), lexicon)


def true_frequency(gold: DataFrame, lexicon: DataFrame) -> DataFrame:
    """w, n: gold counts, restricted to the list (the upper reference)."""
    return lexicon.select("w").join(word_counts(gold), "w", "left").select("w", F.coalesce("n", F.lit(0)).alias("n"))


def compare_estimators(texts: DataFrame, lexicon: DataFrame) -> DataFrame:
    """w, lm, sf, lsf for each word, and their totals in the row of w null."""
    lexicon, names = written(lexicon, "list"), {"lm": "ltr", "sf": "sf", "lsf": "lsf"}
    counts = matcher.word_totals(texts, lexicon, tuple(names.values()))
    if counts is not None:  # all three from one pass over the places
        rows = lexicon.select("w").join(counts, "w", "left")
        each = rows.groupBy("w").agg(*[F.sum(F.when(F.col("rule") == rule, F.col("n")).otherwise(0)).alias(name) for name, rule in names.items()])
    else:
        lm, sf, lsf = (f(texts, lexicon).withColumnRenamed("n", name) for f, name in ((greedy_longest_match, "lm"), (string_frequency, "sf"), (maximal_match_frequency, "lsf")))
        each = lm.join(sf, "w").join(lsf, "w")
    return each.rollup("w").agg(F.sum("lm").alias("lm"), F.sum("sf").alias("sf"), F.sum("lsf").alias("lsf"))


def suffix_index(texts: DataFrame, key_length: int) -> DataFrame:
    """key, text, mult, pos: every suffix, cut to ``key_length`` letters."""
    at = texts.where(F.length("text") > 0).select("text", "mult", F.explode(F.sequence(F.lit(0), F.length("text") - 1)).alias("pos"))
    return at.select(F.substr("text", F.col("pos") + 1, F.lit(key_length)).alias("key"), "text", "mult", "pos")


def stored_suffix_index(texts: DataFrame, key_length: int) -> DataFrame:
    """The suffix index in the shared folder, range-partitioned and sorted by key, so that row-group statistics prune lookups."""
    index = suffix_index(texts, key_length)
    parts = int(texts.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    return written(index.repartitionByRange(parts, "key").sortWithinPartitions("key"), "suffixes")


def suffix_range(index: DataFrame, word: str) -> DataFrame:
    """The index's rows whose key begins with one word: a range that is pushed down to the scan."""
    return index.where((F.col("key") >= word) & (F.col("key") < word + "\U0010ffff"))


def suffix_lookup(index: DataFrame, lexicon: DataFrame) -> DataFrame:
    """w, n of many words at once: keys are cut to each length that the list has and joined by equality."""
    words = lexicon.select("w")
    lengths = words.agg(F.sort_array(F.collect_set(F.length("w"))).alias("ks"))
    cut = index.select("mult", "key", F.length("key").alias("size")).crossJoin(F.broadcast(lengths)).select("mult", "key", "size", F.explode("ks").alias("k")).where("k <= size")
    return _counted(cut.select("mult", F.substr("key", F.lit(1), F.col("k")).alias("w")).join(words, "w"), words)


def superstrings(lexicon: DataFrame) -> DataFrame:
    """w, w2: listed words and the longer listed words that hold them."""
    inner = lexicon.select(F.col("w").alias("w2")).where(F.length("w2") > 0).withColumn("b", F.explode(F.sequence(F.lit(1), F.length("w2"))))
    parts = inner.select("w2", F.explode(F.transform(F.sequence(F.lit(1), F.length("w2") - F.col("b") + 1), lambda k: F.substr("w2", F.col("b"), k))).alias("w"))
    return parts.where("w <> w2").distinct().join(lexicon.select("w"), "w").select("w", "w2")


def script_run_segments(sents: DataFrame, profile: str = "japanese") -> DataFrame:
    return sents.withColumn("words", scripts.script_runs(F.col("text"), profile))


def harvest(texts: DataFrame, profile: str = "japanese", drop: tuple[str, ...] = ("hiragana",), least: int = 1) -> DataFrame:
    """w, n: runs of one character type with counts; runs of the dropped types never leave their row."""
    kept = F.filter(scripts.script_runs(F.col("text"), profile), lambda r: ~scripts.char_type(r, profile).isin(*drop))
    runs = texts.select("mult", F.explode(kept).alias("w"))
    return runs.groupBy("w").agg(F.sum("mult").alias("n")).where(F.col("n") >= least)


def augment(base: DataFrame, found: DataFrame, merge: str = "sum") -> DataFrame:
    """w, n, origin: the union of the list and the harvest under one of four rules for words in both.

    ``recount`` gives harvested words no counts of their own: estimate again on the union.
    """
    a, b = base.select("w", F.col("n").alias("nb")), found.select("w", F.col("n").alias("nh"))
    nb, nh = F.coalesce("nb", F.lit(0)), F.coalesce("nh", F.lit(0))
    n = {"sum": nb + nh, "max": F.greatest(nb, nh), "keep_base": F.coalesce("nb", "nh"), "recount": nb}[merge]
    origin = F.when(F.col("nb").isNull(), "ct").when(F.col("nh").isNull(), "list").otherwise("both")
    return a.join(b, "w", "full_outer").select("w", n.cast("long").alias("n"), origin.alias("origin"))


def texts_of(sents: DataFrame, split: str = "train1") -> DataFrame:
    """Distinct texts of a split with multiplicities; written once for each corpus, since probes, harvest, letters and decoders all read them."""
    known = sents.__dict__.setdefault("_spaceless_texts", {})
    if split not in known:
        known[split] = written(collapse(sents.where(F.col("split") == split)), "texts")
    return spread(known[split])
