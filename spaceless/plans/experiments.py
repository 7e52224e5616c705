"""The experiment grid: word lists x frequency estimators, with and without the harvest, in one job each."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from spaceless.operators import corpus, decode, estimate, evaluate, matcher, model, reestimate
from spaceless.session import written

ESTIMATORS = ("lm", "sf", "lsf")


def list_frequencies(sents: DataFrame, thresholds: tuple[int, ...] = corpus.THRESHOLDS) -> DataFrame:
    """k, est, w, n: true frequencies and the three estimates of every list's words.

    The matches of the longest list are found once; a shorter list takes those of its own words. String
    frequencies are the same numbers in every list.
    """
    texts = estimate.texts_of(sents)
    base = written(corpus.base_list(sents, min(thresholds)), "list")
    gold = corpus.word_counts(sents.where("split = 'train1'")).withColumnRenamed("n", "wf")
    totals = matcher.word_totals(texts, base, ("sf", "ltr", "lsf"), thresholds)
    if totals is None:
        places = written(estimate.dictionary_matches(texts, base, ("n0",)), "matches")
        ks = sents.sparkSession.createDataFrame([(k,) for k in thresholds], "k int")
        by_list = places.join(F.broadcast(ks), F.col("n0") >= F.col("k")).drop("n0")
        found = {"sf": by_list, "ltr": estimate.greedy(by_list, ("k",)), "lsf": estimate.maximal(by_list, ("k",))}
        totals = reduce(DataFrame.unionByName, [rows.groupBy("k", "w").agg(F.sum("mult").alias("n")).select(F.lit(rule).alias("rule"), "k", "w", "n") for rule, rows in found.items()])
    # a row for each word goes through the joins, and is a row for each list and estimator only after them
    per_word = totals.groupBy("w").agg(F.map_from_entries(F.collect_list(F.struct(F.concat_ws("|", "rule", "k"), "n"))).alias("ns"))
    each = base.join(per_word, "w", "left").join(gold, "w", "left")
    each = each.select("w", "wf", "ns", F.explode(F.filter(F.array(*map(F.lit, thresholds)), lambda k: k <= F.col("n0"))).alias("k"))
    ns = {"wf": F.col("wf")} | {est: F.try_element_at("ns", F.concat_ws("|", F.lit(rule), "k")) for est, rule in (("lm", "ltr"), ("sf", "sf"), ("lsf", "lsf"))}
    cells = F.array(*[F.struct(F.lit(est).alias("est"), F.coalesce(n, F.lit(0)).cast("long").alias("n")) for est, n in ns.items()])
    return each.select("k", "w", F.inline(cells)).select("k", "est", "w", "n")


def harvested_facts(freq: DataFrame, found: DataFrame) -> DataFrame:
    """The facts of every (k, est) with the harvest's counts added: those of the harvest, and what each list changes in them.

    The harvest is joined to the lists once and is not repeated for each of them.
    """
    facts = [F.sum(c).cast("long").alias(c) for c in ("n_tokens", "n_words", "rare", "letters")]
    of = lambda rows, n, rare, new: rows.select("*", n.alias("n_tokens"), new.alias("n_words"), rare.alias("rare"), (F.length("w") * n).alias("letters"))
    seldom = lambda n: F.when(n <= 1, 1).otherwise(0)
    whole = of(found, F.col("n"), seldom(F.col("n")), F.lit(1)).agg(*facts)
    h = F.col("h")
    both = freq.join(found.select("w", F.col("n").alias("h")), "w", "left")
    changes = of(both, F.col("n"), seldom(F.col("n") + F.coalesce(h, F.lit(0))) - F.when(h <= 1, 1).otherwise(0), F.when(h.isNull(), 1).otherwise(0)).groupBy("k", "est").agg(*facts)
    total = lambda c: F.coalesce(whole[c], F.lit(0)) + changes[c]
    sums = changes.crossJoin(F.broadcast(whole)).select("k", "est", *[total(c).alias(c) for c in ("n_tokens", "n_words", "rare", "letters")])
    return sums.select("k", "est", *model.facts_from(F.col("n_tokens"), F.col("n_words"), F.col("rare"), F.col("letters")))


def decode_grid(sents: DataFrame, freq: DataFrame, found: DataFrame | None = None) -> DataFrame:
    """config, text, cost, words of the test sentences under the model of every (k, est), with the harvest's counts (``found``) added if it is given."""
    texts = estimate.texts_of(sents)
    letters = written(model.char_counts(texts), "letters")
    totals = letters.agg(F.coalesce(F.sum("n"), F.lit(0)).alias("t"), F.count(F.lit(1)).alias("a")).first()
    shared = model.Model(freq.select("w"), model.char_costs(letters).select("ch", "cost"), [], 0, model.unseen_cost(totals["t"], totals["a"]))
    test = written(corpus.test_sentences(sents).select("text").distinct(), "test")
    by = ("k", "est")
    here = decode.occurring(freq, test)
    if found is None:
        facts = written(model.facts_of(freq, by), "facts")
    else:
        facts = written(harvested_facts(freq, found), "facts")
        more = decode.occurring(found, test).crossJoin(F.broadcast(facts.select(*by))).select(*by, "w", "n")
        here = here.unionByName(more).groupBy(*by, "w").agg(F.sum("n").alias("n"))
    words = written(model.word_costs(here, facts, by), "costs")  # as many as stand in the test sentences: broadcast, since each span carries its text
    m = F.col("lam") - 1
    lengths = F.transform(F.sequence(F.lit(1), F.lit(model.LONGEST_UNLISTED)), lambda k: F.round((m - (k - 1) * F.log(m) + F.log(F.factorial(k - 1).cast("double"))) * model.MICRO).cast("long"))
    configs = facts.select(*by, lengths.alias("lengths"), model.micro(F.col("unk")).alias("unlisted"))
    spans = test.select("text", F.explode(F.sequence(F.lit(0), F.length("text") - 1)).alias("b"))
    spans = spans.select("text", "b", F.explode(F.sequence(F.col("b") + 1, F.length("text"))).alias("e")).withColumn("w", F.substr("text", F.col("b") + 1, F.col("e") - F.col("b")))
    edges = spans.join(F.broadcast(words), "w").groupBy(*by, "text").agg(F.collect_list(F.struct("e", "b", F.col("cost").alias("c"))).alias("edges"))
    rows = decode.letter_costs(test, shared).crossJoin(configs).join(edges, [*by, "text"], "left")
    return decode.segment_grid(rows.withColumn("config", F.concat_ws("|", "k", "est")))


def accuracy_grid(sents: DataFrame, augmented: bool = False, thresholds: tuple[int, ...] = corpus.THRESHOLDS) -> DataFrame:
    """list_id, estimator, std, sys, matched, recall, precision, f on the test sentences."""
    freq, found = written(list_frequencies(sents, thresholds), "frequencies"), None
    if augmented:
        freq = freq.where(F.col("est") != "wf")
        found = written(estimate.harvest(estimate.texts_of(sents)), "harvest")
    test = corpus.test_sentences(sents)
    cuts = decode_grid(sents, freq, found).select(F.concat("config", F.lit("+ct" if augmented else "")).alias("config"), "text", F.col("words").alias("output"))
    counts = evaluate.match_counts(test.join(cuts, "text"))
    parts = F.split("config", r"\|")
    return evaluate.accuracy(counts.withColumn("list_id", F.concat(F.lit("D"), parts[0])).withColumn("estimator", parts[1]), ("list_id", "estimator"))


def as_table(grid: DataFrame) -> DataFrame:
    """The grid as printed: a row for each list, a column of F for each estimator."""
    names = ["wf", *ESTIMATORS, *(f"{e}+ct" for e in ESTIMATORS)]
    return grid.groupBy("list_id").pivot("estimator", names).agg(F.first("f"))


def initial_model(sents: DataFrame, least: int, estimator: str = "lsf", augmented: bool = True, merge: str = "sum") -> DataFrame:
    """w, n: an estimator's frequencies of the list of threshold ``least``, with the harvest or without."""
    texts, words = estimate.texts_of(sents), corpus.base_list(sents, least)
    rule = {"lm": estimate.greedy_longest_match, "sf": estimate.string_frequency, "lsf": estimate.maximal_match_frequency}[estimator]
    freq = rule(texts, words)
    freq = estimate.augment(freq, estimate.harvest(texts), merge).select("w", "n") if augmented else freq
    return written(freq, "initial")  # totals, costs and recounts read it again


def decoded_test(sents: DataFrame, freq: DataFrame, engine: str = "arrow", **options) -> DataFrame:
    """doc_id, sent_id, text, words (gold), output, cost of the test sentences."""
    test = corpus.test_sentences(sents)
    fitted = model.build(freq, written(model.char_counts(estimate.texts_of(sents)), "letters"), **options)
    cuts = decode.segment(test, fitted, engine, few=True).select("text", F.col("words").alias("output"), "cost")
    return test.join(cuts, "text").select("doc_id", "sent_id", "text", "words", "output", "cost")


def stage_report(sents: DataFrame, stages: list[reestimate.Stage]) -> DataFrame:
    """stage, tokens, types, std, sys, matched, f of each re-estimation stage on the test sentences."""
    rows = []
    for s in stages:
        both = evaluate.accuracy(evaluate.match_counts(decoded_test(sents, s.freq)))
        rows.append(both.select(F.lit(s.number).cast("long").alias("stage"), F.lit(s.tokens).cast("long").alias("tokens"), F.lit(s.types).cast("long").alias("types"), "std", "sys", "matched", "f"))
    return reduce(DataFrame.unionByName, rows)


def stage_changes(sents: DataFrame, stages: list[reestimate.Stage]) -> DataFrame:
    """stage, change, verdict, n: what a pass changed in the cuts of the test sentences, judged by the gold cut."""
    cuts = [decoded_test(sents, s.freq) for s in stages]
    out = []
    for s, a, b in zip(stages[1:], cuts, cuts[1:], strict=False):
        both = a.withColumnRenamed("output", "before").join(b.select("doc_id", "sent_id", F.col("output").alias("after")), ["doc_id", "sent_id"])
        out.append(evaluate.judge_changes(both, "before", "after").select(F.lit(s.number).cast("long").alias("stage"), "change", "verdict", "n"))
    return reduce(DataFrame.unionByName, out)
