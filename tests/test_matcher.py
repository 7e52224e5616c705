import random

import pytest
from pyspark.sql import functions as F

from spaceless.operators import decode, estimate, extensions, matcher, model, reestimate
from spaceless.plans import experiments


def tables(spark, seed=5):
    rng = random.Random(seed)
    ws = {"".join(rng.choices("ab", k=rng.randint(1, 5))) for _ in range(8)} | {"ab" * 9, "ab" * 9 + "b", "ab" * 20, "𠮷a"}
    rows = {"".join(rng.choices("ab", k=rng.randint(0, 14))) for _ in range(60)} | {"ab" * 31 + "bab", "x", "b𠮷ab", "ab" * 10}
    return spark.createDataFrame([(r, 1 + i % 3) for i, r in enumerate(sorted(rows))], "text string, mult long"), spark.createDataFrame([(w, i) for i, w in enumerate(sorted(ws))], "w string, n0 long")


def joined(t, d):
    """The joined forms, which the estimators take for lists beyond the bound."""
    found = estimate.dictionary_matches(t, d)
    both = [estimate.greedy(found, direction=x).groupBy("text", "mult").agg(F.collect_list("w").alias("ws"), F.lit(x).alias("d")) for x in ("ltr", "rtl")]
    best = both[0].unionByName(both[1]).groupBy("text", "mult").agg(F.min_by("ws", F.struct(F.size("ws"), "d")).alias("ws")).select("mult", F.explode("ws").alias("w"))
    rows = {"sf": found, "lsf": estimate.maximal(found), "ltr": estimate.greedy(found), "rtl": estimate.greedy(found, direction="rtl"), "both": best}
    return {(rule, x["w"]): x["n"] for rule, df in rows.items() for x in df.groupBy("w").agg(F.sum("mult").alias("n")).collect()}


def test_blocks_count_what_joins_count(spark, monkeypatch):
    t, d = tables(spark)
    expected = joined(t, d)
    got = lambda: {(r["rule"], r["w"]): r["n"] for r in matcher.word_totals(t, d, ("sf", "lsf", "ltr", "rtl", "both")).collect()}
    assert got() == expected
    floors = matcher.word_totals(t, d, ("sf", "lsf", "ltr", "rtl", "both"), (0, 4)).collect()
    assert {(r["rule"], r["w"]): r["n"] for r in floors if r["k"] == 0} == expected
    assert {(r["rule"], r["w"]): r["n"] for r in floors if r["k"] == 4} == joined(t, d.where("n0 >= 4"))
    places = {r["w"]: tuple(r)[1:] for r in estimate.match_totals(t, d).collect()}
    monkeypatch.setattr(matcher, "FROZEN_WORDS", 2)
    assert matcher.word_totals(t, d, ("sf",)) is None
    assert places == {r["w"]: tuple(r)[1:] for r in estimate.match_totals(t, d).collect()}


def test_a_long_text_is_walked_to_its_end():
    m = matcher.Matcher(["ab", "abc", "c"])
    text = "abc" * 1000 + "ab"
    codes = matcher._codes(text)
    b, e, w = m.find(codes)
    _, words = matcher.walk(*(matcher.np.array([x]) for x in (0, len(text))), *matcher.longest(b, e, w), len(codes))
    assert [m.words[i] for i in words.tolist()] == ["abc"] * 1000 + ["ab"]


@pytest.mark.parametrize("rule", ["string_frequency", "maximal_match_frequency", "greedy_longest_match"])
def test_places_are_not_shuffled(spark, rule):
    """A place's row would carry its text, so that shuffles and files would grow with the places times the length of their texts."""
    t, d = tables(spark)
    plan = getattr(estimate, rule)(t, d)._jdf.queryExecution().optimizedPlan().toString()
    assert "MapInArrow" in plan and "Window" not in plan and "Generate" not in plan


def test_only_what_stands_in_a_few_texts_is_frozen(spark):
    t = spark.createDataFrame([("smallring", 1), ("ringring", 2)], "text string, mult long")
    freq = spark.createDataFrame([("small", 3), ("ring", 3), ("absent", 9), ("ringsmall", 2), (None, 1)], "w string, n long")
    fit = model.build(freq.where("w is not null"), model.char_counts(t))
    assert sorted(r["w"] for r in decode.occurring(freq, t).collect()) == ["ring", "small"]
    assert sorted(decode.frozen(fit, t).words) == ["ring", "small"]
    whole, few = (sorted(map(tuple, decode.segment(t, fit, few=x).select("text", "cost").collect())) for x in (False, True))
    assert whole == few


def test_nearby_bigrams_cut_like_all_bigrams(spark):
    rng = random.Random(7)
    ws = ["ab", "a", "b", "ba", "abb", "c", "zz"]
    cuts = spark.createDataFrame([([rng.choice(ws) for _ in range(rng.randint(1, 6))],) for _ in range(60)], "words array<string>")
    t = spark.createDataFrame([("abbabac", 1), ("cabbab", 1)], "text string, mult long")
    freq = spark.createDataFrame([(w, 2 + i) for i, w in enumerate(ws)], "w string, n long")
    fit = model.build(freq, model.char_counts(t))
    near = extensions.nearby_bigrams(cuts, t)
    assert "zz" not in {r["w"] for r in near.collect()}
    got = [sorted((r["text"], r["cost"], tuple(r["words"])) for r in extensions.segment_bigram(t, fit, b).collect()) for b in (reestimate.bigram_counts(cuts), near)]
    assert got[0] == got[1]


def test_facts_of_the_harvest_are_not_repeated_for_each_list(spark):
    freq = spark.createDataFrame([(1, "lm", "ab", 0), (1, "lm", "c", 4), (5, "sf", "c", 1), (5, "sf", "x", 0)], "k int, est string, w string, n long")
    found = spark.createDataFrame([("c", 1), ("dd", 1), ("eee", 7)], "w string, n long")
    more = found.crossJoin(freq.select("k", "est").distinct()).select("k", "est", "w", "n")
    merged = freq.unionByName(more).groupBy("k", "est", "w").agg(F.sum("n").alias("n"))
    assert sorted(map(tuple, experiments.harvested_facts(freq, found).collect())) == sorted(map(tuple, model.facts_of(merged, ("k", "est")).collect()))


@pytest.fixture
def large_list(spark, monkeypatch):
    """A model whose list is beyond what is frozen as words, in several pieces, and the cuts of the same list frozen whole."""
    t, d = tables(spark)
    more = spark.createDataFrame([("ab" * 9 + "ba",), ("ab" * 20 + "b",), ("bab" * 7,), ("𠮷",)], "w string")
    freq = d.select("w", (F.length("w") * 3 + 1).cast("long").alias("n")).unionByName(more.withColumn("n", F.lit(1).cast("long")))
    fit = model.build(freq, model.char_counts(t))
    texts = [r["text"] for r in t.where("text <> ''").collect()]
    expected = sorted((x, 1, cost, decode._words(x, starts)) for x, (cost, starts) in zip(texts, decode.frozen(fit).cut(texts), strict=True))
    monkeypatch.setattr(decode, "FROZEN_WORDS", 3)
    monkeypatch.setattr(decode, "PIECE_WORDS", 4)
    return t, freq, fit, expected


def test_large_lists_cut_without_a_row_for_each_span(spark, large_list, monkeypatch):
    t, _, fit, expected = large_list
    monkeypatch.setattr(decode, "lattice", None)
    assert len(decode.hashed(fit).pieces) > 1
    assert sorted(map(tuple, decode.segment(t, fit).collect())) == expected
    kept = decode.segment(t.unionByName(t), fit, keep=("mult",)).collect()
    mult = {r["text"]: r["mult"] for r in t.collect()}
    assert sorted((*r[:3], r[3], r["mult"]) for r in kept) == sorted((*r, mult[r[0]]) for r in expected * 2)


def test_beyond_the_hashes_rows_go_along_too(spark, large_list, monkeypatch):
    t, _, fit, expected = large_list
    monkeypatch.setattr(decode, "HASHED_WORDS", 3)
    kept = decode.segment(t, fit, keep=("mult",))
    assert kept.columns == ["text", "rank", "cost", "words", "mult"]
    assert sorted(tuple(r)[:4] for r in kept.collect()) == expected


def test_reestimation_shuffles_no_text(spark, large_list):
    t, freq, fit, expected = large_list
    once = reestimate.reestimate_once(t, freq, model.char_counts(t))
    plan = once._jdf.queryExecution().optimizedPlan().toString()
    assert "MapInArrow" in plan and "Join" not in plan and plan.count("Aggregate") == 1
    counts, mult = {}, {r["text"]: r["mult"] for r in t.collect()}
    for text, _, _, words in expected:
        for w in words:
            counts[w] = counts.get(w, 0) + mult[text]
    assert {r["w"]: r["n"] for r in once.collect()} == counts


@pytest.mark.parametrize("words", [["a", "bc", "𠮷" * 3, "xy" * 700], ["q"], []])
def test_hashes_of_words_are_those_of_running_prefixes(words):
    sizes, hashes, prefixes = decode._hashes(words)
    rolled = [decode._rolling(decode._codes(w)[:, None])[:, 0] for w in words]
    assert sizes.tolist() == [len(w) for w in words] and hashes.tolist() == [r[-1] for r in rolled]
    assert prefixes.tolist() == [r[min(len(r) - 1, decode.DENSE)] for r in rolled]


def test_no_listed_word_comes_to_the_driver(spark, monkeypatch):
    """As strings, 0.8 million words of the harvest took the driver beyond its memory."""
    t, d = tables(spark)
    fit = model.build(d.select("w", F.lit(1).cast("long").alias("n")), model.char_counts(t))
    monkeypatch.setattr(decode, "frozen", None)
    assert decode.segment(t, fit).count() == t.where("text <> ''").count()
