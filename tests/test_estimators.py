import random

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from spaceless.operators import estimate

#: The toy sentence and its five listed words. Fixed values.
TOY, TOY_WORDS = "英語学会と言語学会について語る。", ("言語学", "言語", "語学", "学会", "語")


def texts(spark, *rows):
    return spark.createDataFrame([r if isinstance(r, tuple) else (r, 1) for r in rows], "text string, mult long")


def words(spark, *ws):
    return spark.createDataFrame([(w,) for w in ws], "w string")


def counts(df):
    return {r["w"]: r["n"] for r in df.collect()}


def test_toy_counts(spark):
    t, d = texts(spark, TOY), words(spark, *TOY_WORDS)
    of = lambda df: [counts(df)[w] for w in TOY_WORDS]
    assert of(estimate.greedy_longest_match(t, d)) == [1, 0, 1, 0, 1]
    assert of(estimate.string_frequency(t, d)) == [1, 1, 2, 2, 3]
    assert of(estimate.maximal_match_frequency(t, d)) == [1, 0, 1, 2, 1]
    totals = estimate.compare_estimators(t, d).where("w is null").first()
    assert (totals["lm"], totals["sf"], totals["lsf"]) == (3, 9, 5)


def test_greedy_can_exceed_maximal(spark):
    t, d = texts(spark, "abcd"), words(spark, "ab", "bcd", "cd")
    assert counts(estimate.greedy_longest_match(t, d)) == {"ab": 1, "bcd": 0, "cd": 1}
    assert counts(estimate.maximal_match_frequency(t, d)) == {"ab": 1, "bcd": 1, "cd": 0}
    t, d = texts(spark, "abcde"), words(spark, "ab", "bcde", "c", "de")
    assert sum(counts(estimate.greedy_longest_match(t, d)).values()) == 3
    assert sum(counts(estimate.maximal_match_frequency(t, d)).values()) == 2


def test_directions(spark):
    t, d = texts(spark, "abcd"), words(spark, "abc", "bcd", "a", "d")
    assert counts(estimate.greedy_longest_match(t, d)) == {"abc": 1, "bcd": 0, "a": 0, "d": 1}
    assert counts(estimate.greedy_longest_match(t, d, "rtl")) == {"abc": 0, "bcd": 1, "a": 1, "d": 0}


def brute(text, ws):
    found = [(b, e) for b in range(len(text)) for e in range(b + 1, len(text) + 1) if text[b:e] in ws]
    sf = {w: sum(text[b:e] == w for b, e in found) for w in ws}
    lsf = {w: sum(text[b:e] == w and not any(x <= b and e <= y and y - x > e - b for x, y in found) for b, e in found) for w in ws}
    lm, at = dict.fromkeys(ws, 0), 0
    while at < len(text):
        end = max((e for b, e in found if b == at), default=0)
        if end:
            lm[text[at:end]] += 1
        at = end or at + 1
    return lm, sf, lsf


def test_random_texts_against_brute_force(spark):
    rng = random.Random(3)
    for _ in range(3):
        ws = {"".join(rng.choices("ab", k=rng.randint(1, 5))) for _ in range(6)}
        rows = {"".join(rng.choices("ab", k=rng.randint(0, 12))) for _ in range(40)}
        t, d = texts(spark, *[(r, 2) for r in rows]), words(spark, *ws)
        expected = [{w: 2 * sum(brute(r, ws)[i][w] for r in rows) for w in ws} for i in range(3)]
        got = [counts(estimate.greedy_longest_match(t, d)), counts(estimate.string_frequency(t, d)), counts(estimate.maximal_match_frequency(t, d))]
        assert got == expected
        assert counts(estimate.maximal_match_frequency(t, d, "antijoin")) == expected[2]
        assert counts(estimate.suffix_lookup(estimate.suffix_index(t, 5), d)) == expected[1]


@settings(max_examples=200, deadline=None)
@given(st.text("ab", max_size=12), st.sets(st.text("ab", min_size=1, max_size=5), min_size=1, max_size=6))
def test_estimates_never_exceed_string_frequency(text, ws):
    lm, sf, lsf = brute(text, ws)
    assert all(lm[w] <= sf[w] and lsf[w] <= sf[w] for w in ws)


@pytest.mark.parametrize("rows", [[], [""], [None], ["。"]])
def test_edge_texts(spark, rows):
    t = spark.createDataFrame([(r, 1) for r in rows], "text string, mult long")
    for f in (estimate.string_frequency, estimate.maximal_match_frequency, estimate.greedy_longest_match):
        assert counts(f(t, words(spark, "ab"))) == {"ab": 0}
        assert counts(f(t, words(spark).limit(0))) == {}


def test_harvest_keeps_both_sides_of_a_script_change(spark):
    assert counts(estimate.harvest(texts(spark, ("ソ連製戦車の", 2)))) == {"ソ": 2, "連製戦車": 2}


def test_augment_rules(spark):
    base = spark.createDataFrame([("a", 3), ("b", 0)], "w string, n long")
    found = spark.createDataFrame([("a", 5), ("c", 2)], "w string, n long")
    for merge, expected in {"sum": {"a": 8, "b": 0, "c": 2}, "max": {"a": 5, "b": 0, "c": 2}, "keep_base": {"a": 3, "b": 0, "c": 2}, "recount": {"a": 3, "b": 0, "c": 0}}.items():
        assert counts(estimate.augment(base, found, merge)) == expected


def test_superstrings(spark):
    got = {tuple(r) for r in estimate.superstrings(words(spark, "ab", "cabd", "x", "b")).collect()}
    assert got == {("ab", "cabd"), ("b", "cabd"), ("b", "ab")}
