import itertools
import math
import random

from pyspark.sql import functions as F

from spaceless.operators import decode, evaluate, model, reestimate


def freq(spark, **n):
    return spark.createDataFrame(list(n.items()), "w string, n long")


def texts(spark, *rows):
    return spark.createDataFrame([(r, 1) for r in rows], "text string, mult long")


def price(text, starts, words, letters, m):
    total = 0
    for b, e in zip(starts, [*starts[1:], len(text)], strict=True):
        w = text[b:e]
        if w in words:
            total += words[w]
        elif e - b <= len(m.lengths):
            total += m.unlisted + m.lengths[e - b - 1] + sum(letters.get(c, m.unseen) for c in w)
        else:
            return None
    return total


def test_engines_agree_with_enumeration(spark):
    rng = random.Random(11)
    rows = sorted({"".join(rng.choices("abc", k=rng.randint(1, 9))) for _ in range(60)} | {"z", "abz𝒳a"})
    f = freq(spark, ab=5, abc=1, c=9, ba=0, cab=3)
    m = model.build(f, model.char_counts(texts(spark, "abcabcab", "cab")), longest=3)
    words, letters = {r["w"]: r["cost"] for r in m.words.collect()}, {r["ch"]: r["cost"] for r in m.letters.collect()}
    arrow = {r["text"]: (r["cost"], r["words"]) for r in decode.segment(texts(spark, *rows), m).collect()}
    native = {r["text"]: (r["cost"], r["words"]) for r in decode.segment(texts(spark, *rows), m, "native").collect()}
    joined = {r["text"]: (r["cost"], r["words"]) for r in decode.fold_edges(decode.lattice(texts(spark, *rows), m)).collect()}
    assert arrow == native == joined
    for t in rows:
        cuts = [[0, *c] for k in range(len(t)) for c in itertools.combinations(range(1, len(t)), k)]
        best = min(x for c in cuts if (x := price(t, c, words, letters, m)) is not None)
        assert arrow[t][0] == best and "".join(arrow[t][1]) == t
    few = rows[:12]
    short = decode.segment_exhaustive(texts(spark, *few), m).groupBy("text").agg(F.min("cost").alias("cost")).collect()
    assert {r["text"]: r["cost"] for r in short} == {t: arrow[t][0] for t in few}
    kbest = decode.segment(texts(spark, *few), m, k=3).collect()
    assert {r["text"]: r["cost"] for r in kbest if r["rank"] == 1} == {t: arrow[t][0] for t in few}


def test_null_and_empty_texts(spark):
    m = model.build(freq(spark, a=1), model.char_counts(texts(spark, "a")))
    assert decode.segment(spark.createDataFrame([(None,), ("",)], "text string"), m).count() == 0
    assert [r["words"] for r in decode.segment(texts(spark, "a"), model.build(freq(spark).limit(0), model.char_counts(texts(spark, "a")))).collect()] == [["a"]]


def test_length_model():
    for lam, shares in ((1.6, [0.5488, 0.3293, 0.0988]), (4.8, [0.0224, 0.0850, 0.1615])):
        got = [math.exp(-c / model.MICRO) for c in model.length_costs(lam, 40)]
        assert [round(p, 4) for p in got[:3]] == shares
        assert abs(sum(got) - 1) < 1e-3


def test_mean_length(spark):
    rows = spark.createDataFrame([("a", 3), ("bc", 2), ("defg", 1)], "w string, n long")
    assert abs(model.mean_word_length(rows).first()[0] - 11 / 6) < 1e-12


def test_measures(spark):
    both = spark.createDataFrame([(["a", "bc", "d"], ["a", "b", "c", "d"])], "words array<string>, output array<string>")
    row = evaluate.accuracy(evaluate.match_counts(both)).first()
    assert (row["std"], row["sys"], row["matched"], row["recall"], row["precision"]) == (3, 4, 2, 0.666667, 0.5)
    f = spark.range(1).select(evaluate.f_measure(F.lit(0.825), F.lit(0.863)).alias("f"), evaluate.f_measure(F.lit(0.0), F.lit(0.0)).alias("z")).first()
    assert round(f["f"], 5) == 0.84357 and f["z"] == 0


def test_split_needs_frequent_parts(spark):
    for c, expected in ((1000, 0), (1001, 1)):
        rows = freq(spark, ab=1, a=c, b=c, z=1_000_000 - 2 * c - 1)
        assert evaluate.prefers_split(rows).count() == expected


def test_boundary_prefers_the_larger_product(spark):
    rows = freq(spark, ab=5, c=3, a=2, bc=7)
    row = evaluate.prefers_boundary(rows).where("ab = 'ab' and c = 'c'").first()
    assert row["first"] is True


def test_change_classes(spark):
    rows = spark.createDataFrame([(1, 0, ["控え", "たい"], ["控え", "た", "い"]), (2, 0, ["ab", "c"], ["a", "bc"]), (3, 0, ["a", "b"], ["ab"])], "doc_id long, sent_id long, x array<string>, y array<string>")
    got = {r["change"]: r["n"] for r in evaluate.classify_changes(rows, "x", "y").collect()}
    assert got == {"same": 1, "subdivided": 1, "moved": 1, "merged": 1}


def test_error_classes(spark):
    both = spark.createDataFrame([(1, 0, ["珍妙"], ["珍", "妙"])], "doc_id long, sent_id long, words array<string>, output array<string>")
    assert [r["w"] for r in evaluate.broken_unknowns(both, freq(spark, 妙=1)).collect()] == ["珍妙"]
    gold = spark.createDataFrame([(["外国人労働者"],), (["外国人", "労働者"],)], "words array<string>")
    assert [tuple(r) for r in evaluate.inconsistent_gold(gold).collect()] == [("外国人労働者", 1, 1)]


def test_reestimation_conserves_letters_and_removes_wrong_hypotheses(spark):
    rows = spark.createDataFrame([("ソ連製戦車", 1)], "text string, mult long")
    counts = {"ソ連": 500, "製": 800, "戦車": 200, "の": 2_400_000, "ソ": 1, "連製戦車": 1}
    f = spark.createDataFrame(list(counts.items()), "w string, n long")
    stages = reestimate.reestimate(rows, f, passes=1, unk=0.01)
    assert {r["w"] for r in stages[1].freq.collect()} == {"ソ連", "製", "戦車"}
    assert sum(len(r["w"]) * r["n"] for r in stages[1].freq.collect()) == 5


def test_score_of_a_given_cut_is_never_better(spark):
    m = model.build(freq(spark, ab=5, c=2), model.char_counts(texts(spark, "abc")))
    given = spark.createDataFrame([("abc", ["a", "bc"]), ("abab", ["ab", "ab"])], "text string, words array<string>")
    best = {r["text"]: r["cost"] for r in decode.segment(given, m).collect()}
    assert all(r["cost"] >= best[r["text"]] for r in decode.score_segmentation(given, m).collect())


def test_bigram_decoder_equals_enumeration():
    import itertools

    from spaceless.operators.extensions import best_bigram_cut

    rng = random.Random(12)
    for _ in range(40):
        text = "".join(rng.choices("ab", k=rng.randint(1, 7)))
        m = len(text)
        edges = [[(rng.randint(10**5, 5 * 10**6), b) for b in range(e)] for e in range(m + 1)]
        pairs = {(x, y): rng.randint(1, 9) for x in ("", "a", "ab") for y in ("b", "a", "ba")}
        singles = {x: sum(n for (v, _), n in pairs.items() if v == x) for x in ("", "a", "ab")}
        price = {(b, e): c for e in range(m + 1) for c, b in edges[e]}

        def cost(starts, text=text, m=m, price=price, pairs=pairs, singles=singles):
            total, before = 0, ""
            for b, e in zip(starts, [*starts[1:], m], strict=True):
                share = pairs.get((before, text[b:e]), 0) / singles[before] if before in singles else 0.0
                total += math.floor(-math.log(0.5 * math.exp(-price[b, e] / model.MICRO) + 0.5 * share) * model.MICRO + 0.5)
                before = text[b:e]
            return total

        got, starts = best_bigram_cut(text, edges, pairs, singles, 0.5)
        assert got == cost(starts) == min(cost([0, *c]) for k in range(m) for c in itertools.combinations(range(1, m), k))


def test_blocks_of_texts_equal_one_text_at_a_time(monkeypatch):
    rng = random.Random(21)
    draw = lambda a, b: "".join(rng.choices("abcé𝒳", k=rng.randint(a, b)))
    for trial in range(6):
        words = sorted({draw(1, 6) for _ in range(150)} | {draw(17, 40) for _ in range(30)} | {"ab" * 9, "ab" * 12, "ab" * 12 + "c"} | {""} - {""})
        costs = [rng.randint(1, 40) * 100_000 for _ in words]  # ties are frequent
        ice = decode._Frozen(words, costs, {"a": 900_000, "b": 1_000_000, "c": 1_200_000}, [100_000, 0, 300_000][: 1 + trial % 3], 2_000_000, 5_000_000)
        texts = [draw(0, 90) for _ in range(200)] + ["", "ab" * 30, "z"] + ["".join(rng.choices(words, k=5)) for _ in range(60)]
        monkeypatch.setattr(decode, "CELLS", rng.choice([1, 5_000, 1 << 22]))
        assert ice.cut(texts) == [decode.best_cut(ice.edges(t), len(t))[0] for t in texts]
    empty = decode._Frozen([], [], {}, [0, 0], 5, 7)
    assert empty.cut(["abc", ""]) == [decode.best_cut(empty.edges("abc"), 3)[0], (0, [])]


def test_long_sentences_are_wrapped_and_nothing_is_lost(spark):
    from spaceless.operators import corpus

    docs = spark.createDataFrame([(0, " ".join(f"w{i}" for i in range(250)) + ". End here.", "en"), (9, "a b.", "en"), (18, None, "en")], "doc_id long, text string, lang string")
    rows = corpus.corpus(docs, projected=False).orderBy("doc_id", "sent_id").collect()
    assert [len(r["words"]) for r in rows if r["doc_id"] == 0] == [100, 3, 100, 51] and rows[0]["sent_id"] == 0 and rows[2]["sent_id"] == corpus.PIECE
    assert sorted(w for r in rows for w in r["words"]) == sorted([*(f"w{i}" for i in range(250)), ".", "End", "here", ".", "a", "b", "."])
