"""Registered queries against their DuckDB formulations on the smallest tables, and plan and metamorphic checks."""

import duckdb
import pytest
from pyspark.sql import functions as F

import __spark_entry__ as entry
from spaceless.functions import udfs
from spaceless.operators import corpus, decode, estimate, model
from spaceless.plans import experiments, register
from spaceless.sources import sinks, tables

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
FAST = [
    "corpus_statistics", "test_sentences", "gold_spans", "char_unigrams", "length_distribution_hapax", "oov_rate", "coverage_curve", "string_frequency", "maximal_match_frequency", "greedy_longest_match", "greedy_both",
    "superstrings", "harvest", "augment_max", "word_costs", "unknown_costs", "segment_arrow", "segment_native", "part_name_compounds", "segment_exhaustive", "segment_kbest", "segment_sql", "accuracy_grid_plain",
    "accuracy_grid_harvest", "script_run_accuracy", "reestimate_stage1", "false_longest", "change_classes", "prefers_split", "bigram_counts", "op_asof_join", "op_cube", "op_rank", "stream_tumbling_words", "stream_sessions", "stream_new_words",
]


@pytest.fixture(scope="module")
def duck(sf):
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"create view {t} as select * from '{sf}/{t}.parquet'")
    return con


def text(v):
    return f"{v:.6f}" if isinstance(v, float) else str(v)


@pytest.mark.parametrize("name", FAST)
def test_query_equals_its_sql(spark, duck, sf, name):
    df = register.QUERIES[name](spark, sf)
    cursor = duck.execute(register.ORACLES[name])
    names = [d[0] for d in cursor.description]
    assert sorted(names) == sorted(df.columns)
    expected = sorted(tuple(text(r[names.index(c)]) for c in df.columns) for r in cursor.fetchall())
    assert sorted(tuple(text(v) for v in r) for r in df.collect()) == expected


def test_toy_estimators_read_given_tables(spark, duck, sf):
    df = register.QUERIES["toy_estimators"](spark, sf)
    assert {"part.parquet", "lineitem.parquet"} <= {f.rsplit("/", 1)[-1] for f in df.inputFiles()}
    test_query_equals_its_sql(spark, duck, sf, "toy_estimators")
    assert df.where("w is null").first()["sf"] > df.where("w is null").first()["lsf"] > 0
    assert df.where("w is not null and lm <> lsf").count() > 0


@pytest.mark.parametrize("name", ["benchmark_domain_shift", "conversations_domain_shift"])
def test_other_domains_do_not_cut_the_documents_again(spark, duck, sf, name):
    read = register.QUERIES[name](spark, sf).inputFiles()
    assert any(name.split("_")[0] in f for f in read) and not any("documents" in f for f in read)
    test_query_equals_its_sql(spark, duck, sf, name)


@pytest.mark.parametrize("name", ["compare_estimators", "dictionary_matches", "greedy_rtl", "greedy_both"])
def test_no_row_for_each_place(spark, sf, name):
    """A place's row would carry its text through the shuffle."""
    plan = register.QUERIES[name](spark, sf)._jdf.queryExecution().optimizedPlan().toString()
    assert "MapInArrow" in plan and "Window" not in plan and "Generate" not in plan


@pytest.mark.parametrize("name", ["broken_unknowns", "change_classes", "fewest_words_agreement", "language_de_raw", "language_es_raw"])
def test_cuts_need_no_row_for_each_place(spark, duck, sf, name, monkeypatch):
    """The model's frequencies are counted in blocks; joined places filled the disk before the first test sentence was cut."""

    def joined(*_, **__):
        raise AssertionError("a row for each place")

    monkeypatch.setattr(estimate, "dictionary_matches", joined)
    test_query_equals_its_sql(spark, duck, sf, name)


@pytest.fixture
def long_list(monkeypatch):
    """Lists count as too long to be frozen as words, and a lattice of joined spans fails; how often their hashes were taken instead."""
    taken, hashed = [], decode.hashed
    monkeypatch.setattr(decode, "FROZEN_WORDS", 3000)
    monkeypatch.setattr(decode, "hashed", lambda m: taken.append(1) or hashed(m))
    monkeypatch.setattr(decode, "lattice", None)
    return taken


def test_audit_joins_no_row_for_each_span(spark, duck, sf, long_list):
    """At 1 GB the harvest has some 8 million strings, and a row for each span filled the disk."""
    test_query_equals_its_sql(spark, duck, sf, "audit_hypotheses")
    assert long_list


def test_conversations_join_no_row_for_each_span_and_shuffle_no_text(spark, duck, sf, long_list):
    test_query_equals_its_sql(spark, duck, sf, "conversations_domain_shift")
    assert long_list
    plan = register.QUERIES["conversations_domain_shift"](spark, sf)._jdf.queryExecution().optimizedPlan().toString()
    assert plan.count("Join") == 1 and "Join Cross" in plan  # of the one row of function words


def test_bigrams_of_a_long_list_are_those_of_a_short_one(spark, sf, long_list, monkeypatch):
    got = [tuple(r) for r in register.QUERIES["bigram_decoder_accuracy"](spark, sf).collect()]
    assert long_list
    monkeypatch.setattr(decode, "FROZEN_WORDS", 2_000_000)
    assert got == [tuple(r) for r in register.QUERIES["bigram_decoder_accuracy"](spark, sf).collect()]


def test_entry_and_register(spark):
    assert entry.entry(spark).count() > 0
    assert set(entry.oracle_sql()) <= set(entry.queries())


def test_doubling_the_corpus_doubles_counts_and_partitions_do_not_matter(spark, sf):
    s = register.sents(spark, sf)
    t, words = estimate.texts_of(s), register.listed(s)
    once = {r["w"]: r["n"] for r in estimate.maximal_match_frequency(t.repartition(1), words).collect()}
    twice = {r["w"]: r["n"] for r in estimate.maximal_match_frequency(t.withColumn("mult", F.col("mult") * 2).repartition(16), words).collect()}
    assert twice == {w: 2 * n for w, n in once.items()}


def test_accuracy_orderings(spark):
    """True frequencies win over the maximal-match estimate, and the harvest helps small lists (needs the larger tables)."""
    s = register.sents(spark, "/root/testdata/sf0.01")
    ks = (5, 50, 100, 200)
    plain = {(r["list_id"], r["estimator"]): r["f"] for r in experiments.accuracy_grid(s, thresholds=ks).collect()}
    more = {(r["list_id"], r["estimator"]): r["f"] for r in experiments.accuracy_grid(s, True, ks).collect()}
    assert all(plain[f"D{k}", "wf"] >= plain[f"D{k}", "lsf"] for k in ks)
    assert all(more[f"D{k}", "lsf+ct"] > plain[f"D{k}", "lsf"] for k in ks)


def test_lists_are_nested_and_oov_grows(spark, sf):
    s = register.sents(spark, sf)
    rows = sorted(corpus.oov_rate(corpus.test_sentences(s), corpus.threshold_lists(s)).collect(), key=lambda r: r["k"])
    assert [r["words"] for r in rows] == sorted((r["words"] for r in rows), reverse=True)
    assert [r["oov"] for r in rows] == sorted(r["oov"] for r in rows)


def test_scan_is_pruned(spark, sf):
    plan = corpus.corpus(tables.load_table(spark, sf, "documents"))._jdf.queryExecution().executedPlan().toString()
    scan = next(line for line in plan.splitlines() if "FileScan parquet" in line)
    assert "EqualTo(lang,en)" in scan and "IsNotNull(text)" in scan and "ReadSchema: struct<doc_id:bigint,text:string,lang:string>" in scan


def test_sources_and_sinks(spark, tmp_path):
    (tmp_path / "c.txt").write_text("eins zwei\ndrei\n")
    assert sorted(r["text"] for r in tables.read_corpus(spark, str(tmp_path / "c.txt")).collect()) == ["drei", "eins zwei"]
    (tmp_path / "c.json").write_text('{"text": "x", "id": 4}\n')
    assert tables.read_corpus(spark, str(tmp_path / "c.json"), "json", key="id").first()["doc_id"] == 4
    assert tables.read_word_list(spark, str(tmp_path / "c.txt")).count() == 2
    freq = spark.createDataFrame([("b", 1), ("a", 2)], "w string, n long")
    sinks.write_stage(freq, str(tmp_path / "freq"), "d1", 0)
    sinks.write_stage(freq, str(tmp_path / "freq"), "d1", 0)
    assert spark.read.parquet(str(tmp_path / "freq")).where("config = 'd1' and stage = 0").count() == 2
    sinks.write_sorted(freq, str(tmp_path / "sorted"), "w", 1)
    assert [r["w"] for r in spark.read.parquet(str(tmp_path / "sorted")).collect()] == ["a", "b"]


def test_sql_surface(spark):
    texts = spark.createDataFrame([("smallring", 1)], "text string, mult long")
    freq = spark.createDataFrame([("small", 3), ("ring", 3)], "w string, n long")
    udfs.register(spark, model.build(freq, model.char_counts(texts)))
    assert spark.sql("select segment('smallring') as s").first()["s"] == ["small", "ring"]
    assert [tuple(r) for r in spark.sql("select * from segment_rows('smallring')").collect()] == [(0, 0, 5, "small"), (1, 5, 9, "ring")]
    assert spark.sql("select log_likelihood(c) as x from values (1000000L), (500000L) t(c)").first()["x"] == -1.5
