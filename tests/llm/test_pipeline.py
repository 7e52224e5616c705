"""The pipeline stage by stage on the smallest tables."""

import re

import tiktoken

import corpus_pipeline
from spaceless.llm import decontaminate, minhash, secret_scan
from spaceless.llm.common import table, written
from spaceless.llm.queries import tokenizer


def test_stages(spark, sf):
    docs = table(spark, sf, "documents")
    columns, sizes = docs.columns, [docs.count()]
    for name, stage in corpus_pipeline.STAGES:
        before = {r["doc_id"]: r for r in docs.collect()}
        docs = written(stage(spark, docs, sf), "test-stage")
        after = {r["doc_id"]: r for r in docs.collect()}
        sizes.append(len(after))
        assert after.keys() <= before.keys()
        if name != "bpe":
            assert docs.columns == columns
        if name == "quality":
            bad = {r["doc_id"] for r in table(spark, sf, "labels").where("quality = 1 and toxic = 0").collect()}
            assert len(bad & after.keys()) >= 0.97 * len(bad & before.keys())
        if name == "near_dedup":
            assert minhash.near_duplicates(docs).where("not kept").count() == 0
            assert len({tuple(minhash.words(r["text"])) for r in before.values()}) >= len(after)
        if name == "decontamination":
            assert decontaminate.leaks(docs, table(spark, sf, "benchmark")).count() == 0
        if name == "secrets":
            assert all(not secret_scan.base_spans(r["text"] or "") for r in after.values()) and after.keys() == before.keys()
            texts = {i: r["text"] or "" for i, r in after.items()}
    path, pattern = tokenizer()
    import base64

    ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, open(path, "rb"))}
    encoding = tiktoken.Encoding("own", pat_str=pattern, mergeable_ranks=ranks, special_tokens={})
    assert {i: r["n_tokens"] for i, r in after.items()} == {i: len(encoding.encode_ordinary(t)) for i, t in texts.items()}
    assert sizes[1] < sizes[0] and sizes[-1] > 0.5 * sizes[0]


def test_run_returns_the_last_stage(spark, sf):
    out = corpus_pipeline.run(spark, sf)
    assert out.columns == ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"] and out.count() > 0
    assert re.fullmatch("[0-9a-f]{64}", out.first()["ids_sha256"])
