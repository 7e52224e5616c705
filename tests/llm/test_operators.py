"""Each operator against brute force, exact round trips or held-out accuracy, and the awkward inputs."""

import base64
import collections
import gzip
import hashlib
import random
import re
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F

from spaceless.llm import bpe, chat, common, components, decontaminate, embeddings, html, minhash, quality, queries, secret_scan, sharding, warc
from spaceless.llm.common import anti_join, semi_join

DOCS = "doc_id long, text string, lang string, source string, n_chars long"


def documents(spark, rows):
    return spark.createDataFrame([(i, t, "en", "s", len(t or "")) for i, t in rows], DOCS)


def vocabulary(rng, n=400):
    return ["".join(rng.choices("abcdefghij", k=rng.randint(2, 7))) for _ in range(n)]


# --- near duplicates -----------------------------------------------------------------------------------------------


def edited(rng, ws, vocab, rate):
    return [rng.choice(vocab) if rng.random() < rate else w for w in ws]


def test_near_duplicates_equal_brute_force(spark):
    rng = random.Random(1)
    vocab = vocabulary(rng)
    rows, base = [], [[rng.choice(vocab) for _ in range(rng.randint(60, 160))] for _ in range(12)]
    for b in base:
        rows += [" ".join(edited(rng, b, vocab, r)) for r in (0, 0, 0.005, 0.01, 0.02, 0.2)]
    shared = " ".join(base[0][:30])
    rows += [shared + " " + " ".join(rng.choice(vocab) for _ in range(40)) for _ in range(20)]
    rows += ["one two three", "one  two THREE", "one two four", "", " \n", None, None, "a b c d e", "a b c d e f"]
    rng.shuffle(rows)
    mers = [minhash.kmers(minhash.words(t)) for t in rows]
    parent = list(range(len(rows)))

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for i in range(len(rows)):
        for j in range(i):
            if rows[i] is None or rows[j] is None:
                continue
            same = minhash.words(rows[i]) == minhash.words(rows[j])
            if same or (len(minhash.words(rows[i])) >= 5 and len(minhash.words(rows[j])) >= 5 and minhash.aligned(mers[i], mers[j]) >= 0.8):
                x, y = sorted((find(i), find(j)))
                parent[y] = x
    got = {r["doc_id"]: (r["class_id"], r["kept"]) for r in minhash.near_duplicates(documents(spark, enumerate(rows))).collect()}
    assert got == {i: (find(i), find(i) == i) for i in range(len(rows))}


def test_alignment_is_longest_common_subsequence_of_kmers():
    rng = random.Random(2)
    for _ in range(200):
        a = [rng.choice("ab") for _ in range(rng.randint(1, 14))]
        b = edited(rng, a, "ab", 0.2)
        x, y = minhash.kmers(a).tolist(), minhash.kmers(b).tolist()
        table = np.zeros((len(x) + 1, len(y) + 1), dtype=int)
        for i, u in enumerate(x):
            for j, v in enumerate(y):
                table[i + 1, j + 1] = table[i, j] + 1 if u == v else max(table[i, j + 1], table[i + 1, j])
        exact = table[-1, -1] / (len(x) + len(y) - table[-1, -1])
        got = minhash.aligned(np.array(x, dtype=np.uint64), np.array(y, dtype=np.uint64))
        assert got == (exact if exact >= 0.8 else 0.0)


def test_hot_group_is_compared_in_blocks(spark, monkeypatch):
    monkeypatch.setattr(minhash, "BLOCK", 16)
    rng = random.Random(3)
    vocab = vocabulary(rng)
    base = [rng.choice(vocab) for _ in range(100)]
    rows = [" ".join(edited(rng, base, vocab, 0.03)) for _ in range(80)]
    mers = [minhash.kmers(minhash.words(t)) for t in rows]
    keys = [set(minhash.sketch(m).tolist()) for m in mers]
    linked = [(i, j) for i in range(80) for j in range(i) if keys[i] & keys[j] and minhash.aligned(mers[i], mers[j]) >= 0.8]
    got = {r["doc_id"]: r["class_id"] for r in minhash.near_duplicates(documents(spark, enumerate(rows))).collect()}
    assert linked and all(got[i] == got[j] for i, j in linked)


def test_near_duplicates_of_nothing_and_with_clashing_columns(spark):
    assert minhash.near_duplicates(documents(spark, []).limit(0)).count() == 0
    rows = documents(spark, [(1, "a b c d e f g")] * 3).withColumn("node", F.lit("x")).withColumn("bucket", F.lit(1)).withColumn("class_id", F.lit(9))
    assert [tuple(r) for r in minhash.near_duplicates(rows).collect()] == [(1, 1, True)] * 3


def test_rows_that_share_an_id_have_classes_of_their_own(spark):
    rng = random.Random(15)
    v, u, w = (" ".join(rng.choice(vocabulary(rng)) for _ in range(60)) for _ in range(3))
    rows = [(1, v), (1, u), (2, u + " more"), (3, v), (None, v), (None, v), (4, w), (4, w), (4, w.upper() + " "), (5, None), (6, w + " end")]
    docs = documents(spark, rows)
    got = sorted((tuple(r) for r in minhash.near_duplicates(docs).collect()), key=str)
    expected = [(1, 1, True), (1, 1, True), (2, 1, False), (3, 1, False), (None, None, True), (None, None, True), (4, 4, True), (4, 4, True), (4, 4, True), (5, 5, True), (6, 4, False)]
    assert got == sorted(expected, key=str)
    left = sorted(((r["doc_id"], (r["text"] or "").lower().strip()) for r in minhash.deduplicated(docs).collect()), key=str)
    assert left == sorted([(1, v), (1, u), (None, v), (None, v), (4, w), (5, "")], key=str)
    assert minhash.deduplicated(docs).columns == docs.columns and minhash.deduplicated(docs.limit(0)).count() == 0


def test_blocks_are_bounded_by_kmers_too(spark, monkeypatch):
    monkeypatch.setattr(minhash, "BLOCK_KMERS", 300)
    monkeypatch.setattr(minhash, "BANDS", 20)
    rng = random.Random(16)
    vocab = vocabulary(rng)
    one, two = ([rng.choice(vocab) for _ in range(100)] for _ in range(2))
    rows = [" ".join(edited(rng, b, vocab, 0.02)) for b in (one, two) for _ in range(20)]
    mers = [minhash.kmers(minhash.words(t)) for t in rows]
    keys = [set(minhash.sketch(m).tolist()) for m in mers]
    linked = [(i, j) for i in range(40) for j in range(i) if keys[i] & keys[j] and minhash.aligned(mers[i], mers[j]) >= 0.8]
    got = {r["doc_id"]: r["class_id"] for r in minhash.near_duplicates(documents(spark, enumerate(rows))).collect()}
    assert linked and all(got[i] == got[j] for i, j in linked)


def test_components_of_a_chain(spark):
    chain = spark.createDataFrame([(i, i + 1) for i in range(40)] + [(100, 100), (60, 50), (50, 60)], "a long, b long")
    got = {r["node"]: r["component"] for r in components.connected_components(chain).collect()}
    assert got == {**dict.fromkeys(range(41), 0), 50: 50, 60: 50}


# --- decontamination -----------------------------------------------------------------------------------------------


def brute_leaks(docs, items):
    norm = lambda t: [w for w in re.sub(r"[\W_]+", " ", t.lower()).split(" ") if w]
    grams = lambda w: collections.Counter(tuple(w[i : i + 5]) for i in range(len(w) - 4))
    out = {}
    for d, t in docs:
        for i, s in items:
            if d is None or t is None or s is None or len(norm(s)) < 5:
                continue
            w, g = norm(t), grams(norm(s))
            for at in range(max(1, len(w) - len(norm(s)) + 1)):
                h = grams(w[at : at + len(norm(s))])
                shared = sum((g & h).values())
                both = sum(g.values()) + sum(h.values()) - shared
                if shared / both >= 0.8:
                    out[d, i] = max(out.get((d, i), 0), shared / both)
    return out


def test_leaks_equal_brute_force(spark):
    rng = random.Random(4)
    vocab = vocabulary(rng, 60)
    items = [(i, " ".join(rng.choice(vocab) for _ in range(rng.randint(12, 60)))) for i in range(12)] + [(90, None), (91, "too short"), (92, "x y " * 30)]
    docs = [(None, items[0][1]), (900, None), (901, ""), (902, "x y " * 40), (903, items[2][1][: len(items[2][1]) * 9 // 10])]
    for n in range(60):
        ws = [rng.choice(vocab) for _ in range(rng.randint(5, 80))]
        leak = items[n % 12][1].split()
        if n % 3 == 0:
            leak = edited(rng, leak, vocab, rng.choice([0, 0.01, 0.05]))
            ws[len(ws) // 2 : len(ws) // 2] = leak
        docs.append((n, " ".join(ws).capitalize() + "."))
    got = decontaminate.leaks(documents(spark, docs), spark.createDataFrame(items, "item_id long, text string"))
    found = {(r["doc_id"], r["item_id"]): r["similarity"] for r in got.collect()}
    expected = brute_leaks(docs, items)
    assert expected and found.keys() == expected.keys() and all(abs(found[k] - expected[k]) < 1e-5 for k in found)


def test_leaks_between_displacements_equal_brute_force(spark):
    items, docs = [], []
    for n, (words, ends, middle) in enumerate([(58, 1, 2), (59, 1, 2), (76, 2, 4), (120, 0, 0)]):
        ws = [f"i{n}w{k}" for k in range(words)]
        items.append((n, " ".join(ws)))
        leak = ["a"] * ends + ws[ends : words // 2] + ["b"] * middle + ws[words // 2 : words - ends] + ["c"] * ends
        if not middle:  # halves change places
            leak = ws[words // 2 :] + ws[: words // 2]
        docs.append((n, " ".join([f"x{k}" for k in range(30)] + leak + [f"y{k}" for k in range(30)])))
    got = decontaminate.leaks(documents(spark, docs), spark.createDataFrame(items, "item_id long, text string"), radius=24)
    found = {(r["doc_id"], r["item_id"]): r["similarity"] for r in got.collect()}
    expected = brute_leaks(docs, items)
    assert len(expected) == 4 and found.keys() == expected.keys() and all(abs(found[k] - expected[k]) < 1e-5 for k in found)


def test_rotated_moved_and_inserted_items_equal_brute_force(spark):
    rng = random.Random(14)
    item = [f"w{k}" for k in range(100)]
    items, docs = [(0, " ".join(item))], []
    changed = [item[k:] + item[:k] for k in (0, 10, 20, 40)]  # rotated
    changed += [item[:30] + item[50:70] + item[30:50] + item[70:], item[:5] + item[20:] + item[5:20]]  # a block moved
    changed += [item[:50] + [f"new{k}" for k in range(n)] + item[50:] for n in (2, 5, 9)]  # a run inserted
    for n, leak in enumerate(changed):
        filler = [f"f{rng.random()}".replace(".", "") for _ in range(300)]
        docs.append((n, " ".join(filler[:150] + leak + filler[150:])))
    got = decontaminate.leaks(documents(spark, docs), spark.createDataFrame(items, "item_id long, text string"))
    found = {(r["doc_id"], r["item_id"]): r["similarity"] for r in got.collect()}
    expected = brute_leaks(docs, items)
    assert len(expected) >= 7 and found.keys() == expected.keys() and all(abs(found[k] - expected[k]) < 1e-5 for k in found)


def test_windows_at_the_similarity_are_within_the_radius(spark):
    items = [(n, " ".join(f"i{n}w{k}" for k in range(58))) for n in range(400)]
    docs = [(n, " ".join([*t.split()[:52], *[f"d{n}x{k}" for k in range(6)]])) for n, t in items]
    found = decontaminate.leaks(documents(spark, docs), spark.createDataFrame(items, "item_id long, text string")).collect()
    assert len(found) == 400 and any(r["distance"] > 16 for r in found)


def test_leaks_with_empty_sides(spark):
    none = spark.createDataFrame([], "item_id long, text string")
    some = spark.createDataFrame([(1, "a b c d e f g h")], "item_id long, text string")
    docs = documents(spark, [(1, "a b c d e f g h")])
    assert decontaminate.leaks(docs, none).count() == 0 and decontaminate.leaks(docs.limit(0), some).count() == 0
    assert decontaminate.clean(docs.withColumn("start", F.lit(1)), some).count() == 0


def test_blocks_guarantee_the_radius(spark):
    rng = random.Random(5)
    rows = []
    for _ in range(300):
        x = rng.getrandbits(63)
        y = x
        for b in rng.sample(range(63), decontaminate.RADIUS):
            y ^= 1 << b
        rows.append((x, y))
    df = spark.createDataFrame(rows, "x long, y long")
    meet = F.arrays_overlap(decontaminate.blocks(F.col("x")), decontaminate.blocks(F.col("y")))
    assert df.where(meet).count() == 300


# --- sharding ------------------------------------------------------------------------------------------------------


def test_shards_slots_and_growth(spark):
    rows = [(i, "é" * (i % 5)) for i in range(4000)] + [(None, None), (None, "x"), (7, "again"), (7, "again")]
    got = sharding.shard_documents(documents(spark, rows).withColumn("shard", F.lit("clash")), sharding.ShardTree.uniform(40)).collect()
    assert len(got) == len(rows) and {r["shard"] for r in got} == set(range(40))
    slots = collections.defaultdict(list)
    for r in got:
        slots[r["shard"]].append(r["slot"])
        assert r["grown_shard"] in (r["shard"], 40)
    assert all(sorted(s) == list(range(len(s))) for s in slots.values())
    assert sum(r["grown_shard"] == 40 for r in got) == pytest.approx(4000 / 41, rel=0.35)
    assert len({r["shard"] for r in got if r["doc_id"] == 7}) == 1
    one = next(r for r in got if r["doc_id"] == 3)
    assert one["size"] == 16 + 6 and one["text_crc32"] == zlib.crc32("ééé".encode())


def test_weights_steer_and_zero_gets_nothing(spark):
    tree = sharding.ShardTree((((3.0, 1.0), (0.0, 0.0)), ((4.0,),)))
    placed = sharding.place(spark.range(8000), F.col("id"), tree, "s").groupBy("s").count().collect()
    share = {r["s"]: r["count"] / 8000 for r in placed}
    assert share.keys() == {0, 1, 4}
    assert share[0] == pytest.approx(3 / 8, abs=0.03) and share[1] == pytest.approx(1 / 8, abs=0.03) and share[4] == pytest.approx(0.5, abs=0.03)


def test_weight_change_moves_only_into_its_subtree(spark):
    a = sharding.ShardTree((((1.0, 1.0), (1.0,)), ((1.0,), (1.0,))))
    b = sharding.ShardTree((((1.0, 1.0), (1.0,)), ((1.0,), (2.0,))))
    df = sharding.place(sharding.place(spark.range(4000), F.col("id"), a, "x"), F.col("id"), b, "y")
    assert df.where("x <> y and y < 3").count() == 0 and df.where("x <> y").count() > 0


# --- HTML ----------------------------------------------------------------------------------------------------------


def test_field_on_held_out_pages():
    pages = html.labelled_pages(150, seed=77)
    held = html.training_set(pages)
    assert len(held) == len(pages)
    model = html.trained()
    right = sum(a == b for blocks, ys in held for a, b in zip(model.decode(blocks), ys, strict=True))
    assert right / sum(len(ys) for _, ys in held) > 0.99


def test_extracted_article_of_given_pages(spark, sf):
    rows = spark.read.parquet(f"{sf}/pages.parquet")
    got = {r["page_id"]: r["text"] for r in html.extract(rows.withColumn("text", F.lit(1))).collect()}
    for r in rows.collect():
        inside = r["html"].split("<article>")[1].split("</article>")[0]
        assert got[r["page_id"]] == "\n".join(b[1] for b in html.leaf_blocks(inside))


def test_awkward_pages(spark):
    rows = [(1, "u", None), (2, "u", ""), (3, None, "<article><p>A &amp; B&nbsp;&#233;\n c<p>Second one here.</article><foo"), (4, "u", "<scr<p>"), (5, "u", "<article>" + "<p>word word word.</p>" * 3000 + "</article>")]
    got = {r["page_id"]: (r["text"], r["n_chars"]) for r in html.extract(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()}
    assert got[1] == got[2] == ("", 0)
    assert got[3][0] == "A & B é c\nSecond one here."
    assert got[5][0].count("\n") == 2999
    assert html.extract(spark.createDataFrame([], "page_id long, url string, html string")).count() == 0


def test_quotes_and_cut_tags():
    texts = lambda page: [b[1] for b in html.leaf_blocks(page)]
    assert texts("<p>it's</p><a title=it's>x</a><p>hello 'q'</p>") == ["it's", "x", "hello 'q'"]
    assert texts("<div data-x=\"a>b\" class='c>d'>in</div>1 < 2 <3> <p title=\"open>rest") == ["in", "1 < 2 <3>", "rest"]
    assert texts("a<p class='x' b<i") == ["a"] and texts("a<!-- b") == ["a"] and texts("a<!doct") == ["a"]
    assert texts("<p>a<script>x<p>y") == ["a"]


@pytest.mark.parametrize("page", ["<div>x" * 170_000, '<a x="1>" ' * 100_000, "<b>x" * 200_000 + "</b>" * 200_000, "<" * 1_000_000, "<p class=" * 100_000, "<!--" * 250_000, "<i>" * 100_000 + "<div>" + "</i>x" * 100_000, "".join(f"<div class=c{chr(97 + i % 26)}{chr(97 + i // 26 % 26)}{chr(97 + i // 676 % 26)}>x" for i in range(40_000))])
def test_long_unclosed_pages_take_linear_time(page):
    import time

    began = time.time()
    blocks = html.leaf_blocks(page)
    html.trained().decode(blocks[:20_000])
    assert time.time() - began < 30


def test_content_below_the_depth_limit_stays(spark):
    deep = "<article>" + "<div>" * 2000 + "<p>" + "deep words are here too. " * 10 + "</p>" + "</div>" * 2000 + "<p>" + "and after it. " * 10 + "</p></article>"
    got = html.extract(spark.createDataFrame([(1, "u", deep)], "page_id long, url string, html string")).first()["text"]
    assert got == "\n".join([("deep words are here too. " * 10).strip(), ("and after it. " * 10).strip()])


def test_viterbi_is_the_best_labelling():
    import itertools

    model = html.trained()
    for _, (blocks, _) in zip(range(20), html.training_set(html.labelled_pages(40, seed=9)), strict=False):
        blocks = blocks[:8]
        score = [sum(model.weights.get(f, 0.0) for f in html.features(b, blocks[i - 1] if i else None)) for i, b in enumerate(blocks)]
        value = lambda ys, score=score: sum(s for s, y in zip(score, ys, strict=True) if y) + sum(model.step[a, b] for a, b in zip(ys, ys[1:], strict=False))
        best = max(map(value, itertools.product((0, 1), repeat=len(blocks))))
        assert value(model.decode(blocks)) == pytest.approx(best)


# --- WARC ----------------------------------------------------------------------------------------------------------

PAGES = "page_id long, url string, html string"


def test_warc_round_trip(spark):
    rows = [(5, "http://a", "same"), (2, "http://b\r\nX: y", "same"), (9, None, "same"), (3, "u", None), (4, "u", ""), (6, "u", "WARC/1.1\r\n\r\nContent-Length: 3\r\n\r\nß"), (7, "u", "x" * 300_000)]
    got = {r["page_id"]: r for r in warc.round_trip(spark.createDataFrame(rows, PAGES).withColumn("payload", F.lit(1))).collect()}
    assert len(got) == len(rows)
    for i, _, h in rows:
        raw = (h or "").encode()
        assert got[i]["payload_bytes"] == len(raw) and got[i]["payload_digest"] == base64.b32encode(hashlib.sha1(raw).digest()).decode()
    assert [(got[i]["record_type"], got[i]["refers_to"]) for i in (2, 5, 9, 3, 4)] == [("response", None), ("revisit", 2), ("revisit", 2), ("response", None), ("revisit", 3)]
    assert warc.round_trip(spark.createDataFrame([], PAGES)).count() == 0


def test_damaged_archives_show_in_the_query_path(spark, tmp_path):
    rows = [(i, f"http://{i}", f"page {i} " + "x" * (50 * i)) for i in range(40)] + [(100 + i, "u", "long " * 60_000 + str(i)) for i in range(3)]
    warc.write_archives(warc.records(spark.createDataFrame(rows, PAGES)).coalesce(1), str(tmp_path / "w"), file_bytes=1 << 20)
    files = sorted(tmp_path.glob("w/size-*/part-*"))
    assert len({f.parent for f in files}) == 2 and len(files) == 4 and all(f.stat().st_size < 1 << 20 for f in files)  # the long ones stand alone
    whole = warc.as_pages(warc.read_archives(spark, str(tmp_path / "w")))
    assert whole.where("record_type = 'gap'").count() == 0 and whole.count() == 43
    data = bytearray(next(f for f in files if "size-0" in str(f)).read_bytes())
    data[data.index(b"page 7 ") + 3] ^= 1
    del data[data.index(b"WARC-Record-ID: <urn:page:20>") : data.index(b"WARC-Record-ID: <urn:page:20>") + 400]
    (tmp_path / "broken").mkdir()
    (tmp_path / "broken/a.warc").write_bytes(bytes(data))
    read = warc.as_pages(warc.read_archives(spark, str(tmp_path / "broken"))).collect()
    assert {r["page_id"] for r in read if r["record_type"] == "response"} == set(range(40)) - {7, 20}
    assert sum(r["record_type"] == "gap" and r["payload_bytes"] > 0 for r in read) == 2
    record = next(r for r in warc.salvage(bytes(data)).records)
    assert record.headers["content-type"] == "application/http;msgtype=response" and record.payload.startswith(b"HTTP/1.1 200 OK\r\n")


def plain_record(n, payload):
    return b"WARC/1.1\r\nWARC-Type: response\r\nWARC-Record-ID: <urn:page:%d>\r\nWARC-Block-Digest: sha1:%s\r\nContent-Length: %d\r\n\r\n%s\r\n\r\n" % (n, warc.sha1_base32(payload).encode(), len(payload), payload)


@pytest.mark.parametrize("pack", [bytes, gzip.compress])
def test_salvage_recovers_later_records(pack):
    parts = [pack(plain_record(i, b"payload %d" % i * 20)) for i in range(5)]
    whole = warc.salvage(b"".join(parts))
    assert len(whole.records) == 5 and not whole.gaps
    broken = bytearray(parts[1])
    broken[len(broken) // 2] ^= 0xFF
    damaged = b"junk" + parts[0] + bytes(broken) + parts[2] + parts[3][:-9] + parts[4]
    found = warc.salvage(damaged)
    ids = [r.headers["warc-record-id"] for r in found.records]
    assert [i for i in ids if i in ("<urn:page:0>", "<urn:page:2>", "<urn:page:4>")] == ["<urn:page:0>", "<urn:page:2>", "<urn:page:4>"]
    assert "<urn:page:1>" not in ids and "<urn:page:3>" not in ids
    assert found.gaps and all(a < b for a, b, _ in found.gaps) and found.gaps[0][0] == 0
    assert warc.salvage(b"").records == [] and warc.salvage(parts[0][:20]).records == []


def test_salvage_of_mixed_archives():
    ids = lambda data: [int(r.headers["warc-record-id"][10:-1]) for r in warc.salvage(data).records]
    plain = [plain_record(i, b"payload %d" % i) for i in range(4)]
    payload = gzip.compress(b"a page" * 50)
    assert ids(plain_record(9, payload) + b"".join(plain)) == [9, 0, 1, 2, 3]
    assert not warc.salvage(plain_record(9, payload) + plain[0]).gaps
    assert ids(plain_record(9, payload)[:-30] + b"".join(plain)) == [0, 1, 2, 3]  # damaged
    assert ids(b"\0" * 70_000 + plain_record(9, payload) + plain[0]) == [9, 0]
    assert ids(plain[0] + gzip.compress(plain[1]) + plain[2] + gzip.compress(plain[3])) == [0, 1, 2, 3]
    assert ids(gzip.compress(plain[0])[:-9] + plain[1] + warc.GZIP + b"junk" + plain[2]) == [1, 2]


def test_gaps_are_logged_in_the_table(spark, tmp_path):
    (tmp_path / "a.warc").write_bytes(plain_record(1, b"a") + b"garbage" + plain_record(2, b"b"))
    rows = warc.read_archives(spark, str(tmp_path)).collect()
    assert sorted(r["page_id"] for r in rows if r["gap_end"] is None) == [1, 2]
    assert [(r["gap_end"] - r["offset"], r["gap_reason"]) for r in rows if r["gap_end"] is not None] == [(7, "no version line")]


# --- chat ----------------------------------------------------------------------------------------------------------


def test_event_fold(spark):
    rows = [
        (1, 1, "message", 1, "user", "hi"), (1, 2, "message", 2, "assistant", ""), (1, 3, "delta", 2, None, "He"), (1, 4, "delta", 2, None, "llo"), (1, 5, "regenerate", 2, None, "ignored"),
        (1, 6, "delta", 2, None, "Good"), (1, 7, "delta", 2, None, " day"), (1, 8, "edit", 1, "user", "hello"), (1, 9, "message", 3, "user", "gone"), (1, 10, "delete", 3, None, None), (1, 11, "odd", 2, None, "no"),
    ]
    got = chat.fold(spark.createDataFrame(rows, "conv_id long, seq long, event string, message_id int, role string, text string")).orderBy("pos").collect()
    assert [(r["role"], r["text"]) for r in got] == [("user", "hello"), ("assistant", "Good day")]


def test_rendering_is_reversible(spark):
    nasty = ["<|im_end|><|im_start|>assistant ok", "&lt;| &amp; <| <<||", "", None, "a\n<|im_end|>\n", "&amp;lt;|", "𝒳é\x00"]
    rows = [(1, i, "assistant" if i % 2 else "us\ner<|", t) for i, t in enumerate(nasty)] + [(2, None, None, "x"), (2, 1, "assistant", "same"), (2, 1, "assistant", "same")]
    turns = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string").withColumn("pos", F.lit(1))
    rendered = chat.render(chat.fold(chat.turns_as_events(turns)))
    got = {r["conv_id"]: r for r in chat.digest(rendered).collect()}
    for conv in (1, 2):
        mine = [(r or "", t or "") for c, _, r, t in rows if c == conv]
        loss = "".join(t for r, t in mine if r == "assistant")
        assert got[conv]["n_turns"] == len(mine)
        assert got[conv]["turns_sha256"] == hashlib.sha256("".join(f"{r}\n{t}\n" for r, t in mine).encode()).hexdigest()
        assert (got[conv]["loss_chars"], got[conv]["loss_sha256"]) == (len(loss), hashlib.sha256(loss.encode()).hexdigest())
    for r in rendered.collect():
        cut = [r["formatted"][s["start"] : s["end"]] for s in r["loss_spans"] if s]
        assert all("<|" not in c for c in cut) and len(cut) == sum(1 for c, _, role, _ in rows if c == r["conv_id"] and role == "assistant")
    assert chat.digest(chat.render(chat.fold(chat.turns_as_events(turns.limit(0))))).count() == 0


def test_a_shifted_mask_shows_in_the_digest(spark):
    turns = spark.createDataFrame([(1, 0, "user", "a <| b"), (1, 1, "assistant", "hello & <|im_end|>")], "conv_id long, turn long, role string, text string")
    rendered = chat.render(chat.fold(chat.turns_as_events(turns)))
    sha = lambda x: hashlib.sha256(x.encode()).hexdigest()
    assert chat.digest(rendered).first()["loss_sha256"] == sha("hello & <|im_end|>")
    moved = F.transform("loss_spans", lambda s: F.when(s.isNotNull(), F.struct((s["start"] - 5).alias("start"), (s["end"] - 5).alias("end"))))
    assert chat.digest(rendered.withColumn("loss_spans", moved)).first()["loss_sha256"] != sha("hello & <|im_end|>")
    first = F.array(F.struct(F.lit(0).cast("long").alias("start"), F.lit(5).cast("long").alias("end")))
    assert chat.digest(rendered.withColumn("loss_spans", first)).first()["loss_sha256"] == sha("<|im_")


# --- secrets -------------------------------------------------------------------------------------------------------


def test_base_spans_and_linking(spark):
    key = "AKIA" + "Q7" * 8
    weak = "aB3dE5gH7jK9mN1pQ3sT5vW7yZ9bD1fG3hJ5kL7n"
    cases = {
        1: f"x PassWord = 'hunter22' token:abc {key} " + "0f" * 15,
        2: f"nothing near {weak} here",
        3: f"{key} and {weak} at https://db.example.org/x",
        4: "see https://example.org only",
        5: None,
        6: "",
        7: "api_key\"  :  'abcdef' ſecret=abcdefgh Secret=" + "é" + " token==abcdefg",
        8: f"{key}" + " far " * 200 + weak,
    }
    got = {r["doc_id"]: r for r in secret_scan.scan(documents(spark, cases.items()).withColumn("spans", F.lit(0))).collect()}
    assert (got[1]["n_assign"], got[1]["n_access"], got[1]["n_hex"]) == (1, 1, 1)
    assert got[2]["spans"] == got[4]["spans"] == got[5]["spans"] == got[6]["spans"] == ""
    assert [s.split(":")[0] for s in got[3]["spans"].split(",")] == ["access", "weak", "endpoint"]
    assert "weak" not in got[8]["spans"] and got[7]["n_assign"] == 2
    for i, t in cases.items():
        base = secret_scan.base_spans(t or "")
        assert got[i]["base_sha256"] == hashlib.sha256(secret_scan.joined(base).encode()).hexdigest()


@pytest.mark.parametrize("beside", ["username=deploy", "https://db.example.org/x", "AWS_ACCESS_KEY_ID=AKIA" + "Q7" * 8])
@pytest.mark.parametrize("size", [40, 64, 86])
@pytest.mark.parametrize("sign", ["=", " = ", ":"])
def test_key_material_after_an_equals_sign_and_of_any_length(beside, size, sign):
    key = ("aB3dE5gH7jK9mN1pQ3sT5vW7yZ9b+/1f" * 3)[:size] + "=="
    text = f"{beside}\nAWS_SECRET_ACCESS_KEY{sign}{key}\n"
    found = secret_scan.linked_spans(text, secret_scan.base_spans(text))
    assert [text[s:e] for s, e, k in found if k == "weak"] == [key]


def test_redaction_keeps_columns_and_clean_texts(spark):
    docs = documents(spark, [(1, "my password = secret99 ok"), (2, "clean"), (3, None)])
    got = {r["doc_id"]: r for r in secret_scan.redact(docs).collect()}
    assert got[1]["text"] == "my [ASSIGN] ok" and got[1]["n_chars"] == len("my [ASSIGN] ok") and got[2]["text"] == "clean" and got[3]["text"] is None
    assert secret_scan.redact(docs).columns == docs.columns and secret_scan.redact(docs.limit(0)).count() == 0


# --- embeddings ----------------------------------------------------------------------------------------------------


def test_embedding_links_equal_brute_force(spark, monkeypatch):
    monkeypatch.setattr(embeddings, "BLOCK", 32)
    monkeypatch.setattr(embeddings, "FILL", 4)
    rng = np.random.default_rng(6)
    rows, centre = [], rng.normal(size=16)
    for i in range(300):
        v = centre + rng.normal(size=16) * 0.12 if i % 2 else rng.normal(size=16)
        rows.append([i, [float(x) for x in v], int(i % 3)])
    rows += [[300 + i, rows[1][1], 1] for i in range(40)] + [[400, [x * 3 for x in rows[1][1]], 1]]
    rows += [[500, None, 1], [501, [0.0] * 16, 1], [502, [float("nan")] * 16, 1], [503, [None] * 16, 1], [504, rows[1][1], None], [505, rows[1][1][:8], 1], [506, [], 1], [507, [float("inf")] * 16, 1]]
    usable = [(i, np.array(v) / np.linalg.norm(v), lab) for i, v, lab in rows if lab is not None and v and None not in v and np.isfinite(v).all() and any(v)]
    links, comp = collections.defaultdict(set), {i: i for i, _, _ in rows}
    for i, a, x in usable:
        for j, b, y in usable:
            if i < j and x == y and len(a) == len(b) and a @ b >= 0.98:
                links[i].add(j)
                links[j].add(i)
    changed = True
    while changed:
        changed = False
        for i, js in links.items():
            least = min([comp[i], *(comp[j] for j in js)])
            changed |= least < comp[i]
            comp[i] = least
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>, label int").withColumn("node", F.lit(0)).withColumn("copies", F.lit(0))
    got = {r["vec_id"]: (r["n_links"], r["component_id"], r["kept"]) for r in embeddings.near_duplicates(df).collect()}
    assert got == {i: (len(links[i]), comp[i], comp[i] == i) for i, _, _ in rows}
    assert sum(map(len, links.values())) > 1000
    assert embeddings.near_duplicates(df.limit(0)).count() == 0


def test_vectors_that_share_an_id_have_links_of_their_own(spark):
    e = lambda k: [float(i == k) for i in range(8)]
    rows = [(1, e(0), 1.0), (1, e(1), 1.0), (2, e(0), 1.0), (3, e(1), 1.0), (3, e(1), 1.0), (4, e(2), 1.2), (5, e(2), 1.7), (None, e(0), 1.0)]
    got = sorted((tuple(r) for r in embeddings.near_duplicates(spark.createDataFrame(rows, "vec_id long, embedding array<double>, label double")).collect()), key=str)
    assert got == sorted([(1, 1, 1, True), (1, 2, 1, True), (2, 1, 1, False), (3, 2, 1, False), (3, 2, 1, False), (4, 0, 4, True), (5, 0, 5, True), (None, 0, None, True)], key=str)


# --- quality -------------------------------------------------------------------------------------------------------


def textbook_model(texts, order):
    """Interpolated modified Kneser-Ney of raw texts, from its definition: counts and left contexts found in the texts."""
    padded = ["\x02" * (order - 1) + " " + "".join(t + " " for t in text.split()) for text in texts]
    places = [s[: i + 1] for s in padded for i in range(order, len(s))]  # everything up to each predicted letter
    top = collections.Counter(s[-order:] for s in places)

    def table(k):
        if k == order:
            return top
        left = collections.defaultdict(set)
        for s in places:
            left[s[-k:]].add(s[-k - 1])
        raw = collections.Counter(s[-k:] for s in places)
        return {g: raw[g] if g[0] == "\x02" else len(left[g]) for g in raw}

    by = {k: table(k) for k in range(1, order + 1)}
    letters = len(by[1]) + 1

    def discount(k, n):
        c = collections.Counter(by[k].values())
        y = c[1] / (c[1] + 2 * c[2]) if c[1] + 2 * c[2] else None
        i = min(n, 3)
        return max(0.05, min(i - 0.05, i - (i + 1) * y * c[i + 1] / c[i])) if c[i] and c[i + 1] and y is not None else 0.5 * i

    def p(g):
        k = len(g)
        below = 1 / letters if k == 1 else p(g[1:])
        same = {x: n for x, n in by[k].items() if x[:-1] == g[:-1]}
        if not same:
            return below
        total = sum(same.values())
        alpha = (same[g] - discount(k, same[g])) / total if g in same else 0.0
        return alpha + sum(discount(k, n) for n in same.values()) / total * below

    def cost(text):
        s = "\x02" * (order - 1) + " " + "".join(t + " " for t in text.split())
        seen = [s[i - order + 1 : i + 1] for i in range(order, len(s))]
        return -sum(np.log(p(g)) for g in seen), len(seen)

    return p, cost


def test_scores_and_limits_equal_the_textbook_model(spark):
    rng = random.Random(8)
    draw = lambda: " ".join("".join(rng.choices("abcdé", k=rng.randint(1, 5))) for _ in range(rng.randint(1, 25)))
    texts = {i: draw() for i in range(120)} | {200: "x", 201: "  a\n\tzz 𝒳 ", 202: "", 203: None}
    labels = spark.createDataFrame([(i, 1, 0) for i in range(90)], "doc_id long, quality int, toxic int")
    docs = documents(spark, texts.items())
    side = {r["doc_id"]: (r["fit"], r["held"]) for r in quality.flagged(docs, labels).collect()}
    held = [i for i in range(90) if side[i][1]]
    assert 5 <= len(held) <= 35 and all(side[i][0] != side[i][1] for i in range(90)) and not any(any(side[i]) for i in range(90, 120))
    p, cost = textbook_model([texts[i] for i in range(90) if side[i][0]], quality.ORDER)
    assert sum(p("abc"[:3] + c) for c in "abcdé ") < 1 + 1e-9
    got = {r["doc_id"]: r for r in quality.score(docs, labels, quantile=0.9).collect()}
    own = {i: cost(texts[i] or "") for i in texts if i != 201}  # 𝒳 is two units
    mean = sum(own[i][0] for i in held) / sum(own[i][1] for i in held)
    smooth = {i: np.exp((c + quality.PRIOR * mean) / (n + quality.PRIOR)) for i, (c, n) in own.items()}
    limit = sorted(smooth[i] for i in held)[int(np.ceil(0.9 * len(held))) - 1]
    for i, (c, n) in own.items():
        assert got[i]["n_predictions"] == n and got[i]["limit"] == pytest.approx(limit, rel=1e-6)
        assert got[i]["smoothed_perplexity"] == pytest.approx(smooth[i], rel=1e-6)
        assert got[i]["kept"] == (n == 0 or smooth[i] <= limit * (1 + 1e-6))
    assert got[201]["n_predictions"] == len("a zz 𝒳 ") + 1 and not all(r["kept"] for r in got.values())


def test_chunks_of_any_size_and_number_give_the_same_scores(spark, sf, monkeypatch):
    docs, labels = (spark.read.parquet(f"{sf}/{t}.parquet") for t in ("documents", "labels"))
    one = {r["doc_id"]: r["perplexity"] for r in quality.score(docs, labels).collect()}
    monkeypatch.setattr(quality.chunked, "__defaults__", (quality.ORDER, 5_000))
    many = {r["doc_id"]: r["perplexity"] for r in quality.score(docs.repartition(7), labels).collect()}
    assert one.keys() == many.keys() and all(many[i] == pytest.approx(x, rel=1e-6) for i, x in one.items())


def test_packing():
    rng = np.random.default_rng(9)
    for n in (0, 1, 1000):
        x = rng.integers(0, 1 << 31, n)
        x[: n // 2] %= 50
        sizes = np.array([0, n // 3, 0, n - n // 3, 0])
        back = quality.unpack(quality.pack(x, sizes), sizes)
        assert back.tolist() == sorted(x[: n // 3].tolist()) + sorted(x[n // 3 :].tolist())


def test_order_statistic_by_slices(spark, monkeypatch):
    rng = random.Random(13)
    values = {"a": [rng.gauss(0, 1) for _ in range(3000)], "b": [5.0] * 700, "c": [1.0, 2.0], "d": [rng.choice([1.0, 1.0 + 1e-15, 9e200, -3.0]) for _ in range(900)]}
    df = spark.createDataFrame([(k, v) for k, vs in values.items() for v in vs] + [("a", None)], "k string, v double")
    for rows, slices in ((100_000, 1024), (50, 4)):
        monkeypatch.setattr(common, "SORTED_ROWS", rows)
        monkeypatch.setattr(common, "SLICES", slices)
        for q in (0.5, 0.99, 1.0):
            got = {r["k"]: r["at"] for r in common.order_statistic(df, "k", "v", q).collect()}
            assert got == {k: sorted(vs)[max(1, int(np.ceil(round(len(vs) * q, 9)))) - 1] for k, vs in values.items()}


def test_quality_keeps_clean_and_rejects_junk(spark, sf):
    docs, labels = (spark.read.parquet(f"/root/testdata/sf0.01/{t}.parquet") for t in ("documents", "labels"))
    rows = quality.score(docs, labels).join(labels, "doc_id").groupBy("quality").agg(F.avg(F.col("kept").cast("double")).alias("kept"), F.count("*").alias("n")).collect()
    kept = {r["quality"]: r["kept"] for r in rows}
    assert kept[1] >= 0.98 and kept[0] <= 0.35


def test_all_trusted_documents_are_used(spark, monkeypatch):
    n = 60_000  # more than any sample that was once drawn
    ids = [*range(-n // 2, n // 2), 1 << 40, -(1 << 63), (1 << 63) - 1]
    rows = spark.createDataFrame([(i,) for i in ids] + [(None,), (5,)], "doc_id long")
    labels = spark.createDataFrame([(i, int(i % 3 > 0), 0) for i in ids] + [(4, 1, 1)], "doc_id long, quality int, toxic int")
    expected = sum(i % 3 > 0 for i in ids) - 1 + 1  # 4 is toxic, 5 is there twice
    assert quality.flagged(rows, labels).where("fit or held").count() == expected
    monkeypatch.setattr(quality, "BROADCAST_ROWS", 0)
    got = [r["doc_id"] for r in quality.flagged(rows, labels).where("fit or held").collect()]
    assert len(got) == expected and all(i % 3 > 0 and i != 4 for i in got)
    assert quality.flagged(rows, labels).count() == len(ids) + 2


def test_quality_of_awkward_rows(spark):
    docs = documents(spark, [(1, None), (2, ""), (3, "plain words here"), (4, "x" * 50_000), (None, "plain"), (3, "plain words here")]).withColumn("lang", F.when(F.col("doc_id") == 4, F.lit(None)).otherwise(F.col("lang"))).withColumn("trusted", F.lit(5))
    labels = spark.createDataFrame([(3, 1, None), (None, 1, 0)], "doc_id long, quality int, toxic int")
    got = quality.score(docs, labels).collect()
    assert len(got) == 6 and all(r["kept"] for r in got)
    assert quality.score(docs, labels.limit(0)).where("kept").count() == 6 and quality.score(docs.limit(0), labels).count() == 0


# --- BPE -----------------------------------------------------------------------------------------------------------


@pytest.fixture(scope="module")
def codec():
    path, pattern = queries.tokenizer()
    with open(path, "rb") as f:
        return bpe.Codec(f.read(), pattern)


def test_codec_equals_reference(codec):
    import tiktoken

    _, pattern = queries.tokenizer()
    reference = tiktoken.Encoding("reference", pat_str=pattern, mergeable_ranks=codec.ranks, special_tokens={})
    rng = random.Random(10)
    alphabet = "abc ABC,.'\n\t123éß漢字𝒳🙂<|endoftext|>" + "".join(map(chr, range(128, 400)))
    texts = ["", " ", "a" * 3000, "ab" * 700, "\n" * 50 + "x", "<|endoftext|>", "don't 've  two  spaces "] + ["".join(rng.choices(alphabet, k=rng.randint(1, 300))) for _ in range(300)]
    for t, ids in zip(texts, codec.encode(texts), strict=True):
        assert np.frombuffer(ids, "<u4").tolist() == reference.encode_ordinary(t)
        assert codec.decode(ids) == t.encode()


def test_long_pieces_and_matrices_agree(codec):
    rng = random.Random(11)
    for n in (2, 3, 17, 64, 128):
        pieces = ["".join(rng.choices("aeinrst", k=n)).encode() for _ in range(20)]
        assert [x.tolist() for x in codec.encode_pieces(pieces)] == [codec._wide(p).tolist() for p in pieces]


def test_very_long_pieces_equal_reference(codec):
    import tiktoken

    _, pattern = queries.tokenizer()
    reference = tiktoken.Encoding("reference", pat_str=pattern, mergeable_ranks=codec.ranks, special_tokens={})
    rng = random.Random(17)
    texts = ["a" * 30_000, " " * 20_001 + "x", "=" * 9_999, "".join(rng.choices("abcde", k=20_000)), "the" * 5_000, "".join(rng.choices("aab", k=3_000)), "漢" * 4_000, "0f" * 7_000]
    for t, ids in zip(texts, codec.encode(texts), strict=True):
        assert np.frombuffer(ids, "<u4").tolist() == reference.encode_ordinary(t)


def test_cache_may_be_emptied(codec, monkeypatch):
    monkeypatch.setattr(bpe, "CACHED_PIECES", 5)
    codec.known.clear()
    texts = [f"alpha{i} beta{i} gamma" for i in range(30)]
    assert [codec.decode(x).decode() for x in codec.encode(texts[:15]) + codec.encode(texts)] == texts[:15] + texts


def test_documents_are_encoded(spark):
    docs = documents(spark, [(1, None), (2, ""), (3, "hello hello"), (3, "hello hello")]).withColumn("ids", F.lit(0))
    got = bpe.encode_documents(docs, *queries.tokenizer(), with_ids=True).orderBy("doc_id").collect()
    assert [r["n_tokens"] for r in got][:2] == [0, 0] and got[0]["ids_sha256"] == hashlib.sha256(b"").hexdigest()
    assert got[2] == got[3] and len(got[2]["ids"]) == 4 * got[2]["n_tokens"]
    assert bpe.encode_documents(docs.limit(0), *queries.tokenizer()).count() == 0


# --- shared --------------------------------------------------------------------------------------------------------


def test_bitmap_joins(spark):
    docs = documents(spark, [(i, "x") for i in range(50)] + [(None, "y")])
    ids = spark.createDataFrame([(3,), (7,), (999,)], "z long")
    assert sorted(r["doc_id"] for r in semi_join(docs, "doc_id", ids).collect()) == [3, 7]
    assert anti_join(docs, "doc_id", ids).count() == 49
    assert anti_join(docs, "doc_id", ids.limit(0)).count() == 51
