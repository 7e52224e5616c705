"""DuckDB formulations of the corpus, the estimators and the decoder, as common table expressions.

They are written differently from the Spark plans where that is possible: theta anti-joins for maximal
matches, recursive queries for the greedy and the best cut.
"""

from __future__ import annotations

from spaceless.functions.scripts import LETTERS, SCRIPT, SENTENCE, TOKEN
from spaceless.operators.corpus import FUNCTION_WORDS, PIECE, TEST_SENTENCES, THRESHOLDS, WRAP

HIRAGANA, KATAKANA, KANJI = (rf"\x{{{a}}}-\x{{{b}}}" for a, b in (("3041", "309F"), ("30A0", "30FF"), ("4E00", "9FFF")))
RUNS = rf"[{KANJI}\x{{3005}}]+|[{HIRAGANA}]+|[{KATAKANA}\x{{FF66}}-\x{{FF9F}}]+|[A-Za-z]+|[0-9]+|(?s:.)"


def base(lang: str = "en", projected: bool = True) -> str:
    """toks, gold, corpus, test, base_list, lists, t1 of a language."""
    word = f"""CASE WHEN lower(t.w) IN (SELECT w FROM func) THEN translate(lower(t.w), '{LETTERS}', '{SCRIPT["hiragana"]}')
        WHEN substr(t.w, 1, 1) <> lower(substr(t.w, 1, 1)) THEN translate(lower(t.w), '{LETTERS}', '{SCRIPT["katakana"]}')
        ELSE translate(lower(t.w), '{LETTERS}', '{SCRIPT["kanji"]}') END"""
    return f"""
raw_sentences AS (SELECT doc_id, unnest(l) AS raw, unnest(range(len(l))) AS sent_id FROM (
    SELECT doc_id, regexp_extract_all(text, '{SENTENCE}') AS l FROM documents WHERE text IS NOT NULL AND lang = '{lang}')),
toks AS MATERIALIZED (SELECT doc_id, CAST(sent_id + k // {WRAP} * {PIECE} AS BIGINT) AS sent_id, w, k % {WRAP} AS k, split FROM (SELECT doc_id, sent_id, unnest(ws) AS w, unnest(range(len(ws))) AS k,
    CASE WHEN doc_id % 20 < 9 THEN 'train0' WHEN doc_id % 20 < 18 THEN 'train1' ELSE 'pool' END AS split FROM (
    SELECT doc_id, sent_id, regexp_extract_all(raw, '{TOKEN}') AS ws FROM raw_sentences))),
func AS MATERIALIZED (SELECT lower(w) AS w FROM toks WHERE split = 'train0' AND regexp_matches(w, '^\\p{{L}}+$')
    GROUP BY lower(w) ORDER BY count(*) DESC, lower(w) LIMIT {FUNCTION_WORDS}),
corpus AS MATERIALIZED (SELECT doc_id, sent_id, split, list(w ORDER BY k) AS words, string_agg(w, '' ORDER BY k) AS text FROM (
    SELECT doc_id, sent_id, split, k, {word if projected else "t.w"} AS w FROM toks t) GROUP BY ALL),
gold AS (SELECT doc_id, sent_id, split, unnest(words) AS w, unnest(range(len(words))) AS k FROM corpus),
test AS MATERIALIZED (SELECT * FROM corpus WHERE split = 'pool' ORDER BY md5(doc_id || '-' || sent_id), doc_id, sent_id LIMIT {TEST_SENTENCES}),
base_list AS MATERIALIZED (SELECT w, count(*) AS n0 FROM gold WHERE split = 'train0' GROUP BY w),
lists AS (SELECT k, w, n0 FROM base_list, (SELECT unnest([{", ".join(map(str, THRESHOLDS))}]) AS k) WHERE n0 >= k),
t1 AS MATERIALIZED (SELECT text, count(*) AS mult FROM corpus WHERE split = 'train1' GROUP BY text)"""


def matches(name: str, texts: str, words: str) -> str:
    """name(text, mult, b, e, w) of all places of ``words`` (w) in ``texts`` (text, mult)."""
    return f"""
{name}_probe AS (SELECT text, mult, b, b + k AS e, substr(text, CAST(b + 1 AS BIGINT), CAST(k AS BIGINT)) AS w FROM (
    SELECT text, mult, unnest(range(length(text))) AS b FROM {texts}), (SELECT DISTINCT length(w) AS k FROM {words}) WHERE b + k <= length(text)),
{name} AS MATERIALIZED (SELECT p.* FROM {name}_probe p SEMI JOIN {words} d ON p.w = d.w)"""


def maximal(name: str, found: str) -> str:
    return f"""
{name} AS (SELECT m.* FROM {found} m WHERE NOT EXISTS (SELECT 1 FROM {found} o WHERE o.text = m.text AND o.b <= m.b AND m.e <= o.e AND o.e - o.b > m.e - m.b))"""


def greedy(name: str, found: str, direction: str = "ltr") -> str:
    """name(text, mult, w): the greedy cut by recursive jumps."""
    if direction == "ltr":
        far, start, stop, step, hit = "max(e) AS far", "0", "j.at < length(j.text)", "j.at + 1", "b"
    else:
        far, start, stop, step, hit = "min(b) AS far", "length(text)", "j.at > 0", "j.at - 1", "e"
    took = "substr(j.text, CAST(j.at + 1 AS BIGINT), CAST(l.far - j.at AS BIGINT))" if direction == "ltr" else "substr(j.text, CAST(l.far + 1 AS BIGINT), CAST(j.at - l.far AS BIGINT))"
    return f"""
{name}_long AS MATERIALIZED (SELECT text, {hit} AS at, {far} FROM {found} GROUP BY text, {hit}),
{name}_jump AS (SELECT text, CAST({start} AS BIGINT) AS at, CAST(NULL AS VARCHAR) AS w FROM (SELECT DISTINCT text FROM {found})
    UNION ALL SELECT j.text, CAST(CASE WHEN l.far IS NULL THEN {step} ELSE l.far END AS BIGINT), CASE WHEN l.far IS NULL THEN NULL ELSE {took} END
    FROM {name}_jump j LEFT JOIN {name}_long l ON l.text = j.text AND l.at = j.at WHERE {stop}),
{name} AS (SELECT j.text, t.mult, j.w FROM {name}_jump j JOIN (SELECT DISTINCT text, mult FROM {found}) t ON t.text = j.text WHERE j.w IS NOT NULL)"""


def counted(rows: str, words: str) -> str:
    return f"SELECT d.w, CAST(coalesce(sum(r.mult), 0) AS BIGINT) AS n FROM {words} d LEFT JOIN {rows} r ON r.w = d.w GROUP BY d.w"


def harvest(name: str, texts: str, runs: str = RUNS, dropped: str = f"^[{HIRAGANA}]") -> str:
    return f"""
{name} AS MATERIALIZED (SELECT w, CAST(sum(mult) AS BIGINT) AS n FROM (SELECT mult, unnest(regexp_extract_all(text, '{runs}')) AS w FROM {texts})
    WHERE NOT regexp_matches(w, '{dropped}') GROUP BY w)"""


def recount(name: str, texts: str, own: str) -> str:
    """name(config, w, n) of the words of the cuts after ``own``."""
    return f"\n{name} AS MATERIALIZED (SELECT '' AS config, w, CAST(sum(mult) AS BIGINT) AS n FROM {own}cut JOIN {texts} USING (text) GROUP BY w)"


def out_spans(name: str, own: str) -> str:
    """name(doc_id, sent_id, b, e, hit): spans of the test sentences' cuts after ``own``, and whether they are gold."""
    return f"""
{name} AS MATERIALIZED (SELECT t.doc_id, t.sent_id, c.b, c.e, CASE WHEN g.b IS NULL THEN 0 ELSE 1 END AS hit FROM test t JOIN {own}cut c ON c.text = t.text
    LEFT JOIN test_spans g ON g.doc_id = t.doc_id AND g.sent_id = t.sent_id AND g.b = c.b AND g.e = c.e)"""


def stages(passes: int) -> list[str]:
    """f0 … (config, w, n) from f0, s0 … (models), e0_cut … and o0 … (test sentences) of re-estimation."""
    parts = []
    for i in range(passes + 1):
        parts += [model(f"f{i}", f"s{i}"), viterbi("test", f"s{i}", f"e{i}_"), out_spans(f"o{i}", f"e{i}_")]
        if i < passes:
            parts += [viterbi("t1", f"s{i}", f"r{i}_"), recount(f"f{i + 1}", "t1", f"r{i}_")]
    return parts


def changes(i: int) -> str:
    """c{i}(change, verdict, n) between the cuts o{i} and the next stage's: regions between common boundaries whose words differ."""
    a, b = f"o{i}", f"o{i + 1}"
    return f"""
c{i}_every AS (SELECT doc_id, sent_id, b, 1 AS side, hit FROM {a} UNION ALL SELECT doc_id, sent_id, b, 2, hit FROM {b}),
c{i}_common AS MATERIALIZED (SELECT x.doc_id, x.sent_id, x.b FROM {a} x JOIN {b} y ON x.doc_id = y.doc_id AND x.sent_id = y.sent_id AND x.b = y.b),
c{i}_regions AS (SELECT e.doc_id, e.sent_id, (SELECT max(c.b) FROM c{i}_common c WHERE c.doc_id = e.doc_id AND c.sent_id = e.sent_id AND c.b <= e.b) AS region,
    count(*) FILTER (WHERE side = 1) AS x, count(*) FILTER (WHERE side = 2) AS y, sum(CASE WHEN side = 2 THEN hit ELSE -hit END) AS gain FROM c{i}_every e GROUP BY ALL),
c{i} AS (SELECT CASE WHEN x = y THEN 'moved' WHEN x < y THEN 'subdivided' ELSE 'merged' END AS change, CASE WHEN gain > 0 THEN 'good' WHEN gain < 0 THEN 'bad' ELSE 'neutral' END AS verdict, count(*) AS n
    FROM c{i}_regions WHERE NOT (x = 1 AND y = 1) GROUP BY ALL)"""


LETTER_COUNTS = """
letter_counts AS MATERIALIZED (SELECT ch, CAST(sum(mult) AS BIGINT) AS n FROM (SELECT mult, unnest(string_split(text, '')) AS ch FROM t1) WHERE ch <> '' GROUP BY ch),
letter_costs AS MATERIALIZED (SELECT ch, n, CAST(round(-ln((n + 1) / (SELECT CAST(sum(n) + count(*) + 1 AS DOUBLE) FROM letter_counts)) * 1000000) AS BIGINT) AS cost FROM letter_counts),
unseen AS (SELECT CAST(round(ln(CAST(sum(n) + count(*) + 1 AS DOUBLE)) * 1000000) AS BIGINT) AS cost FROM letter_counts)"""


def model(freq: str, name: str = "m", config: str = "config") -> str:
    """name_facts and name_words of a frequency table (config, w, n)."""
    return f"""
{name}_facts AS MATERIALIZED (SELECT {config}, n_tokens, n_words, least(0.5, rare / (n_tokens + rare)) AS unk, greatest(1.01, lam) AS lam FROM (
    SELECT {config}, CAST(sum(n) AS DOUBLE) AS n_tokens, CAST(count(*) AS DOUBLE) AS n_words, CAST(greatest(count(*) FILTER (WHERE n <= 1), 1) AS DOUBLE) AS rare,
    CAST(sum(length(w) * n) AS DOUBLE) / CAST(sum(n) AS DOUBLE) AS lam FROM {freq} GROUP BY {config})),
{name}_words AS MATERIALIZED (SELECT {config}, w, n, CAST(round(-ln((1 - unk) * (n + 0.5::DOUBLE) / (n_tokens + 0.5::DOUBLE * n_words)) * 1000000) AS BIGINT) AS cost FROM {freq} JOIN {name}_facts USING ({config})),
{name}_lengths AS MATERIALIZED (SELECT {config}, k, CAST(round((lam - 1 - (k - 1) * ln(lam - 1) + ln(CAST(factorial(CAST(k - 1 AS INTEGER)) AS DOUBLE))) * 1000000) AS BIGINT) AS cost,
    CAST(round(-ln(unk) * 1000000) AS BIGINT) AS unlisted FROM {name}_facts, (SELECT unnest(range(1, 9)) AS k))"""


def viterbi(texts: str, name: str = "m", own: str = "", letters: str = "letter_costs", unseen: str = "(SELECT cost FROM unseen)") -> str:
    """best(config, text, cost, backs) and cut(config, text, b, e, w), their names after ``own``: one level of recursion for each letter, then back."""
    return f"""
{own}v_texts AS MATERIALIZED (SELECT DISTINCT text FROM {texts}),
{own}v_sums AS MATERIALIZED (SELECT text, pos, sum(c) OVER (PARTITION BY text ORDER BY pos) AS s FROM (
    SELECT text, pos, coalesce(l.cost, {unseen}) AS c FROM (SELECT text, unnest(range(1, length(text) + 1)) AS pos FROM {own}v_texts) x
    LEFT JOIN {letters} l ON l.ch = substr(x.text, CAST(x.pos AS BIGINT), 1)) UNION ALL SELECT text, 0, 0 FROM {own}v_texts),
{own}v_sizes AS MATERIALIZED (SELECT length(w) AS k FROM {name}_words WHERE length(w) < 16 UNION SELECT k FROM {name}_lengths UNION SELECT 16),
{own}v_spans AS NOT MATERIALIZED (SELECT text, b, b + k AS e, substr(text, CAST(b + 1 AS BIGINT), CAST(k AS BIGINT)) AS w FROM (SELECT text, length(text) AS size, unnest(range(length(text))) AS b FROM {own}v_texts), {own}v_sizes WHERE b + k <= size),
{own}v_listed AS MATERIALIZED (SELECT config, text, b, e, cost AS c FROM {own}v_spans JOIN {name}_words USING (w)
    UNION ALL SELECT l.config, s.text, s.b, s.b + length(l.w), l.cost FROM {own}v_spans s JOIN (SELECT * FROM {name}_words WHERE length(w) > 16) l ON substr(l.w, 1, 16) = s.w WHERE substr(s.text, CAST(s.b + 1 AS BIGINT), length(l.w)) = l.w),
{own}v_other AS (SELECT k.config, s.text, s.b, s.e, k.unlisted + k.cost + hi.s - lo.s AS c FROM {name}_lengths k JOIN (SELECT text, b, b + k AS e, k FROM (SELECT text, length(text) AS size, unnest(range(length(text))) AS b FROM {own}v_texts), (SELECT DISTINCT k FROM {name}_lengths) WHERE b + k <= size) s ON s.k = k.k
    JOIN {own}v_sums hi ON hi.text = s.text AND hi.pos = s.e JOIN {own}v_sums lo ON lo.text = s.text AND lo.pos = s.b
    ANTI JOIN {own}v_listed l ON l.config = k.config AND l.text = s.text AND l.b = s.b AND l.e = s.e),
{own}v_edges AS MATERIALIZED (SELECT config, text, e, list({{'b': b, 'c': CAST(c AS HUGEINT)}}) AS xs FROM (SELECT * FROM {own}v_listed UNION ALL SELECT * FROM {own}v_other) GROUP BY config, text, e),
{own}v_walk(config, text, e, best, backs) USING KEY (config, text) AS (SELECT config, text, CAST(0 AS BIGINT) AS e, [CAST(0 AS HUGEINT)] AS best, [CAST(0 AS HUGEINT)] AS backs FROM {own}v_texts, (SELECT config FROM {name}_facts)
    UNION ALL SELECT config, text, e, list_append(best, key // 1000000), list_append(backs, key % 1000000) FROM (
    SELECT w.config, w.text, w.e + 1 AS e, w.best, w.backs, list_min(list_transform(x.xs, lambda s: (w.best[s.b + 1] + s.c) * 1000000 + s.b)) AS key
    FROM {own}v_walk w JOIN {own}v_edges x ON x.config = w.config AND x.text = w.text AND x.e = w.e + 1)),
{own}best AS MATERIALIZED (SELECT config, text, CAST(best[e + 1] AS BIGINT) AS cost, backs FROM {own}v_walk WHERE e = length(text)),
{own}v_back AS (SELECT config, text, backs, CAST(backs[length(text) + 1] AS BIGINT) AS b, CAST(length(text) AS BIGINT) AS e FROM {own}best
    UNION ALL SELECT config, text, backs, CAST(backs[b + 1] AS BIGINT), b FROM {own}v_back WHERE b > 0),
{own}cut AS MATERIALIZED (SELECT config, text, b, e, substr(text, b + 1, e - b) AS w FROM {own}v_back)"""


GOLD_SPANS = """
test_spans AS (SELECT doc_id, sent_id, text, w, e - length(w) AS b, e FROM (
    SELECT doc_id, sent_id, text, w, sum(length(w)) OVER (PARTITION BY doc_id, sent_id ORDER BY k) AS e FROM (
    SELECT doc_id, sent_id, text, unnest(words) AS w, unnest(range(len(words))) AS k FROM test)))"""

#: std, sys, matched of each config from test_spans and cut.
ACCURACY = """
acc AS (SELECT config, CAST(any_value(std) AS BIGINT) AS std, CAST(sum(sys) AS BIGINT) AS sys, CAST(sum(matched) AS BIGINT) AS matched FROM (
    SELECT c.config, t.doc_id, t.sent_id, count(*) AS sys, count(g.b) AS matched FROM test t JOIN cut c ON c.text = t.text
    LEFT JOIN test_spans g ON g.doc_id = t.doc_id AND g.sent_id = t.sent_id AND g.b = c.b AND g.e = c.e GROUP BY ALL), (SELECT count(*) AS std FROM test_spans) GROUP BY config)"""
RATES = "std, sys, matched, round(matched / std, 6) AS recall, round(matched / sys, 6) AS precision, round(CASE WHEN matched = 0 THEN 0 ELSE 2.0::DOUBLE * (matched / sys) * (matched / std) / (matched / sys + matched / std) END, 6) AS f"


def query(*parts: str, select: str) -> str:
    return "WITH RECURSIVE" + ",".join(parts) + "\n" + select
