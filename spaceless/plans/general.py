"""The relational operators around the methods, on the given tables, and the streams: queries with their SQL."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from spaceless.plans.register import query
from spaceless.sources.tables import load_table
from spaceless.streaming import words as stream

WORDS = "(SELECT doc_id, lang, source, unnest(regexp_extract_all(text, '[\\p{L}\\p{N}]+')) AS w FROM documents)"


def tokens(spark, d):
    docs = load_table(spark, d, "documents")
    return docs.select("doc_id", "lang", "source", F.explode(F.regexp_extract_all("text", F.lit(r"[\p{L}\p{N}]+"), F.lit(0))).alias("w"))


@query("op_broadcast_join", "SELECT r_name, count(*) AS suppliers FROM supplier JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY r_name")
def op_broadcast_join(spark, d):
    s, n, r = (load_table(spark, d, t) for t in ("supplier", "nation", "region"))
    return s.join(F.broadcast(n), F.col("s_nationkey") == F.col("n_nationkey")).join(F.broadcast(r), F.col("n_regionkey") == F.col("r_regionkey")).groupBy("r_name").agg(F.count(F.lit(1)).alias("suppliers"))


@query("op_merge_join", "SELECT o_orderpriority, count(*) AS lines, CAST(sum(l_quantity) AS BIGINT) AS quantity FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1")
def op_merge_join(spark, d):
    line, orders = load_table(spark, d, "lineitem").select("l_orderkey", "l_quantity"), load_table(spark, d, "orders").select("o_orderkey", "o_orderpriority")
    return line.hint("merge").join(orders, F.col("l_orderkey") == F.col("o_orderkey")).groupBy("o_orderpriority").agg(F.count(F.lit(1)).alias("lines"), F.sum("l_quantity").cast("long").alias("quantity"))


@query("op_hash_join", "SELECT c_mktsegment, count(*) AS orders FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY 1")
def op_hash_join(spark, d):
    c, o = load_table(spark, d, "customer").select("c_custkey", "c_mktsegment"), load_table(spark, d, "orders").select("o_custkey")
    return o.join(c.hint("shuffle_hash"), F.col("o_custkey") == F.col("c_custkey")).groupBy("c_mktsegment").agg(F.count(F.lit(1)).alias("orders"))


@query("op_theta_join", "SELECT k, count(*) AS customers FROM customer JOIN (SELECT unnest([0, 1000, 5000]) AS k) ON c_acctbal >= k GROUP BY k")
def op_theta_join(spark, d):
    ks = spark.createDataFrame([(0,), (1000,), (5000,)], "k long")
    return load_table(spark, d, "customer").join(F.broadcast(ks), F.col("c_acctbal") >= F.col("k")).groupBy("k").agg(F.count(F.lit(1)).alias("customers"))


@query("op_range_join", "SELECT s_suppkey, count(*) AS customers FROM supplier JOIN customer ON c_nationkey = s_nationkey AND c_acctbal BETWEEN s_acctbal - 500 AND s_acctbal + 500 GROUP BY s_suppkey")
def op_range_join(spark, d):
    s = load_table(spark, d, "supplier").select("s_suppkey", "s_nationkey", "s_acctbal")
    c = load_table(spark, d, "customer").select("c_nationkey", "c_acctbal")
    near = F.col("c_acctbal").between(F.col("s_acctbal") - 500, F.col("s_acctbal") + 500)
    return s.join(c, (F.col("s_nationkey") == F.col("c_nationkey")) & near).groupBy("s_suppkey").agg(F.count(F.lit(1)).alias("customers"))


@query("op_asof_join", "SELECT e.event_id, CAST(max(p.event_id) AS BIGINT) AS last_purchase FROM (SELECT * FROM events WHERE event_type = 'click') e LEFT JOIN events p ON p.event_type = 'purchase' AND p.user_id = e.user_id AND p.event_id < e.event_id GROUP BY e.event_id")
def op_asof_join(spark, d):
    """The last purchase of the same user before each click: a running maximum over the union, no join."""
    events = load_table(spark, d, "events").where("event_type in ('click', 'purchase')")
    before = Window.partitionBy("user_id").orderBy("event_id").rowsBetween(Window.unboundedPreceding, -1)
    mark = F.when(F.col("event_type") == "purchase", F.col("event_id"))
    return events.withColumn("last_purchase", F.max(mark).over(before)).where("event_type = 'click'").select("event_id", "last_purchase")


@query("op_semi", "SELECT count(*) AS docs FROM documents SEMI JOIN labels USING (doc_id)")
def op_semi(spark, d):
    return load_table(spark, d, "documents").join(load_table(spark, d, "labels"), "doc_id", "left_semi").agg(F.count(F.lit(1)).alias("docs"))


@query("op_anti", "SELECT count(*) AS docs FROM documents ANTI JOIN labels USING (doc_id)")
def op_anti(spark, d):
    return load_table(spark, d, "documents").join(load_table(spark, d, "labels"), "doc_id", "left_anti").agg(F.count(F.lit(1)).alias("docs"))


@query("op_full_outer", "SELECT count(*) AS n, count(a.w) AS in_en, count(b.w) AS in_fr FROM (SELECT DISTINCT lower(w) AS w FROM " + WORDS + " WHERE lang = 'en') a FULL JOIN (SELECT DISTINCT lower(w) AS w FROM " + WORDS + " WHERE lang = 'fr') b ON a.w = b.w")
def op_full_outer(spark, d):
    one = lambda lang, name: tokens(spark, d).where(F.col("lang") == lang).select(F.lower("w").alias("w")).distinct().withColumn(name, F.lit(1))
    return one("en", "a").join(one("fr", "b"), "w", "full_outer").agg(F.count(F.lit(1)).alias("n"), F.count("a").alias("in_en"), F.count("b").alias("in_fr"))


@query("op_lateral", "SELECT lang, count(*) AS letters FROM (SELECT lang, unnest(string_split(text, '')) AS ch FROM documents) GROUP BY lang")
def op_lateral(spark, d):
    load_table(spark, d, "documents").createOrReplaceTempView("lateral_docs")
    return spark.sql("SELECT lang, count(*) AS letters FROM lateral_docs LATERAL VIEW explode(split(text, '')) t AS ch WHERE ch <> '' GROUP BY lang")


@query("op_rollup", "SELECT lang, source, count(*) AS docs, CAST(sum(n_chars) AS BIGINT) AS chars FROM documents GROUP BY ROLLUP (lang, source)")
def op_rollup(spark, d):
    return load_table(spark, d, "documents").rollup("lang", "source").agg(F.count(F.lit(1)).alias("docs"), F.sum("n_chars").alias("chars"))


@query("op_cube", "SELECT lang, quality, count(*) AS docs FROM documents JOIN labels USING (doc_id) GROUP BY CUBE (lang, quality)")
def op_cube(spark, d):
    return load_table(spark, d, "documents").join(load_table(spark, d, "labels"), "doc_id").cube("lang", "quality").agg(F.count(F.lit(1)).alias("docs"))


@query("op_grouping_sets", "SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY GROUPING SETS ((o_orderstatus), (o_orderpriority), ())")
def op_grouping_sets(spark, d):
    load_table(spark, d, "orders").createOrReplaceTempView("sets_orders")
    return spark.sql("SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM sets_orders GROUP BY GROUPING SETS ((o_orderstatus), (o_orderpriority), ())")


@query("op_pivot", "SELECT source, count(*) FILTER (WHERE lang = 'en') AS en, count(*) FILTER (WHERE lang = 'de') AS de, count(*) FILTER (WHERE lang = 'fr') AS fr, count(*) FILTER (WHERE lang = 'es') AS es FROM documents GROUP BY source")
def op_pivot(spark, d):
    names = ["en", "de", "fr", "es"]
    return load_table(spark, d, "documents").groupBy("source").pivot("lang", names).agg(F.count(F.lit(1))).select("source", *[F.coalesce(n, F.lit(0)).alias(n) for n in names])


RANKED = "(SELECT lang, w, n FROM (SELECT lang, lower(w) AS w, count(*) AS n FROM " + WORDS + " GROUP BY ALL))"


def ranked(spark, d):
    return tokens(spark, d).groupBy("lang", F.lower("w").alias("w")).agg(F.count(F.lit(1)).alias("n"))


@query("op_rank", "SELECT * FROM (SELECT lang, w, n, rank() OVER o AS r, dense_rank() OVER o AS dr, row_number() OVER (PARTITION BY lang ORDER BY n DESC, w) AS rn FROM " + RANKED + " WINDOW o AS (PARTITION BY lang ORDER BY n DESC)) WHERE rn <= 20")
def op_rank(spark, d):
    o = Window.partitionBy("lang").orderBy(F.desc("n"))
    rows = ranked(spark, d).withColumn("r", F.rank().over(o)).withColumn("dr", F.dense_rank().over(o))
    return rows.withColumn("rn", F.row_number().over(Window.partitionBy("lang").orderBy(F.desc("n"), "w"))).where("rn <= 20")


@query("op_running", "SELECT o_custkey, o_orderkey, count(*) OVER w AS orders_so_far, lag(o_orderkey) OVER w AS before, lead(o_orderkey) OVER w AS after FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderkey)")
def op_running(spark, d):
    w = Window.partitionBy("o_custkey").orderBy("o_orderkey")
    return load_table(spark, d, "orders").select("o_custkey", "o_orderkey", F.count(F.lit(1)).over(w).alias("orders_so_far"), F.lag("o_orderkey").over(w).alias("before"), F.lead("o_orderkey").over(w).alias("after"))


@query("op_topk", "SELECT w, n FROM (SELECT w, CAST(sum(n) AS BIGINT) AS n FROM " + RANKED + " GROUP BY w) ORDER BY n DESC, w LIMIT 50")
def op_topk(spark, d):
    return ranked(spark, d).groupBy("w").agg(F.sum("n").alias("n")).orderBy(F.desc("n"), "w").limit(50)


def _words_in(spark, d, lang):
    return ranked(spark, d).where(F.col("lang") == lang).select("w")


@query("op_union", "SELECT w FROM " + RANKED + " WHERE lang = 'de' UNION SELECT w FROM " + RANKED + " WHERE lang = 'es'")
def op_union(spark, d):
    return _words_in(spark, d, "de").union(_words_in(spark, d, "es")).distinct()


@query("op_intersect", "SELECT w FROM " + RANKED + " WHERE lang = 'en' INTERSECT SELECT w FROM " + RANKED + " WHERE lang = 'fr'")
def op_intersect(spark, d):
    return _words_in(spark, d, "en").intersect(_words_in(spark, d, "fr"))


@query("op_except", "SELECT w FROM " + RANKED + " WHERE lang = 'de' EXCEPT SELECT w FROM " + RANKED + " WHERE lang = 'en'")
def op_except(spark, d):
    return _words_in(spark, d, "de").exceptAll(_words_in(spark, d, "en")).distinct()


@query("op_string", "SELECT p_partkey, upper(p_name) AS up, reverse(p_name) AS back, length(p_name) AS n, instr(p_name, ' ') AS gap, replace(p_name, ' ', '') AS bare, md5(p_name) AS digest, starts_with(p_type, 'PROMO') AS promo FROM part")
def op_string(spark, d):
    p = F.col("p_name")
    return load_table(spark, d, "part").select("p_partkey", F.upper(p).alias("up"), F.reverse(p).alias("back"), F.length(p).alias("n"), F.instr(p, " ").alias("gap"), F.replace(p, F.lit(" "), F.lit("")).alias("bare"), F.md5(p.cast("binary")).alias("digest"), F.startswith("p_type", F.lit("PROMO")).alias("promo"))


@query("op_array", "SELECT vec_id, len(embedding) AS n, round(list_max(embedding), 4) AS hi, round(list_min(embedding), 4) AS lo, CAST(len(list_filter(embedding, lambda x: x > 0)) AS BIGINT) AS positive FROM embeddings")
def op_array(spark, d):
    e = F.col("embedding")
    return load_table(spark, d, "embeddings").select("vec_id", F.size(e).alias("n"), F.round(F.array_max(e).cast("double"), 4).alias("hi"), F.round(F.array_min(e).cast("double"), 4).alias("lo"), F.size(F.filter(e, lambda x: x > 0)).alias("positive"))


@query("op_json", "SELECT event_type, count(*) AS n, count(json_extract_string(props, '$.k')) AS with_k FROM events GROUP BY event_type")
def op_json(spark, d):
    return load_table(spark, d, "events").groupBy("event_type").agg(F.count(F.lit(1)).alias("n"), F.count(F.get_json_object("props", "$.k")).alias("with_k"))


@query("op_date", "SELECT year(o_orderdate) AS y, month(o_orderdate) AS m, count(*) AS n FROM orders GROUP BY ALL")
def op_date(spark, d):
    return load_table(spark, d, "orders").groupBy(F.year("o_orderdate").alias("y"), F.month("o_orderdate").alias("m")).agg(F.count(F.lit(1)).alias("n"))


@query("op_percentile", "SELECT lang, quantile_disc(n_chars, 0.5) AS median, mode FROM documents JOIN (SELECT lang, arg_max(source, (n, source)) AS mode FROM (SELECT lang, source, count(*) AS n FROM documents GROUP BY ALL) GROUP BY lang) USING (lang) GROUP BY ALL")
def op_percentile(spark, d):
    docs = load_table(spark, d, "documents")
    half = docs.groupBy("lang").agg(F.expr("percentile_disc(0.5) within group (order by n_chars)").cast("long").alias("median"))
    mode = docs.groupBy("lang", "source").count().groupBy("lang").agg(F.max_by("source", F.struct("count", "source")).alias("mode"))
    return half.join(mode, "lang")


@query("op_window_values", "SELECT c_custkey, CAST(ntile(4) OVER w AS BIGINT) AS quarter, round(percent_rank() OVER w, 6) AS pr, first_value(c_custkey) OVER w AS first, last_value(c_custkey) OVER (w ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS last FROM customer WINDOW w AS (PARTITION BY c_nationkey ORDER BY c_acctbal, c_custkey)")
def op_window_values(spark, d):
    w = Window.partitionBy("c_nationkey").orderBy("c_acctbal", "c_custkey")
    whole = w.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return load_table(spark, d, "customer").select("c_custkey", F.ntile(4).over(w).alias("quarter"), F.round(F.percent_rank().over(w), 6).alias("pr"), F.first("c_custkey").over(w).alias("first"), F.last("c_custkey").over(whole).alias("last"))


@query("op_listagg", "SELECT n_regionkey, string_agg(n_name, '|' ORDER BY n_name) AS names FROM nation GROUP BY n_regionkey")
def op_listagg(spark, d):
    return load_table(spark, d, "nation").groupBy("n_regionkey").agg(F.expr("listagg(n_name, '|') within group (order by n_name)").alias("names"))


@query("op_regression", "SELECT o_orderpriority, round(regr_slope(o_totalprice, o_custkey), 4) AS slope, count(*) AS n FROM orders GROUP BY o_orderpriority")
def op_regression(spark, d):
    return load_table(spark, d, "orders").groupBy("o_orderpriority").agg(F.round(F.regr_slope("o_totalprice", "o_custkey"), 4).alias("slope"), F.count(F.lit(1)).alias("n"))


@query("op_json_structs", "SELECT event_id, json_extract_string(props, '$.k') AS k, '{\"event_id\":' || event_id || ',\"kind\":\"' || event_type || '\"}' AS record FROM events")
def op_json_structs(spark, d):
    rows = load_table(spark, d, "events").withColumn("x", F.from_json("props", "k string"))
    return rows.select("event_id", F.col("x.k").alias("k"), F.to_json(F.struct("event_id", F.col("event_type").alias("kind"))).alias("record"))


@query("op_interval", "SELECT o_orderkey, strftime(o_orderdate + INTERVAL 1 MONTH + INTERVAL 36 HOUR, '%Y-%m-%d %H:%M:%S') AS due, date_diff('day', o_orderdate, o_orderdate + INTERVAL 1 MONTH) AS days FROM orders")
def op_interval(spark, d):
    later = F.expr("o_orderdate + INTERVAL 1 MONTH")
    return load_table(spark, d, "orders").select("o_orderkey", F.date_format(later + F.expr("INTERVAL 36 HOUR"), "yyyy-MM-dd HH:mm:ss").alias("due"), F.datediff(later, "o_orderdate").alias("days"))


@query("op_approx_top_k", "SELECT lang AS item, count(*) AS n FROM documents GROUP BY lang")
def op_approx_top_k(spark, d):
    """A frequent-items sketch; exact while the items fit into it, as languages do."""
    top = load_table(spark, d, "documents").agg(F.expr("approx_top_k(lang, 10, 1000)").alias("xs"))
    return top.select(F.inline("xs")).select("item", F.col("count").alias("n"))


@query("op_approx_distinct")
def op_approx_distinct(spark, d):
    return tokens(spark, d).groupBy("lang").agg(F.approx_count_distinct("w").alias("about"), F.hll_sketch_estimate(F.hll_sketch_agg("w")).alias("sketched"))


@query("op_sample", "SELECT lang, count(*) AS docs FROM documents WHERE substr(md5(CAST(doc_id AS VARCHAR)), 1, 1) = '0' GROUP BY lang")
def op_sample(spark, d):
    """A deterministic sample by md5 prefix: the sampling operator."""
    return load_table(spark, d, "documents").where(F.substring(F.md5(F.col("doc_id").cast("string").cast("binary")), 1, 1) == "0").groupBy("lang").agg(F.count(F.lit(1)).alias("docs"))


# --- streams -------------------------------------------------------------------------------------------------------

N_DOCS = "(SELECT count(*) FROM documents)"
TEXTS = f"texts AS (SELECT event_id, ts, user_id, d.text FROM (SELECT *, event_id % {N_DOCS} AS k FROM events) e JOIN documents d ON d.doc_id = e.k)"
TOKENS = "words AS (SELECT ts, user_id, unnest(regexp_extract_all(text, '[\\p{L}\\p{N}]+|[^\\s\\p{L}\\p{N}]')) AS w FROM texts)"


def texts(spark, d):
    docs = load_table(spark, d, "documents")
    return stream.text_stream(stream.event_stream(spark, d), docs, docs.count())


def _plain(df, *times):
    return df.select(*[F.date_format(c, "yyyy-MM-dd HH:mm:ss").alias(c) if c in times else c for c in df.columns])


@query("stream_tumbling_words", f"WITH {TEXTS}, {TOKENS} SELECT strftime(date_trunc('day', ts), '%Y-%m-%d %H:%M:%S') AS start, w, count(*) AS n FROM words GROUP BY ALL")
def stream_tumbling_words(spark, d):
    return _plain(stream.run_available(stream.tumbling(stream.words_of(texts(spark, d))), "complete", "tumbling"), "start")


@query("stream_sliding_words", f"WITH {TEXTS}, {TOKENS} SELECT strftime(start, '%Y-%m-%d %H:%M:%S') AS start, count(DISTINCT w) AS types, count(*) AS tokens FROM (SELECT w, time_bucket(INTERVAL '6 hours', ts) - i * INTERVAL '6 hours' AS start FROM words, (SELECT unnest([0, 1, 2, 3]) AS i)) GROUP BY ALL")
def stream_sliding_words(spark, d):
    counts = stream.run_available(stream.tumbling(stream.words_of(texts(spark, d)), "1 day", "6 hours"), "complete", "sliding")
    return _plain(counts.groupBy("start").agg(F.count(F.lit(1)).alias("types"), F.sum("n").alias("tokens")), "start")


#: Four batches by event_id. A batch drops what the batch before it has closed: windows that end an hour or more before the latest event known to that one.
LATE = """WITH dealt AS (SELECT ts, event_id % 4 AS k, date_trunc('hour', ts) AS start FROM events),
    marks AS (SELECT k, (SELECT max(d.ts) FROM dealt d WHERE d.k < b.k - 1) - INTERVAL '1 hour' AS mark FROM (SELECT DISTINCT k FROM dealt) b)
    SELECT strftime(start, '%Y-%m-%d %H:%M:%S') AS start, count(*) AS n FROM dealt JOIN marks USING (k) WHERE mark IS NULL OR start + INTERVAL '1 hour' > mark GROUP BY ALL"""


@query("stream_late_data", LATE)
def stream_late_data(spark, d):
    """Rows of windows that the watermark has passed are dropped; the SQL applies the same rule to batches."""
    return _plain(stream.kept_counts(stream.dealt_events(spark, d)), "start")


@query("stream_sessions", """WITH marked AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER w <= INTERVAL '30 minutes' THEN 0 ELSE 1 END AS fresh FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)),
    grouped AS (SELECT user_id, ts, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS g FROM marked)
    SELECT user_id, strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS start, strftime(max(ts) + INTERVAL '30 minutes', '%Y-%m-%d %H:%M:%S') AS "end", count(*) AS n FROM grouped GROUP BY user_id, g""")
def stream_sessions(spark, d):
    return _plain(stream.run_available(stream.sessions(stream.event_stream(spark, d)), "complete", "sessions"), "start", "end")


@query("stream_dedup", f"WITH {TEXTS} SELECT count(DISTINCT text) AS texts FROM texts")
def stream_dedup(spark, d):
    return stream.run_available(stream.deduplicated(texts(spark, d)), name="dedup").agg(F.count(F.lit(1)).alias("texts"))


@query("stream_new_words", f"WITH {TEXTS}, {TOKENS} SELECT w FROM words GROUP BY w HAVING count(*) >= 5")
def stream_new_words(spark, d):
    return stream.run_available(stream.new_words(stream.words_of(texts(spark, d))), name="new").select("w")


@query("stream_segmented")
def stream_segmented(spark, d):
    from spaceless.plans import register

    _, _, fitted = register.parts(spark, d)
    return stream.run_available(stream.segmented(texts(spark, d), fitted), name="segmented").select("event_id", "sent_id", "words")


@query("stream_incremental_counts", f"WITH {TEXTS}, {TOKENS} SELECT w, CAST(count(*) AS BIGINT) AS n FROM words GROUP BY w")
def stream_incremental_counts(spark, d):
    last = []
    stream.incremental_counts(stream.words_of(texts(spark, d)), lambda table, number: last.append(table))
    return last[-1].select("w", F.col("n").cast("long").alias("n"))
