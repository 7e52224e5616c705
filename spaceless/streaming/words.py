"""Streams: text events cut by a frozen model, windowed word counts, new-word detection, incremental re-estimation."""

from __future__ import annotations

from collections.abc import Callable, Iterator
from functools import partial

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from spaceless.functions import scripts
from spaceless.operators import decode, model
from spaceless.session import ship, written

EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"
DELAY = "1 hour"


def event_stream(spark: SparkSession, sf_dir: str, files_per_trigger: int = 1) -> DataFrame:
    """The events table as a file stream; ``ts`` becomes a timestamp in the session's zone, as watermarks need."""
    reader = ship(spark).readStream.schema(EVENTS).option("pathGlobFilter", "events.parquet").option("maxFilesPerTrigger", files_per_trigger)
    return reader.parquet(sf_dir).withColumn("ts", F.col("ts").cast("timestamp"))


def text_stream(events: DataFrame, docs: DataFrame, documents: int) -> DataFrame:
    """event_id, ts, user_id, text: each event carries the whole text of document ``event_id`` mod ``documents``."""
    carried = docs.select(F.col("doc_id").alias("__doc"), "text")
    return events.withColumn("__doc", F.col("event_id") % documents).join(carried, "__doc").select("event_id", "ts", "user_id", "text")


def words_of(texts: DataFrame) -> DataFrame:
    return texts.select("ts", "user_id", F.explode(scripts.gold_tokens(F.col("text"))).alias("w"))


def tumbling(words: DataFrame, size: str = "1 day", slide: str | None = None) -> DataFrame:
    """start, w, n of each window; with ``slide`` the windows overlap."""
    at = F.window("ts", size, slide) if slide else F.window("ts", size)
    counts = words.withWatermark("ts", DELAY).groupBy(at.alias("at"), "w").agg(F.count(F.lit(1)).alias("n"))
    return counts.select(F.col("at.start").alias("start"), "w", "n")


def dealt_events(spark: SparkSession, sf_dir: str, batches: int = 4) -> DataFrame:
    """The events as a stream of ``batches`` files, dealt by event_id, so that later batches hold late rows."""
    folder = written(spark.createDataFrame([], EVENTS), "dealt").inputFiles()
    root = folder[0].rpartition("/")[0] if folder else None
    events = spark.read.schema(EVENTS).parquet(f"{sf_dir}/events.parquet")
    for k in range(batches):
        events.where(F.col("event_id") % batches == k).coalesce(1).write.mode("append").parquet(root)
    reader = ship(spark).readStream.schema(EVENTS).option("pathGlobFilter", "*.parquet").option("maxFilesPerTrigger", 1)
    return reader.parquet(root).withColumn("ts", F.col("ts").cast("timestamp"))


def kept_counts(events: DataFrame, size: str = "1 hour") -> DataFrame:
    """start, n: rows of each window that weren't dropped as late, as the last update of the window says."""
    counts = events.withWatermark("ts", DELAY).groupBy(F.window("ts", size).alias("at")).agg(F.count(F.lit(1)).alias("n"))
    updates = run_available(counts.select(F.col("at.start").alias("start"), "n"), "update", "late")
    return updates.groupBy("start").agg(F.max("n").alias("n"))


def sessions(texts: DataFrame, gap: str = "30 minutes") -> DataFrame:
    """user_id, start, end, n of each user's sessions."""
    rows = texts.withWatermark("ts", DELAY).groupBy(F.session_window("ts", gap).alias("at"), "user_id").agg(F.count(F.lit(1)).alias("n"))
    return rows.select("user_id", F.col("at.start").alias("start"), F.col("at.end").alias("end"), "n")


def deduplicated(texts: DataFrame) -> DataFrame:
    """Texts not seen within the watermark delay before."""
    return texts.withWatermark("ts", DELAY).dropDuplicatesWithinWatermark(["text"])


def segmented(texts: DataFrame, fitted: model.Model) -> DataFrame:
    """event_id, sent_id, ts, words: each sentence without its spaces, cut by a frozen model (stateless)."""
    ice = decode.frozen(fitted)
    if ice is None:
        raise ValueError("the lexicon is too large to freeze; segment the batches of foreachBatch instead")
    held = texts.sparkSession.sparkContext.broadcast(ice)

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for rows in batches:
            distinct = rows["text"].unique().tolist()
            cut = {t: [t[a:b] for a, b in zip(starts, [*starts[1:], len(t)], strict=True)] for t, (_, starts) in zip(distinct, held.value.cut(distinct), strict=True)}
            yield pd.DataFrame({"event_id": rows["event_id"], "sent_id": rows["sent_id"], "ts": rows["ts"], "words": rows["text"].map(cut)})

    lines = texts.select("event_id", "ts", F.posexplode(scripts.sentences(F.col("text"))).alias("sent_id", "text"))
    bare = lines.select("event_id", "sent_id", "ts", F.regexp_replace("text", r"\s+", "").alias("text")).where("text <> ''")
    return bare.mapInPandas(run, "event_id long, sent_id int, ts timestamp, words array<string>")


def _detect(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState, least: int) -> Iterator[pd.DataFrame]:
    before = state.get[0] if state.exists else 0
    now = before + sum(int(b["n"].sum()) for b in batches)
    state.update((now,))
    if before < least <= now:
        yield pd.DataFrame({"w": [key[0]], "n": [now]})


def new_words(words: DataFrame, least: int = 5) -> DataFrame:
    """w, n once for every word whose running count passes ``least``; state is one number a word."""
    ones = words.select("w", F.lit(1).alias("n"))
    return ones.groupBy("w").applyInPandasWithState(partial(_detect, least=least), "w string, n long", "n long", "append", GroupStateTimeout.NoTimeout)


def run_available(stream: DataFrame, mode: str = "append", name: str = "out") -> DataFrame:
    """Run a stream over what is there now and return its output, written batch by batch to the shared folder."""
    spark = stream.sparkSession
    parts: list[DataFrame] = []

    def keep(batch: DataFrame, number: int) -> None:
        if mode == "complete":
            parts.clear()
        parts.append(written(batch, f"{name}-{number}"))

    stream.writeStream.outputMode(mode).trigger(availableNow=True).foreachBatch(keep).start().awaitTermination()
    out = parts[0] if parts else spark.createDataFrame([], stream.schema)
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


def incremental_counts(words: DataFrame, publish: Callable[[DataFrame, int], None], decay: float = 1.0) -> None:
    """Merge each batch's word counts into a versioned table, scaled by ``decay``, and hand it to ``publish``."""
    table: list[DataFrame] = []

    def merge(batch: DataFrame, number: int) -> None:
        counts = batch.groupBy("w").agg(F.count(F.lit(1)).cast("double").alias("n"))
        if table:
            counts = counts.unionByName(table[0].select("w", (F.col("n") * decay).alias("n"))).groupBy("w").agg(F.sum("n").alias("n"))
        table[:] = [written(counts, f"freq-{number}")]
        publish(table[0], number)

    words.writeStream.trigger(availableNow=True).foreachBatch(merge).start().awaitTermination()
