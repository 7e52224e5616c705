"""Readers: the given tables, plain corpora in other formats, and text out of web pages."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from spaceless.session import ship

FORMATS = ("parquet", "orc", "json", "csv", "text")


def load_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return ship(spark).read.parquet(f"{sf_dir}/{name}.parquet")


def read_corpus(spark: SparkSession, path: str, kind: str = "text", text: str = "text", key: str | None = None) -> DataFrame:
    """(doc_id, text) from files of one of FORMATS; without ``key`` a hash of the text is the id."""
    if kind not in FORMATS:
        raise ValueError(f"unknown format {kind!r}; known: {FORMATS}")
    reader = spark.read.option("header", "true") if kind == "csv" else spark.read
    df = reader.format(kind).load(path)
    body = F.col("value" if kind == "text" else text)
    return df.select((F.col(key).cast("long") if key else F.xxhash64(body)).alias("doc_id"), body.alias("text"))


def read_word_list(spark: SparkSession, path: str) -> DataFrame:
    """A word list with one word a line, as (w, n) with n 0."""
    return spark.read.text(path).select(F.trim("value").alias("w")).where("w <> ''").distinct().withColumn("n", F.lit(0).cast("long"))


def page_text(html: Column) -> Column:
    """Raw text of a page: scripts, styles, comments and tags go, common references are decoded, white space collapses."""
    out = F.regexp_replace(html, r"(?s)<(script|style)[^>]*>.*?</(script|style)>", " ")
    out = F.regexp_replace(F.regexp_replace(out, r"(?s)<!--.*?-->", " "), r"<[^>]*>", " ")
    for name, sign in (("&lt;", "<"), ("&gt;", ">"), ("&quot;", '"'), ("&nbsp;", " "), ("&amp;", "&")):
        out = F.replace(out, F.lit(name), F.lit(sign))
    return F.trim(F.regexp_replace(out, r"[ \t\r\n]+", " "))
