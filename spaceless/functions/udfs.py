"""The SQL surface: a scalar Arrow function, a table function, and a grouped aggregate."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from spaceless.operators import decode, model


def register(spark: SparkSession, fitted: model.Model) -> None:
    """segment(text) -> array<string>; segment_rows(text) -> (k, b, e, w); log_likelihood(cost) -> double."""
    ice = decode.frozen(fitted)
    if ice is None:
        raise ValueError("the lexicon is too large to freeze")
    held = spark.sparkContext.broadcast(ice)

    def cuts(texts: list[str]) -> dict[str, list[str]]:
        return {t: [t[a:b] for a, b in zip(starts, [*starts[1:], len(t)], strict=True)] for t, (_, starts) in zip(texts, held.value.cut(texts), strict=True)}

    @F.pandas_udf("array<string>")
    def segment(texts: pd.Series) -> pd.Series:
        return texts.map(cuts(texts.dropna().unique().tolist()) | {None: None})

    class SegmentRows:
        def eval(self, text: str):
            b = 0
            for k, w in enumerate(cuts([text])[text] if text else []):
                yield k, b, b + len(w), w
                b += len(w)

    @F.pandas_udf("double")
    def log_likelihood(cost: pd.Series) -> float:
        return float(-cost.sum()) / model.MICRO

    spark.udf.register("segment", segment)
    spark.udtf.register("segment_rows", F.udtf(SegmentRows, returnType="k int, b int, e int, w string"))
    spark.udf.register("log_likelihood", log_likelihood)
