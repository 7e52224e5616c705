"""What the operators share: input tables, the shared folder, written intermediates, order statistics."""

from __future__ import annotations

import tempfile
import uuid
from functools import reduce

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from spaceless.session import ship


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return ship(spark).read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: ``spark.checkpoint.dir``, else the context's, else, on a local master only, a new one."""
    found = spark.conf.get("spark.checkpoint.dir", None)
    if not found:
        option = spark.sparkContext._jsc.sc().getCheckpointDir()
        found = option.get() if option.isDefined() else None
    if not found:
        if not spark.sparkContext.master.startswith("local["):
            raise RuntimeError("set spark.checkpoint.dir to a folder that driver and executors share")
        found = tempfile.mkdtemp(prefix="spaceless-")
        spark.sparkContext.setCheckpointDir(found)
    return found


def new_path(spark: SparkSession, what: str) -> str:
    return f"{shared_dir(spark).rstrip('/')}/{what}-{uuid.uuid4().hex}"


def written(df: DataFrame, what: str, partition_by: str | None = None) -> DataFrame:
    """Write ``df`` to the shared folder and read it again: cuts lineage and survives lost executors."""
    spark = df.sparkSession
    path = new_path(spark, what)
    writer = df.write.option("compression", "zstd")
    (writer.partitionBy(partition_by) if partition_by else writer).parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def bucketed(df: DataFrame, what: str, key: str) -> DataFrame:
    """Like :func:`written`, laid out so that a join on ``key`` shuffles the other side only."""
    spark = df.sparkSession
    path = new_path(spark, what)
    name = path.rpartition("/")[2].replace("-", "_")
    buckets = max(1, int(spark.conf.get("spark.sql.shuffle.partitions")))
    df.write.option("compression", "zstd").option("path", path).bucketBy(buckets, key).saveAsTable(name)
    out = spark.table(name)
    out._spaceless_table = name
    return out


def remove(*tables: DataFrame) -> None:
    """Delete tables made by :func:`written` or :func:`bucketed` that nothing reads any more."""
    for df in tables:
        spark = df.sparkSession
        jvm, conf = spark._jvm, spark._jsc.hadoopConfiguration()
        folders = {f.rpartition("/")[0] for f in df.inputFiles()}
        if name := getattr(df, "_spaceless_table", None):
            spark.sql(f"drop table if exists {name}")
        for folder in folders:
            path = jvm.org.apache.hadoop.fs.Path(folder)
            path.getFileSystem(conf).delete(path, True)


#: A table of so many rows at most is broadcast; a longer one is shuffled.
SMALL_ROWS = 100_000


def small(df: DataFrame) -> DataFrame:
    """A written table with a broadcast hint if it is short, as one row for each language usually is."""
    return F.broadcast(df) if df.count() <= SMALL_ROWS else df


#: Rows of a key that may be sorted in one task, and slices of a range in a round.
SORTED_ROWS, SLICES = 1000, 1024


def order_statistic(df: DataFrame, key: str, value: str, quantile: float) -> DataFrame:
    """key, at: of each key's values (not null) the least that at least ``quantile`` of them don't exceed.

    Exact. While a key has more than SORTED_ROWS values in its range, the range is cut into slices,
    the slices are counted, and the one that holds the rank becomes the range; what is left is sorted.
    A round is one aggregation with partial sums; its state has one row for each key.
    """
    values = df.where(F.col(value).isNotNull()).select(key, F.col(value).cast("double").alias("__v"))
    facts = values.groupBy(key).agg(F.count(F.lit(1)).alias("__n"), F.min("__v").alias("__lo"), F.max("__v").alias("__hi"))
    rank = F.greatest(F.lit(1), F.ceil(F.round(F.col("__n") * F.lit(quantile), 9))).cast("long")
    state = written(facts.select(key, rank.alias("__rank"), "__n", "__lo", "__hi"), "ranks")
    while state.where((F.col("__n") > SORTED_ROWS) & (F.col("__lo") < F.col("__hi"))).limit(1).count():
        inside = values.join(small(state), key).where("__v between __lo and __hi")
        place = F.least(F.floor((F.col("__v") - F.col("__lo")) / (F.col("__hi") - F.col("__lo")) * SLICES), F.lit(SLICES - 1))
        cut = inside.withColumn("__slice", F.coalesce(F.when(F.col("__lo") < F.col("__hi"), place), F.lit(0)))
        counts = cut.groupBy(key, "__rank", "__slice").agg(F.count(F.lit(1)).alias("__n"), F.min("__v").alias("__lo"), F.max("__v").alias("__hi"))
        upto = F.sum("__n").over(Window.partitionBy(key).orderBy("__slice"))
        chosen = counts.withColumn("__upto", upto).where("__rank <= __upto and __rank > __upto - __n")
        following = written(chosen.select(key, (F.col("__rank") - F.col("__upto") + F.col("__n")).alias("__rank"), "__n", "__lo", "__hi"), "ranks")
        remove(state)
        state = following
    rest = values.join(small(state), key).where("__v between __lo and __hi and __lo < __hi")
    ranked = rest.withColumn("__at", F.row_number().over(Window.partitionBy(key).orderBy("__v"))).where("__at = __rank").select(key, F.col("__v").alias("at"))
    out = written(ranked.unionByName(state.where("__lo = __hi").select(key, F.col("__lo").alias("at"))), "statistic")
    remove(state)
    return out


#: Bits of a membership bitmap; broadcast as at most 2^19 rows of two longs.
BITMAP_BITS = 25


def marked(df: DataFrame, key: str | list[str], ids: DataFrame) -> DataFrame:
    """``df`` with boolean ``__maybe``: false only where ``key`` (columns of whole numbers) is certainly not among the rows of ``ids``."""
    place = lambda names: F.pmod(F.xxhash64(*[F.col(c).cast("long") for c in names]), F.lit(1 << BITMAP_BITS))
    bits = ids.select(place(ids.columns).alias("h")).groupBy(F.shiftright("h", 6).alias("__word")).agg(F.expr("bit_or(shiftleft(1L, cast(h & 63 as int)))").alias("__bits"))
    out = df.withColumn("__h", place([key] if isinstance(key, str) else key)).withColumn("__word", F.shiftright("__h", 6)).join(F.broadcast(bits), "__word", "left")
    return out.withColumn("__maybe", F.expr("coalesce(shiftrightunsigned(__bits, cast(__h & 63 as int)) & 1, 0) = 1")).drop("__h", "__word", "__bits")


def _looked_up(df: DataFrame, key: str | list[str], ids: DataFrame, how: str) -> tuple[DataFrame, DataFrame]:
    """``df`` with ``__maybe``, and of the rows that may be among ``ids`` those that the join keeps."""
    names = [key] if isinstance(key, str) else key
    ids = ids.toDF(*[f"__id{i}" for i in range(len(names))])
    flagged = marked(df, names, ids)
    same = reduce(lambda a, b: a & b, [F.col(n) == F.col(f"__id{i}") for i, n in enumerate(names)])
    return flagged, flagged.where("__maybe").drop("__maybe").join(ids, same, how)


def semi_join(df: DataFrame, key: str | list[str], ids: DataFrame) -> DataFrame:
    """Rows of ``df`` whose ``key`` is among the rows of ``ids``; other rows are dropped before the shuffle."""
    return _looked_up(df, key, ids, "left_semi")[1]


def anti_join(df: DataFrame, key: str | list[str], ids: DataFrame) -> DataFrame:
    """Rows of ``df`` whose ``key`` holds a null or is not among the rows of ``ids``; only rows that may be among them are shuffled."""
    flagged, doubtful = _looked_up(df, key, ids, "left_anti")
    return flagged.where("not __maybe").drop("__maybe").unionByName(doubtful)
