"""Sessions for tests and scripts, and shipping this package to Python workers."""

from __future__ import annotations

import os
import tempfile
import uuid
import zipfile
from pathlib import Path

from pyspark.sql import DataFrame, SparkSession

PACKAGE = Path(__file__).resolve().parent


def local_session(cores: int | str = 8, partitions: int = 8, memory: str = "8g") -> SparkSession:
    os.environ.setdefault("SPARK_LOCAL_IP", "127.0.0.1")
    return (
        SparkSession.builder.master(f"local[{cores}]")
        .config("spark.driver.memory", memory)
        .config("spark.sql.shuffle.partitions", str(partitions))
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.sql.adaptive.enabled", "true")
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .getOrCreate()
    )


def ship(spark: SparkSession) -> SparkSession:
    """Make this package importable in the workers of a session that somebody else started (once per context)."""
    context = spark.sparkContext
    if getattr(context, "_spaceless_shipped", False):
        return spark
    archive = Path(tempfile.mkdtemp(prefix="spaceless-ship-")) / "spaceless_package.zip"
    with zipfile.ZipFile(archive, "w") as z:
        for p in sorted(PACKAGE.rglob("*.py")):
            z.write(p, p.relative_to(PACKAGE.parent))
    context.addPyFile(str(archive))
    context._spaceless_shipped = True
    return spark


def written(df: DataFrame, what: str, partition_by: str | None = None) -> DataFrame:
    """Write to the folder that the cluster names for checkpoints (on a local master, where none is set, to a new one) and read again.

    Cuts lineage, and is there for all that reuse it, whatever executors are lost.
    """
    spark = df.sparkSession
    found = spark.conf.get("spark.checkpoint.dir", None)
    if not found:
        option = spark.sparkContext._jsc.sc().getCheckpointDir()
        found = option.get() if option.isDefined() else None
    if not found:
        if not spark.sparkContext.master.startswith("local["):
            raise RuntimeError("set spark.checkpoint.dir to a folder that driver and executors share")
        found = tempfile.mkdtemp(prefix="spaceless-")
        spark.sparkContext.setCheckpointDir(found)
    path = f"{found.rstrip('/')}/{what}-{uuid.uuid4().hex}"
    (df.write.partitionBy(partition_by) if partition_by else df.write).parquet(path)
    return spark.read.schema(df.schema).parquet(path).select(*df.columns)


def spread(df: DataFrame) -> DataFrame:
    """``df``, dealt out if its scan has fewer partitions than half the cores, as that of one small file has; else dealing it out costs more disk than it saves time."""
    cores = df.sparkSession.sparkContext.defaultParallelism
    return df.repartition(cores) if 2 * df._jdf.queryExecution().toRdd().getNumPartitions() < cores else df
