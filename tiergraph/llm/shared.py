"""Intermediate tables in the cluster's shared folder, and distributed ranks."""

from __future__ import annotations

import contextlib
import re
import tempfile
import uuid
import zipfile
from pathlib import Path

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

#: ASCII white space, the separators of words in every operator here.
SPACE = " \t\n\x0b\x0c\r"
SPACE_CLASS = r"\x20\x09-\x0D"


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: `spark.checkpoint.dir` of the session.

    Where it is unset and everything runs in one JVM, a temporary folder serves; on a cluster that is an error.
    """
    where = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if where:
        return where
    if not spark.sparkContext.master.startswith("local[") and spark.sparkContext.master != "local":
        raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
    where = tempfile.mkdtemp(prefix="tiergraph-")
    spark.sparkContext.setCheckpointDir(where)
    return spark.sparkContext.getCheckpointDir()


def ship(spark: SparkSession) -> None:
    """Gives the executors' Python this package, once for each application, wherever the driver found it."""
    context, root = spark.sparkContext, Path(__file__).resolve().parents[1]
    if getattr(context, "_tiergraph_shipped", False) or not root.is_dir():
        return
    archive = f"{tempfile.mkdtemp(prefix='tiergraph-')}/{root.name}.zip"
    with zipfile.ZipFile(archive, "w") as z:
        for p in sorted(root.rglob("*.py")):
            z.write(p, p.relative_to(root.parent))
    context.addPyFile(archive)
    context._tiergraph_shipped = True


def release() -> None:
    """Gives freed memory of this Python worker back: workers live on from task to task beside the executor's heap."""
    import ctypes
    import gc

    import pyarrow as pa

    gc.collect()
    pa.default_memory_pool().release_unused()
    with contextlib.suppress(OSError, AttributeError):
        ctypes.CDLL("libc.so.6").malloc_trim(0)


#: Bytes of rows that go to a Python worker at once; a batch is held several times over, by the executor and by the worker.
BATCH = 8 << 20


def mapped(df: DataFrame, run, schema: str) -> DataFrame:
    """`df.mapInArrow` with this package at hand on the executors; a task that ends gives its memory back. Batches of
    the session are kept to BATCH bytes from then on (Spark's own limit is 64 MB)."""
    spark = df.sparkSession
    ship(spark)
    name = "spark.sql.execution.arrow.maxBytesPerBatch"
    number, unit = re.fullmatch(r"(-?\d+)\s*([a-z]?)[a-z]*", spark.conf.get(name).strip().lower()).groups()
    if int(number) * {"": 1, "b": 1, "k": 1 << 10, "m": 1 << 20}.get(unit, 1 << 30) > BATCH:
        spark.conf.set(name, str(BATCH))

    def tidy(batches):
        try:
            yield from run(batches)
        finally:
            release()

    return df.mapInArrow(tidy, schema)


def new_path(spark: SparkSession, name: str) -> str:
    return f"{shared_dir(spark).rstrip('/')}/tiergraph/{name}-{uuid.uuid4().hex}"


def kept(df: DataFrame, name: str, compression: str = "zstd", narrow: bool = False, path: str | None = None) -> DataFrame:
    """`df` written once as a table in the shared folder and read back: its lineage is cut and executors may go.

    A `narrow` table, of few bytes for each document, is written by an eighth of the tasks: its rounds are short.
    """
    spark = df.sparkSession
    path = path or new_path(spark, name)
    if narrow:
        df = df.coalesce(max(1, -(-int(spark.conf.get("spark.sql.shuffle.partitions")) // 8)))
    df.write.option("compression", compression).parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def drop_path(spark: SparkSession, path: str) -> None:
    hadoop = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    hadoop.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(hadoop, True)


class Scratch:
    """Tables that are needed until a result of them is written: `with Scratch() as hold: ... hold(df, name) ...`
    deletes them at its end, so a long job holds few of them at once."""

    def __init__(self):
        self.paths: list[tuple[SparkSession, str]] = []

    def __enter__(self) -> Scratch:
        return self

    def __call__(self, df: DataFrame, name: str, **options) -> DataFrame:
        self.paths.append((df.sparkSession, new_path(df.sparkSession, name)))
        return kept(df, name, path=self.paths[-1][1], **options)

    def __exit__(self, *_) -> None:
        for spark, path in self.paths:
            drop_path(spark, path)


def words(text: Column) -> Column:
    """The words of a text: runs of anything but ASCII white space; a null text has none."""
    bare = F.btrim(text, F.lit(SPACE))
    return F.when(F.coalesce(bare, F.lit("")) == "", F.array().cast("array<string>")).otherwise(F.split(bare, f"[{SPACE_CLASS}]+"))


def grouped_rank(df: DataFrame, groups: list[str], order: list[str], name: str) -> DataFrame:
    """Adds the 0-based position of each row within its group, gapless, in the given order.

    No group meets in one task: rows are range-partitioned by group and order, positions within a partition come
    from the rows' own numbers, and partitions add prefix sums of the counts before them (one row per group and
    partition). Null groups are a group. Ties in `order` are broken arbitrarily, so give a full order for reruns to agree.
    """
    spark = df.sparkSession
    keys = [F.col(c) for c in [*groups, *order]]
    n = int(spark.conf.get("spark.sql.shuffle.partitions"))
    placed = kept(df.repartitionByRange(n, *keys).sortWithinPartitions(*keys).withColumn("_at", F.monotonically_increasing_id()), name).withColumn("_part", F.shiftright("_at", 33))
    heads = placed.groupBy(*groups, "_part").agg(F.min("_at").alias("_head"), F.count(F.lit(1)).alias("_n"))
    before = Window.partitionBy(*groups).orderBy("_part").rowsBetween(Window.unboundedPreceding, -1)
    heads = heads.select("_head", F.coalesce(F.sum("_n").over(before), F.lit(0).cast("long")).alias("_base"), *[F.col(c).alias(f"_h{c}") for c in [*groups, "_part"]])
    on = F.col("_part") == F.col("_h_part")
    for g in groups:
        on = on & F.col(g).eqNullSafe(F.col(f"_h{g}"))
    return placed.join(heads, on).select(*df.columns, (F.col("_at") - F.col("_head") + F.col("_base")).alias(name))
