"""Tables written to cut lineage, and distributed ranks."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window


def work_dir(spark: SparkSession) -> str:
    """A folder that driver and executors share: spark.checkpoint.dir, or a temporary one where all is one process."""
    where = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if where:
        return where.rstrip("/")
    if not spark.sparkContext.master.startswith("local[") and spark.sparkContext.master != "local":
        raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
    spark.sparkContext.setCheckpointDir(tempfile.mkdtemp(prefix="tiergraph-"))
    return spark.sparkContext.getCheckpointDir().rstrip("/")


def new_path(spark: SparkSession, name: str) -> str:
    return f"{work_dir(spark)}/graph/{name}-{uuid.uuid4().hex}"


def written(df: DataFrame, name: str) -> DataFrame:
    """`df` as a Parquet table read back: computed once, lost executors only cost a re-read."""
    path = new_path(df.sparkSession, name)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def ranked(df: DataFrame, order: list, name: str = "rank") -> DataFrame:
    """Adds each row's 0-based position in a total order without a one-task window: rows are range-partitioned and
    sorted, and each partition adds the counts of the partitions before it (one row each)."""
    n = int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    keys = [F.col(c) if isinstance(c, str) else c for c in order]
    placed = written(df.repartitionByRange(n, *keys).sortWithinPartitions(*keys).withColumn("_at", F.monotonically_increasing_id()), name).withColumn("_part", F.shiftright("_at", 33))
    heads = placed.groupBy("_part").agg(F.count(F.lit(1)).alias("_n"))
    before = Window.orderBy("_part").rowsBetween(Window.unboundedPreceding, -1)  # one row for each partition
    heads = heads.select(F.col("_part").alias("_p"), F.coalesce(F.sum("_n").over(before), F.lit(0).cast("long")).alias("_base"))
    joined = placed.join(F.broadcast(heads), F.col("_part") == F.col("_p"))
    return joined.select(*df.columns, (F.col("_base") + F.col("_at") - F.shiftleft("_part", 33)).alias(name))


def tile(rank, total, tiles: int):
    """Bucket 0..tiles-1 of a 0-based rank; the first total % tiles buckets hold one more."""
    size, big = F.floor(total / tiles), total % tiles
    cut = big * (size + 1)
    return F.when(rank < cut, F.floor(rank / (size + 1))).otherwise(big + F.floor((rank - cut) / F.greatest(size, F.lit(1)))).cast("int")


def running(df: DataFrame, order: list, value: str, name: str) -> DataFrame:
    """Adds the sum of `value` up to and with each row in a total order, without a one-task window: range partitions
    add the sums of those before them (one row each) to their own running sums."""
    n = int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    keys = [F.col(c) if isinstance(c, str) else c for c in order]
    placed = written(df.repartitionByRange(n, *keys).sortWithinPartitions(*keys).withColumn("_at", F.monotonically_increasing_id()), name).withColumn("_part", F.shiftright("_at", 33))
    sums = placed.groupBy("_part").agg(F.sum(value).alias("_s"))
    before = Window.orderBy("_part").rowsBetween(Window.unboundedPreceding, -1)  # one row for each partition
    sums = sums.select(F.col("_part").alias("_p"), F.coalesce(F.sum("_s").over(before), F.lit(0)).alias("_base"))
    own = F.sum(value).over(Window.partitionBy("_part").orderBy("_at"))
    return placed.withColumn("_own", own).join(F.broadcast(sums), F.col("_part") == F.col("_p")).select(*df.columns, (F.col("_base") + F.col("_own")).alias(name))


def bucketed(df: DataFrame, name: str, key: str, rows: int, by: list[str] | None = None) -> DataFrame:
    """`df` written once in buckets of `key` (and directories of `by`), sorted by it: a join by the key shuffles only
    its other side. Big tables get as many buckets as the session has shuffle partitions, small ones fewer."""
    spark = df.sparkSession
    n = max(1, min(int(spark.conf.get("spark.sql.shuffle.partitions")), -(-rows // 250_000)))
    table = f"tiergraph_{name}_{uuid.uuid4().hex}"
    by = by or []
    out = df.repartition(n, key).write.bucketBy(n, key).sortBy(key).option("path", new_path(spark, name)).format("parquet")
    (out.partitionBy(*by) if by else out).saveAsTable(table)
    return spark.table(table).select(*df.columns)
