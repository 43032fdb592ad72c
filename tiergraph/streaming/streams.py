"""Edge streams from events: windows, late and repeated rows, joins, state, and a ranking kept up to date."""

from __future__ import annotations

import uuid
from collections.abc import Callable

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..plans.tables import new_path, written


def events(spark: SparkSession, sf_dir: str, files: int = 1) -> DataFrame:
    """The events as a stream, their zoneless times read as UTC."""
    path = f"{sf_dir}/events.parquet"
    schema = spark.read.parquet(path).schema
    name = path.rsplit("/", 1)
    e = spark.readStream.schema(schema).option("pathGlobFilter", name[1]).option("maxFilesPerTrigger", files).parquet(name[0]) if not _is_dir(spark, path) else spark.readStream.schema(schema).option("maxFilesPerTrigger", files).parquet(path)
    return e.withColumn("ts", F.col("ts").cast("timestamp"))


def _is_dir(spark: SparkSession, path: str) -> bool:
    p = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    return p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).getFileStatus(p).isDirectory()


def finished(stream: DataFrame, mode: str = "append") -> DataFrame:
    """All that the stream's sink holds once the source is read up: a table of the finished query."""
    spark = stream.sparkSession
    if mode == "append":
        out = new_path(spark, "sink")
        q = stream.writeStream.outputMode("append").format("parquet").option("path", out).option("checkpointLocation", out + "-log").trigger(availableNow=True).start()
        q.awaitTermination()
        return spark.read.schema(stream.schema).parquet(out)
    name = f"sink_{uuid.uuid4().hex}"
    q = stream.writeStream.outputMode(mode).format("memory").queryName(name).option("checkpointLocation", new_path(spark, "sink-log")).trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.table(name)


def windowed(stream: DataFrame, by, *keys: str, watermark: str = "1 hour") -> DataFrame:
    """Edge counts and squared weights of each window; the density of a window is the root of the latter."""
    g = stream.withWatermark("ts", watermark).groupBy(by, *keys)
    return g.agg(F.count(F.lit(1)).alias("edges"), F.sum((F.col("value") * F.col("value")).cast("decimal(38,6)")).cast("double").alias("sum_w2"))


def degrees(stream: DataFrame) -> DataFrame:
    """Events of each user so far, kept in state: one row a user and batch."""
    from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

    def count(key, batches, state: GroupState):
        n = (state.get[0] if state.exists else 0) + sum(len(b) for b in batches)
        state.update((n,))
        yield pd.DataFrame({"user_id": [key[0]], "degree": [n]})

    return stream.groupBy("user_id").applyInPandasWithState(count, "user_id long, degree long", "n long", "update", GroupStateTimeout.NoTimeout)


def out_of_order(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The events as a stream of three files: nine tenths, then two batches of what was held back, from all times. Rows
    of the third that lie behind the watermark of the first are late."""
    e = spark.read.parquet(f"{sf_dir}/events.parquet")
    path = new_path(spark, "events")
    for rows in (e.where("event_id % 10 != 0"), e.where("event_id % 20 = 10"), e.where("event_id % 20 = 0")):
        rows.coalesce(1).write.mode("append").parquet(path)
    return spark.readStream.schema(e.schema).option("maxFilesPerTrigger", 1).parquet(path).withColumn("ts", F.col("ts").cast("timestamp"))


def least_labels(stream: DataFrame) -> DataFrame:
    """(id, label): connected components of all edges so far, the least vertex of each. Each micro-batch links the
    labels that its edges join, so its work is the batch's and the labels', not all edges'."""
    spark, last = stream.sparkSession, {}

    def merge(batch: DataFrame, k: int) -> None:
        from ..operators.apps import connected_components

        e = written(batch.select("src", "dst"), "batch")
        ids = e.select(F.explode(F.array("src", "dst")).alias("id")).distinct()
        old = last.get("labels")
        known = ids.select("id", F.col("id").alias("label")) if old is None else old.join(ids, "id", "full").select("id", F.coalesce("label", "id").alias("label"))
        known = written(known, "labels")
        of = lambda end: known.select(F.col("id").alias(end), F.col("label").alias(f"{end}_label"))
        links = e.join(of("src"), "src").join(of("dst"), "dst").select(F.col("src_label").alias("src"), F.col("dst_label").alias("dst")).distinct()
        joined = connected_components(links).select(F.col("id").alias("label"), F.col("label").alias("least"))
        last["labels"] = written(known.join(joined, "label", "left").select("id", F.coalesce("least", "label").alias("label")), "labels")

    q = stream.writeStream.foreachBatch(merge).option("checkpointLocation", new_path(spark, "labels-log")).trigger(availableNow=True).start()
    q.awaitTermination()
    return last["labels"]


def rank_refresh(stream: DataFrame, rank: Callable[[DataFrame, DataFrame | None], DataFrame]) -> DataFrame:
    """After each micro-batch the ranking of all edges so far, started from the last one; returns the last."""
    spark, edges, last = stream.sparkSession, new_path(stream.sparkSession, "edges"), {}

    def refresh(batch: DataFrame, k: int) -> None:
        batch.write.mode("append").parquet(edges)
        last["rank"] = rank(spark.read.parquet(edges), last.get("rank"))

    q = stream.writeStream.foreachBatch(refresh).option("checkpointLocation", edges + "-log").trigger(availableNow=True).start()
    q.awaitTermination()
    return last["rank"]
