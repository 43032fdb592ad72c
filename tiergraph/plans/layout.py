"""Twin storage and indexes of pieces."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .tables import new_path


def write_twins(diced: DataFrame, path: str | None = None) -> str:
    """Both layouts: `in` in directories by slice and destination partition, sorted by source partition and source;
    `out` by slice and source partition, sorted by destination. Dices and cuts are ranges of sorted files, so the
    number of directories stays slices x strips."""
    path = path or new_path(diced.sparkSession, "twins")
    for side, part, order in (("in", "dpart", ["spart", "src", "dst"]), ("out", "spart", ["dpart", "dst", "src"])):
        placed = diced.repartition("slice_id", part).sortWithinPartitions("slice_id", part, *order)
        placed.write.mode("overwrite").partitionBy("slice_id", part).parquet(f"{path}/{side}")
    return path


def read_twin(spark: SparkSession, path: str, side: str = "in") -> DataFrame:
    return spark.read.parquet(f"{path}/{side}")


def file_index(spark: SparkSession, path: str, side: str = "in") -> DataFrame:
    """Where each dice lies: its slice, partitions, file and edges, read off the stored layout."""
    return read_twin(spark, path, side).groupBy("slice_id", "spart", "dpart", F.input_file_name().alias("file")).agg(F.count(F.lit(1)).alias("edges"))


def load_dices(spark: SparkSession, path: str, index: DataFrame, side: str = "in") -> DataFrame:
    """The edges of the dices that the index rows name: only their files are opened (a row for each dice and file)."""
    rows = index.select("slice_id", "spart", "dpart", "file").distinct().collect()
    files = sorted({r["file"] for r in rows})
    wanted = spark.createDataFrame([(r["slice_id"], r["spart"], r["dpart"]) for r in rows], "slice_id int, spart int, dpart int").distinct()
    schema = read_twin(spark, path, side).schema
    if not files:
        return spark.createDataFrame([], schema)
    e = spark.read.schema(schema).option("basePath", f"{path}/{side}").parquet(*files)
    return e.join(F.broadcast(wanted), ["slice_id", "spart", "dpart"], "left_semi")


def dice_index(diced: DataFrame) -> DataFrame:
    """Dense: a row for each dice."""
    return diced.groupBy("slice_id", "spart", "dpart").agg(F.count(F.lit(1)).alias("edges"), F.min("w").alias("min_w"), F.max("w").alias("max_w"))


def strip_index(diced: DataFrame, side: str = "in") -> DataFrame:
    """Two levels: each strip with its dices."""
    part, other = ("dpart", "spart") if side == "in" else ("spart", "dpart")
    d = dice_index(diced)
    return d.groupBy("slice_id", part).agg(F.sort_array(F.collect_list(F.struct(F.col(other).alias("piece"), "edges"))).alias("dices"), F.sum("edges").alias("edges"))


def slice_index(diced: DataFrame) -> DataFrame:
    """Three levels: each slice with its strips and their dices."""
    s = strip_index(diced)
    return s.groupBy("slice_id").agg(F.sort_array(F.collect_list(F.struct("dpart", "dices"))).alias("strips"), F.sum("edges").alias("edges"))


def vertex_index(diced: DataFrame) -> DataFrame:
    """Each vertex with the pieces that hold its in-edges and its out-edges."""
    piece = F.struct("slice_id", "spart", "dpart")
    i = diced.select(F.col("dst").alias("id"), piece.alias("in_p"), F.lit(None).cast("struct<slice_id:int,spart:int,dpart:int>").alias("out_p"))
    o = diced.select(F.col("src").alias("id"), F.lit(None).cast("struct<slice_id:int,spart:int,dpart:int>").alias("in_p"), piece.alias("out_p"))
    both = i.union(o)
    return both.groupBy("id").agg(F.sort_array(F.collect_set("in_p")).alias("in_parts"), F.sort_array(F.collect_set("out_p")).alias("out_parts"))
