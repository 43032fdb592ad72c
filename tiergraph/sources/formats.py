"""Edge lists as text, JSON lines and adjacency lines, and a generator as a data source."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from ..plans.tables import new_path

EDGES = "src long, dst long, w double, kind string"


def round_trip(edges: DataFrame, form: str) -> DataFrame:
    """Writes edges as `csv`, `json` or `adjacency` lines and reads them back with an explicit schema; bad rows fail."""
    spark, path = edges.sparkSession, new_path(edges.sparkSession, form)
    if form == "csv":
        edges.write.option("sep", "\t").csv(path)
        return spark.read.schema(EDGES).option("sep", "\t").option("mode", "FAILFAST").csv(path)
    if form == "json":
        edges.write.json(path)
        return spark.read.schema(EDGES).option("mode", "FAILFAST").json(path)
    lines = edges.groupBy("src").agg(F.array_join(F.sort_array(F.collect_list(F.col("dst").cast("string"))), " ").alias("out")).select(F.concat_ws("\t", F.col("src").cast("string"), "out").alias("value"))
    lines.write.text(path)
    parts = F.split("value", "\t")
    return spark.read.text(path).select(parts[0].cast("long").alias("src"), F.posexplode(F.split(parts[1], " ")).alias("pos", "d")).select("src", F.col("d").cast("long").alias("dst"), F.lit(1.0).alias("w"), F.lit(None).cast("string").alias("kind"))


class _Range(InputPartition):
    def __init__(self, start: int, end: int):
        self.start, self.end = start, end


class _Reader(DataSourceReader):
    def __init__(self, options: dict):
        self.n, self.edges, self.parts, self.seed = (int(options.get(k, d)) for k, d in (("n", 1000), ("edges", 6000), ("parts", 4), ("seed", 3)))

    def partitions(self) -> list:
        cut = [self.edges * k // self.parts for k in range(self.parts + 1)]
        return [_Range(a, b) for a, b in zip(cut, cut[1:], strict=False)]

    def read(self, partition):
        from hashlib import md5

        for i in range(partition.start, partition.end):
            s, d = (int(md5(f"{t}|{i}|{self.seed}".encode()).hexdigest()[:13], 16) % self.n for t in "sd")
            yield s, d, 1.0, None


class RandomEdges(DataSource):
    """Uniform random edges as spark.read.format('random_edges'), read in partitions."""

    @classmethod
    def name(cls) -> str:
        return "random_edges"

    def schema(self) -> str:
        return EDGES

    def reader(self, schema) -> DataSourceReader:
        return _Reader(self.options)


def random_edges(spark: SparkSession, **options) -> DataFrame:
    import pyspark.cloudpickle as pickle
    import sys

    pickle.register_pickle_by_value(sys.modules[__name__])
    spark.dataSource.register(RandomEdges)
    pickle.unregister_pickle_by_value(sys.modules[__name__])
    return spark.read.format("random_edges").options(**options).load()
