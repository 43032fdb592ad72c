"""Synthetic graphs, from hashed numbers: the same rows on any number of partitions."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.draws import hashed, uniform


def _levels(spark: SparkSession, edges: int, depth: int, cells: list[float], side: int, seed: int) -> DataFrame:
    """Each edge descends `depth` levels of a grid of side x side cells, by one hashed number a level."""
    total, cum, at = sum(cells), [], 0.0
    for c in cells:
        at += c / total
        cum.append(at)
    rows = spark.range(edges).withColumn("_l", F.sequence(F.lit(1), F.lit(depth)))

    def step(acc, level):
        u = uniform(F.col("id"), level, seed)
        cell = F.lit(len(cells) - 1)
        for k in range(len(cells) - 2, -1, -1):
            cell = F.when(u < F.lit(cum[k]), F.lit(k)).otherwise(cell)
        picked = F.element_at(F.transform(F.array(cell), lambda c: F.struct((acc["s"] * side + F.floor(c / side)).alias("s"), (acc["d"] * side + c % side).alias("d"))), 1)
        return picked

    zero = F.struct(F.lit(0).cast("long").alias("s"), F.lit(0).cast("long").alias("d"))
    e = rows.select(F.aggregate("_l", zero, step).alias("e"))
    return e.select(F.col("e.s").alias("src"), F.col("e.d").alias("dst"), F.lit(1.0).alias("w"), F.lit(None).cast("string").alias("kind"))


def rmat(spark: SparkSession, scale: int, edges: int, quadrants: tuple = (0.45, 0.15, 0.15, 0.25), seed: int = 1) -> DataFrame:
    """Recursive-matrix graph on 2**scale vertices: power-law degrees; parallel edges may occur."""
    return _levels(spark, edges, scale, list(quadrants), 2, seed)


def kronecker(spark: SparkSession, initiator: tuple = ((0.9, 0.5), (0.5, 0.1)), depth: int = 10, edges: int = 10_000, seed: int = 2) -> DataFrame:
    """Stochastic Kronecker graph of an initiator of any side: multinomial degrees."""
    side = len(initiator)
    return _levels(spark, edges, depth, [c for row in initiator for c in row], side, seed)


def erdos_renyi(spark: SparkSession, n: int, edges: int, seed: int = 3) -> DataFrame:
    """Uniform random pairs: Poisson degrees."""
    end = lambda t: hashed(F.concat_ws("|", F.lit(t), F.col("id"), F.lit(seed)), n)
    return spark.range(edges).select(end("s").alias("src"), end("d").alias("dst"), F.lit(1.0).alias("w"), F.lit(None).cast("string").alias("kind"))


def heavy_tailed(spark: SparkSession, n: int, alpha: float = 2.2, most: int = 1000, seed: int = 4) -> DataFrame:
    """A simple connected undirected graph with heavy-tailed degrees: power-law counts of stubs, matched by a hashed
    order in blocks, without loops and repeats, and a path over all vertices that connects it."""
    stubs = F.least(F.lit(most), F.floor(F.pow(1 - uniform("k", F.col("id"), seed), F.lit(-1.0 / (alpha - 1))))).cast("int")
    s = spark.range(n).select("id", F.explode(F.sequence(F.lit(1), stubs)).alias("k"))
    slot = hashed(F.concat_ws("|", F.col("id"), F.col("k"), F.lit(seed)), 1 << 40)
    s = s.select("id", F.floor(slot / 64).alias("_r"), slot.alias("slot"))
    from pyspark.sql.window import Window

    blocks = max(1, n // 256)
    w = Window.partitionBy(F.pmod("_r", F.lit(blocks))).orderBy("slot", "id")
    placed = s.select("id", F.pmod("_r", F.lit(blocks)).alias("b"), (F.row_number().over(w) - 1).alias("i")).select("id", "b", F.floor(F.col("i") / 2).alias("j"), (F.col("i") % 2).alias("h"))
    pairs = placed.where("h = 0").select("b", "j", F.col("id").alias("x")).join(placed.where("h = 1").select("b", "j", F.col("id").alias("y")), ["b", "j"]).where("x != y")
    path = spark.range(n - 1).select(F.col("id").alias("x"), (F.col("id") + 1).alias("y")) if n > 1 else spark.range(0).select(F.col("id").alias("x"), F.col("id").alias("y"))
    one = pairs.select(F.least("x", "y").alias("x"), F.greatest("x", "y").alias("y")).union(path).distinct()
    both = one.union(one.select("y", "x"))
    return both.select(F.col("x").alias("src"), F.col("y").alias("dst"), F.lit(1.0).alias("w"), F.lit(None).cast("string").alias("kind"))


def skewed(spark: SparkSession, scale: int, edges: int, alpha: float = 1.2, seed: int = 5) -> DataFrame:
    """A recursive-matrix graph with heavy-tailed weights, for large runs: numbers come from a 64-bit hash that stays in
    generated code, ends from its bits (cells 7/16, 3/16, 3/16, 3/16), four a level."""
    half = lambda name: [F.xxhash64("id", F.lit(f"{name}{k}"), F.lit(seed)) for k in range(-(-scale // 16))]
    words = half("end")
    src = dst = F.lit(0).cast("long")
    for level in range(scale):
        nibble = F.shiftrightunsigned(words[level // 16], 4 * (level % 16)).bitwiseAND(F.lit(15).cast("long"))
        cell = F.when(nibble < 7, 0).otherwise(F.floor((nibble - 4) / 3))  # 7..9: 1, 10..12: 2, 13..15: 3
        src, dst = src * 2 + F.floor(cell / 2), dst * 2 + cell % 2
    u = F.shiftrightunsigned(F.xxhash64("id", F.lit("w"), F.lit(seed)), 11).cast("double") / F.lit(float(1 << 53))
    return spark.range(edges).select(src.cast("long").alias("src"), dst.cast("long").alias("dst"), F.pow(1 - u, F.lit(-1.0 / alpha)).alias("w"), F.lit(None).cast("string").alias("kind"))
