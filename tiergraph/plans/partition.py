"""Slices (by weight or kind), vertex partitions, strips, dices and vertex cuts."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .tables import ranked, tile, written


def slice_by_quantile(edges: DataFrame, p: int, exact: bool = True) -> DataFrame:
    """slice_id 0..p-1 by ascending weight, slices of equal count (sizes differ by one edge at most). The exact form
    ranks all edges in a distributed sort; the other cuts at approximate quantiles in one pass."""
    if not exact:
        bounds = edges.select(F.percentile_approx("w", [k / p for k in range(1, p)], 10_000)).first()[0] if p > 1 else []
        return slice_by_bounds(edges, bounds or [])
    r = ranked(edges, ["w", "src", "dst", "kind"], "_rank")
    n = edges.agg(F.count(F.lit(1)).alias("_n"))
    return r.join(F.broadcast(n)).withColumn("slice_id", tile(F.col("_rank"), F.col("_n"), p)).drop("_rank", "_n")


def slice_by_bounds(edges: DataFrame, bounds: list[float]) -> DataFrame:
    """slice_id: how many of the ascending bounds the weight reaches."""
    s: Column = F.lit(0)
    for k, b in enumerate(sorted(bounds), 1):
        s = F.when(F.col("w") >= F.lit(float(b)), F.lit(k)).otherwise(s)
    return edges.withColumn("slice_id", s.cast("int"))


def slice_by_kind(edges: DataFrame, p: int | None = None) -> DataFrame:
    """One slice for each kind, in the kinds' order; or kinds hashed into p slices."""
    if p:
        return edges.withColumn("slice_id", F.pmod(F.conv(F.substring(F.md5("kind"), 1, 8), 16, 10).cast("long"), F.lit(p)).cast("int"))
    kinds = edges.select(F.col("kind").alias("_k")).distinct()  # semantics of edges: tens, not millions
    numbered = kinds.withColumn("slice_id", (F.dense_rank().over(Window.orderBy("_k")) - 1).cast("int"))
    return edges.join(F.broadcast(numbered), F.col("kind").eqNullSafe(F.col("_k"))).drop("_k")


def vertex_ranges(edges: DataFrame, q: int, side: str = "dst", balance: str = "count", id_order: str = "natural") -> DataFrame:
    """(id, part): ids in order, cut into q ranges of equal count of vertices, or of edges on the given side. The
    lexical order is that of the ids as text."""
    both = edges.select(F.explode(F.array(F.struct(F.col("src").alias("id"), F.lit("src").alias("s")), F.struct(F.col("dst").alias("id"), F.lit("dst").alias("s")))).alias("e")).select("e.*")
    v = both.groupBy("id").agg(F.sum(F.when(F.col("s") == side, 1).otherwise(0)).alias("deg"))
    order = ["id"] if id_order == "natural" else [F.col("id").cast("string")]
    r = written(ranked(v, order, "_rank"), "order")
    if balance == "count":
        n = r.agg(F.count(F.lit(1)).alias("_n"))
        return r.join(F.broadcast(n)).select("id", tile(F.col("_rank"), F.col("_n"), q).alias("part"))
    # running degrees: sums of blocks of ranks first, then within each block
    block = F.floor(F.col("_rank") / 4096)
    sums = r.groupBy(block.alias("_b")).agg(F.sum("deg").alias("_d"))
    sums = sums.select("_b", (F.sum("_d").over(Window.orderBy("_b")) - F.col("_d")).alias("_base"), F.sum("_d").over(Window.partitionBy()).alias("_all"))
    own = r.withColumn("_b", block).join(F.broadcast(sums), "_b")
    before = F.col("_base") + F.sum("deg").over(Window.partitionBy("_b").orderBy("_rank")) - F.col("deg")
    return own.select("id", F.least(F.floor(before * q / F.greatest(F.col("_all"), F.lit(1))), F.lit(q - 1)).cast("int").alias("part"))


def with_parts(edges: DataFrame, parts: DataFrame, side: str, name: str) -> DataFrame:
    """Adds the partition number of an end of each edge."""
    return edges.join(parts.select(F.col("id").alias("_id"), F.col("part").alias(name)), F.col(side) == F.col("_id")).drop("_id")


def strips(edges: DataFrame, q: int, side: str = "in") -> DataFrame:
    """Adds dpart (in-edge strips) or spart (out-edge strips) of q vertex ranges."""
    end, name = ("dst", "dpart") if side == "in" else ("src", "spart")
    return with_parts(edges, vertex_ranges(edges, q, end), end, name)


def strip_of_kind(edges: DataFrame, kind: str, parts: list[int]) -> DataFrame:
    """The strips of one kind's slice: a filter on partition columns."""
    return edges.where((F.col("kind") == kind) & F.col("dpart").isin(parts))


def dices(edges: DataFrame, p: int, q: int, r: int, slicer: str = "quantile") -> DataFrame:
    """Adds slice_id, dpart (q) and spart (r); a dice is a non-empty combination."""
    sliced = slice_by_quantile(edges, p) if slicer == "quantile" else slice_by_kind(edges)
    d = with_parts(sliced, vertex_ranges(edges, q, "dst"), "dst", "dpart")
    return with_parts(d, vertex_ranges(edges, r, "src"), "src", "spart")


def dice_sizes(diced: DataFrame) -> DataFrame:
    return diced.groupBy("slice_id", "spart", "dpart").agg(F.count(F.lit(1)).alias("edges"), F.sum(F.col("w") * F.col("w")).alias("sum_w2"))


def cuts(diced: DataFrame, side: str = "out") -> DataFrame:
    """Vertex cuts of strips: the out-edges of a source within an in-edge strip, or the in-edges of a destination
    within an out-edge strip, with count and density."""
    part, vertex = ("dpart", "src") if side == "out" else ("spart", "dst")
    return diced.groupBy("slice_id", F.col(part).alias("part"), F.col(vertex).alias("vertex")).agg(F.count(F.lit(1)).alias("edges"), F.sqrt(F.sum(F.col("w") * F.col("w"))).alias("density"))
