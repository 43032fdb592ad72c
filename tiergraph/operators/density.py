"""Densities of slices and cuts, and the probabilities made of them."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def _norm():
    return F.sqrt(F.sum(F.col("w") * F.col("w")))


def slice_density(sliced: DataFrame) -> DataFrame:
    """Frobenius norm of each slice; parallel edges each count. Squares are additive over files and appends."""
    return sliced.groupBy("slice_id").agg(_norm().alias("density"), F.count(F.lit(1)).alias("edges"))


def cut_density(edges: DataFrame, side: str = "out", by: list[str] | None = None) -> DataFrame:
    """Euclidean norm of each vertex's out-edges (or in-edges), within the groups `by`."""
    return edges.groupBy(*(by or []), F.col("src" if side == "out" else "dst").alias("vertex")).agg(_norm().alias("density"), F.count(F.lit(1)).alias("edges"))


def pair_prob(da: DataFrame, db: DataFrame, prob: str = "density") -> DataFrame:
    """(k, l, rho) for all pairs of slices: proportional to the product of densities, or uniform. Both sides are
    manifests of slices, so their product is small."""
    a, b = da.select(F.col("slice_id").alias("k"), F.col("density").alias("x")), db.select(F.col("slice_id").alias("l"), F.col("density").alias("y"))
    g = F.lit(1.0) if prob == "uniform" else F.col("x") * F.col("y")
    pairs = a.crossJoin(b).select("k", "l", g.alias("g"))
    total = pairs.agg(F.sum("g").alias("t"))
    return pairs.crossJoin(total).where("t > 0").select("k", "l", (F.col("g") / F.col("t")).alias("rho"))


def cut_prob(m: DataFrame, n: DataFrame, by: list[str] | None = None) -> DataFrame:
    """(by, vertex, g, rho): product of the norms of column `vertex` of M (in-edges) and row `vertex` of N (out-edges),
    over its total; here this is the optimum."""
    by = by or []
    a = cut_density(m, "in", by).select(*by, "vertex", F.col("density").alias("x"))
    b = cut_density(n, "out", by).select(*by, "vertex", F.col("density").alias("y"))
    g = a.join(b, [*by, "vertex"]).select(*by, "vertex", (F.col("x") * F.col("y")).alias("g"))
    total = g.groupBy(*by).agg(F.sum("g").alias("t"))
    joined = g.join(total, by) if by else g.join(F.broadcast(total))
    return joined.where("t > 0").select(*by, "vertex", "g", (F.col("g") / F.col("t")).alias("rho"))
