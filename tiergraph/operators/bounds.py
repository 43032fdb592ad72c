"""Mean, variance and expected squared error of drawn products, in closed form."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .density import cut_prob, pair_prob, slice_density
from .linalg import matrix_product


def pair_products(a: DataFrame, b: DataFrame) -> DataFrame:
    """Cells of the product of every pair of slices: (k, l, src, dst, w)."""
    left = a.select(F.col("slice_id").alias("k"), "src", F.col("dst").alias("m"), F.col("w").alias("x"))
    right = b.select(F.col("slice_id").alias("l"), F.col("src").alias("m"), "dst", F.col("w").alias("y"))
    return left.join(right, "m").groupBy("k", "l", "src", "dst").agg(F.sum(F.col("x") * F.col("y")).alias("w"))


def optimal_pair_prob(a: DataFrame, b: DataFrame) -> DataFrame:
    """(k, l, rho) by the norms of the true products: the least error, but it needs the answer first."""
    n = pair_products(a, b).groupBy("k", "l").agg(F.sqrt(F.sum(F.col("w") * F.col("w"))).alias("g"))
    return n.crossJoin(n.agg(F.sum("g").alias("t"))).where("t > 0 and g > 0").select("k", "l", (F.col("g") / F.col("t")).alias("rho"))


def _probs(a: DataFrame, b: DataFrame, prob: str) -> DataFrame:
    return optimal_pair_prob(a, b) if prob == "optimal" else pair_prob(slice_density(a), slice_density(b), prob)


def expectation_slices(a: DataFrame, b: DataFrame, prob: str = "density") -> DataFrame:
    """Mean of the estimate over all pair draws: it is the product itself."""
    p = pair_products(a, b).join(F.broadcast(_probs(a, b, prob)), ["k", "l"])
    return p.groupBy("src", "dst").agg(F.sum(F.col("rho") * F.col("w") / F.col("rho")).alias("w"))


def expectation_cuts(a: DataFrame, b: DataFrame) -> DataFrame:
    """Mean of the estimate over all cut draws."""
    left = a.select("src", F.col("dst").alias("vertex"), F.col("w").alias("x"))
    right = b.select(F.col("src").alias("vertex"), "dst", F.col("w").alias("y"))
    p = left.join(right, "vertex").join(cut_prob(a, b), "vertex")
    return p.groupBy("src", "dst").agg(F.sum(F.col("rho") * F.col("x") * F.col("y") / F.col("rho")).alias("w"))


def variance_slices(a: DataFrame, b: DataFrame, trials: int, prob: str = "density") -> DataFrame:
    """Variance of each cell under `trials` pair draws."""
    p = pair_products(a, b).join(F.broadcast(_probs(a, b, prob)), ["k", "l"])
    s = p.groupBy("src", "dst").agg(F.sum(F.col("w") * F.col("w") / F.col("rho")).alias("s"), F.sum("w").alias("c"))
    return s.select("src", "dst", ((F.col("s") - F.col("c") * F.col("c")) / trials).alias("variance"))


def variance_cuts(a: DataFrame, b: DataFrame, z: int) -> DataFrame:
    """Variance of each cell under z cut draws."""
    left = a.groupBy("src", F.col("dst").alias("vertex")).agg(F.sum("w").alias("x"))
    right = b.groupBy(F.col("src").alias("vertex"), "dst").agg(F.sum("w").alias("y"))
    p = left.join(right, "vertex").join(cut_prob(a, b), "vertex").withColumn("t", F.col("x") * F.col("y"))
    s = p.groupBy("src", "dst").agg(F.sum(F.col("t") * F.col("t") / F.col("rho")).alias("s"), F.sum("t").alias("c"))
    return s.select("src", "dst", ((F.col("s") - F.col("c") * F.col("c")) / z).alias("variance"))


def error_slices(a: DataFrame, b: DataFrame, trials: int, prob: str = "density") -> DataFrame:
    """Expected squared error of the whole product under pair draws."""
    return variance_slices(a, b, trials, prob).agg(F.sum("variance").alias("error"))


def error_cuts(a: DataFrame, b: DataFrame, z: int) -> DataFrame:
    """Least expected squared error under cut draws: squared total of the norm products, less the squared product."""
    g = cut_prob(a, b).agg(F.sum("g").alias("g"))
    c = matrix_product(a, b).agg(F.sum(F.col("w") * F.col("w")).alias("c"))
    return g.crossJoin(c).select(((F.col("g") * F.col("g") - F.col("c")) / z).alias("error"))


def error_dual(a: DataFrame, b: DataFrame, trials: int, z: int, prob: str = "density") -> DataFrame:
    """Expected squared error with both draws, A and B carrying slice_id and the strips i and j: each pair draw adds
    the cut draws' variance within every pair of strips to its own."""
    from .density import cut_density

    probs = _probs(a, b, prob)
    t = pair_products(a.select("slice_id", "src", "dst", "w"), b.select("slice_id", "src", "dst", "w"))
    full = t.groupBy("k", "l").agg(F.sum(F.col("w") * F.col("w")).alias("t2"))
    ga = cut_density(a, "in", ["slice_id", "i"]).select(F.col("slice_id").alias("k"), "i", "vertex", F.col("density").alias("x"))
    gb = cut_density(b, "out", ["slice_id", "j"]).select(F.col("slice_id").alias("l"), "j", "vertex", F.col("density").alias("y"))
    g = ga.join(gb, "vertex").groupBy("k", "l", "i", "j").agg(F.sum(F.col("x") * F.col("y")).alias("g"))
    g = g.groupBy("k", "l").agg(F.sum(F.col("g") * F.col("g")).alias("g2"))
    c = t.groupBy("src", "dst").agg(F.sum("w").alias("c")).agg(F.sum(F.col("c") * F.col("c")).alias("c2"))
    s = full.join(g, ["k", "l"]).join(probs, ["k", "l"]).agg(F.sum((F.col("t2") + (F.col("g2") - F.col("t2")) / z) / F.col("rho")).alias("s"))
    return s.crossJoin(c).select(((F.col("s") - F.col("c2")) / trials).alias("error"))


def norm_gap(a: DataFrame, b: DataFrame) -> DataFrame:
    """For each pair of slices the norm of the product and the product of the norms, which bounds it."""
    t = pair_products(a, b).groupBy("k", "l").agg(F.sqrt(F.sum(F.col("w") * F.col("w"))).alias("norm"))
    da, db = (slice_density(x).select(F.col("slice_id").alias(c), F.col("density").alias(f"d{c}")) for x, c in ((a, "k"), (b, "l")))
    return t.join(F.broadcast(da), "k").join(F.broadcast(db), "l").select("k", "l", "norm", (F.col("dk") * F.col("dl")).alias("bound"))
