"""Sparse products, exact and drawn. A matrix is an edge table: row src, column dst, value w."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.partition import slice_by_quantile, vertex_ranges, with_parts
from ..plans.prune import PruneSpec, sample_cuts, slice_pair_draws
from ..plans.store import Store
from ..plans.tables import written
from .density import cut_density, cut_prob, slice_density


def _sides(a: DataFrame, b: DataFrame, *more: str) -> tuple[DataFrame, DataFrame]:
    left = a.select("src", F.col("dst").alias("m"), F.col("w").alias("x"), *[F.col(c).alias(f"a_{c}") for c in more if c in a.columns])
    right = b.select(F.col("src").alias("m"), "dst", F.col("w").alias("y"), *[F.col(c).alias(f"b_{c}") for c in more if c in b.columns])
    return left, right


def matrix_product(a: DataFrame, b: DataFrame, by: list[str] | None = None) -> DataFrame:
    """A x B exactly: one join on the middle vertex, partial sums, one shuffle by cell. `by` keeps partial products of
    slices or strips apart before they are added, which must not change the result."""
    if not by:
        left, right = _sides(a, b)
        return left.join(right, "m").groupBy("src", "dst").agg(F.sum(F.col("x") * F.col("y")).alias("w"))
    left, right = _sides(a, b, "slice_id", "spart", "dpart")
    parts = left.join(right, "m").groupBy(*by, "src", "dst").agg(F.sum(F.col("x") * F.col("y")).alias("w"))
    return parts.groupBy("src", "dst").agg(F.sum("w").alias("w"))


def pair_trials(a: DataFrame, b: DataFrame, pairs: int, seed: int, tag: str, prob: str) -> list[tuple]:
    """[(trial, k, l, coefficient)] of draws of slice pairs; the manifests of slices meet on the driver."""
    if prob == "optimal":
        from .bounds import optimal_pair_prob

        probs = [(r["k"], r["l"], r["rho"]) for r in optimal_pair_prob(a, b).collect()]
    else:
        weight = [{r["slice_id"]: 1.0 if prob == "uniform" else r["density"] for r in slice_density(m).collect()} for m in (a, b)]
        total = sum(weight[0].values()) * sum(weight[1].values())
        probs = [(k, m, x * y / total) for k, x in weight[0].items() for m, y in weight[1].items() if x * y > 0]
    return [(t, k, m, 1.0 / (pairs * rho)) for t, k, m, rho in slice_pair_draws(probs, pairs, seed, f"p{tag}")]


def drawn_product(a: DataFrame, b: DataFrame, pairs: int | None = None, cuts: int | None = None, q: int = 2, seed: int = 1, prob: str = "density", tag: str = "", rows: DataFrame | None = None, cols: DataFrame | None = None) -> DataFrame:
    """An unbiased estimate of A x B from `pairs` draws of slice pairs, `cuts` draws of vertex cuts in each pair of
    strips, or both. A and B carry slice_id where pairs are drawn; `rows` and `cols` are ranges (id, part) of A's rows
    and B's columns, made for `q` strips if not given.

    Draws are multisets: a piece counts by its multiplicity over (draws x probability). They are made on tables of
    densities; slices that weren't drawn aren't read, and edges of cuts that weren't don't reach the product. With both,
    each pair draw makes its own cut draws.
    """
    if pairs is None and cuts is None:
        raise ValueError("a drawn product needs pairs, cuts or both")
    spark = a.sparkSession
    if pairs is not None:
        drawn_pairs = pair_trials(a, b, pairs, seed, tag, prob)
        a, b = a.where(F.col("slice_id").isin(sorted({x[1] for x in drawn_pairs}))), b.where(F.col("slice_id").isin(sorted({x[2] for x in drawn_pairs})))
    else:
        drawn_pairs = [(1, 0, 0, 1.0)]
        a, b = a.withColumn("slice_id", F.lit(0)), b.withColumn("slice_id", F.lit(0))
    trials = F.broadcast(spark.createDataFrame(drawn_pairs, "trial long, k int, l int, coef double"))  # a row for each draw
    if cuts is None:
        coef = trials.groupBy("k", "l").agg(F.sum("coef").alias("coef"))
        left, right = _sides(a, b, "slice_id")
        chosen = left.join(F.broadcast(coef), F.col("a_slice_id") == F.col("k"))
        both = chosen.join(right, (chosen["m"] == right["m"]) & (F.col("b_slice_id") == F.col("l")))
        return both.groupBy("src", "dst").agg(F.sum(F.col("x") * F.col("y") * F.col("coef")).alias("w"))
    a = with_parts(a, vertex_ranges(a, q, "src") if rows is None else rows, "src", "i")
    b = with_parts(b, vertex_ranges(b, q, "dst") if cols is None else cols, "dst", "j")
    ga = cut_density(a, "in", ["slice_id", "i"]).select(F.col("slice_id").alias("k"), "i", "vertex", F.col("density").alias("x"))
    gb = cut_density(b, "out", ["slice_id", "j"]).select(F.col("slice_id").alias("l"), "j", "vertex", F.col("density").alias("y"))
    g = trials.join(ga, "k").join(gb, ["l", "vertex"]).select("trial", "i", "j", "vertex", (F.col("x") * F.col("y")).alias("g"))
    drawn = sample_cuts(written(g, "cut-weights"), cuts, seed, ["trial", "i", "j"], f"c{tag}")
    use = drawn.join(trials, "trial").groupBy("k", "l", "i", "j", F.col("vertex").alias("m")).agg(F.sum(F.col("coef") * F.col("mult") / (cuts * F.col("rho"))).alias("scale"))
    left = a.select(F.col("slice_id").alias("k"), "i", "src", F.col("dst").alias("m"), F.col("w").alias("x"))
    right = b.select(F.col("slice_id").alias("l"), "j", F.col("src").alias("m"), "dst", F.col("w").alias("y"))
    both = left.join(use, ["k", "i", "m"]).join(right, ["l", "j", "m"])
    return both.groupBy("src", "dst").agg(F.sum(F.col("x") * F.col("y") * F.col("scale")).alias("w"))


def product_twins(a: DataFrame, b: DataFrame, p: int, q: int, path: str | None = None) -> str:
    """A x B sliced anew by its own weights and stored in both layouts, ready to be multiplied again: its path."""
    from ..plans.layout import write_twins

    c = written(repartition_product(matrix_product(a, b), p), "product")
    ranges = vertex_ranges(c, q)
    return write_twins(with_parts(with_parts(c, ranges, "dst", "dpart"), ranges, "src", "spart"), path)


def repartition_product(c: DataFrame, p: int) -> DataFrame:
    """A product sliced anew by its own weights."""
    return slice_by_quantile(c.select("src", "dst", "w", F.lit(None).cast("string").alias("kind")), p)


def spread(edges: DataFrame, x: DataFrame) -> DataFrame:
    """y(dst) = sum of w * x(src): (id, state) from (id, state)."""
    return edges.join(x, F.col("src") == F.col("id")).groupBy(F.col("dst").alias("id")).agg(F.sum(F.col("w") * F.col("state")).alias("state"))


def drawn_spread(edges: DataFrame, x: DataFrame, pairs: int | None = None, cuts: int | None = None, seed: int = 1, tag: str = "", prob: str = "density") -> DataFrame:
    """An unbiased estimate of `spread`: slices by their density, cuts (a source's out-edges) by their norm times the
    source's state, or cuts within each drawn slice."""
    return Store(edges).flow(x, PruneSpec(pairs=pairs, cuts=cuts, seed=seed, prob=prob), tag)


__all__ = ["cut_prob", "drawn_product", "drawn_spread", "matrix_product", "pair_trials", "product_twins", "repartition_product", "spread"]
