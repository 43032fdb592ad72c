"""A matrix kept for many reads: edges in directories by slice and in buckets by source, with the densities of its
slices and cuts beside them."""

from __future__ import annotations

from functools import cached_property

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.draws import buckets_for
from . import partition
from .prune import PruneSpec, sample_cuts, slice_pair_draws
from .tables import bucketed, written


class Store:
    """Edges (src, dst, w) written once. `bounds`: bounds between weight slices; `strips`: (id, part) ranges of
    destinations, which become directories within the slices.

    Densities don't depend on the vector, so they are stored: those of slices on the driver (a row for each slice),
    those of cuts as a table. A pruned read names its slices and strips, and the scan opens no other directory.
    """

    def __init__(self, edges: DataFrame, bounds: list[float] | None = None, strips: DataFrame | None = None, more: tuple[str, ...] = ()):
        cols = ["src", "dst", "w", *more]
        e = partition.slice_by_bounds(edges, bounds) if bounds is not None else edges.withColumn("slice_id", F.lit(0)) if "slice_id" not in edges.columns else edges
        if strips is not None:
            e = partition.with_parts(e, strips, "dst", "dpart")
        self.by = ["slice_id", *(["dpart"] if strips is not None else [])]
        self.edges = bucketed(e.select(*cols, *self.by), "matrix", "src", edges.count(), self.by)

    @cached_property
    def manifest(self) -> list:
        """Density and edges of each slice; squares add up, so appended files only add rows to the sum."""
        got = self.edges.groupBy("slice_id").agg(F.sum(F.col("w") * F.col("w")).alias("squares"), F.count(F.lit(1)).alias("edges")).collect()
        return sorted((r["slice_id"], r["squares"] ** 0.5, r["edges"]) for r in got)

    @cached_property
    def cuts(self) -> DataFrame:
        """Norm of each source's edges within each slice."""
        return written(self.edges.groupBy("slice_id", F.col("src").alias("vertex")).agg(F.sqrt(F.sum(F.col("w") * F.col("w"))).alias("density")), "cuts")

    @cached_property
    def vertices(self) -> DataFrame:
        return written(self.edges.select(F.explode(F.array("src", "dst")).alias("id")).distinct(), "vertices")

    @cached_property
    def buckets(self) -> int:
        return buckets_for(self.cuts.count())

    def read(self, slices: list[int] | None = None, parts: list[int] | None = None) -> DataFrame:
        """The edges of some slices and strips: filters on directory columns."""
        e = self.edges
        if slices is not None:
            e = e.where(F.col("slice_id").isin(list(slices)))
        return e.where(F.col("dpart").isin(list(parts))) if parts is not None else e

    def pair_trials(self, spec: PruneSpec, tag: str) -> list[tuple]:
        """[(trial, slice, coefficient)] of the spec's slice draws, or one trial over all slices. The driver draws: a
        slice's probability needs only the manifest."""
        if spec.pairs is None:
            return [(1, None, 1.0)]
        weight = {k: 1.0 if spec.prob == "uniform" else d for k, d, _ in self.manifest}
        total = sum(weight.values())
        probs = [(k, 0, d / total) for k, d in weight.items() if d > 0] if total else []
        return [(t, k, 1.0 / (spec.pairs * rho)) for t, k, _, rho in slice_pair_draws(probs, spec.pairs, spec.seed, f"p{tag}")]

    def flow(self, x: DataFrame, spec: PruneSpec, tag: str, factor: float = 1.0, parts: list[int] | None = None) -> DataFrame:
        """(id, state): `factor` times the product with the vector (id, state), exact or drawn; with `parts` only
        their share of it.

        Slices: those drawn are read, scaled by how often and how probably they were. Cuts: z sources are drawn by
        norm times state; the vector's entries of those drawn, rescaled, make a sparse vector whose join with the edges
        drops all others. Both: each slice draw makes its own cut draws within its slice. One scan of the edges each.
        """
        def total(e: DataFrame, w: Column) -> DataFrame:
            return e.groupBy(F.col("dst").alias("id")).agg(F.sum(w).alias("state"))

        trials = self.pair_trials(spec, tag)
        coef: dict = {}
        for _, k, c in trials:
            coef[k] = coef.get(k, 0.0) + c
        if spec.cuts is None:
            if spec.pairs is None:
                return total(self.read(None, parts).join(x, F.col("src") == F.col("id")), F.col("w") * F.col("state") * F.lit(factor))
            scale = F.lit(0.0)
            for k, c in coef.items():
                scale = F.when(F.col("slice_id") == k, F.lit(c * factor)).otherwise(scale)
            return total(self.read(list(coef), parts).join(x, F.col("src") == F.col("id")), F.col("w") * F.col("state") * scale)
        spark = x.sparkSession
        if spec.pairs is None:
            norms = self.cuts if len(self.manifest) < 2 else self.cuts.groupBy("vertex").agg(F.sqrt(F.sum(F.col("density") * F.col("density"))).alias("density"))
            g = norms.select(F.lit(1).cast("long").alias("trial"), "vertex", "density")
            runs = spark.createDataFrame([(1, 1.0)], "t long, coef double")
        else:
            runs = spark.createDataFrame(trials, "t long, k int, coef double")
            cuts = self.cuts.where(F.col("slice_id").isin(list(coef)))
            g = cuts.join(F.broadcast(runs), F.col("slice_id") == F.col("k")).select(F.col("t").alias("trial"), "vertex", "density")
        g = g.join(x, F.col("vertex") == F.col("id")).select("trial", "vertex", "state", (F.col("density") * F.abs("state")).alias("g"))
        drawn = sample_cuts(g, spec.cuts, spec.seed, ["trial"], f"c{tag}", self.buckets, "state")
        part = F.col("state") * F.col("coef") * F.col("mult") / (spec.cuts * F.col("rho")) * F.lit(factor)
        drawn = drawn.join(F.broadcast(runs), F.col("trial") == F.col("t"))
        if spec.pairs is None:
            sparse = drawn.select(F.col("vertex").alias("id"), part.alias("x"))
            return total(self.read(None, parts).join(sparse, F.col("src") == F.col("id")), F.col("w") * F.col("x"))
        sparse = drawn.groupBy(F.col("vertex").alias("id"), "k").agg(F.sum(part).alias("x"))
        return total(self.read(list(coef), parts).join(sparse, (F.col("src") == F.col("id")) & (F.col("slice_id") == F.col("k"))), F.col("w") * F.col("x"))
