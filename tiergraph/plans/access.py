"""Reading pieces, classes of vertices, and the choice of granularity."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .model import GraphMeta


def load_partition(laid: DataFrame, slice_id: int | None = None, part: int | None = None, side: str = "in", kind: str | None = None, chosen: DataFrame | None = None) -> DataFrame:
    """The edges of a slice or strip, and of these only the chosen cuts (a table of `vertex`); filters on directory
    columns prune the scan."""
    out = laid
    if slice_id is not None:
        out = out.where(F.col("slice_id") == slice_id)
    if part is not None:
        out = out.where(F.col("dpart" if side == "in" else "spart") == part)
    if kind is not None:
        out = out.where(F.col("kind") == kind)
    if chosen is not None:
        vertex = "src" if side == "in" else "dst"
        out = out.join(chosen.select(F.col("vertex").alias(vertex)).distinct(), vertex, "left_semi")
    return out


def classify_vertices(diced: DataFrame, uses: str = "in") -> DataFrame:
    """(id, cls): internal vertices lie in one dice, border ones in several but are updated from one at most, critical
    border ones are updated from several. `uses`: updates flow along in-edges (to dst) or out-edges (to src)."""
    dice = F.struct("slice_id", "spart", "dpart")
    ends = diced.select(F.explode(F.array(F.struct(F.col("src").alias("id"), dice.alias("d"), F.lit(uses == "out").alias("u")), F.struct(F.col("dst").alias("id"), dice.alias("d"), F.lit(uses == "in").alias("u")))).alias("e")).select("e.*")
    n = ends.groupBy("id").agg(F.count_distinct("d").alias("dices"), F.count_distinct(F.when(F.col("u"), F.col("d"))).alias("updates"))
    cls = F.when(F.col("dices") == 1, "internal").when(F.col("updates") > 1, "critical").otherwise("border")
    return n.select("id", "dices", "updates", cls.alias("cls"))


def partial_updates(diced: DataFrame, state: DataFrame) -> DataFrame:
    """Sums of w * state(src) for each destination within each dice."""
    return diced.join(state, F.col("src") == F.col("id")).groupBy("dst", "slice_id", "spart", "dpart").agg(F.sum(F.col("w") * F.col("state")).alias("part_sum"))


def merge_updates(partials: DataFrame) -> DataFrame:
    """Complete updates of all partial ones."""
    return partials.groupBy(F.col("dst").alias("id")).agg(F.sum("part_sum").alias("state"), F.count(F.lit(1)).alias("pieces"))


def merge_critical(partials: DataFrame, expected: DataFrame) -> DataFrame:
    """As merge_updates, but a vertex (id, updates) short of a piece stops the job: no gather before all partials are in."""
    m = merge_updates(partials).join(expected.select("id", "updates"), "id")
    return m.select("id", F.when(F.col("pieces") != F.col("updates"), F.raise_error(F.lit("a partial update is missing"))).otherwise(F.col("state")).alias("state"), "pieces")


def estimate(meta: GraphMeta, budget: int, expansion: float = 3.0, edge_bytes: int = 32, skew: float = 1.0) -> tuple[int, int, int]:
    """(p, q, r) so that a piece and what is made of it fit the budget: slices first; strips of a slice that is still
    too big (weights hardly differ, so slices can't be cut further than there are edges); dices of a skewed strip."""
    need = meta.edges * edge_bytes * expansion
    p = max(1, min(math.ceil(need / budget), max(1, meta.edges)))
    one = need / p if meta.least_weight != meta.most_weight else need
    p = p if meta.least_weight != meta.most_weight else 1
    q = max(1, min(math.ceil(one / budget), max(1, meta.vertices)))
    r = max(1, min(math.ceil(one / q * skew / budget), max(1, meta.vertices)))
    return p, q, r


def choose_granularity(meta: GraphMeta, budget: int, **options) -> str:
    """The largest piece that fits: graph, slice, strip, dice, or else single cuts."""
    p, q, r = estimate(meta, budget, **options)
    if p * q * r == 1:
        return "graph"
    if q * r == 1:
        return "slice"
    if r == 1:
        return "strip"
    return "dice" if r < meta.vertices else "cut"
