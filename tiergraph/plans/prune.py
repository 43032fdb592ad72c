"""What a pruned run keeps or draws."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.draws import draw, uniform_number
from .partition import slice_by_bounds


@dataclass(frozen=True)
class PruneSpec:
    """All None: exact. `keep`: number of densest slices kept, or a weight interval; `renorm`: kept columns scaled to
    their old totals; `schedule`: least weight for each iteration; `kinds`: only these; `pairs`: slice (pair) draws;
    `cuts`: cut draws; both: dual. `redraw`: fresh draws each iteration."""

    keep: int | tuple[float, float] | None = None
    renorm: bool = False
    schedule: tuple[float, ...] | None = None
    kinds: tuple[str, ...] | None = None
    pairs: int | None = None
    cuts: int | None = None
    prob: str = "density"
    slices: int = 5
    q: int = 2
    seed: int = 1
    redraw: bool = True

    def __post_init__(self) -> None:
        if self.keep is not None and self.pairs is not None:
            raise ValueError("keep and pairs exclude each other")
        if any(v is not None and v < 1 for v in (self.pairs, self.cuts)):
            raise ValueError("draws must be at least 1")
        if self.prob not in ("density", "optimal", "uniform"):
            raise ValueError(f"unknown probability {self.prob!r}")

    def checked(self, app: str, **allowed) -> PruneSpec:
        """The spec, if an application can do all it asks for: `allowed` names the fields it takes, with the values
        of some (`prob`). Anything else that is set is an error, never ignored."""
        plain = PruneSpec()
        for name in ("keep", "renorm", "schedule", "kinds", "pairs", "cuts", "prob"):
            value = getattr(self, name)
            if value == getattr(plain, name):
                continue
            if name not in allowed or allowed[name] is not True and value not in allowed[name]:
                raise ValueError(f"{app} doesn't take {name}={value!r}")
        if self.schedule is not None and (self.pairs or self.cuts):
            raise ValueError(f"{app} takes a schedule of kept weights or draws, not both")
        return self

    @property
    def version(self) -> str:
        s = self.pairs is not None or self.keep is not None or self.schedule is not None
        return "dual" if s and self.cuts else "slice" if s else "cut" if self.cuts else "exact"


def keep_slices(sliced: DataFrame, keep: int | tuple[float, float], renorm: bool = False) -> DataFrame:
    """The densest `keep` slices, or the edges with weight in [lo, hi), without rescaling; with `renorm` what a source
    keeps is scaled to its old total."""
    if isinstance(keep, int):
        top = sliced.groupBy("slice_id").agg(F.sum(F.col("w") * F.col("w")).alias("d")).orderBy(F.desc("d"), "slice_id").limit(keep).select("slice_id")
        kept = sliced.join(F.broadcast(top), "slice_id", "left_semi")
    else:
        kept = sliced.where((F.col("w") >= keep[0]) & (F.col("w") < keep[1]))
    if not renorm:
        return kept
    old = sliced.groupBy("src").agg(F.sum("w").alias("_old"))
    new = kept.groupBy("src").agg(F.sum("w").alias("_new"))
    return kept.join(old.join(new, "src").where("_new > 0"), "src").withColumn("w", F.col("w") * F.col("_old") / F.col("_new")).drop("_old", "_new")


def progressive(edges: DataFrame, schedule: tuple[float, ...], iteration: int) -> DataFrame:
    """Edges of at least the iteration's weight; the last bound holds on."""
    return edges.where(F.col("w") >= schedule[min(iteration, len(schedule) - 1)])


def by_kind(edges: DataFrame, kinds: tuple[str, ...]) -> DataFrame:
    return edges.where(F.col("kind").isin(list(kinds)))


def slice_pair_draws(probs: list[tuple], trials: int, seed: int, tag: str = "p") -> list[tuple]:
    """Independent draws with replacement from (k, l, rho) that the driver holds: [(trial, k, l, rho)]. Pairs stand in
    the order of k and l."""
    line, at = [], 0.0
    for k, l_, rho in sorted(probs):
        at += rho
        line.append((at, k, l_, rho))
    out = []
    for t in range(1, trials + 1):
        u = uniform_number(tag, t, seed)
        out.append((t, *next((x for x in line if u < x[0]), line[-1])[1:])) if line else None
    return out


def sample_slice_pairs(probs: DataFrame, trials: int, seed: int, tag: str = "p") -> DataFrame:
    """slice_pair_draws of a table (k, l, rho), slices x slices rows of a manifest: (trial, k, l, rho)."""
    got = slice_pair_draws([(r["k"], r["l"], r["rho"]) for r in probs.collect()], trials, seed, tag)
    return probs.sparkSession.createDataFrame(got, "trial long, k int, l int, rho double")


def sample_cuts(probs: DataFrame, z: int, seed: int, by: list[str] | None = None, tag: str = "c", buckets: int = 64, carry: str | None = None) -> DataFrame:
    """z independent draws of cuts in each group by weight g: (by, vertex, rho, mult, carry)."""
    return draw(probs.withColumn("weight", F.col("g")), "vertex", z, seed, tag, by, buckets, carry)


def sliced_for(edges: DataFrame, bounds: list[float]) -> DataFrame:
    return slice_by_bounds(edges, bounds)
