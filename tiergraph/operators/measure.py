"""Measures of accuracy, cost, skew and balance."""

from __future__ import annotations

import os
import time
from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.tables import ranked, running, written


def timed(make: Callable[[], DataFrame], path: str | None = None) -> tuple[float, DataFrame]:
    """Seconds from loading to the written result (to nowhere without a path)."""
    start = time.perf_counter()
    df = make()
    (df.write.mode("overwrite").parquet(path) if path else df.write.format("noop").mode("overwrite").save())
    return time.perf_counter() - start, df


def throughput(edges: int, iterations: int, seconds: float, touched: int | None = None) -> dict:
    """Edges a second: those of the exact run for every version, as each answers the same question, and those touched."""
    return {"edges_per_s": edges * iterations / seconds, "touched_edges_per_s": (edges * iterations if touched is None else touched) / seconds}


def _relative(joined: DataFrame, n) -> DataFrame:
    x, y = F.coalesce(F.col("x"), F.lit(0.0)), F.coalesce(F.col("y"), F.lit(0.0))
    part = F.when(x != 0, F.pow((x - y) / x, F.lit(2.0))).otherwise(F.lit(0.0))
    return joined.agg((F.sqrt(F.sum(part) / n)).alias("rmspe"), F.count(F.when((x == 0) & (y != 0), 1)).alias("undefined_cells"))


def rmspe_vector(exact: DataFrame, approx: DataFrame) -> DataFrame:
    """Root mean square of relative errors over all vertices; a missing approximation is 0, an exact 0 adds nothing and
    is counted where the approximation isn't 0."""
    a, b = exact.select("id", F.col("state").alias("x")), approx.select("id", F.col("state").alias("y"))
    return _relative(a.join(b, "id", "full"), F.count(F.lit(1)))


def rmspe_matrix(exact: DataFrame, approx: DataFrame, n: int | None = None) -> DataFrame:
    """As rmspe_vector over cells; divided by n * n, or by the cells of the exact result if n is None."""
    a, b = exact.select("src", "dst", F.col("w").alias("x")), approx.select("src", "dst", F.col("w").alias("y"))
    return _relative(a.join(b, ["src", "dst"], "full"), F.lit(float(n * n)) if n else F.count("x"))


def rank_agreement(exact: DataFrame, approx: DataFrame, k: int = 10) -> DataFrame:
    """Spearman correlation of ranks (ties share the mean rank), and the share of the k best that both have.

    Ranks come from running counts over the distinct rounded scores, in range partitions."""

    def ranks(df: DataFrame, name: str) -> DataFrame:
        s = F.round("state", 12)
        steps = running(df.groupBy(s.alias("_s")).agg(F.count(F.lit(1)).alias("_n")), [F.desc("_s")], "_n", "_above")
        steps = steps.select("_s", (F.col("_above") - (F.col("_n") - 1) / 2).alias(name), (F.col("_above") - F.col("_n") + 1).alias(f"{name}_first"))
        return df.select("id", s.alias("_s")).join(steps, "_s").drop("_s")

    both = ranks(exact, "x").join(ranks(approx, "y"), "id")
    hits = F.sum(F.when((F.col("x_first") <= k) & (F.col("y_first") <= k), 1).otherwise(0)) / F.greatest(F.sum(F.when(F.col("x_first") <= k, 1).otherwise(0)), F.lit(1))
    return both.agg(F.corr("x", "y").alias("spearman"), hits.alias("top_k"))


def quantiles(values: DataFrame, column: str, shares: list[float]) -> list[float | None]:
    """Exact quantiles with interpolation: rows take their places in a distributed sort, and the few rows at the
    places in question reach the driver."""
    r = written(ranked(values.where(F.col(column).isNotNull()).select(column), [column], "_rank"), "ranked")
    n = r.count()
    if not n:
        return [None] * len(shares)
    spots = [(n - 1) * s for s in shares]
    wanted = sorted({int(x) for x in spots} | {min(n - 1, int(x) + 1) for x in spots})
    at = {x["_rank"]: float(x[column]) for x in r.where(F.col("_rank").isin(wanted)).collect()}
    return [at[int(x)] + (at[min(n - 1, int(x) + 1)] - at[int(x)]) * (x - int(x)) for x in spots]


def skew(values: DataFrame, column: str) -> DataFrame:
    """Largest over mean, quartiles, and the share of the total that the top 1 % hold."""
    v = written(values.select(column), "values")
    a, b, c, top = (F.lit(x).cast("double") for x in quantiles(v, column, [0.25, 0.5, 0.75, 0.99]))
    return v.agg(
        (F.max(column) / F.avg(column)).alias("max_over_mean"),
        F.first(a).alias("q25"),
        F.first(b).alias("q50"),
        F.first(c).alias("q75"),
        (F.sum(F.when(F.col(column) >= top, F.col(column))) / F.sum(column)).alias("top1_share"),
    )


def empirical_error(a: DataFrame, b: DataFrame, runs: int, cuts: int | None = None, pairs: int | None = None, seed: int = 1) -> DataFrame:
    """(run, error): squared error of the whole product in each of many runs of drawn cuts (`cuts`) or of drawn slice
    pairs (`pairs`). All runs are one job: the run is part of every key."""
    from ..functions.draws import uniform
    from ..plans.prune import sample_cuts
    from .bounds import pair_products
    from .density import cut_prob, pair_prob, slice_density
    from .linalg import matrix_product

    spark = a.sparkSession
    runs_ = spark.range(1, runs + 1).withColumnRenamed("id", "run")
    if cuts is not None:
        g = written(cut_prob(a, b).select("vertex", "g").crossJoin(F.broadcast(runs_)), "cut-weights")  # runs are given, not data
        use = sample_cuts(g, cuts, seed, ["run"], "e").select("run", F.col("vertex").alias("m"), (F.col("mult") / (cuts * F.col("rho"))).alias("scale"))
        left, right = a.select("src", F.col("dst").alias("m"), F.col("w").alias("x")), b.select(F.col("src").alias("m"), "dst", F.col("w").alias("y"))
        got = left.join(use, "m").join(right, "m").groupBy("run", "src", "dst").agg(F.sum(F.col("x") * F.col("y") * F.col("scale")).alias("v"))
    else:
        probs = sorted((r["k"], r["l"], r["rho"]) for r in pair_prob(slice_density(a), slice_density(b)).collect())
        t = runs_.crossJoin(spark.range(1, pairs + 1)).withColumn("u", uniform("e", F.col("run"), F.col("id"), seed))
        pick, ends = F.lit(len(probs) - 1), []
        for *_, rho in probs:
            ends.append((ends[-1] if ends else 0.0) + rho)
        for i in range(len(probs) - 2, -1, -1):
            pick = F.when(F.col("u") < ends[i], F.lit(i)).otherwise(pick)
        listed = spark.createDataFrame([(i, k, m, 1.0 / (pairs * rho)) for i, (k, m, rho) in enumerate(probs)], "i int, k int, l int, scale double")
        use = t.withColumn("i", pick).join(F.broadcast(listed), "i").groupBy("run", "k", "l").agg(F.sum("scale").alias("scale"))
        got = pair_products(a, b).join(use, ["k", "l"]).groupBy("run", "src", "dst").agg(F.sum(F.col("w") * F.col("scale")).alias("v"))
    exact = matrix_product(a, b).crossJoin(F.broadcast(runs_))
    both = exact.join(got, ["run", "src", "dst"], "full").select("run", (F.coalesce("w", F.lit(0.0)) - F.coalesce("v", F.lit(0.0))).alias("gap"))
    return both.groupBy("run").agg(F.sum(F.col("gap") * F.col("gap")).alias("error"))


def touched(store, prune, iterations: int) -> int:
    """Edges that the drawn slices of a store hold, over all iterations: those a pruned run reads."""
    if prune.pairs is None:
        return iterations * sum(n for *_, n in store.manifest)
    size = {k: n for k, _, n in store.manifest}
    return sum(sum(size[k] for k in {k for _, k, _ in store.pair_trials(prune, str(i))}) for i in range(iterations))


def balance(pieces: DataFrame) -> DataFrame:
    """Largest over mean edges of pieces."""
    return pieces.agg(F.count(F.lit(1)).alias("pieces"), F.max("edges").alias("most"), (F.max("edges") / F.avg("edges")).alias("max_over_mean"))


def product_rows(a: DataFrame, b: DataFrame) -> DataFrame:
    """Rows that the join of a product makes: in-edges times out-edges of each middle vertex."""
    i = a.groupBy(F.col("dst").alias("m")).agg(F.count(F.lit(1)).alias("x"))
    o = b.groupBy(F.col("src").alias("m")).agg(F.count(F.lit(1)).alias("y"))
    return i.join(o, "m").agg(F.sum(F.col("x") * F.col("y")).cast("long").alias("join_rows"))


def utilization(event_log: str, spark) -> DataFrame:
    """Busy share of task slots from an event log: CPU and run time of tasks against slots times wall time, and the
    peak execution memory."""
    e = spark.read.text(event_log).where(F.get_json_object("value", "$.Event") == "SparkListenerTaskEnd")
    num = lambda p: F.get_json_object("value", p).cast("double")
    t = e.select(num("$.Task Info.Launch Time").alias("a"), num("$.Task Info.Finish Time").alias("b"), num("$.Task Metrics.Executor CPU Time").alias("cpu"), num("$.Task Metrics.Peak Execution Memory").alias("mem"))
    return t.agg((F.sum("cpu") / 1e6).alias("cpu_ms"), F.sum(F.col("b") - F.col("a")).alias("busy_ms"), (F.max("b") - F.min("a")).alias("wall_ms"), F.max("mem").alias("peak_memory"))


class Resources:
    """`with Resources(spark) as r: ...`: wall and CPU seconds of this JVM, its share of the cores, and the peak of its
    heap. For runs in one process; on a cluster `utilization` reads the event log."""

    def __init__(self, spark, cores: int):
        self.cores = cores
        beans = spark._jvm.java.lang.management.ManagementFactory
        self.pid = int(beans.getRuntimeMXBean().getName().split("@")[0])
        self.pools = [p for p in beans.getMemoryPoolMXBeans() if str(p.getType().name()) == "HEAP"]

    def __enter__(self) -> Resources:
        for p in self.pools:
            p.resetPeakUsage()
        self._cpu, self._wall = self._now(), time.perf_counter()
        return self

    def _now(self) -> float:
        """CPU seconds of the JVM so far: user and system time of its process."""
        with open(f"/proc/{self.pid}/stat") as f:
            ticks = f.read().rpartition(")")[2].split()
        return (int(ticks[11]) + int(ticks[12])) / os.sysconf("SC_CLK_TCK")

    def __exit__(self, *_) -> None:
        self.seconds = time.perf_counter() - self._wall
        self.cpu_s = self._now() - self._cpu
        self.cpu_share = self.cpu_s / self.seconds / self.cores
        self.peak_heap_mb = sum(p.getPeakUsage().getUsed() for p in self.pools) / 1e6
