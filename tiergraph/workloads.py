"""The experiment workloads: applications x graphs x versions, with time, throughput and error of each."""

from __future__ import annotations

import json
import os
import subprocess
import sys
import tempfile
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .operators import apps, baselines, measure
from .plans import model, tune
from .plans.prune import PruneSpec
from .plans.tables import written
from .sources import generators, graphs

#: Workload -> (application, [(graph, iterations, power or terms)]).
WORKLOADS = {
    "W1": ("pagerank", [("page_links", 1), ("customer_supplier", 5), ("copurchase", 40), ("user_flow_merged", 30)]),
    "W2": ("spmv", [("page_links", 1), ("customer_supplier", 1), ("copurchase", 1), ("user_flow_merged", 1)]),
    "W3": ("matrix_power", [("nation_trade", 2), ("nation_trade", 3), ("copurchase", 2)]),
    "W4": ("diffusion_kernel", [("nation_trade", 4), ("copurchase", 2)]),
    "W5": ("pagerank_by_kind", [("copurchase_priority", 5), ("cosupply_brand", 5)]),
    "W6": ("classify", [("shared_lines", 3), ("copurchase_priority", 3)]),
    "W7": ("pagerank", [("rmat", 2), ("erdos", 2), ("heavy_tail", 5), ("kronecker", 5)]),
    "W13": ("components", [("copurchase", 0), ("page_links", 0)]),
    "W14": ("pagerank", [("skewed", 5), ("customer_supplier", 5), ("copurchase", 5)]),
}
VERSIONS = ("exact", "slice", "cut", "dual")


def graph_of(spark: SparkSession, sf_dir: str, name: str, scale: int = 12) -> DataFrame:
    n = 1 << scale
    made: dict[str, Callable[[], DataFrame]] = {
        "rmat": lambda: generators.rmat(spark, scale, 4 * n),
        "erdos": lambda: generators.erdos_renyi(spark, n, 12 * n),
        "heavy_tail": lambda: generators.heavy_tailed(spark, n),
        "kronecker": lambda: generators.kronecker(spark, depth=scale, edges=17 * n),
        "skewed": lambda: generators.skewed(spark, scale, 32 * n),
    }
    if name == "cosupply_brand":  # five of the 25 kinds
        return graphs.GRAPHS[name](spark, sf_dir).where(F.col("kind").isin([f"Brand#{k}{k}" for k in range(1, 6)]))
    return made[name]() if name in made else graphs.GRAPHS[name](spark, sf_dir)


def specs(edges: int, vertices: int, seed: int = 1) -> dict[str, PruneSpec]:
    """Three of five slices drawn; cuts: half as many draws as vertices; both."""
    z = max(1, vertices // 2)
    return {"exact": PruneSpec(), "slice": PruneSpec(pairs=3, seed=seed), "cut": PruneSpec(cuts=z, seed=seed), "dual": PruneSpec(pairs=3, cuts=max(1, z // 2), seed=seed)}


def _jobs(app: str, name: str, e: DataFrame, k: int, m: model.GraphMeta, versions: tuple, styles: tuple, spark: SparkSession, sf_dir: str) -> dict[str, Callable[[], DataFrame]]:
    """What a workload runs on a graph: own versions first, then the other styles."""
    own = {v: s for v, s in specs(m.edges, m.vertices).items() if v in versions}
    each = lambda fn: {v: (lambda s=s: fn(s)) for v, s in own.items()}
    if app == "pagerank":
        return each(lambda s: apps.pagerank(e, iters=k, prune=s)) | {t: (lambda t=t: baselines.pagerank(t, e, iters=k)) for t in styles}
    if app == "spmv":
        return each(lambda s: apps.spmv(e, iters=k, prune=s)) | {t: (lambda t=t: baselines.spmv(t, e, iters=k)) for t in styles}
    if app == "matrix_power":
        return each(lambda s: apps.matrix_power(e, k, s)) | {t: (lambda t=t: baselines.power(t, e, k)) for t in styles}
    if app == "diffusion_kernel":
        both = model.symmetrize(e).groupBy("src", "dst").agg(F.sum("w").alias("w"))
        return each(lambda s: apps.diffusion_kernel(both, terms=k, prune=s))
    if app == "components":
        return {"exact": lambda: apps.connected_components(e)} | {t: (lambda t=t: baselines.components(t, e)) for t in styles}
    if app == "pagerank_by_kind":
        return each(lambda s: apps.pagerank_by_kind(e, iters=k, prune=s))
    from .queries import _labels, _part_labels

    if name == "shared_lines":
        y = written(_labels(spark, sf_dir), "labels")
        return {"exact": lambda: apps.classify_lines(e, y, iters=k)}
    y = written(_part_labels(spark, sf_dir), "labels")
    return each(lambda s: apps.classify(e, y, iters=k, prune=s))


def _error(exact: DataFrame, got: DataFrame) -> tuple[float | None, float | None]:
    """Relative error and rank correlation, by the keys that the application's results have."""
    if "w" in got.columns:
        return measure.rmspe_matrix(exact, got).first()[0], None
    if {"kind", "class"} & set(got.columns):
        value = "state" if "state" in got.columns else "score"
        keys = [c for c in got.columns if c != value]
        flat = lambda df: df.select(F.xxhash64(*keys).alias("id"), F.col(value).alias("state"))
        return measure.rmspe_vector(flat(exact), flat(got)).first()[0], None
    if "state" in got.columns:
        return measure.rmspe_vector(exact, got).first()[0], measure.rank_agreement(exact, got).first()[0]
    return None, None


def run(workload: str, spark: SparkSession, sf_dir: str, versions: tuple = VERSIONS, styles: tuple = tuple(baselines.STYLES), out: str | None = None, scale: int = 12, iters: int | None = None, only: tuple | None = None) -> DataFrame:
    """One row for each graph and version: iterations, seconds from reading the edges to the result, edges a second
    (the exact run's edges for every version), error and rank correlation against the exact result, CPU share and peak
    heap of the process. W8 and W9 are sweeps of their own; W10 fits the tuner to W9's rows."""
    app, cases = WORKLOADS[workload]
    rows = []
    for name, k in cases:
        if only and name not in only:
            continue
        k = min(k, iters) if iters else k
        e = written(graph_of(spark, sf_dir, name, scale), "graph")
        m = model.EdgeCube(e).meta()
        exact = None
        for version, make in _jobs(app, name, e, k, m, versions, styles, spark, sf_dir).items():
            with measure.Resources(spark, spark.sparkContext.defaultParallelism) as r:
                got = written(make(), "result")
            exact = got if exact is None else exact
            rmspe, corr = _error(exact, got)
            rows.append((workload, name, version, k, r.seconds, measure.throughput(m.edges, max(k, 1), r.seconds)["edges_per_s"], rmspe, corr, r.cpu_share, r.peak_heap_mb))
    df = spark.createDataFrame(rows, "workload string, graph string, version string, iterations int, seconds double, edges_per_s double, rmspe double, rank_corr double, cpu_share double, peak_heap_mb double")
    if out:
        df.write.mode("append").parquet(out)
    return df


def strips_sweep(spark: SparkSession, sf_dir: str, app: str = "pagerank", strips: tuple = (1, 2, 5, 10, 50, 100, 500, 1000), iters: int = 2, graph: str | None = None) -> DataFrame:
    """W9: one application against the number of strips, slices and dices at 5: p, q, r, seconds t, edges a second, CPU
    share and peak heap. Strips are directories that are read, updated and written one after the other."""
    e = written(graph_of(spark, sf_dir, graph or ("copurchase" if app == "pagerank" else "nation_trade")), "graph")
    if app == "diffusion_kernel":
        e = written(model.symmetrize(e).groupBy("src", "dst").agg(F.sum("w").alias("w")), "graph")
    m, rows = model.EdgeCube(e).meta() if "kind" in e.columns else None, []
    edges = m.edges if m else e.count()
    for q in strips:
        job = {"pagerank": lambda q=q: apps.pagerank(e, iters=iters, grid=(5, q, 5)), "matrix_power": lambda q=q: apps.matrix_power(e, iters + 1, strips=q), "diffusion_kernel": lambda q=q: apps.diffusion_kernel(e, terms=iters + 1, strips=q)}[app]
        with measure.Resources(spark, spark.sparkContext.defaultParallelism) as r:
            written(job(), "result")
        rows.append((app, 5, q, 5, r.seconds, edges * iters / r.seconds, r.cpu_share, r.peak_heap_mb))
    return spark.createDataFrame(rows, "app string, p int, q int, r int, t double, edges_per_s double, cpu_share double, peak_heap_mb double")


def tuned(samples: DataFrame, bounds=((1, 10), (1, 1000), (1, 10))) -> tuple[tuple[int, int, int], float]:
    """W10: the partition counts that the model fitted to the samples of a sweep finds best."""
    return tune.minimize(tune.fit(samples, (1, 2, 1)), list(bounds))


def threads_sweep(spark: SparkSession, sf_dir: str, threads: tuple = (2, 4, 6, 8, 12), graph: str = "rmat", iters: int = 2, scale: int = 12) -> DataFrame:
    """W8: a ranking in a process of its own for each number of threads: seconds, edges a second, busy share of the
    task slots and peak execution memory, the latter two from the process's event log."""
    rows = []
    for n in threads:
        with tempfile.TemporaryDirectory() as log:
            code = f"from tiergraph.workloads import _one_run; _one_run({n}, {log!r}, {sf_dir!r}, {graph!r}, {iters}, {scale})"
            root = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))
            said = subprocess.run([sys.executable, "-c", code], capture_output=True, text=True, check=True, env=os.environ | {"PYTHONPATH": root}).stdout
            x = json.loads(said.strip().splitlines()[-1])
            u = measure.utilization(f"file://{log}", spark).first()
            rows.append((graph, n, x["seconds"], x["edges"] * iters / x["seconds"], u["cpu_ms"] / max(1.0, u["wall_ms"] * n), u["busy_ms"] / max(1.0, u["wall_ms"] * n), (u["peak_memory"] or 0.0) / 1e6))
    return spark.createDataFrame(rows, "graph string, threads int, seconds double, edges_per_s double, cpu_share double, busy_share double, peak_task_mb double")


def _one_run(threads: int, log: str, sf_dir: str, graph: str, iters: int, scale: int) -> None:
    import time

    spark = (
        SparkSession.builder.master(f"local[{threads}]")
        .config("spark.sql.shuffle.partitions", str(2 * threads))
        .config("spark.driver.memory", "4g")
        .config("spark.ui.enabled", "false")
        .config("spark.eventLog.enabled", "true")
        .config("spark.eventLog.dir", f"file://{log}")
        .config("spark.eventLog.compress", "false")
        .config("spark.eventLog.rolling.enabled", "false")
        .config("spark.sql.session.timeZone", "UTC")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    e = written(graph_of(spark, sf_dir, graph, scale), "graph")
    edges = e.count()
    start = time.perf_counter()
    written(apps.pagerank(e, iters=iters), "result")
    seconds = time.perf_counter() - start
    spark.stop()
    print(json.dumps({"seconds": seconds, "edges": edges}))

