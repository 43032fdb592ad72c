"""Times the headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS], then versions and other engine styles on a prepared
large graph (preparation is timed apart); prints one JSON line."""

from __future__ import annotations

import json
import os
import re
import sys
import time

from pyspark.sql import SparkSession

from tiergraph.operators import apps, baselines, measure
from tiergraph.plans import model
from tiergraph.plans.prune import PruneSpec
from tiergraph.plans.store import Store
from tiergraph.plans.tables import written
from tiergraph.queries import Q
from tiergraph.sources import generators
from tiergraph.sources.graphs import copurchase

HEADLINE = ["pagerank", "pagerank_slice", "pagerank_cut", "pagerank_dual", "pagerank_vertex_centric", "pagerank_interval_shards", "pagerank_edge_stream", "pagerank_naive", "spmv", "pagerank_by_kind", "components", "matrix_power3", "diffusion", "classify"]

#: The prepared graph: 2**SCALE vertices, EDGES edges, ITERS iterations; cut draws: one for every 64 vertices.
#: What hasn't begun after LIMIT seconds is left out and named under `skipped`.
SCALE, EDGES, ITERS = int(os.environ.get("BENCH_SCALE", "14")), int(os.environ.get("BENCH_EDGES", "2000000")), 3
LIMIT = float(os.environ.get("BENCH_LIMIT_S", "90"))


def prepared(spark: SparkSession) -> dict:
    """Ranking on a graph of heavy-tailed weights and degrees: seconds, edges a second (the exact run's edges for every
    version), edges touched, and error of each version."""
    start = time.perf_counter()
    e = written(generators.skewed(spark, SCALE, EDGES), "graph")
    made = time.perf_counter() - start
    start = time.perf_counter()
    m = written(model.transition(e).select("src", "dst", "w"), "normalized")
    bounds = apps.weight_bounds(m.sample(0.01, 1), 5)
    sliced, whole = Store(m, bounds), Store(m)
    for s in (sliced, whole):
        s.manifest, s.cuts, s.buckets, s.vertices.count()  # noqa: B018
    out = {"edges": EDGES, "iterations": ITERS, "generated_s": round(made, 2), "prepared_s": round(time.perf_counter() - start, 2), "seconds": {}, "edges_per_s": {}, "rmspe": {}}
    z = (1 << SCALE) // 64
    jobs = {
        "exact": (whole, PruneSpec()),
        "slice": (sliced, PruneSpec(pairs=2)),
        "cut": (whole, PruneSpec(cuts=z)),
        "dual": (sliced, PruneSpec(pairs=2, cuts=z // 2)),
    }
    exact = None
    begun = time.perf_counter()
    late = lambda name: time.perf_counter() - begun > LIMIT and (out.setdefault("skipped", []).append(name) or True)
    for name, (store, spec) in jobs.items():
        if late(name):
            continue
        for _ in range(2):  # the second run counts: code is compiled then
            start = time.perf_counter()
            got = written(apps.pagerank(m, iters=ITERS, prune=spec, store=store), "result")
            out["seconds"][name] = round(time.perf_counter() - start, 3)
        exact = got if exact is None else exact
        out["rmspe"][name] = round(measure.rmspe_vector(exact, got).first()[0], 4)
        out.setdefault("touched_edges", {})[name] = measure.touched(store, spec, ITERS)
    for style in baselines.STYLES:
        if late(style):
            continue
        p = baselines.Prepared(style, m, normalized=True)
        for _ in range(2):
            start = time.perf_counter()
            written(baselines.pagerank(style, m, iters=ITERS, prepared=p), "result")
            out["seconds"][style] = round(time.perf_counter() - start, 3)
    out["edges_per_s"] = {k: round(EDGES * ITERS / s) for k, s in out["seconds"].items()}
    return out


def main() -> None:
    sf_dir = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1").rstrip("/")
    cpus = int(os.environ.get("BENCH_CPUS", "8"))
    spark = (
        SparkSession.builder.master(f"local[{cpus}]")
        .config("spark.driver.memory", "8g")
        .config("spark.sql.shuffle.partitions", str(2 * cpus))
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.sql.session.timeZone", "UTC")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    spark.range(1000).selectExpr("sum(id)").collect()
    names = [x for x in sys.argv[1:] if x != "prepared"] or ([] if sys.argv[1:] else HEADLINE)
    times = {}
    for name in names:
        start = time.perf_counter()
        Q[name][0](spark, sf_dir).write.format("noop").mode("overwrite").save()
        times[name] = round(time.perf_counter() - start, 3)
    edges = copurchase(spark, sf_dir).count()
    rate = {n: round(edges * 5 / t) for n, t in times.items() if re.match("pagerank(_slice|_cut|_dual|_vertex_centric|_interval_shards|_edge_stream|_naive)?$", n)}
    sf = sf_dir.rsplit("sf", 1)[-1]
    more = prepared(spark) if not sys.argv[1:] or "prepared" in sys.argv[1:] else None
    print(json.dumps({"metric": "headline_total", "value": round(sum(times.values()), 3), "unit": "sec", "queries": times, "sf": sf, "edges": edges, "edges_per_s_with_graph_derivation": rate, "prepared_graph": more}))


if __name__ == "__main__":
    main()
