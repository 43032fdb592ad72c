"""Hand fixtures, theorems and invariants of the graph engine."""

import itertools

import numpy as np
import pytest
from pyspark.errors import PySparkException
from pyspark.sql import functions as F

from tiergraph.operators import apps, baselines, bounds, density, gas, linalg, measure
from tiergraph.plans import access, model, partition, prune, tune
from tiergraph.plans.prune import PruneSpec
from tiergraph.plans.store import Store
from tiergraph.sources import generators

SCHEMA = "src long, dst long, w double, kind string"


def edges(spark, rows):
    return spark.createDataFrame([(a, b, float(w), k) for a, b, w, k in rows], SCHEMA)


def plain(spark, pairs, w=1.0):
    return edges(spark, [(a, b, w, None) for a, b in pairs])


A = [[1 / 2, 1 / 2, 0, 0], [1 / 10, 1 / 5, 7 / 10, 0], [1 / 2, 0, 3 / 10, 1 / 5], [0, 1 / 10, 1 / 10, 4 / 5]]


@pytest.fixture(scope="module")
def matrix(spark):
    rows = [(i + 1, j + 1, v, None) for i, r in enumerate(A) for j, v in enumerate(r) if v]
    return partition.slice_by_bounds(edges(spark, rows), [0.25]).cache()


def dense(df, n=4):
    m = np.zeros((n, n))
    for r in df.collect():
        m[r["src"] - 1, r["dst"] - 1] += r["w"]
    return m


def test_vertex_classes(spark):
    pairs = "3 2,5 2,6 4,2 3,4 5,2 6,3 12,5 13,6 14,3 15,7 8,8 9,9 10,10 7,7 11,11 12,11 16,13 16,15 16"
    e = plain(spark, [tuple(map(int, p.split())) for p in pairs.split(",")]).withColumns({"slice_id": F.lit(0), "spart": (F.col("src") > 6).cast("int"), "dpart": F.when(F.col("dst") <= 6, 0).when(F.col("dst") <= 11, 1).otherwise(2)})
    got = {r["id"]: r["cls"] for r in access.classify_vertices(e).collect()}
    assert {k for k, v in got.items() if v == "internal"} == {2, 4, 7, 8, 9, 10, 14, 16}
    assert {k for k, v in got.items() if v == "critical"} == {12}
    assert partition.dice_sizes(e).count() == 4


def test_kept_slice_ranking(spark):
    e = plain(spark, [(1, 2), (1, 3), (2, 1), (2, 3), (2, 4), (2, 5), (3, 1), (4, 1), (4, 3), (5, 1)])
    exact = apps.pagerank(e, iters=1)
    keep = apps.pagerank(e, iters=1, prune=PruneSpec(keep=(0.3, 9.0)), bounds=[0.3])
    x = {r["id"]: r["state"] for r in exact.collect()}
    y = {r["id"]: r["state"] for r in keep.collect()}
    assert np.allclose([x[k] for k in range(1, 6)], [199 / 400, 23 / 200, 97 / 400, 29 / 400, 29 / 400])
    assert np.allclose([y[k] for k in range(1, 6)], [91 / 200, 23 / 200, 1 / 5, 3 / 100, 3 / 100])
    assert abs(measure.rmspe_vector(exact, keep).first()[0] - 0.380865) < 1e-5
    assert measure.rank_agreement(exact, keep).first()[0] == pytest.approx(1.0)


def test_densities_and_probabilities(matrix):
    d = {r["slice_id"]: r["density"] ** 2 for r in density.slice_density(matrix).collect()}
    assert d == {1: pytest.approx(1.97), 0: pytest.approx(0.11)}
    m = density.slice_density(matrix)
    rho = {(r["k"], r["l"]): r["rho"] for r in density.pair_prob(m, m).collect()}
    assert rho[1, 1] == pytest.approx(0.654263, abs=1e-6) and rho[0, 0] == pytest.approx(0.036532, abs=1e-6)
    top = matrix.where("slice_id = 1")
    p = {r["vertex"]: r["rho"] for r in density.cut_prob(top, top).collect()}
    assert [p[k] for k in range(1, 5)] == pytest.approx([0.258522, 0.180965, 0.229605, 0.330908], abs=1e-6)
    assert bounds.error_cuts(top, top, 2).first()[0] == pytest.approx(1.343167, abs=1e-5)


def test_products_agree(matrix):
    want = np.array(A) @ np.array(A)
    assert np.allclose(dense(linalg.matrix_product(matrix, matrix)), want)
    assert np.allclose(dense(linalg.matrix_product(matrix, matrix, ["a_slice_id", "b_slice_id"])), want)
    assert np.allclose(dense(bounds.expectation_slices(matrix, matrix)), want)
    assert np.allclose(dense(bounds.expectation_cuts(matrix, matrix)), want)
    assert np.allclose(dense(apps.matrix_power(matrix.drop("slice_id"), 4, method="square", normalize=False)), np.linalg.matrix_power(np.array(A), 4))


def test_multiplicity_matters():
    """Over all draws of two of the slice pairs the mean of the multiset estimate is the product; that of sets isn't."""
    a = np.array(A)
    s = [np.where(a < 0.25, a, 0), np.where(a >= 0.25, a, 0)]
    n = [np.linalg.norm(x) for x in s]
    pairs = [(k, l) for k in (0, 1) for l in (0, 1)]
    rho = np.array([n[k] * n[l] for k, l in pairs]) / sum(n) ** 2
    mean, wrong = np.zeros((4, 4)), np.zeros((4, 4))
    for i, j in itertools.product(range(4), repeat=2):
        p = rho[i] * rho[j]
        mean += p * sum(s[pairs[t][0]] @ s[pairs[t][1]] / (2 * rho[t]) for t in (i, j))
        wrong += p * sum(s[pairs[t][0]] @ s[pairs[t][1]] / (2 * rho[t]) for t in {i, j})
    assert np.allclose(mean, a @ a) and not np.allclose(wrong, a @ a)


def test_variance_and_error_order(matrix):
    err = {p: bounds.error_slices(matrix, matrix, 3, p).first()[0] for p in ("optimal", "density", "uniform")}
    assert err["optimal"] <= err["density"] + 1e-12 <= err["uniform"] + 1e-12
    assert bounds.variance_cuts(matrix, matrix, 5).agg(F.sum("variance")).first()[0] == pytest.approx(bounds.error_cuts(matrix, matrix, 5).first()[0])
    assert all(r["norm"] <= r["bound"] + 1e-12 for r in bounds.norm_gap(matrix, matrix).collect())


def test_drawn_products_are_unbiased(matrix):
    want = np.array(A) @ np.array(A)
    got = np.mean([dense(linalg.drawn_product(matrix, matrix, None, 6, 1, seed)) for seed in range(6)], axis=0)
    sd = np.sqrt(max(1e-9, bounds.error_cuts(matrix, matrix, 6).first()[0] / 6))
    assert np.linalg.norm(got - want) < 4 * sd
    one = matrix.withColumn("slice_id", F.lit(0))
    assert np.allclose(dense(linalg.drawn_product(one, one, 3, None)), want)


def test_pieces_cover_all_edges(spark):
    e = generators.erdos_renyi(spark, 40, 300).withColumn("w", (F.col("src") % 7 + 1).cast("double")).cache()
    d = partition.dices(e, 3, 4, 2).cache()
    assert d.select(e.columns).exceptAll(e).count() == 0 and d.count() == 300
    sizes = [r["n"] for r in d.groupBy("slice_id").agg(F.count("*").alias("n")).collect()]
    assert max(sizes) - min(sizes) <= 1
    total = sum(r["density"] ** 2 for r in density.slice_density(d).collect())
    assert total == pytest.approx(e.agg(F.sum(F.col("w") ** 2)).first()[0])
    ones = model.EdgeCube(e).vertices.select("id", F.lit(1.0).alias("state"))
    x = {r["id"]: r["state"] for r in access.merge_updates(access.partial_updates(d, ones)).collect()}
    y = {r["id"]: r["state"] for r in linalg.spread(e, ones).collect()}
    assert x == pytest.approx(y)


def test_components(spark):
    e = plain(spark, [(1, 2), (2, 3), (5, 6), (7, 7)])
    v = spark.createDataFrame([(k,) for k in range(1, 8)], "id long")
    want = {1: 1, 2: 1, 3: 1, 4: 4, 5: 5, 6: 5, 7: 7}
    assert {r["id"]: r["label"] for r in apps.connected_components(e, v).collect()} == want
    state, report = gas.run(e, gas.min_label(), both=True, vertices=v)
    assert {r["id"]: r["state"] for r in state.collect()} == want and report.converged
    path = plain(spark, [(k, k + 1) for k in range(64)])
    assert apps.connected_components(path).agg(F.max("label")).first()[0] == 0


def test_baselines_equal_exact(spark):
    e = generators.rmat(spark, 5, 150).cache()
    want = {r["id"]: r["state"] for r in apps.pagerank(e, iters=2).collect()}
    for style in baselines.STYLES:
        assert {r["id"]: r["state"] for r in baselines.pagerank(style, e, iters=2).collect()} == pytest.approx(want)


def test_kernel_rows_sum_to_one(matrix):
    e = model.symmetrize(matrix.select("src", "dst", "w"))
    k = dense(apps.diffusion_kernel(e.groupBy("src", "dst").agg(F.sum("w").alias("w"))))
    assert np.allclose(k.sum(axis=1), 1) and np.allclose(k, k.T)


def test_relative_errors(spark):
    v = lambda *x: spark.createDataFrame([(i, float(s)) for i, s in enumerate(x)], "id long, state double")
    assert measure.rmspe_vector(v(1, 2, 4, 5), v(1, 1, 5, 5)).first()[0] == pytest.approx(0.279508, abs=1e-6)
    assert measure.rmspe_vector(v(0, 1), v(3, 1)).first()["undefined_cells"] == 1
    x, y = edges(spark, [(1, 1, 2, None), (2, 2, 4, None)]), edges(spark, [(1, 1, 1, None)])
    assert measure.rmspe_matrix(x, y, 2).first()[0] == pytest.approx(0.559017, abs=1e-6)
    assert measure.rmspe_matrix(x, y).first()[0] == pytest.approx(0.790569, abs=1e-6)


def test_tuner_finds_a_known_polynomial(spark):
    f = lambda p, q, r: 3 + 0.5 * p * q * r - 0.02 * p * p * q * r
    rows = [(p, q, r, float(f(p, q, r))) for p in range(1, 7) for q in range(1, 7) for r in range(1, 7)]
    m = tune.fit(spark.createDataFrame(rows, "p int, q int, r int, t double"), (2, 1, 1))
    assert m.predict(4, 5, 6) == pytest.approx(f(4, 5, 6), rel=1e-5)
    point, cost = tune.minimize(m, [(1, 6), (1, 6), (1, 6)])
    assert cost == pytest.approx(min(t for *_, t in rows), rel=1e-4)


def test_edge_cases(spark):
    none = edges(spark, [])
    assert apps.pagerank(none).count() == 0 and apps.connected_components(none).count() == 0
    assert partition.slice_by_quantile(plain(spark, [(1, 1)]), 4).count() == 1
    assert model.transition(edges(spark, [(1, 2, 0, None)])).count() == 0
    for bad in (float("nan"), -1.0):
        with pytest.raises(PySparkException):
            model.load_graph(edges(spark, [(1, 2, bad, None)])).edges.collect()
    assert model.load_graph(edges(spark, [(1, 2, -1.0, None)]), signed=True).edges.count() == 1
    with pytest.raises(ValueError):
        PruneSpec(keep=1, pairs=2)
    assert PruneSpec(pairs=1, cuts=1).version == "dual"


def test_draws_ignore_partitioning(spark):
    p = spark.createDataFrame([(k, float(k % 5)) for k in range(200)], "vertex long, g double")
    a = sorted(map(tuple, prune.sample_cuts(p, 50, 3).collect()))
    b = sorted(map(tuple, prune.sample_cuts(p.repartition(7), 50, 3).collect()))
    assert a == b and sum(m for *_, m in a) == 50 and all(v % 5 for v, *_ in a)


def test_plans(spark, tmp_path):
    from tiergraph.plans import layout

    e = generators.rmat(spark, 6, 300)
    path = layout.write_twins(partition.dices(e, 2, 2, 2), str(tmp_path / "twins"))
    plan = access.load_partition(layout.read_twin(spark, path), 1, 0)._jdf.queryExecution().executedPlan().toString()
    assert "PartitionFilters: [isnotnull(slice_id" in plan
    step = linalg.spread(e, model.EdgeCube(e).vertices.withColumn("state", F.lit(1.0)))._jdf.queryExecution().executedPlan().toString()
    assert "CartesianProduct" not in step


def plan_of(df):
    return df._jdf.queryExecution().executedPlan().toString()


def test_specs_are_never_ignored(spark, matrix):
    e = matrix.select("src", "dst", "w", F.lit("k").alias("kind"))
    for app, bad in (
        (lambda p: apps.matrix_power(e, 2, p), PruneSpec(schedule=(0.1,))),
        (lambda p: apps.diffusion_kernel(e, prune=p), PruneSpec(schedule=(0.1,))),
        (lambda p: apps.pagerank(e, prune=p), PruneSpec(pairs=2, prob="optimal")),
        (lambda p: apps.pagerank(e, prune=p), PruneSpec(pairs=2, schedule=(0.1,))),
        (lambda p: apps.spmv(e, prune=p), PruneSpec(cuts=2, prob="optimal")),
        (lambda p: apps.classify(e, e, prune=p), PruneSpec(schedule=(0.1,))),
        (lambda p: apps.diffusion_kernel(e, prune=p, vector=e), PruneSpec(cuts=2)),
    ):
        with pytest.raises(ValueError):
            app(bad)
    kept = apps.matrix_power(e, 2, PruneSpec(keep=1), bounds=[0.25], normalize=False)
    top = np.where(np.array(A) >= 0.25, A, 0)
    assert np.allclose(dense(kept), top @ top)
    one = dense(apps.matrix_power(e, 2, PruneSpec(pairs=3, prob="uniform", seed=4), bounds=[0.25]))
    assert not np.allclose(one, dense(apps.matrix_power(e, 2, PruneSpec(pairs=3, seed=4), bounds=[0.25])))
    sliced = apps.diffusion_kernel(e, prune=PruneSpec(pairs=2), bounds=[0.2])
    assert not np.allclose(dense(sliced), dense(apps.diffusion_kernel(e)))


def test_kinds_densest_are_kept(spark):
    e = edges(spark, [(1, 2, 1, "a"), (1, 3, 1, "a"), (3, 1, 1, "b"), (1, 3, 1, "b"), (2, 1, 1, "b")])
    y = spark.createDataFrame([(1, "x", 1.0), (2, "x", 0.0), (3, "x", 1.0)], "id long, class string, y double")
    both, one = (apps.classify(e, y, prune=p) for p in (PruneSpec(), PruneSpec(keep=1)))
    assert sorted(map(tuple, one.collect())) == sorted(map(tuple, apps.classify(e, y, prune=PruneSpec(kinds=("b",))).collect())) != sorted(map(tuple, both.collect()))


def test_grid_and_groups_change_nothing(spark):
    e = generators.rmat(spark, 5, 200).withColumn("w", (F.col("src") % 5 + 1).cast("double")).cache()
    want = {r["id"]: r["state"] for r in apps.pagerank(e, iters=2).collect()}
    for grid in ((1, 3, 1), (3, 2, 2)):
        assert {r["id"]: r["state"] for r in apps.pagerank(e, iters=2, grid=grid).collect()} == pytest.approx(want)
    p3 = dense(apps.matrix_power(e, 2, normalize=False), 40)
    assert np.allclose(p3, dense(apps.matrix_power(e, 2, normalize=False, strips=3), 40))
    d = partition.dices(e, 2, 2, 2)
    a = gas.run(d, gas.min_label(), both=True)[0].collect()
    assert sorted(a) == sorted(gas.run(d, gas.min_label(), both=True, group="dpart")[0].collect())


def test_ranking_by_kind_is_one_run_for_each_kind(spark):
    e = edges(spark, [(a, b, 1 + (a * b) % 3, k) for k in "ab" for a in range(6) for b in range(6) if (a + 2 * b + ord(k)) % 3 and a != b])
    got = {(r["kind"], r["id"]): r["state"] for r in apps.pagerank_by_kind(e, iters=3).collect()}
    for k in "ab":
        assert {(k, r["id"]): r["state"] for r in apps.pagerank(e.where(F.col("kind") == k), iters=3).collect()} == pytest.approx({x: v for x, v in got.items() if x[0] == k})


def test_pruned_reads(spark):
    e = generators.skewed(spark, 6, 2000).cache()
    m = model.transition(e)
    s = Store(m, [0.01, 0.05])
    x = s.vertices.withColumn("state", F.lit(1.0))
    drawn = {k for _, k, _ in s.pair_trials(PruneSpec(pairs=1), "0")}
    for spec in (PruneSpec(), PruneSpec(pairs=1), PruneSpec(pairs=1, cuts=5)):
        plan = plan_of(s.flow(x, spec, "0"))
        scans = [line for line in plan.splitlines() if "FileScan" in line and "dst#" in line and "w#" in line]
        assert len(scans) == 1  # one scan of the edges an iteration
        if spec.pairs:
            assert all(f"{k}" in scans[0].split("PartitionFilters")[1] for k in drawn) and "slice_id" in scans[0].split("PartitionFilters")[1]
    files = lambda slices: {f for f in s.read(slices).inputFiles()}
    assert files(list(drawn)) < files(None) and all("slice_id=" in f for f in files(None))
    assert s.manifest == [(k, pytest.approx(d), n) for k, d, n in s.manifest] and sum(n for *_, n in s.manifest) == m.count()
    assert measure.touched(s, PruneSpec(pairs=1), 2) <= measure.touched(s, PruneSpec(), 2) == 2 * m.count()


def test_buckets_spare_the_edges_a_shuffle(spark):
    old = {k: spark.conf.get(k) for k in ("spark.sql.autoBroadcastJoinThreshold", "spark.sql.shuffle.partitions")}
    try:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
        spark.conf.set("spark.sql.shuffle.partitions", "1")
        s = Store(generators.erdos_renyi(spark, 50, 400))
        plan = plan_of(s.flow(s.vertices.withColumn("state", F.lit(1.0)), PruneSpec(), "0"))
        left = plan[plan.index("SortMergeJoin") :].split("FileScan")[0:2]
        assert "SortMergeJoin" in plan and "Exchange" not in left[0]
    finally:
        for k, v in old.items():
            spark.conf.set(k, v)


def test_indexes_lead_to_files(spark, tmp_path):
    from tiergraph.plans import layout

    d = partition.dices(generators.rmat(spark, 6, 400).withColumn("w", F.col("dst").cast("double")), 2, 3, 2).cache()
    path = layout.write_twins(d, str(tmp_path / "twins"))
    index = layout.file_index(spark, path)
    one = index.where("slice_id = 1 and dpart = 0")
    got = layout.load_dices(spark, path, one)
    want = d.where("slice_id = 1 and dpart = 0")
    assert sorted(map(tuple, got.select("src", "dst", "w").collect())) == sorted(map(tuple, want.select("src", "dst", "w").collect()))
    assert len(got.inputFiles()) < len(layout.read_twin(spark, path).inputFiles())
    cubes = {tuple(r) for r in d.select("slice_id", "spart", "dpart").distinct().collect()}
    assert {(r["slice_id"], r["spart"], r["dpart"]) for r in index.collect()} == cubes


def test_errors_of_many_runs(spark, matrix):
    """Closed-form errors against the mean of simulated ones, and their fall with the number of draws."""
    for kind in ("cuts", "pairs"):
        seen = {}
        for z in (2, 8):
            errors = np.array([r["error"] for r in measure.empirical_error(matrix, matrix, 400, **{kind: z}).collect()])
            want = (bounds.error_cuts(matrix, matrix, z) if kind == "cuts" else bounds.error_slices(matrix, matrix, z)).first()[0]
            assert abs(errors.mean() - want) < 4 * errors.std() / len(errors) ** 0.5
            seen[z] = errors.mean()
        assert np.log(seen[2] / seen[8]) / np.log(4) == pytest.approx(1, abs=0.25)


def test_iterated_estimates(spark):
    """Fresh draws keep a power from the left unbiased; one sample multiplied by itself isn't."""
    rng, a = np.random.default_rng(3), np.array(A)
    norms = np.linalg.norm(a, axis=0) * np.linalg.norm(a, axis=1)
    rho = norms / norms.sum()

    def drawn(x, y):
        g = np.linalg.norm(x, axis=0) * np.linalg.norm(y, axis=1)
        p = g / g.sum()
        return sum(np.outer(x[:, k], y[k]) / (4 * p[k]) for k in rng.choice(4, 4, p=p))

    left = np.array([drawn(a, drawn(a, a)) for _ in range(4000)])
    gap = np.abs(left.mean(axis=0) - a @ a @ a) / (left.std(axis=0) / 4000**0.5 + 1e-12)
    assert (gap < 4.5).all()
    kept = np.array([[np.diag(np.bincount(rng.choice(4, 4, p=rho), minlength=4) / (4 * rho))] for _ in range(4000)])[:, 0]
    same = np.array([a @ k @ a @ k for k in kept])
    gap = np.abs(same.mean(axis=0) - a @ a) / (same.std(axis=0) / 4000**0.5 + 1e-12)
    assert (gap > 4.5).any()


def test_ranking_estimates_are_unbiased(spark):
    e = generators.skewed(spark, 3, 60).cache()
    m = Store(model.transition(e))
    want = {r["id"]: r["state"] for r in apps.pagerank(e, iters=2).collect()}
    runs = [{r["id"]: r["state"] for r in apps.pagerank(e, iters=2, prune=PruneSpec(cuts=20, seed=s), store=m).collect()} for s in range(5)]
    for k, v in want.items():
        x = np.array([r[k] for r in runs])
        assert abs(x.mean() - v) < 5 * max(x.std(), 0.02 * v) / len(x) ** 0.5 + 1e-9


def test_dual_error_by_simulation(matrix):
    parts = partition.vertex_ranges(matrix, 2)
    i, j = partition.with_parts(matrix, parts, "src", "i"), partition.with_parts(matrix, parts, "dst", "j")
    want = bounds.error_dual(i, j, 2, 3).first()[0]
    exact = np.array(A) @ np.array(A)
    seen = np.array([((dense(linalg.drawn_product(matrix, matrix, 2, 3, 2, seed)) - exact) ** 2).sum() for seed in range(5)])
    assert abs(seen.mean() - want) < 5 * seen.std() / len(seen) ** 0.5


def test_distributed_quantiles_and_sums(spark):
    from tiergraph.plans.tables import running

    x = np.random.default_rng(1).pareto(1.5, 300)
    v = spark.createDataFrame([(float(a),) for a in x], "w double").repartition(4)
    assert measure.quantiles(v, "w", [0.1, 0.5, 0.99]) == pytest.approx(np.quantile(x, [0.1, 0.5, 0.99]).tolist())
    top = measure.skew(v, "w").first()
    assert top["q50"] == pytest.approx(np.median(x)) and top["max_over_mean"] == pytest.approx(x.max() / x.mean())
    got = [r["upto"] for r in running(v, ["w"], "w", "upto").orderBy("w").collect()]
    assert got == pytest.approx(np.cumsum(np.sort(x)).tolist())
    approx = partition.slice_by_quantile(v.selectExpr("1L src", "2L dst", "w", "cast(null as string) kind"), 4, exact=False)
    sizes = [r["n"] for r in approx.groupBy("slice_id").agg(F.count("*").alias("n")).collect()]
    assert len(sizes) == 4 and max(sizes) - min(sizes) <= 3


def test_approximate_aggregates_keep_their_bounds(spark):
    v = spark.range(20_000).select((F.col("id") * 7919 % 5003).alias("k"), F.sqrt(F.col("id").cast("double")).alias("w"))
    n, (q,) = v.agg(F.approx_count_distinct("k", 0.02), F.percentile_approx("w", [0.5], 1000)).first()
    assert abs(n - 5003) <= 3 * 0.02 * 5003
    assert abs(v.where(F.col("w") <= q).count() - 10_000) <= 20_000 / 1000 + 1


def test_heavy_tailed_graph_is_simple_and_connected(spark):
    e = generators.heavy_tailed(spark, 200).cache()
    assert e.where("src = dst").count() == 0 and e.count() == e.select("src", "dst").distinct().count()
    assert e.select("src", "dst").exceptAll(e.select("dst", "src")).count() == 0
    assert apps.connected_components(e).select("label").distinct().count() == 1


def test_granularity_follows_the_budget():
    meta = model.GraphMeta(1000, 100_000, 1, 0.1, 9.0)
    assert access.choose_granularity(meta, 1 << 40) == "graph" and access.choose_granularity(meta, 1 << 20) == "slice"
    flat = model.GraphMeta(1000, 100_000, 1, 1.0, 1.0)
    assert access.choose_granularity(flat, 1 << 20) == "strip" and access.choose_granularity(flat, 1 << 20, skew=4.0) == "dice"
    p, q, r = access.estimate(flat, 1 << 20)
    assert p == 1 and 100_000 * 32 * 3 / (p * q * r) <= 1 << 20


def test_multigraph_strips(spark):
    rows = [(1, 2, 2, "a"), (2, 3, 1, "a"), (1, 2, 3, "b"), (1, 3, 1, "b"), (3, 4, 2, "b"), (4, 5, 4, "b"), (5, 6, 1, "b"), (2, 5, 1, "c"), (4, 6, 2, "c"), (1, 2, 1, "c")]
    e = model.symmetrize(edges(spark, rows))
    s = partition.strips(e, 2)
    assert s.where("kind = 'b'").count() == 10
    assert [partition.strip_of_kind(s, "b", [k]).count() for k in (0, 1)] == [5, 5]
    assert partition.strip_of_kind(s, "b", [0]).where("src = 4").count() == 1
    assert e.where("src = 1 and dst = 2").count() == 3


def test_workloads(spark):
    from tiergraph import workloads

    sf = "/root/testdata/sf0.001"
    got = workloads.run("W3", spark, sf, versions=("exact", "cut"), styles=("naive",), only=("nation_trade",), iters=2).collect()
    assert {r["version"] for r in got} == {"exact", "cut", "naive"} and all(r["rmspe"] == pytest.approx(0, abs=1e-9) for r in got if r["version"] != "cut")
    got = workloads.run("W6", spark, sf, versions=("exact", "slice"), iters=1).collect()
    assert {(r["graph"], r["version"]) for r in got} == {("shared_lines", "exact"), ("copurchase_priority", "exact"), ("copurchase_priority", "slice")}
    sweep = workloads.strips_sweep(spark, sf, "matrix_power", strips=(1, 2, 4), iters=1)
    assert [r["q"] for r in sweep.collect()] == [1, 2, 4] and all(r["cpu_share"] > 0 and r["peak_heap_mb"] > 0 for r in sweep.collect())
    point, _ = workloads.tuned(sweep, ((5, 5), (1, 4), (5, 5)))
    assert point[0] == 5 and 1 <= point[1] <= 4


def test_entry_imports_without_session():
    import subprocess
    import sys

    code = "import __spark_entry__ as e; assert len(e.queries()) > 150; assert set(e.oracle_sql()) <= set(e.queries())"
    subprocess.run([sys.executable, "-c", code], check=True, cwd=__file__.rsplit("/", 2)[0])
