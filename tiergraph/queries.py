"""The registered queries of the graph engine with their oracle SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import oracle as O
from .operators import apps, baselines, bounds, density, gas, linalg, measure
from .plans import access, layout, model, partition, prune
from .plans.prune import PruneSpec
from .sources import generators, graphs

#: Bounds between weight slices of normalized weights, for the queries whose oracle needs the same ones.
TRADE_BOUNDS = [0.03, 0.04, 0.05]
PART_BOUNDS = [0.006, 0.0075, 0.009, 0.011]

Q: dict[str, tuple[Callable[[SparkSession, str], DataFrame], str | None]] = {}


def _add(name: str, fn: Callable[[SparkSession, str], DataFrame], sql: str | None = None) -> None:
    Q[name] = (fn, sql)


def _g(name: str) -> Callable[[SparkSession, str], DataFrame]:
    return graphs.GRAPHS[name]


def _r(df: DataFrame, digits: int = 9, *cols: str) -> DataFrame:
    return df.withColumns({c: F.round(c, digits) for c in (cols or [f.name for f in df.schema if f.dataType.simpleString() == "double"])})


# Graphs
for _n in ("copurchase", "copurchase_priority", "cosupply_brand", "customer_supplier", "nation_trade", "user_flow", "page_links"):
    _add(f"g_{_n}", lambda s, d, n=_n: _r(_g(n)(s, d), 4), f"SELECT src, dst, round(w, 4) w, kind FROM ({O.GRAPH[_n]})")
for _k in ("lang", "source"):
    _add(f"g_shared_lines_{_k}", lambda s, d, k=_k: graphs.shared_lines(s, d, k), O.GRAPH[f"shared_lines_{_k}"])
_add("g_similarity", lambda s, d: _r(graphs.similarity(s, d, 0.3), 6), f"SELECT src, dst, round(w, 6) w, kind FROM ({O.GRAPH['similarity']}) WHERE w >= 0.3")


def _levels_sql(edges: int, depth: int, cells: list[float], side: int, seed: int) -> str:
    total, cum, at = sum(cells), [], 0.0
    for c in cells:
        at += c / total
        cum.append(at)
    case = lambda lv: "CASE " + " ".join(f"WHEN {O.uniform('i', str(lv), str(seed))} < {cum[k]!r} THEN {k}" for k in range(len(cells) - 1)) + f" ELSE {len(cells) - 1} END"
    cols = ", ".join(f"{case(lv)} c{lv}" for lv in range(1, depth + 1))
    s = " + ".join(f"(c{lv} // {side}) * {side ** (depth - lv)}" for lv in range(1, depth + 1))
    t = " + ".join(f"(c{lv} % {side}) * {side ** (depth - lv)}" for lv in range(1, depth + 1))
    return f"SELECT ({s})::BIGINT src, ({t})::BIGINT dst, 1.0::DOUBLE w, NULL::VARCHAR kind FROM (SELECT {cols} FROM (SELECT range i FROM range({edges})))"


_add("g_rmat", lambda s, d: generators.rmat(s, 10, 8000), _levels_sql(8000, 10, [0.45, 0.15, 0.15, 0.25], 2, 1))
_add("g_kronecker", lambda s, d: generators.kronecker(s, ((0.9, 0.5), (0.5, 0.1)), 9, 6000), _levels_sql(6000, 9, [0.9, 0.5, 0.5, 0.1], 2, 2))
_h = lambda t: f"('0x' || substr(md5(concat_ws('|', '{t}', i, 3)), 1, 13))::BIGINT % 1000"
_add("g_erdos", lambda s, d: generators.erdos_renyi(s, 1000, 6000), f"SELECT {_h('s')} src, {_h('d')} dst, 1.0::DOUBLE w, NULL::VARCHAR kind FROM (SELECT range i FROM range(6000))")
_add("g_heavy_tail", lambda s, d: generators.heavy_tailed(s, 1000))

# Model
_W = lambda g: f"WITH {O.graph(g)}"
_DEG = "SELECT id, sum(o)::BIGINT out_deg, sum(i)::BIGINT in_deg, round(sum(ow), 4) out_w, round(sum(iw), 4) in_w FROM (SELECT src id, 1 o, 0 i, w ow, 0 iw FROM e UNION ALL SELECT dst, 0, 1, 0, w FROM e) GROUP BY 1"
_add("symmetrize", lambda s, d: _r(model.symmetrize(_g("nation_trade")(s, d)), 4), _W("nation_trade") + " SELECT src, dst, round(w, 4) w, kind FROM e UNION ALL SELECT dst, src, round(w, 4), kind FROM e")
_add("load_graph", lambda s, d: _r(model.load_graph(_g("user_flow")(s, d)).edges, 4), f"SELECT src, dst, round(w, 4) w, kind FROM ({O.GRAPH['user_flow']})")
_add("degree_table", lambda s, d: _r(model.degree_table(_g("customer_supplier")(s, d)), 4), _W("customer_supplier") + " " + _DEG)
_add(
    "degree_stats",
    lambda s, d: _r(model.degree_stats(_g("copurchase")(s, d)), 6),
    _W("copurchase") + f" SELECT count(*) vertices, sum(out_deg)::BIGINT edges, round(sum(out_deg) / count(*), 6) avg_deg, max(in_deg) max_in, max(out_deg) max_out FROM ({_DEG})",
)
_add(
    "weight_skew",
    lambda s, d: _r(measure.skew(_g("customer_supplier")(s, d), "w"), 6),
    _W("customer_supplier") + " SELECT round(max(w) / avg(w), 6) max_over_mean, round(quantile_cont(w, 0.25), 6) q25, round(quantile_cont(w, 0.5), 6) q50, round(quantile_cont(w, 0.75), 6) q75, round(sum(w) FILTER (w >= (SELECT quantile_cont(w, 0.99) FROM e)) / sum(w), 6) top1_share FROM e",
)
_SKEW = lambda c: f"SELECT round(max({c}) / avg({c}), 6) max_over_mean, round(quantile_cont({c}, 0.25), 6) q25, round(quantile_cont({c}, 0.5), 6) q50, round(quantile_cont({c}, 0.75), 6) q75, round(sum({c}) FILTER ({c} >= (SELECT quantile_cont({c}, 0.99) FROM x)) / sum({c}), 6) top1_share FROM x"
for _n in ("copurchase", "copurchase_priority", "nation_trade", "user_flow"):
    _add(f"weight_skew_{_n}", lambda s, d, n=_n: _r(measure.skew(_g(n)(s, d), "w"), 6), _W(_n) + ", x AS (SELECT w FROM e) " + _SKEW("w"))
for _n in ("copurchase", "customer_supplier", "user_flow", "page_links"):
    _add(f"degree_skew_{_n}", lambda s, d, n=_n: _r(measure.skew(model.degree_table(_g(n)(s, d)).select(F.col("in_deg").cast("double").alias("deg")), "deg"), 6), _W(_n) + f", x AS (SELECT in_deg::DOUBLE deg FROM ({_DEG})) " + _SKEW("deg"))
_add("degree_skew_rmat", lambda s, d: _r(measure.skew(model.degree_table(generators.rmat(s, 10, 8000)).select(F.col("out_deg").cast("double").alias("deg")), "deg"), 6), f"WITH e AS MATERIALIZED ({Q['g_rmat'][1]}), x AS (SELECT out_deg::DOUBLE deg FROM ({_DEG})) " + _SKEW("deg"))
_add("transition", lambda s, d: _r(model.transition(_g("copurchase")(s, d)), 9), f"WITH {O.graph('copurchase')}, {O.transition()} SELECT src, dst, round(w, 9) w, kind FROM m")

# Access tier
_SL = "SELECT slice_id, count(*) edges, round(min(w), 6) min_w, round(max(w), 6) max_w FROM x GROUP BY 1"
_slices = lambda df: _r(df.groupBy("slice_id").agg(F.count(F.lit(1)).alias("edges"), F.min("w").alias("min_w"), F.max("w").alias("max_w")), 6)
_add("slice_quantile", lambda s, d: _slices(partition.slice_by_quantile(_g("customer_supplier")(s, d), 5)), _W("customer_supplier") + ", x AS (SELECT *, (ntile(5) OVER (ORDER BY w, src, dst, kind) - 1)::INT slice_id FROM e) " + _SL)
_add("slice_bounds", lambda s, d: _slices(partition.slice_by_bounds(model.transition(_g("nation_trade")(s, d)), TRADE_BOUNDS)), f"WITH {O.graph('nation_trade')}, {O.transition(bounds=TRADE_BOUNDS)}, x AS (SELECT * FROM m) " + _SL)
_add("slice_kind", lambda s, d: _slices(partition.slice_by_kind(_g("copurchase_priority")(s, d))), _W("copurchase_priority") + ", x AS (SELECT *, (dense_rank() OVER (ORDER BY kind) - 1)::INT slice_id FROM e) " + _SL)
_add("slice_kind_hashed", lambda s, d: _slices(partition.slice_by_kind(_g("cosupply_brand")(s, d), 4)), _W("cosupply_brand") + ", x AS (SELECT *, (('0x' || substr(md5(kind), 1, 8))::BIGINT % 4)::INT slice_id FROM e) " + _SL)
_V = "v AS MATERIALIZED (SELECT src id FROM e UNION SELECT dst FROM e)"
_add("vertex_ranges", lambda s, d: partition.vertex_ranges(_g("copurchase")(s, d), 4), _W("copurchase") + f", {_V} SELECT id, (ntile(4) OVER (ORDER BY id) - 1)::INT part FROM v")
_add("vertex_ranges_lexical", lambda s, d: partition.vertex_ranges(_g("copurchase")(s, d), 4, id_order="lexical"), _W("copurchase") + f", {_V} SELECT id, (ntile(4) OVER (ORDER BY id::VARCHAR) - 1)::INT part FROM v")
_add(
    "vertex_ranges_by_edges",
    lambda s, d: partition.vertex_ranges(_g("customer_supplier")(s, d), 4, "dst", "edges"),
    _W("customer_supplier") + f", {_V} SELECT id, least(floor(b * 4 / greatest(t, 1)), 3)::INT part FROM (SELECT id, sum(g) OVER (ORDER BY id) - g b, sum(g) OVER () t FROM (SELECT id, count(e.dst) g FROM v LEFT JOIN e ON e.dst = id GROUP BY 1))",
)
_PIECE = "count(*) edges, round(sum(w * w), 3) sum_w2"
_piece = lambda df, *by: _r(df.groupBy(*by).agg(F.count(F.lit(1)).alias("edges"), F.sum(F.col("w") * F.col("w")).alias("sum_w2")), 3)
_DICED = lambda g, p=3, q=2, r=2: f"WITH {O.graph(g)}, {O.diced(p, q, r)} "
_dice = lambda s, d, g="copurchase", p=3, q=2, r=2: partition.dices(_g(g)(s, d), p, q, r)
_add("strips_in", lambda s, d: _piece(partition.strips(_g("copurchase")(s, d), 3, "in"), "dpart"), _DICED("copurchase", 1, 3, 3) + f"SELECT dpart, {_PIECE} FROM d GROUP BY 1")
_add("strips_out", lambda s, d: _piece(partition.strips(_g("copurchase")(s, d), 3, "out"), "spart"), _DICED("copurchase", 1, 3, 3) + f"SELECT spart, {_PIECE} FROM d GROUP BY 1")
_add("dices_in", lambda s, d: _piece(_dice(s, d), "slice_id", "dpart", "spart"), _DICED("copurchase") + f"SELECT slice_id, dpart, spart, {_PIECE} FROM d GROUP BY 1, 2, 3")


def _twins(s: SparkSession, d: str, side: str) -> DataFrame:
    return layout.read_twin(s, layout.write_twins(_dice(s, d)), side)


_add("dices_out", lambda s, d: _piece(_twins(s, d, "out"), "slice_id", "spart", "dpart"), _DICED("copurchase") + f"SELECT slice_id, spart, dpart, {_PIECE} FROM d GROUP BY 1, 2, 3")
_CUT = lambda part, v: f"SELECT slice_id, {part} part, {v} vertex, count(*) edges, round(sqrt(sum(w * w)), 6) density FROM d GROUP BY 1, 2, 3"
_add("cuts_out", lambda s, d: _r(partition.cuts(_dice(s, d), "out"), 6), _DICED("copurchase") + _CUT("dpart", "src"))
_add("cuts_in", lambda s, d: _r(partition.cuts(_dice(s, d), "in"), 6), _DICED("copurchase") + _CUT("spart", "dst"))
_add("index_dice", lambda s, d: layout.dice_index(_dice(s, d)), _DICED("copurchase") + "SELECT slice_id, spart, dpart, count(*) edges, min(w) min_w, max(w) max_w FROM d GROUP BY 1, 2, 3")
_ALL = "SELECT slice_id, dpart, spart, count(*) edges FROM d GROUP BY 1, 2, 3"
_add(
    "index_strip",
    lambda s, d: layout.strip_index(_dice(s, d)).select("slice_id", "dpart", F.explode("dices").alias("x"), F.col("edges").alias("strip_edges")).select("slice_id", "dpart", F.col("x.piece").alias("spart"), "x.edges", "strip_edges"),
    _DICED("copurchase") + f"SELECT slice_id, dpart, spart, edges, sum(edges) OVER (PARTITION BY slice_id, dpart)::BIGINT strip_edges FROM ({_ALL})",
)
_add(
    "index_slice",
    lambda s, d: layout.slice_index(_dice(s, d)).select("slice_id", F.explode("strips").alias("x"), F.col("edges").alias("slice_edges")).select("slice_id", "x.dpart", F.explode("x.dices").alias("y"), "slice_edges").select("slice_id", "dpart", F.col("y.piece").alias("spart"), "y.edges", "slice_edges"),
    _DICED("copurchase") + f"SELECT slice_id, dpart, spart, edges, sum(edges) OVER (PARTITION BY slice_id)::BIGINT slice_edges FROM ({_ALL})",
)


def _pieces(s: SparkSession, d: str) -> DataFrame:
    v = layout.vertex_index(_dice(s, d))
    side = lambda c, name: v.select("id", F.lit(name).alias("side"), F.explode(c).alias("p")).select("id", "side", "p.*")
    return side("in_parts", "in").union(side("out_parts", "out"))


_add("vertex_index", _pieces, _DICED("copurchase") + "SELECT DISTINCT dst id, 'in' side, slice_id, spart, dpart FROM d UNION ALL SELECT DISTINCT src, 'out', slice_id, spart, dpart FROM d")


def _indexed(s: SparkSession, d: str) -> DataFrame:
    path = layout.write_twins(_dice(s, d))
    index = layout.file_index(s, path)
    return layout.load_dices(s, path, index.where("slice_id = 1 and dpart = 0 and spart = 1")).select("src", "dst", "w")


_add("load_by_index", _indexed, _DICED("copurchase") + "SELECT src, dst, w FROM d WHERE slice_id = 1 AND dpart = 0 AND spart = 1")
_add("load_chosen_cuts", lambda s, d: access.load_partition(_twins(s, d, "in"), 1, 0, "in", chosen=s.range(0, 2000, 7).withColumnRenamed("id", "vertex")).select("src", "dst", "w"), _DICED("copurchase") + "SELECT src, dst, w FROM d WHERE slice_id = 1 AND dpart = 0 AND src % 7 = 0 AND src < 2000")
_CLS = "SELECT id, count(DISTINCT (slice_id, spart, dpart)) dices, count(DISTINCT CASE WHEN u THEN (slice_id, spart, dpart) END) updates FROM (SELECT dst id, TRUE u, slice_id, spart, dpart FROM d UNION ALL SELECT src, FALSE, slice_id, spart, dpart FROM d) GROUP BY 1"
_add(
    "vertex_classes",
    lambda s, d: access.classify_vertices(_dice(s, d, "page_links", 1, 3, 3)),
    _DICED("page_links", 1, 3, 3) + f"SELECT *, CASE WHEN dices = 1 THEN 'internal' WHEN updates > 1 THEN 'critical' ELSE 'border' END cls FROM ({_CLS})",
)
_add(
    "load_strip_of_kind",
    lambda s, d: partition.strip_of_kind(partition.strips(_g("copurchase_priority")(s, d), 4), "1-URGENT", [1, 2]).select("src", "dst", "w", "dpart"),
    _DICED("copurchase_priority", 1, 4, 4) + "SELECT src, dst, w, dpart FROM d WHERE kind = '1-URGENT' AND dpart IN (1, 2)",
)
_add("load_partition", lambda s, d: access.load_partition(_twins(s, d, "in"), 1, 0, "in").select("src", "dst", "w"), _DICED("copurchase") + "SELECT src, dst, w FROM d WHERE slice_id = 1 AND dpart = 0")
_ones = lambda e: model.EdgeCube(e).vertices.select("id", (F.col("id") % 7 + 1).cast("double").alias("state"))


def _partials(s: SparkSession, d: str) -> DataFrame:
    e = _dice(s, d)
    return access.partial_updates(e, _ones(e))


_PART = "SELECT dst, slice_id, spart, dpart, sum(w * (src % 7 + 1)) part_sum FROM d GROUP BY 1, 2, 3, 4"
_add("partial_updates", lambda s, d: _r(_partials(s, d), 6), _DICED("copurchase") + f"SELECT dst, slice_id, spart, dpart, round(part_sum, 6) part_sum FROM ({_PART})")
_add("merge_updates", lambda s, d: _r(access.merge_updates(_partials(s, d)), 6), _DICED("copurchase") + f"SELECT dst id, round(sum(part_sum), 6) state, count(*) pieces FROM ({_PART}) GROUP BY 1")


def _critical(s: SparkSession, d: str) -> DataFrame:
    e = _dice(s, d)
    return _r(access.merge_critical(access.partial_updates(e, _ones(e)), access.classify_vertices(e)), 6)


_add("merge_critical", _critical, _DICED("copurchase") + f"SELECT dst id, round(sum(part_sum), 6) state, count(*) pieces FROM ({_PART}) GROUP BY 1")
_add(
    "piece_rollup",
    lambda s, d: _r(_dice(s, d).rollup("slice_id", "dpart", "spart").agg(F.count(F.lit(1)).alias("edges"), F.sum(F.col("w") * F.col("w")).alias("sum_w2")), 3),
    _DICED("copurchase") + f"SELECT slice_id, dpart, spart, {_PIECE} FROM d GROUP BY ROLLUP (slice_id, dpart, spart)",
)
_add("balance", lambda s, d: _r(measure.balance(layout.dice_index(_dice(s, d))), 6), _DICED("copurchase") + "SELECT count(*) pieces, max(n) most, round(max(n) / avg(n), 6) max_over_mean FROM (SELECT count(*) n FROM d GROUP BY slice_id, spart, dpart)")

# Computation tier, on the normalized trade matrix in four weight slices
_trade = lambda s, d: partition.slice_by_bounds(model.transition(_g("nation_trade")(s, d)), TRADE_BOUNDS)
_T = f"WITH {O.graph('nation_trade')}, {O.transition(bounds=TRADE_BOUNDS)} "
_TC = _T.rstrip() + ", "
_add("slice_density", lambda s, d: _r(density.slice_density(_trade(s, d)), 9), _T + "SELECT slice_id, round(sqrt(sum(w * w)), 9) density, count(*) edges FROM m GROUP BY 1")
_add("cut_density_in", lambda s, d: _r(density.cut_density(_trade(s, d), "in", ["slice_id"]), 9), _T + "SELECT slice_id, dst vertex, round(sqrt(sum(w * w)), 9) density, count(*) edges FROM m GROUP BY 1, 2")
_add("cut_density_out", lambda s, d: _r(density.cut_density(_trade(s, d), "out", ["slice_id"]), 9), _T + "SELECT slice_id, src vertex, round(sqrt(sum(w * w)), 9) density, count(*) edges FROM m GROUP BY 1, 2")


def _pp(s: SparkSession, d: str, prob: str = "density") -> DataFrame:
    m = density.slice_density(_trade(s, d))
    return density.pair_prob(m, m, prob)


_PP = "SELECT k, l, x * y / sum(x * y) OVER () rho FROM (SELECT slice_id k, sqrt(sum(w * w)) x FROM m GROUP BY 1), (SELECT slice_id l, sqrt(sum(w * w)) y FROM m GROUP BY 1)"
_PROD = "pq AS MATERIALIZED (SELECT a.slice_id k, b.slice_id l, a.src, b.dst, sum(a.w * b.w) w FROM m a JOIN m b ON a.dst = b.src GROUP BY 1, 2, 3, 4)"
_OPT = "SELECT k, l, g / sum(g) OVER () rho FROM (SELECT k, l, sqrt(sum(w * w)) g FROM pq GROUP BY 1, 2)"
_add("pair_prob", lambda s, d: _r(_pp(s, d), 9), _T + f"SELECT k, l, round(rho, 9) rho FROM ({_PP})")
_add("pair_prob_uniform", lambda s, d: _r(_pp(s, d, "uniform"), 9), _T + f"SELECT k, l, round(1.0 / count(*) OVER (), 9) rho FROM ({_PP})")
_add("pair_prob_optimal", lambda s, d: _r(bounds.optimal_pair_prob(_trade(s, d), _trade(s, d)), 9), _TC + f"{_PROD} SELECT k, l, round(rho, 9) rho FROM ({_OPT})")
_CP = "SELECT vertex, x * y g, x * y / sum(x * y) OVER () rho FROM (SELECT dst vertex, sqrt(sum(w * w)) x FROM m GROUP BY 1) JOIN (SELECT src vertex, sqrt(sum(w * w)) y FROM m GROUP BY 1) USING (vertex)"
_add("cut_prob", lambda s, d: _r(density.cut_prob(_trade(s, d), _trade(s, d)), 9), _T + f"SELECT vertex, round(g, 9) g, round(rho, 9) rho FROM ({_CP})")
_add("draw_pairs", lambda s, d: _r(prune.sample_slice_pairs(_pp(s, d), 50, 7), 9), _TC + f"pr AS MATERIALIZED ({_PP}), {O.pair_draws('pr', 50, 7, 'p', 'dr')} SELECT trial, k::INT k, l::INT l, round(rho, 9) rho FROM dr")
_add("draw_cuts", lambda s, d: _r(prune.sample_cuts(density.cut_prob(_trade(s, d), _trade(s, d)), 40, 7), 9), _TC + f"cp AS MATERIALIZED ({_CP}), {O.cut_draws('cp', 40, 7, 'c', 'dr')} SELECT vertex, round(rho, 9) rho, mult FROM dr")
_EXACT = "SELECT a.src, b.dst, round(sum(a.w * b.w), 9) w FROM m a JOIN m b ON a.dst = b.src GROUP BY 1, 2"
_add("matmul_exact", lambda s, d: _r(linalg.matrix_product(_trade(s, d), _trade(s, d)), 9), _T + _EXACT)
_add("matmul_by_slices", lambda s, d: _r(linalg.matrix_product(_trade(s, d), _trade(s, d), ["a_slice_id", "b_slice_id"]), 9), _T + _EXACT)


def _strip_product(s: SparkSession, d: str) -> DataFrame:
    m = _trade(s, d)
    parts = partition.vertex_ranges(m, 3)
    return _r(linalg.matrix_product(partition.with_parts(m, parts, "src", "spart"), partition.with_parts(m, parts, "dst", "dpart"), ["a_spart", "b_dpart"]), 9)


_add("matmul_by_strips", _strip_product, _T + _EXACT)
_add("matmul_by_cuts", lambda s, d: _r(linalg.matrix_product(_trade(s, d).withColumn("spart", F.col("dst")), _trade(s, d), ["a_spart"]), 9), _T + _EXACT)
for _n, _p, _c in (("slice", 6, None), ("cut", None, 10), ("dual", 4, 10)):
    _add(f"matmul_{_n}", lambda s, d, p=_p, c=_c: _r(linalg.drawn_product(_trade(s, d), _trade(s, d), p, c, 2, 5), 9), _TC + f"{O.drawn_product('m', 'm', 'z', _p, _c, 2, 5)} SELECT src, dst, round(w, 9) w FROM z")
_uni = lambda a, b: f"SELECT k, l, 1.0 / count(*) OVER () rho FROM (SELECT DISTINCT slice_id k FROM {a}), (SELECT DISTINCT slice_id l FROM {b})"
_add("matmul_uniform", lambda s, d: _r(linalg.drawn_product(_trade(s, d), _trade(s, d), 6, None, 2, 5, "uniform"), 9), _TC + f"{O.drawn_product('m', 'm', 'z', 6, None, 2, 5, probs=_uni('m', 'm'))} SELECT src, dst, round(w, 9) w FROM z")
_add("matmul_optimal", lambda s, d: _r(linalg.drawn_product(_trade(s, d), _trade(s, d), 6, None, 2, 5, "optimal"), 9), _TC + f"{_PROD}, {O.drawn_product('m', 'm', 'z', 6, None, 2, 5, probs=_OPT)} SELECT src, dst, round(w, 9) w FROM z")
_X = "x AS MATERIALIZED (SELECT id, (id % 7 + 1)::DOUBLE s FROM (SELECT src id FROM m UNION SELECT dst FROM m))"
for _n, _p, _c in (("", None, None), ("_slice", 3, None), ("_cut", None, 12), ("_dual", 3, 8)):
    _add(
        f"matvec{_n}",
        lambda s, d, p=_p, c=_c: _r(linalg.spread(_trade(s, d), _ones(_trade(s, d))) if p is None and c is None else linalg.drawn_spread(_trade(s, d), _ones(_trade(s, d)), p, c, 3, "0"), 9),
        _TC + f"{_X}, {O.flow(0, 'm', 'x', _p, _c, 3)} SELECT id, round(f, 9) state FROM f0",
    )
_ab = lambda fn: (lambda s, d: _r(fn(_trade(s, d), _trade(s, d)), 9))
_VS = lambda probs, xy: f"SELECT src, dst, (sum(w * w / rho) - sum(w) * sum(w)) / {xy} variance FROM pq JOIN ({probs}) USING (k, l) GROUP BY 1, 2"
_VC = f"SELECT a.src, b.dst, (sum((a.w * b.w) * (a.w * b.w) / rho) - sum(a.w * b.w) * sum(a.w * b.w)) / 5 variance FROM m a JOIN m b ON a.dst = b.src JOIN ({_CP}) ON vertex = a.dst GROUP BY 1, 2"
_add("expect_slices", _ab(bounds.expectation_slices), _T + _EXACT)
_add("expect_cuts", _ab(bounds.expectation_cuts), _T + _EXACT)
_add("var_slices", _ab(lambda a, b: bounds.variance_slices(a, b, 3)), _TC + f"{_PROD} SELECT src, dst, round(variance, 9) variance FROM ({_VS(_PP, 3)})")
_add("var_cuts", _ab(lambda a, b: bounds.variance_cuts(a, b, 5)), _T + f"SELECT src, dst, round(variance, 9) variance FROM ({_VC})")
for _n, _probs in (("density", _PP), ("optimal", _OPT), ("uniform", f"SELECT k, l, 1.0 / count(*) OVER () rho FROM ({_PP})")):
    _add(f"err_slices_{_n}", _ab(lambda a, b, n=_n: bounds.error_slices(a, b, 3, n)), _TC + f"{_PROD} SELECT round(sum(variance), 9) error FROM ({_VS(_probs, 3)})")
_add("err_cuts", _ab(lambda a, b: bounds.error_cuts(a, b, 5)), _T + f"SELECT round(sum(variance), 9) error FROM ({_VC})")


def _err_dual(s: SparkSession, d: str) -> DataFrame:
    m = _trade(s, d)
    parts = partition.vertex_ranges(m, 2)
    return _r(bounds.error_dual(partition.with_parts(m, parts, "src", "i"), partition.with_parts(m, parts, "dst", "j"), 3, 5), 9)


_IDS2 = "(SELECT id, (ntile(2) OVER (ORDER BY id) - 1)::INT part FROM (SELECT src id FROM m UNION SELECT dst FROM m))"
_add(
    "err_dual",
    _err_dual,
    _TC + f"{_PROD}, ga AS (SELECT slice_id k, part i, dst vertex, sqrt(sum(w * w)) x FROM m JOIN {_IDS2} ON id = src GROUP BY 1, 2, 3), gb AS (SELECT slice_id l, part j, src vertex, sqrt(sum(w * w)) y FROM m JOIN {_IDS2} ON id = dst GROUP BY 1, 2, 3), "
    f"g2 AS (SELECT k, l, sum(g * g) g2 FROM (SELECT k, l, i, j, sum(x * y) g FROM ga JOIN gb USING (vertex) GROUP BY 1, 2, 3, 4) GROUP BY 1, 2), t2 AS (SELECT k, l, sum(w * w) t2 FROM pq GROUP BY 1, 2), c2 AS (SELECT sum(c * c) c2 FROM (SELECT sum(w) c FROM pq GROUP BY src, dst)) "
    f"SELECT round((sum((t2 + (g2 - t2) / 5) / rho) - any_value(c2)) / 3, 9) error FROM t2 JOIN g2 USING (k, l) JOIN ({_PP}) USING (k, l), c2",
)
_add("norm_gap", _ab(bounds.norm_gap), _TC + f"{_PROD}, s AS (SELECT slice_id, sqrt(sum(w * w)) d FROM m GROUP BY 1) SELECT k, l, round(sqrt(sum(w * w)), 9) norm, round(any_value(a.d * b.d), 9) bound FROM pq JOIN s a ON a.slice_id = k JOIN s b ON b.slice_id = l GROUP BY 1, 2")
_add(
    "empirical_error",
    lambda s, d: _r(measure.empirical_error(_trade(s, d), _trade(s, d), 40, cuts=10), 9),
    _TC + f"cp AS MATERIALIZED (SELECT run, vertex, g FROM ({_CP}), (SELECT range run FROM range(1, 41))), {O.cut_draws('cp', 10, 1, 'e', 'dr', ('run',))}, x AS MATERIALIZED (SELECT src, dst, w FROM ({_EXACT.replace('round(sum(a.w * b.w), 9)', 'sum(a.w * b.w)')})), y AS MATERIALIZED (SELECT run, a.src, b.dst, sum(a.w * b.w * mult / (10 * rho)) v FROM m a JOIN dr ON vertex = a.dst JOIN m b ON b.src = vertex GROUP BY 1, 2, 3) SELECT run, round(sum((w - coalesce(v, 0)) ** 2), 9) error FROM (SELECT * FROM x, (SELECT range run FROM range(1, 41))) x LEFT JOIN y USING (run, src, dst) GROUP BY 1",
)


def _twin_product(s: SparkSession, d: str) -> DataFrame:
    path = linalg.product_twins(_trade(s, d), _trade(s, d), 3, 2)
    both = [layout.read_twin(s, path, side).select(F.lit(side).alias("side"), "slice_id", "spart", "dpart", "w") for side in ("in", "out")]
    return _piece(both[0].union(both[1]), "side", "slice_id", "spart", "dpart")


_add(
    "product_twins",
    _twin_product,
    f"WITH {O.graph('nation_trade')}, {O.transition(bounds=TRADE_BOUNDS)}, e2 AS MATERIALIZED (SELECT a.src, b.dst, sum(a.w * b.w) w, NULL::VARCHAR kind FROM m a JOIN m b ON a.dst = b.src GROUP BY 1, 2), {O.diced(3, 2, 2, 'e2')} SELECT side, slice_id, spart, dpart, {_PIECE} FROM d, (SELECT unnest(['in', 'out']) side) GROUP BY 1, 2, 3, 4",
)
_add("reslice_product", lambda s, d: _slices(linalg.repartition_product(_r(linalg.matrix_product(_trade(s, d), _trade(s, d)), 9), 4)), _TC + f"x AS (SELECT *, (ntile(4) OVER (ORDER BY w, src, dst) - 1)::INT slice_id FROM ({_EXACT})) " + _SL)
_add("product_rows", lambda s, d: measure.product_rows(_g("copurchase")(s, d), _g("copurchase")(s, d)), _W("copurchase") + " SELECT sum(x * y)::BIGINT join_rows FROM (SELECT dst m, count(*) x FROM e GROUP BY 1) JOIN (SELECT src m, count(*) y FROM e GROUP BY 1) USING (m)")
for _n, _keep, _renorm in (("keep_slices", 2, False), ("keep_slices_renorm", 2, True)):
    _add(
        _n,
        lambda s, d, k=_keep, rn=_renorm: _r(prune.keep_slices(_trade(s, d), k, rn).select("src", "dst", "w"), 9),
        _TC + "x AS (SELECT * FROM m WHERE slice_id IN (SELECT slice_id FROM m GROUP BY 1 ORDER BY sum(w * w) DESC, 1 LIMIT 2)) "
        + ("SELECT src, dst, round(w * o / n, 9) w FROM x JOIN (SELECT src, sum(w) o FROM m GROUP BY 1) USING (src) JOIN (SELECT src, sum(w) n FROM x GROUP BY 1) USING (src)" if _renorm else "SELECT src, dst, round(w, 9) w FROM x"),
    )

# Applications
_RANK = lambda k=5: f"SELECT id, round(s, 9) state FROM r{k}"
_VERSIONS = {"": (None, None), "_slice": (3, None), "_cut": (None, 800), "_dual": (3, 400)}
for _n, (_p, _c) in _VERSIONS.items():
    _b = PART_BOUNDS if _p else None
    _add(f"pagerank{_n}", lambda s, d, p=_p, c=_c, b=_b: _r(apps.pagerank(_g("copurchase")(s, d), prune=PruneSpec(pairs=p, cuts=c), bounds=b), 9), f"WITH {O.pagerank('copurchase', pairs=_p, cuts=_c, bounds=_b)} {_RANK()}")
_add("pagerank_keep", lambda s, d: _r(apps.pagerank(_g("copurchase")(s, d), prune=PruneSpec(keep=(0.0075, 2.0)), bounds=PART_BOUNDS), 9), f"WITH {O.pagerank('copurchase', bounds=PART_BOUNDS, keep='w >= 0.0075')} {_RANK()}")
_add("pagerank_progressive", lambda s, d: _r(apps.pagerank(_g("copurchase")(s, d), prune=PruneSpec(schedule=(0.0, 0.006, 0.007))), 9), f"WITH {O.pagerank('copurchase', schedule=(0.0, 0.006, 0.007))} {_RANK()}")
_add("pagerank_uniform", lambda s, d: _r(apps.pagerank(_g("copurchase")(s, d), prune=PruneSpec(pairs=3, prob="uniform"), bounds=PART_BOUNDS), 9), f"WITH {O.pagerank('copurchase', pairs=3, bounds=PART_BOUNDS, uniform_slices=True)} {_RANK()}")
for _n, _grid in (("strips", (1, 4, 1)), ("dices", (3, 2, 3))):
    _add(f"pagerank_{_n}", lambda s, d, g=_grid: _r(apps.pagerank(_g("copurchase")(s, d), grid=g), 9), f"WITH {O.pagerank('copurchase')} {_RANK()}")
_add("pagerank_dual_strips", lambda s, d: _r(apps.pagerank(_g("copurchase")(s, d), prune=PruneSpec(pairs=3, cuts=400), bounds=PART_BOUNDS, grid=(5, 2, 1)), 9), f"WITH {O.pagerank('copurchase', pairs=3, cuts=400, bounds=PART_BOUNDS)} {_RANK()}")
_add("pagerank_dangling", lambda s, d: _r(apps.pagerank(_g("page_links")(s, d), dangling="uniform"), 12), f"WITH {O.pagerank('page_links', dangling=True)} SELECT id, round(s, 12) state FROM r5")
_add("pagerank_links", lambda s, d: _r(apps.pagerank(_g("page_links")(s, d), iters=1), 12), f"WITH {O.pagerank('page_links', 1)} SELECT id, round(s, 12) state FROM r1")
_add("pagerank_flow", lambda s, d: _r(apps.pagerank(_g("user_flow_merged")(s, d)), 9), f"WITH {O.pagerank('user_flow_merged')} {_RANK()}")
_add("pagerank_customers", lambda s, d: _r(apps.pagerank(_g("customer_supplier")(s, d)), 9), f"WITH {O.pagerank('customer_supplier')} {_RANK()}")


def _kind_sql(iters: int = 5) -> str:
    out = [O.graph("copurchase_priority"), "v AS MATERIALIZED (SELECT kind, src id FROM e UNION SELECT kind, dst FROM e)", "n AS (SELECT kind, count(*) n FROM v GROUP BY 1)", "m AS MATERIALIZED (SELECT kind, src, dst, w / sum(w) OVER (PARTITION BY kind, src) w FROM e)", "r0 AS (SELECT kind, id, 1.0::DOUBLE / n s FROM v JOIN n USING (kind))"]
    for k in range(iters):
        out.append(f"r{k + 1} AS MATERIALIZED (SELECT v.kind, v.id, {1 - 0.85!r} / n + 0.85 * coalesce(f, 0) s FROM v JOIN n USING (kind) LEFT JOIN (SELECT m.kind, dst id, sum(w * s) f FROM m JOIN r{k} r ON r.kind = m.kind AND r.id = src GROUP BY 1, 2) f ON f.kind = v.kind AND f.id = v.id)")
    return f"WITH {', '.join(out)} SELECT kind, id, round(s, 9) state FROM r{iters}"


_add("pagerank_by_kind", lambda s, d: _r(apps.pagerank_by_kind(_g("copurchase_priority")(s, d)), 9), _kind_sql())
_PRIORITIES = ["1-URGENT", "2-HIGH", "3-MEDIUM", "4-NOT SPECIFIED", "5-LOW"]
KIND_BOUNDS = [0.005, 0.02]
for _n, (_p, _c) in (("slice", (2, None)), ("cut", (None, 300)), ("dual", (2, 200))):
    _b = KIND_BOUNDS if _p else None
    _each = " UNION ALL ".join(f"SELECT '{_k}' kind, id, round(s, 9) state FROM (WITH {O.pagerank('copurchase_priority', 3, pairs=_p, cuts=_c, bounds=_b, where=f'kind = {_k!r}')} SELECT id, s FROM r3)" for _k in _PRIORITIES)
    _add(f"pagerank_by_kind_{_n}", lambda s, d, p=_p, c=_c, b=_b: _r(apps.pagerank_by_kind(_g("copurchase_priority")(s, d), iters=3, prune=PruneSpec(pairs=p, cuts=c), bounds=b), 9), _each)
_KIND = "kind = '1-URGENT'"
_add("influence_kind", lambda s, d: _r(apps.influence(_g("copurchase_priority")(s, d), "1-URGENT"), 9), f"WITH {O.pagerank('copurchase_priority', where=_KIND)} {_RANK()}")
for _n, (_p, _c) in _VERSIONS.items():
    _b = PART_BOUNDS if _p else None
    _sq = f"WITH {O.graph('copurchase')}, {O.transition(bounds=_b)}, x AS MATERIALIZED (SELECT DISTINCT id, 1.0::DOUBLE s FROM (SELECT src id FROM e UNION SELECT dst FROM e)), {O.flow(0, 'm', 'x', _p, _c, 1)} SELECT id, round(f, 9) state FROM f0"
    _add(f"spmv{_n}", lambda s, d, p=_p, c=_c, b=_b: _r(apps.spmv(_g("copurchase")(s, d), prune=PruneSpec(pairs=p, cuts=c), bounds=b), 9), _sq)
_add("components", lambda s, d: apps.connected_components(_g("page_links")(s, d)), f"WITH {O.graph('page_links')}, {O.labels('e', 8)} SELECT id, label FROM l8")
_add("components_gas", lambda s, d: apps.connected_components(_g("page_links")(s, d), pointer_jump=False), f"WITH {O.graph('page_links')}, {O.labels('e', 8)} SELECT id, label FROM l8")
_add("components_grouped", lambda s, d: gas.run(_dice(s, d, "page_links", 1, 3, 3), gas.min_label(), both=True, group="dpart")[0].withColumnRenamed("state", "label"), f"WITH {O.graph('page_links')}, {O.labels('e', 8)} SELECT id, label FROM l8")
_add("components_similarity", lambda s, d: apps.connected_components(graphs.similarity(s, d, 0.35)), f"WITH e AS MATERIALIZED (SELECT * FROM ({O.GRAPH['similarity']}) WHERE w >= 0.35), {O.labels('e', 10)} SELECT id, label FROM l10")
_MT = f"WITH {O.graph('nation_trade')}, {O.transition(bounds=TRADE_BOUNDS)}"
_add("matrix_power2", lambda s, d: _r(apps.matrix_power(_g("nation_trade")(s, d), 2), 9), f"{_MT}, {O.product('m', 'm', 'a2')} SELECT src, dst, round(w, 9) w FROM a2")
_add("matrix_power3", lambda s, d: _r(apps.matrix_power(_g("nation_trade")(s, d), 3), 9), f"{_MT}, {O.product('m', 'm', 'a2')}, {O.product('m', 'a2', 'a3')} SELECT src, dst, round(w, 9) w FROM a3")
_add("matrix_power4_square", lambda s, d: _r(apps.matrix_power(_g("nation_trade")(s, d), 4, method="square"), 9), f"{_MT}, {O.product('m', 'm', 'a2')}, {O.product('a2', 'a2', 'a4')} SELECT src, dst, round(w, 9) w FROM a4")
for _n, _p, _c in (("slice", 6, None), ("cut", None, 10), ("dual", 4, 10)):
    _add(
        f"matrix_power3_{_n}",
        lambda s, d, p=_p, c=_c: _r(apps.matrix_power(_g("nation_trade")(s, d), 3, PruneSpec(pairs=p, cuts=c), bounds=TRADE_BOUNDS), 9),
        f"{_MT}, {O.drawn_product('m', 'm', 'z0', _p, _c, 2, 1, 'l0')}, y0 AS MATERIALIZED (SELECT *, {O.slice_case(TRADE_BOUNDS)} slice_id FROM z0), {O.drawn_product('m', 'y0', 'z1', _p, _c, 2, 1, 'l1')} SELECT src, dst, round(w, 9) w FROM z1",
    )
_add("matrix_power3_keep", lambda s, d: _r(apps.matrix_power(_g("nation_trade")(s, d), 3, PruneSpec(keep=(0.03, 2.0)), bounds=TRADE_BOUNDS), 9), f"{_MT}, mk AS (SELECT * FROM m WHERE w >= 0.03), {O.product('mk', 'mk', 'a2')}, {O.product('mk', 'a2', 'a3')} SELECT src, dst, round(w, 9) w FROM a3")
_SYM = f"WITH e0 AS MATERIALIZED ({O.GRAPH['nation_trade']}), e AS MATERIALIZED (SELECT src, dst, sum(w) w, NULL::VARCHAR kind FROM (SELECT src, dst, w FROM e0 UNION ALL SELECT dst, src, w FROM e0) GROUP BY 1, 2), t AS (SELECT src, sum(w) t FROM e GROUP BY 1), h AS MATERIALIZED (SELECT src, dst, sum(w) * (0.5::DOUBLE / (SELECT max(t) FROM t)) w FROM (SELECT src, dst, w FROM e UNION ALL SELECT src, src, -t FROM t) GROUP BY 1, 2)"
_sym = lambda s, d: model.symmetrize(_g("nation_trade")(s, d)).groupBy("src", "dst").agg(F.sum("w").alias("w"))
_KER = f"{_SYM}, h2 AS MATERIALIZED (SELECT a.src, b.dst, sum(a.w * b.w) / 2 w FROM h a JOIN h b ON a.dst = b.src GROUP BY 1, 2), h3 AS MATERIALIZED (SELECT a.src, b.dst, sum(a.w * b.w) / 3 w FROM h a JOIN h2 b ON a.dst = b.src GROUP BY 1, 2), h4 AS MATERIALIZED (SELECT a.src, b.dst, sum(a.w * b.w) / 4 w FROM h a JOIN h3 b ON a.dst = b.src GROUP BY 1, 2), kk AS MATERIALIZED (SELECT src, dst, sum(w) w FROM (SELECT DISTINCT src, src dst, 1.0 w FROM h UNION ALL SELECT * FROM h UNION ALL SELECT * FROM h2 UNION ALL SELECT * FROM h3 UNION ALL SELECT * FROM h4) GROUP BY 1, 2)"
_add("diffusion", lambda s, d: _r(apps.diffusion_kernel(_sym(s, d)), 8), f"{_KER} SELECT src, dst, round(w, 8) w FROM kk")
_add("diffusion_action", lambda s, d: _r(apps.diffusion_kernel(_sym(s, d), vector=_ones(_sym(s, d))), 8), f"{_KER} SELECT src id, round(sum(w * (dst % 7 + 1)), 8) state FROM kk GROUP BY 1")
_HS = f"hs AS MATERIALIZED (SELECT *, {O.slice_case([0.02], 'abs(w)')} slice_id FROM h)"
for _n, _p, _c in (("slice", 3, None), ("cut", None, 15), ("dual", 3, 10)):
    _terms = ", ".join(f"{O.drawn_product('hs', 'hs' if k == 2 else f't{k - 1}', f'z{k}', _p, _c, 2, 1, f'k{k}', ids='h')}, t{k} AS MATERIALIZED (SELECT *, {O.slice_case([0.02], 'abs(w)')} slice_id FROM (SELECT src, dst, w / {k} w FROM z{k}))" for k in (2, 3, 4))
    _add(
        f"diffusion_{_n}",
        lambda s, d, p=_p, c=_c: _r(apps.diffusion_kernel(_sym(s, d), prune=PruneSpec(pairs=p, cuts=c), bounds=[0.02]), 8),
        f"{_SYM}, {_HS}, {_terms} SELECT src, dst, round(sum(w), 8) w FROM (SELECT DISTINCT src, src dst, 1.0 w FROM h UNION ALL SELECT src, dst, w FROM h UNION ALL SELECT src, dst, w FROM t2 UNION ALL SELECT src, dst, w FROM t3 UNION ALL SELECT src, dst, w FROM t4) GROUP BY 1, 2",
    )


def _labels(s: SparkSession, d: str) -> DataFrame:
    t = graphs.table(s, d, "labels")
    return t.select(F.col("doc_id").alias("id"), F.explode(F.map_from_arrays(F.array(F.lit("quality"), F.lit("toxic")), F.array(F.col("quality").cast("double"), F.col("toxic").cast("double")))).alias("class", "y"))


def _part_labels(s: SparkSession, d: str) -> DataFrame:
    """Two classes of every second part: large ones and dear ones."""
    p = graphs.table(s, d, "part").where("p_partkey % 2 = 0")
    two = F.array(F.struct(F.lit("large").alias("class"), (F.col("p_size") > 25).cast("double").alias("y")), F.struct(F.lit("dear").alias("class"), (F.col("p_retailprice") > 1400).cast("double").alias("y")))
    return p.select(F.col("p_partkey").alias("id"), F.explode(two).alias("x")).select("id", "x.*")


_Y_DOCS = "y AS MATERIALIZED (SELECT doc_id id, unnest(['quality', 'toxic']) class, unnest([quality, toxic])::DOUBLE y FROM labels)"
_Y_PARTS = "y AS MATERIALIZED (SELECT p_partkey id, unnest(['large', 'dear']) class, unnest([(p_size > 25)::INT, (p_retailprice > 1400)::INT])::DOUBLE y FROM part WHERE p_partkey % 2 = 0)"


def _classify_sql(g: str, y: str, iters: int = 3, keep: str = "TRUE", share: str = "avg((a.y = b.y)::INT)", pairs: int | None = None, cuts: int | None = None) -> str:
    out = [O.graph(g), y, f"m AS MATERIALIZED (SELECT * FROM (SELECT kind, src, dst, w / sum(w) OVER (PARTITION BY kind, src) w FROM e WHERE kind IS NOT NULL) WHERE {keep})", f"g0 AS MATERIALIZED (SELECT kind, {share} weight FROM e JOIN y a ON a.id = src JOIN y b ON b.id = dst AND a.class = b.class GROUP BY 1)"]
    if pairs:
        out.append("pk AS MATERIALIZED (SELECT kind k, 0 l, weight * n / sum(weight * n) OVER () rho FROM g0 JOIN (SELECT kind, sqrt(sum(w * w)) n FROM m GROUP BY 1) USING (kind) WHERE weight * n > 0)")
        out.append(O.pair_draws("pk", pairs, 1, "pc", "pd"))
        out.append(f"g AS MATERIALIZED (SELECT kind, any_value(weight) * sum(1 / ({pairs} * rho)) weight FROM g0 JOIN pd ON kind = k GROUP BY 1)")
    else:
        out.append("g AS (SELECT * FROM g0)")
    out.append("s0 AS MATERIALIZED (SELECT kind, id, class, y f FROM y, (SELECT DISTINCT kind FROM m))")
    for k in range(iters):
        x = f"s{k}"
        if cuts:
            x = f"x{k}"
            out.append(f"q{k} AS MATERIALIZED (SELECT kind, class, vertex, d * abs(f) g, f FROM (SELECT kind, src vertex, sqrt(sum(w * w)) d FROM m GROUP BY 1, 2) JOIN s{k} s USING (kind) WHERE s.id = vertex)")
            out.append(O.cut_draws(f"q{k}", cuts, 1, f"c{k}", f"c{k}", ("kind", "class")))
            out.append(f"x{k} AS MATERIALIZED (SELECT kind, c.vertex id, class, f * mult / ({cuts} * rho) f FROM c{k} c JOIN q{k} q USING (kind, class, vertex))")
        out.append(f"s{k + 1} AS MATERIALIZED (SELECT kind, id, class, sum(f) f FROM (SELECT kind, id, class, f * {1 - 0.85!r} f FROM s0 UNION ALL SELECT m.kind, dst, class, sum(w * f * 0.85) FROM m JOIN {x} s ON s.kind = m.kind AND s.id = src GROUP BY 1, 2, 3) GROUP BY 1, 2, 3)")
    return f"WITH {', '.join(out)} SELECT id, class, round(sum(weight * f), 9) score FROM s{iters} JOIN g USING (kind) GROUP BY 1, 2"


_add("classify", lambda s, d: _r(apps.classify_lines(graphs.shared_lines(s, d), _labels(s, d)), 9), _classify_sql("shared_pairs_lang", _Y_DOCS, share="sum(w * (a.y = b.y)::INT) / sum(w)"))
for _n, _spec, _more in (
    ("parts", {}, {}),
    ("keep", {"keep": (0.003, 2.0)}, {"keep": "w >= 0.003"}),
    ("keep_kinds", {"keep": 2}, {"keep": "kind IN (SELECT kind FROM (SELECT kind, src, dst, w / sum(w) OVER (PARTITION BY kind, src) w FROM e) GROUP BY 1 ORDER BY sum(w * w) DESC, 1 LIMIT 2)"}),
    ("slice", {"pairs": 3}, {"pairs": 3}),
    ("cut", {"cuts": 200}, {"cuts": 200}),
    ("dual", {"pairs": 3, "cuts": 100}, {"pairs": 3, "cuts": 100}),
):
    _add(f"classify_{_n}", lambda s, d, c=_spec: _r(apps.classify(_g("copurchase_priority")(s, d), _part_labels(s, d), prune=PruneSpec(**c)), 9), _classify_sql("copurchase_priority", _Y_PARTS, **_more))
_add("topk_rank", lambda s, d: _r(apps.top_k(_r(apps.pagerank(_g("copurchase")(s, d)), 9)), 9), f"WITH {O.pagerank('copurchase')} SELECT id, round(s, 9) state FROM r5 ORDER BY round(s, 9) DESC, id LIMIT 10")


def _both_ranks(s: SparkSession, d: str) -> tuple[DataFrame, DataFrame]:
    e = _g("copurchase")(s, d)
    return apps.pagerank(e), apps.pagerank(e, prune=PruneSpec(cuts=800))


def _two(sql: str) -> str:
    return f"WITH {O.pagerank('copurchase')}, c AS MATERIALIZED (SELECT * FROM ({'WITH ' + O.pagerank('copurchase', cuts=800) + ' SELECT * FROM r5'})) {sql}"


_add("rmspe_pagerank", lambda s, d: _r(measure.rmspe_vector(*_both_ranks(s, d)), 6), _two("SELECT round(sqrt(avg(((r5.s - c.s) / r5.s) ** 2)), 6) rmspe, 0::BIGINT undefined_cells FROM r5 JOIN c USING (id)"))
_add("rank_agreement", lambda s, d: _r(measure.rank_agreement(*_both_ranks(s, d)), 6), _two("SELECT round(corr(x, y), 6) spearman, round(sum((xf <= 10 AND yf <= 10)::INT) / sum((xf <= 10)::INT), 6) top_k FROM (SELECT id, rank() OVER (ORDER BY round(a.s, 12) DESC) xf, rank() OVER (ORDER BY round(a.s, 12) DESC) + (count(*) OVER (PARTITION BY round(a.s, 12)) - 1) / 2 x, rank() OVER (ORDER BY round(c.s, 12) DESC) yf, rank() OVER (ORDER BY round(c.s, 12) DESC) + (count(*) OVER (PARTITION BY round(c.s, 12)) - 1) / 2 y FROM r5 a JOIN c USING (id))"))


def _rmspe_power(s: SparkSession, d: str, dense: bool) -> DataFrame:
    e = _g("nation_trade")(s, d)
    exact, drawn = apps.matrix_power(e, 2), apps.matrix_power(e, 2, PruneSpec(cuts=10))
    return _r(measure.rmspe_matrix(exact, drawn, 25 if dense else None), 6)


for _n in ("dense", "support"):
    _add(f"rmspe_power_{_n}", lambda s, d, n=_n: _rmspe_power(s, d, n == "dense"), f"{_MT}, {O.product('m', 'm', 'a2')}, {O.drawn_product('m', 'm', 'z0', None, 10, 2, 1, 'l0')} SELECT round(sqrt(sum(((a2.w - coalesce(z0.w, 0)) / a2.w) ** 2) / {'625.0' if _n == 'dense' else 'count(*)'}), 6) rmspe, 0::BIGINT undefined_cells FROM a2 LEFT JOIN z0 ON a2.src = z0.src AND a2.dst = z0.dst")

# Baselines: other plans, the same answers
for _style in baselines.STYLES:
    _add(f"pagerank_{_style}", lambda s, d, t=_style: _r(baselines.pagerank(t, _g("copurchase")(s, d)), 9), f"WITH {O.pagerank('copurchase')} {_RANK()}")
    _add(f"spmv_{_style}", lambda s, d, t=_style: _r(baselines.spmv(t, _g("copurchase")(s, d)), 9), Q["spmv"][1])
    _add(f"components_{_style}", lambda s, d, t=_style: baselines.components(t, _g("page_links")(s, d)), Q["components"][1])
    _add(f"power_{_style}", lambda s, d, t=_style: _r(baselines.power(t, _g("nation_trade")(s, d), 2), 9), Q["matrix_power2"][1])


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Exact and dual-pruned ranking side by side, with the error of the latter."""
    e = graphs.copurchase(spark, sf_dir)
    exact = apps.pagerank(e)
    drawn = apps.pagerank(e, prune=PruneSpec(pairs=3, cuts=400), bounds=PART_BOUNDS)
    error = measure.rmspe_vector(exact, drawn)
    both = exact.join(drawn.withColumnRenamed("state", "drawn"), "id", "full").crossJoin(F.broadcast(error))
    return _r(both.select("id", F.col("state").alias("exact"), "drawn", "rmspe", "undefined_cells"), 9)
