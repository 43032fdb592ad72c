"""One query for each operator around the methods, with oracle SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from . import oracle as O
from .functions import draws, udf
from .operators import apps, density
from .plans import layout, model, partition
from .queries import TRADE_BOUNDS, _g, _levels_sql, _r, _trade
from .sources import formats, graphs
from .sources.graphs import table
from .streaming import streams

Q: dict[str, tuple[Callable[[SparkSession, str], DataFrame], str | None]] = {}


def query(name: str, sql: str | None = None) -> Callable:
    def put(fn: Callable[[SparkSession, str], DataFrame]) -> Callable:
        Q[name] = (fn, sql)
        return fn

    return put


def add(name: str, fn: Callable[[SparkSession, str], DataFrame], sql: str | None = None) -> None:
    Q[name] = (fn, sql)


def w(g: str) -> str:
    return f"WITH {O.graph(g)} "


def n():
    return F.count(F.lit(1)).alias("n")


# Scans and sinks
@query("scan_pruned", w("copurchase_priority") + "SELECT src, w FROM e WHERE kind = '2-HIGH'")
def scan_pruned(s, d):
    path = layout.write_twins(partition.dices(_g("copurchase_priority")(s, d), 1, 2, 2, "kind"))
    return layout.read_twin(s, path).where("slice_id = 1").select("src", "w")


for _f, _name in (("csv", "nation_trade"), ("json", "user_flow"), ("adjacency", "page_links")):
    add(f"scan_{_f}_edges" if _f != "adjacency" else "scan_adjacency_text", lambda s, d, f=_f, g=_name: _r(formats.round_trip(_g(g)(s, d), f), 4), f"SELECT src, dst, round(w, 4) w, kind FROM ({O.GRAPH[_name]})")


@query("sink_layout", f"WITH {O.graph('copurchase')}, {O.diced(3, 2, 2)} SELECT 'in' side, slice_id, dpart part, count(*) n FROM d GROUP BY 2, 3 UNION ALL SELECT 'out', slice_id, spart, count(*) FROM d GROUP BY 2, 3")
def sink_layout(s, d):
    path = layout.write_twins(partition.dices(_g("copurchase")(s, d), 3, 2, 2))
    one = lambda side, part: layout.read_twin(s, path, side).groupBy(F.lit(side).alias("side"), "slice_id", F.col(part).alias("part")).agg(n())
    return one("in", "dpart").union(one("out", "spart"))


_h = lambda t: f"('0x' || substr(md5(concat_ws('|', '{t}', i, 3)), 1, 13))::BIGINT % 500"
add("source_generator", lambda s, d: formats.random_edges(s, n="500", edges="2000"), f"SELECT {_h('s')} src, {_h('d')} dst, 1.0::DOUBLE w, NULL::VARCHAR kind FROM (SELECT range i FROM range(2000))")

# Projection and filter
add("project_edges", lambda s, d: _r(_g("customer_supplier")(s, d).select("src", "dst", F.log("w").alias("log_w"), (F.col("w") / 1000).alias("kilo"), F.when(F.col("w") > 50000, "heavy").otherwise("light").alias("class")), 6, "log_w"), w("customer_supplier") + "SELECT src, dst, round(ln(w), 6) log_w, w / 1000 kilo, CASE WHEN w > 50000 THEN 'heavy' ELSE 'light' END class FROM e")
add("filter_weight_band", lambda s, d: _g("customer_supplier")(s, d).where(F.col("w").between(20000, 60000)), w("customer_supplier") + "SELECT * FROM e WHERE w BETWEEN 20000 AND 60000")
add("filter_kind_in", lambda s, d: _g("copurchase_priority")(s, d).where(F.col("kind").isin("1-URGENT", "5-LOW")), w("copurchase_priority") + "SELECT * FROM e WHERE kind IN ('1-URGENT', '5-LOW')")
add("filter_null_props", lambda s, d: table(s, d, "events").where(F.get_json_object("props", "$.k").isNull() | F.get_json_object("props", "$.k").eqNullSafe("1")).select("event_id"), "SELECT event_id FROM events WHERE json_extract_string(props, '$.k') IS NULL OR json_extract_string(props, '$.k') = '1'")

# Joins
add("join_broadcast", lambda s, d: table(s, d, "lineitem").join(F.broadcast(table(s, d, "part").select("p_partkey", "p_brand")), F.col("l_partkey") == F.col("p_partkey")).groupBy("p_brand").agg(n()), "SELECT p_brand, count(*) n FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY 1")


@query("join_sort_merge", f"SELECT src, dst, round(w, 4) w FROM ({O.GRAPH['customer_supplier']})")
def join_sort_merge(s, d):
    lines, orders = table(s, d, "lineitem"), table(s, d, "orders").select("o_orderkey", "o_custkey").hint("merge")
    return _r(lines.join(orders, F.col("l_orderkey") == F.col("o_orderkey")).groupBy(F.col("o_custkey").alias("src"), (F.col("l_suppkey") + graphs.OFFSET).alias("dst")).agg(graphs._revenue()), 4)


add("join_shuffle_hash", lambda s, d: _r(_g("copurchase")(s, d).join(model.EdgeCube(_g("copurchase")(s, d)).vertices.select("id", (F.col("id") % 5).cast("double").alias("state")).hint("shuffle_hash"), F.col("src") == F.col("id")).groupBy("dst").agg(F.sum(F.col("w") * F.col("state")).alias("y")), 6), w("copurchase") + "SELECT dst, sum(w * (src % 5)) y FROM e GROUP BY 1")


@query("join_left_state", w("page_links") + ", v AS (SELECT src id FROM e UNION SELECT dst FROM e) SELECT v.id, coalesce(n, -1) state FROM v LEFT JOIN (SELECT dst id, count(*) n FROM e GROUP BY 1) USING (id)".replace("WITH ", ""))
def join_left_state(s, d):
    e = _g("page_links")(s, d)
    return model.EdgeCube(e).vertices.join(e.groupBy(F.col("dst").alias("id")).agg(n()), "id", "left").select("id", F.coalesce("n", F.lit(-1)).cast("long").alias("state"))


@query("join_full_errors", w("copurchase") + ", a AS (SELECT src id, count(*) x FROM e WHERE src < 1500 GROUP BY 1), b AS (SELECT dst id, count(*) y FROM e WHERE dst >= 500 GROUP BY 1) SELECT id, coalesce(x, 0) - coalesce(y, 0) gap FROM a FULL JOIN b USING (id)")
def join_full_errors(s, d):
    e = _g("copurchase")(s, d)
    a, b = e.where("src < 1500").groupBy(F.col("src").alias("id")).agg(F.count(F.lit(1)).alias("x")), e.where("dst >= 500").groupBy(F.col("dst").alias("id")).agg(F.count(F.lit(1)).alias("y"))
    return a.join(b, "id", "full").select("id", (F.coalesce("x", F.lit(0)) - F.coalesce("y", F.lit(0))).alias("gap"))


_HREF = "(SELECT DISTINCT unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) href FROM pages)"
_href = lambda s, d: table(s, d, "pages").select(F.explode(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1))).alias("href")).distinct()
add("join_right_targets", lambda s, d: table(s, d, "pages").select("page_id", "url").join(_href(s, d), F.col("url") == F.col("href"), "right").groupBy((F.col("page_id").isNull()).alias("missing")).agg(n()), f"SELECT page_id IS NULL missing, count(*) n FROM pages RIGHT JOIN {_HREF} ON url = href GROUP BY 1")
add("semi_cuts", lambda s, d: _g("copurchase")(s, d).join(F.broadcast(_g("copurchase")(s, d).groupBy("src").agg(n()).orderBy(F.desc("n"), "src").limit(20).select("src")), "src", "left_semi").select("src", "dst", "w"), w("copurchase") + "SELECT src, dst, w FROM e WHERE src IN (SELECT src FROM e GROUP BY 1 ORDER BY count(*) DESC, src LIMIT 20)")
add("anti_dangling", lambda s, d: _g("page_links")(s, d).select(F.col("dst").alias("id")).distinct().join(_g("page_links")(s, d).select(F.col("src").alias("id")), "id", "left_anti"), w("page_links") + "SELECT DISTINCT dst id FROM e WHERE dst NOT IN (SELECT src FROM e)")
add("anti_orders", lambda s, d: table(s, d, "orders").join(table(s, d, "lineitem"), F.col("o_orderkey") == F.col("l_orderkey"), "left_anti").select("o_orderkey"), "SELECT o_orderkey FROM orders WHERE o_orderkey NOT IN (SELECT l_orderkey FROM lineitem)")


@query("range_slice_join", f"WITH {O.graph('nation_trade')}, {O.transition(bounds=TRADE_BOUNDS)} SELECT slice_id::BIGINT slice_id, count(*) n FROM m GROUP BY 1")
def range_slice_join(s, d):
    cut = [0.0, *TRADE_BOUNDS, 2.0]
    spans = s.range(len(cut) - 1).select(F.col("id").alias("slice_id"), F.element_at(F.array(*map(F.lit, cut)), (F.col("id") + 1).cast("int")).alias("lo"), F.element_at(F.array(*map(F.lit, cut)), (F.col("id") + 2).cast("int")).alias("hi"))
    m = model.transition(_g("nation_trade")(s, d))
    return m.join(F.broadcast(spans), (F.col("w") >= F.col("lo")) & (F.col("w") < F.col("hi"))).groupBy("slice_id").agg(n())


@query("interval_join_events", "SELECT a.event_id click, b.event_id purchase FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'click' AND b.event_type = 'purchase' AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR")
def interval_join_events(s, d):
    e = table(s, d, "events")
    a = e.where("event_type = 'click'").select("user_id", F.col("event_id").alias("click"), F.col("ts").alias("t"))
    b = e.where("event_type = 'purchase'").select("user_id", F.col("event_id").alias("purchase"), F.col("ts").alias("u"))
    return a.join(b, "user_id").where("u > t and u <= t + interval 1 hour").select("click", "purchase")


@query("asof_state", "SELECT p.event_id, c.value last_click FROM (SELECT * FROM events WHERE event_type = 'purchase') p ASOF LEFT JOIN (SELECT user_id, event_id, value FROM events WHERE event_type = 'click') c ON p.user_id = c.user_id AND p.event_id > c.event_id")
def asof_state(s, d):
    e = table(s, d, "events").where("event_type in ('click', 'purchase')")
    before = Window.partitionBy("user_id").orderBy("event_id")
    clicked = F.last(F.when(F.col("event_type") == "click", F.struct("value")), ignorenulls=True).over(before)
    return e.withColumn("c", clicked).where("event_type = 'purchase'").select("event_id", F.col("c.value").alias("last_click"))


@query("nested_loop_pairs", f"WITH {O.graph('nation_trade')}, {O.transition(bounds=TRADE_BOUNDS)}, s AS (SELECT DISTINCT slice_id FROM m) SELECT a.slice_id k, b.slice_id l FROM s a JOIN s b ON a.slice_id <= b.slice_id")
def nested_loop_pairs(s, d):
    m = density.slice_density(_trade(s, d)).select(F.col("slice_id").alias("k"))
    return m.crossJoin(m.select(F.col("k").alias("l"))).where("k <= l")


add("self_join_pairs", lambda s, d: _g("copurchase")(s, d).groupBy("w").agg(n()), w("copurchase") + "SELECT w, count(*) n FROM e GROUP BY 1")

# Aggregation
add("agg_basic", lambda s, d: _r(_g("user_flow")(s, d).groupBy("kind").agg(n(), F.sum(F.col("w").cast("decimal(18,4)")).cast("double").alias("total"), F.avg("w").alias("mean"), F.min("w").alias("least"), F.max("w").alias("most"), F.stddev("w").alias("sd")), 6), w("user_flow") + "SELECT kind, count(*) n, round(sum(w::DECIMAL(18,4))::DOUBLE, 6) total, round(avg(w), 6) mean, round(min(w), 6) least, round(max(w), 6) most, round(stddev(w), 6) sd FROM e GROUP BY 1")
add("agg_distinct", lambda s, d: _g("user_flow")(s, d).groupBy("src").agg(F.count_distinct("dst").alias("near"), F.count_distinct("dst", "kind").alias("pairs")), w("user_flow") + "SELECT src, count(DISTINCT dst) near, count(DISTINCT (dst, kind)) pairs FROM e GROUP BY 1")
add("agg_approx", lambda s, d: _g("user_flow")(s, d).groupBy("kind").agg(F.approx_count_distinct("dst").alias("near"), F.percentile_approx("w", 0.5).alias("median")))
add("agg_exact_quantile", lambda s, d: _r(_g("user_flow")(s, d).groupBy("kind").agg(F.percentile("w", 0.9).alias("q90")), 6), w("user_flow") + "SELECT kind, round(quantile_cont(w, 0.9), 6) q90 FROM e GROUP BY 1")
add("agg_collect", lambda s, d: _g("page_links")(s, d).groupBy("src").agg(F.array_join(F.sort_array(F.collect_list("dst")), ",").alias("out")), w("page_links") + "SELECT src, array_to_string(list_sort(list(dst)), ',') AS out FROM e GROUP BY 1")
add("agg_argmax", lambda s, d: _g("copurchase")(s, d).groupBy("src").agg(F.max_by("dst", F.struct("w", "dst")).alias("heaviest")), w("copurchase") + "SELECT src, arg_max(dst, (w, dst)) heaviest FROM e GROUP BY 1")
add("agg_filter_clause", lambda s, d: _g("copurchase")(s, d).groupBy("src").agg(F.count_if(F.col("w") > 1).alias("heavy"), F.count_if(F.col("w") <= 1).alias("light")), w("copurchase") + "SELECT src, count(*) FILTER (w > 1) heavy, count(*) FILTER (w <= 1) light FROM e GROUP BY 1")
add("agg_skew_salted", lambda s, d: _g("page_links")(s, d).groupBy("dst", F.pmod(F.xxhash64("src"), F.lit(16)).alias("salt")).agg(n()).groupBy("dst").agg(F.sum("n").alias("deg")), w("page_links") + "SELECT dst, count(*) deg FROM e GROUP BY 1")
_D = f"WITH {O.graph('copurchase')}, {O.diced(3, 2, 2)} "


@query("grouping_sets_pieces", _D + "SELECT slice_id, dpart, spart, count(*) edges, round(sum(w * w), 3) sum_w2 FROM d GROUP BY GROUPING SETS ((slice_id), (slice_id, dpart), (slice_id, dpart, spart))")
def grouping_sets_pieces(s, d):
    partition.dices(_g("copurchase")(s, d), 3, 2, 2).createOrReplaceTempView("diced")
    return s.sql("SELECT slice_id, dpart, spart, count(*) edges, round(sum(w * w), 3) sum_w2 FROM diced GROUP BY GROUPING SETS ((slice_id), (slice_id, dpart), (slice_id, dpart, spart))")


add("cube_kind", lambda s, d: partition.strips(_g("copurchase_priority")(s, d), 2).cube("kind", "dpart").agg(n(), F.grouping_id().alias("gid")), f"WITH {O.graph('copurchase_priority')}, {O.diced(1, 2, 2)} SELECT kind, dpart, count(*) n, GROUPING(kind, dpart)::BIGINT gid FROM d GROUP BY CUBE (kind, dpart)")
_KINDS = ["click", "error", "purchase", "signup", "view"]
_PIV = ", ".join(f"nullif(count(*) FILTER (kind = '{k}'), 0) \"{k}\"" for k in _KINDS)
_pivot = lambda s, d: _g("user_flow")(s, d).groupBy("src").pivot("kind", _KINDS).count()
add("pivot_kinds", _pivot, w("user_flow") + f"SELECT src, {_PIV} FROM e GROUP BY 1")
add("unpivot_kinds", lambda s, d: _pivot(s, d).unpivot("src", _KINDS, "kind", "n").where("n is not null"), w("user_flow") + "SELECT src, kind, count(*) n FROM e GROUP BY 1, 2")

# Windows
_near = lambda: Window.partitionBy("src").orderBy(F.desc("w"), "dst")
add("win_rank", lambda s, d: _g("copurchase")(s, d).select("src", "dst", F.row_number().over(_near()).alias("rn"), F.rank().over(Window.partitionBy("src").orderBy(F.desc("w"))).alias("rk"), F.dense_rank().over(Window.partitionBy("src").orderBy(F.desc("w"))).alias("dr")), w("copurchase") + "SELECT src, dst, row_number() OVER (PARTITION BY src ORDER BY w DESC, dst) rn, rank() OVER (PARTITION BY src ORDER BY w DESC) rk, dense_rank() OVER (PARTITION BY src ORDER BY w DESC) dr FROM e")
add("win_ntile", lambda s, d: _g("copurchase_priority")(s, d).select("kind", "src", "dst", F.ntile(4).over(Window.partitionBy("kind").orderBy("w", "src", "dst")).alias("tile")), w("copurchase_priority") + "SELECT kind, src, dst, ntile(4) OVER (PARTITION BY kind ORDER BY w, src, dst) tile FROM e")
_cume = lambda: Window.partitionBy("src").orderBy("w")
add("win_cume", lambda s, d: _r(_g("nation_trade")(s, d).select("src", "dst", F.percent_rank().over(_cume()).alias("pr"), F.cume_dist().over(_cume()).alias("cd")), 9), w("nation_trade") + "SELECT src, dst, round(percent_rank() OVER (PARTITION BY src ORDER BY w), 9) pr, round(cume_dist() OVER (PARTITION BY src ORDER BY w), 9) cd FROM e")
_user = lambda: Window.partitionBy("user_id").orderBy("event_id")
add("win_lag_lead", lambda s, d: table(s, d, "events").select("event_id", F.lag("event_id").over(_user()).alias("before"), F.lead("event_id").over(_user()).alias("after")), "SELECT event_id, lag(event_id) OVER (PARTITION BY user_id ORDER BY event_id) before, lead(event_id) OVER (PARTITION BY user_id ORDER BY event_id) AS after FROM events")
add("win_running", lambda s, d: _g("copurchase")(s, d).select("src", "dst", F.sum("w").over(Window.partitionBy("src").orderBy("dst").rowsBetween(Window.unboundedPreceding, 0)).alias("total")), w("copurchase") + "SELECT src, dst, sum(w) OVER (PARTITION BY src ORDER BY dst ROWS UNBOUNDED PRECEDING) total FROM e")
add("win_range_time", lambda s, d: table(s, d, "events").select("event_id", F.count(F.lit(1)).over(Window.partitionBy("user_id").orderBy(F.unix_timestamp(F.col("ts").cast("timestamp"))).rangeBetween(-86400, 0)).alias("n")), "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY floor(epoch(ts)) RANGE BETWEEN 86400 PRECEDING AND CURRENT ROW) n FROM events")
_all = lambda: Window.partitionBy("src").orderBy("dst").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
add("win_first_last", lambda s, d: _g("page_links")(s, d).select("src", F.first("dst").over(_all()).alias("a"), F.last("dst").over(_all()).alias("z"), F.nth_value("dst", 2).over(_all()).alias("b")).distinct(), w("page_links") + "SELECT DISTINCT src, first_value(dst) OVER x a, last_value(dst) OVER x z, nth_value(dst, 2) OVER x b FROM e WINDOW x AS (PARTITION BY src ORDER BY dst ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)")

# Order and sets
add("sort_total", lambda s, d: _g("customer_supplier")(s, d).orderBy(F.desc("w"), "src", "dst").limit(50).select("src", "dst", "w"), w("customer_supplier") + "SELECT src, dst, w FROM e ORDER BY w DESC, src, dst LIMIT 50")
add("limit_offset", lambda s, d: _g("customer_supplier")(s, d).orderBy(F.desc("w"), "src", "dst").offset(50).limit(25).select("src", "dst", "w"), w("customer_supplier") + "SELECT src, dst, w FROM e ORDER BY w DESC, src, dst LIMIT 25 OFFSET 50")
add("topk_per_vertex", lambda s, d: _g("copurchase")(s, d).withColumn("rn", F.row_number().over(_near())).where("rn <= 3").select("src", "dst", "rn"), w("copurchase") + "SELECT src, dst, rn FROM (SELECT src, dst, row_number() OVER (PARTITION BY src ORDER BY w DESC, dst) rn FROM e) WHERE rn <= 3")
_ends = lambda s, d, k: _g("copurchase_priority")(s, d).where(F.col("kind") == k).select("src", "dst")
for _op, _sql, _fn in (("union", "UNION", lambda a, b: a.union(b).distinct()), ("union_all", "UNION ALL", lambda a, b: a.union(b)), ("intersect", "INTERSECT", lambda a, b: a.intersect(b)), ("except", "EXCEPT", lambda a, b: a.subtract(b)), ("intersect_all", "INTERSECT ALL", lambda a, b: a.intersectAll(b)), ("except_all", "EXCEPT ALL", lambda a, b: a.exceptAll(b))):
    add(f"set_{_op}", lambda s, d, f=_fn: f(_ends(s, d, "1-URGENT"), _ends(s, d, "2-HIGH")), w("copurchase_priority") + f"SELECT src, dst FROM e WHERE kind = '1-URGENT' {_sql} SELECT src, dst FROM e WHERE kind = '2-HIGH'")

# Scalars
add("str_hrefs", lambda s, d: _href(s, d).select(F.lower(F.trim("href")).alias("h"), F.length("href").alias("len"), F.element_at(F.split("href", "/"), -1).alias("leaf")), f"SELECT lower(trim(href)) h, length(href) len, list_last(string_split(href, '/')) leaf FROM {_HREF}")
add("str_lexical_ids", lambda s, d: table(s, d, "part").select("p_partkey", F.lpad(F.col("p_partkey").cast("string"), 12, "0").alias("key")), "SELECT p_partkey, lpad(p_partkey::VARCHAR, 12, '0') key FROM part")
add("date_slices", lambda s, d: table(s, d, "orders").groupBy(F.date_format(F.date_trunc("month", "o_orderdate"), "yyyy-MM").alias("month")).agg(n()), "SELECT strftime(date_trunc('month', o_orderdate), '%Y-%m') AS month, count(*) n FROM orders GROUP BY 1")
add("math_funcs", lambda s, d: _r(_g("nation_trade")(s, d).select("src", "dst", F.sqrt("w").alias("a"), F.log10("w").alias("b"), F.pow("w", F.lit(0.25)).alias("c"), F.floor("w").alias("f"), F.pmod(F.col("src") - 7, F.lit(5)).alias("m")), 6), w("nation_trade") + "SELECT src, dst, round(sqrt(w), 6) a, round(log10(w), 6) b, round(pow(w, 0.25), 6) c, floor(w)::BIGINT f, (((src - 7) % 5) + 5) % 5 m FROM e")


@query("array_cosine", "SELECT vec_id, round(list_dot_product(embedding::DOUBLE[], (SELECT embedding::DOUBLE[] FROM embeddings WHERE vec_id = 0)), 5) cos FROM embeddings")
def array_cosine(s, d):
    v = table(s, d, "embeddings").select("vec_id", F.col("embedding").cast("array<double>").alias("x"))
    one = v.where("vec_id = 0").select(F.col("x").alias("y"))
    dot = F.aggregate(F.zip_with("x", "y", lambda a, b: a * b), F.lit(0.0), lambda a, b: a + b)
    return v.join(F.broadcast(one)).select("vec_id", F.round(dot, 5).alias("cos"))


@query("array_funcs", w("page_links") + "SELECT src, len(l) n, len(list_filter(l, lambda x: x % 2 = 0)) even, list_min(l) least, list_contains(list_transform(l, lambda x: x % 10), 3) three FROM (SELECT src, list(dst) l FROM e GROUP BY 1)")
def array_funcs(s, d):
    a = _g("page_links")(s, d).groupBy("src").agg(F.collect_list("dst").alias("l"))
    return a.select("src", F.size("l").cast("long").alias("n"), F.size(F.filter("l", lambda x: x % 2 == 0)).cast("long").alias("even"), F.array_min("l").alias("least"), F.exists("l", lambda x: x % 10 == 3).alias("three"))


@query("map_states", w("user_flow") + "SELECT id, kind, max(n) n FROM (SELECT src id, kind, count(*) n FROM e GROUP BY 1, 2 UNION ALL SELECT dst, kind, count(*) FROM e GROUP BY 1, 2) GROUP BY 1, 2")
def map_states(s, d):
    e = _g("user_flow")(s, d)

    def states(end: str, name: str) -> DataFrame:
        g = e.groupBy(F.col(end).alias("id"), "kind").agg(n())
        return g.groupBy("id").agg(F.map_from_entries(F.collect_list(F.struct("kind", "n"))).alias(name))

    both = states("src", "sent").join(states("dst", "got"), "id", "full")
    empty = F.create_map().cast("map<string,bigint>")
    merged = F.map_zip_with(F.coalesce("sent", empty), F.coalesce("got", empty), lambda k, a, b: F.greatest(a, b))
    return both.select("id", F.explode(merged).alias("kind", "n"))


add("json_props", lambda s, d: table(s, d, "events").select("event_id", F.from_json("props", "k long").getField("k").alias("k")), "SELECT event_id, json_extract_string(props, '$.k')::BIGINT k FROM events")


# Subqueries, SQL, functions
@query("subquery_scalar", w("nation_trade") + "SELECT src, round(sum(w) / (SELECT sum(w) FROM e), 9) share FROM e GROUP BY 1")
def subquery_scalar(s, d):
    _g("nation_trade")(s, d).createOrReplaceTempView("trade")
    return s.sql("SELECT src, round(sum(w) / (SELECT sum(w) FROM trade), 9) share FROM trade GROUP BY 1")


@query("subquery_exists", w("copurchase") + "SELECT DISTINCT a.src FROM e a WHERE EXISTS (SELECT 1 FROM e b WHERE b.src = a.src AND b.w >= 3)")
def subquery_exists(s, d):
    _g("copurchase")(s, d).createOrReplaceTempView("parts")
    return s.sql("SELECT DISTINCT a.src FROM parts a WHERE EXISTS (SELECT 1 FROM parts b WHERE b.src = a.src AND b.w >= 3)")


@query("recursive_reach", w("user_flow_merged") + "SELECT id, min(hop) hop FROM (SELECT 1 id, 0 hop UNION ALL SELECT dst, 1 FROM e WHERE src = 1 UNION ALL SELECT b.dst, 2 FROM e a JOIN e b ON a.dst = b.src WHERE a.src = 1 UNION ALL SELECT c.dst, 3 FROM e a JOIN e b ON a.dst = b.src JOIN e c ON b.dst = c.src WHERE a.src = 1) GROUP BY 1")
def recursive_reach(s, d):
    e = _g("user_flow_merged")(s, d).select("src", "dst")
    seen = at = s.range(1).select(F.lit(1).cast("long").alias("id"), F.lit(0).alias("hop"))
    for k in range(1, 4):
        at = e.join(at, F.col("src") == F.col("id")).select(F.col("dst").alias("id"), F.lit(k).alias("hop")).distinct()
        seen = seen.union(at)
    return seen.groupBy("id").agg(F.min("hop").alias("hop"))


add("hash_uniform", lambda s, d: table(s, d, "part").select("p_partkey", F.round(draws.uniform(F.col("p_partkey"), 1, 42), 12).alias("u")), f"SELECT p_partkey, round({O.uniform('p_partkey', '1', '42')}, 12) u FROM part")
add("hash_uniform_twin", lambda s, d: table(s, d, "part").select("p_partkey", F.round(udf.uniform_twin()(F.concat_ws("|", F.col("p_partkey").cast("string"), F.lit("1"), F.lit("42"))), 12).alias("u")), f"SELECT p_partkey, round({O.uniform('p_partkey', '1', '42')}, 12) u FROM part")
add("udaf_norm", lambda s, d: _r(_trade(s, d).groupBy("slice_id").agg(udf.norm_twin()("w").alias("density")), 9), f"WITH {O.graph('nation_trade')}, {O.transition(bounds=TRADE_BOUNDS)} SELECT slice_id, round(sqrt(sum(w * w)), 9) density FROM m GROUP BY 1")


@query("udtf_trials", f"SELECT range::INT trial, round({O.uniform(repr('t'), 'range', '9')}, 12) u FROM range(1, 21)")
def udtf_trials(s, d):
    udf.register(s)
    return s.sql("SELECT trial, round(u, 12) u FROM draw_trials(20, 9)")


@query("rmat_edges", _levels_sql(300, 6, [0.45, 0.15, 0.15, 0.25], 2, 5).replace(", 1.0::DOUBLE w, NULL::VARCHAR kind", ""))
def rmat_edges(s, d):
    udf.register(s)
    return s.sql("SELECT src, dst FROM rmat_edges(6, 300, 5)")


@query("sql_rmspe", "SELECT round(sqrt(avg(((o_totalprice - round(o_totalprice, -3)) / o_totalprice) ** 2)), 9) error FROM orders")
def sql_rmspe(s, d):
    udf.register(s)
    table(s, d, "orders").createOrReplaceTempView("orders_")
    return s.sql("SELECT round(rmspe(o_totalprice, round(o_totalprice, -3)), 9) error FROM orders_")


add("block_kernel", lambda s, d: _r(udf.block_product(_trade(s, d), _trade(s, d), 8), 9), f"WITH {O.graph('nation_trade')}, {O.transition(bounds=TRADE_BOUNDS)} SELECT a.src, b.dst, round(sum(a.w * b.w), 9) w FROM m a JOIN m b ON a.dst = b.src GROUP BY 1, 2")


@query("sql_api", f"WITH {O.pagerank('nation_trade', 1)} SELECT id, round(s, 9) state FROM r1")
def sql_api(s, d):
    e = _g("nation_trade")(s, d)
    model.transition(e).createOrReplaceTempView("matrix")
    model.EdgeCube(e).vertices.createOrReplaceTempView("vertices")
    return s.sql("WITH n AS (SELECT count(*) n FROM vertices), f AS (SELECT dst id, sum(w / n) f FROM matrix CROSS JOIN n GROUP BY 1) SELECT v.id, round((1 - :d) / n + :d * coalesce(f, 0), 9) state FROM vertices v CROSS JOIN n LEFT JOIN f ON v.id = f.id", args={"d": 0.85})


# Streams: what the finished sink holds, windows that the watermark has closed
_PAIR = "count(*) edges, round(sum((value * value)::DECIMAL(38,6))::DOUBLE, 4) sum_w2"
_CLOSED = "(SELECT max(ts) - INTERVAL 1 HOUR FROM events)"


def _win(df: DataFrame) -> DataFrame:
    return _r(df.select(F.date_format("window.start", "yyyy-MM-dd HH:mm:ss").alias("start"), F.col("event_type").alias("kind"), "edges", "sum_w2"), 4)


add("stream_tumbling", lambda s, d: _win(streams.finished(streams.windowed(streams.events(s, d), F.window("ts", "1 day"), "event_type"))), f"SELECT strftime(b, '%Y-%m-%d %H:%M:%S') AS start, event_type kind, {_PAIR} FROM (SELECT *, date_trunc('day', ts) b FROM events) WHERE b + INTERVAL 1 DAY <= {_CLOSED} GROUP BY 1, 2")
add("stream_sliding", lambda s, d: _win(streams.finished(streams.windowed(streams.events(s, d), F.window("ts", "2 days", "1 day"), "event_type"))), f"SELECT strftime(b, '%Y-%m-%d %H:%M:%S') AS start, event_type kind, {_PAIR} FROM (SELECT *, date_trunc('day', ts) - (i * INTERVAL 1 DAY) b FROM events, range(2) t(i)) WHERE b + INTERVAL 2 DAY <= {_CLOSED} GROUP BY 1, 2")
add("stream_session", lambda s, d: streams.finished(streams.windowed(streams.events(s, d), F.session_window("ts", "6 hours"), "user_id")).groupBy("user_id").agg(F.sum("edges").alias("edges"), F.count(F.lit(1)).alias("sessions")), f"SELECT user_id, sum(n)::BIGINT edges, count(*) sessions FROM (SELECT user_id, g, count(*) n, max(ts) last FROM (SELECT user_id, ts, sum(new) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) g FROM (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 6 HOUR THEN 0 ELSE 1 END new FROM events)) GROUP BY 1, 2) WHERE last + INTERVAL 6 HOUR <= {_CLOSED} GROUP BY 1")
add("stream_dedup", lambda s, d: streams.finished(streams.events(s, d).withWatermark("ts", "1 hour").dropDuplicatesWithinWatermark(["event_id"]).select("event_id", "user_id")), "SELECT DISTINCT event_id, user_id FROM events")


_LATE = "(SELECT max(ts) - INTERVAL 1 HOUR FROM events WHERE event_id % 10 <> 0)"
add(
    "stream_late",
    lambda s, d: _win(streams.finished(streams.windowed(streams.out_of_order(s, d), F.window("ts", "1 day"), "event_type"))),
    f"SELECT strftime(b, '%Y-%m-%d %H:%M:%S') AS start, event_type kind, {_PAIR} FROM (SELECT *, date_trunc('day', ts) b FROM events) WHERE b + INTERVAL 1 DAY <= {_CLOSED} AND (event_id % 20 <> 0 OR b + INTERVAL 1 DAY > {_LATE}) GROUP BY 1, 2",
)
add("stream_static_join", lambda s, d: streams.finished(streams.events(s, d).join(F.broadcast(table(s, d, "nation").select(F.col("n_nationkey").cast("long").alias("k"), "n_name")), F.pmod("user_id", F.lit(25)) == F.col("k")).select("event_id", "n_name")), "SELECT event_id, n_name FROM events JOIN nation ON user_id % 25 = n_nationkey")


@query("stream_stream_join", Q["interval_join_events"][1])
def stream_stream_join(s, d):
    a = streams.events(s, d).where("event_type = 'click'").select("user_id", F.col("event_id").alias("click"), F.col("ts").alias("t")).withWatermark("t", "1 hour")
    b = streams.events(s, d).where("event_type = 'purchase'").select(F.col("user_id").alias("u_id"), F.col("event_id").alias("purchase"), F.col("ts").alias("u")).withWatermark("u", "1 hour")
    return streams.finished(a.join(b, F.expr("user_id = u_id and u > t and u <= t + interval 1 hour")).select("click", "purchase"))


add("stream_degree", lambda s, d: streams.finished(streams.degrees(streams.events(s, d)), "update").groupBy("user_id").agg(F.max("degree").alias("degree")), "SELECT user_id, count(*) degree FROM events GROUP BY 1")


def _stream_edges(s: SparkSession, d: str) -> DataFrame:
    after = table(s, d, "events").select((F.col("event_id") - 1).alias("event_id"), F.col("user_id").alias("dst"))
    return streams.events(s, d).join(after, "event_id").select(F.col("user_id").alias("src"), "dst", F.col("value").alias("w"), F.lit(None).cast("string").alias("kind"))


add("stream_components", lambda s, d: streams.least_labels(_stream_edges(s, d)), f"WITH {O.graph('user_flow')}, {O.labels('e', 8)} SELECT id, label FROM l8")


@query("stream_rank_refresh", f"WITH {O.pagerank('user_flow', 3)} SELECT id, round(s, 9) state FROM r3")
def stream_rank_refresh(s, d):
    edges = _stream_edges(s, d)
    return _r(streams.rank_refresh(edges, lambda e, old: apps.pagerank(e, iters=3, start=old)), 9)


