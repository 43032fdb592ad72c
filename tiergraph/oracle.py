"""DuckDB SQL that says independently what the queries should return."""

from __future__ import annotations

_REVENUE = "sum(cast(l_extendedprice * (1 - l_discount) AS DECIMAL(18,4)))::DOUBLE"

GRAPH = {
    "copurchase": "SELECT a.l_partkey src, b.l_partkey dst, count(*)::DOUBLE w, NULL::VARCHAR kind FROM (SELECT DISTINCT l_orderkey, l_partkey FROM lineitem) a JOIN (SELECT DISTINCT l_orderkey, l_partkey FROM lineitem) b ON a.l_orderkey = b.l_orderkey AND a.l_partkey <> b.l_partkey GROUP BY 1, 2",
    "copurchase_priority": "SELECT a.l_partkey src, b.l_partkey dst, count(*)::DOUBLE w, o_orderpriority kind FROM (SELECT DISTINCT l_orderkey, l_partkey FROM lineitem) a JOIN (SELECT DISTINCT l_orderkey, l_partkey FROM lineitem) b ON a.l_orderkey = b.l_orderkey AND a.l_partkey <> b.l_partkey JOIN orders ON o_orderkey = a.l_orderkey GROUP BY 1, 2, 4",
    "cosupply_brand": "SELECT a.l_suppkey src, b.l_suppkey dst, count(*)::DOUBLE w, p_brand kind FROM (SELECT DISTINCT l_partkey, l_suppkey FROM lineitem) a JOIN (SELECT DISTINCT l_partkey, l_suppkey FROM lineitem) b ON a.l_partkey = b.l_partkey AND a.l_suppkey <> b.l_suppkey JOIN part ON p_partkey = a.l_partkey GROUP BY 1, 2, 4",
    "customer_supplier": f"SELECT o_custkey src, l_suppkey + 1000000000 dst, {_REVENUE} w, NULL::VARCHAR kind FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1, 2",
    "nation_trade": f"SELECT s_nationkey::BIGINT src, c_nationkey::BIGINT dst, {_REVENUE} w, NULL::VARCHAR kind FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN supplier ON l_suppkey = s_suppkey GROUP BY 1, 2",
    "user_flow": "SELECT user_id src, nxt dst, value w, event_type kind FROM (SELECT *, lead(user_id) OVER (ORDER BY ts, event_id) nxt FROM events) WHERE nxt IS NOT NULL",
    "user_flow_merged": "SELECT src, dst, sum(cast(w AS DECIMAL(18,4)))::DOUBLE w, NULL::VARCHAR kind FROM (SELECT user_id src, value w, lead(user_id) OVER (ORDER BY ts, event_id) dst FROM events) WHERE dst IS NOT NULL AND src <> dst GROUP BY 1, 2",
    "similarity": "SELECT a.vec_id src, b.vec_id dst, list_dot_product(a.embedding::DOUBLE[], b.embedding::DOUBLE[]) / sqrt(list_dot_product(a.embedding::DOUBLE[], a.embedding::DOUBLE[])) / sqrt(list_dot_product(b.embedding::DOUBLE[], b.embedding::DOUBLE[])) w, NULL::VARCHAR kind FROM embeddings a JOIN embeddings b ON a.vec_id <> b.vec_id",
    "page_links": "SELECT DISTINCT page_id src, ('0x' || substr(md5(h), 1, 13))::BIGINT + 1000000000 dst, 1.0::DOUBLE w, NULL::VARCHAR kind FROM (SELECT page_id, unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) h FROM pages)",
}
_LINES = "SELECT DISTINCT doc_id, {0} kind, trim(l, ' ') line FROM (SELECT doc_id, {0}, unnest(string_split(text, chr(10))) l FROM documents) WHERE length(trim(l, ' ')) >= 40"
for _kind in ("lang", "source"):
    _own = _LINES.format(_kind)
    GRAPH[f"shared_lines_{_kind}"] = f"SELECT doc_id src, ('0x' || substr(md5(line), 1, 13))::BIGINT + 1000000000 dst, 1.0::DOUBLE w, kind FROM ({_own}) WHERE line IN (SELECT line FROM ({_own}) GROUP BY 1 HAVING count(DISTINCT doc_id) > 1)"
    GRAPH[f"shared_pairs_{_kind}"] = f"SELECT a.doc_id src, b.doc_id dst, count(*)::DOUBLE w, a.kind FROM ({_own}) a JOIN ({_own}) b ON a.line = b.line AND a.doc_id <> b.doc_id GROUP BY 1, 2, 4"


def graph(name: str, as_: str = "e") -> str:
    return f"{as_} AS MATERIALIZED ({GRAPH[name]})"


def uniform(*parts: str) -> str:
    return f"(('0x' || substr(md5(concat_ws('|', {', '.join(parts)})), 1, 13))::BIGINT / 4503599627370496.0)"


def slice_case(bounds: list[float], w: str = "w") -> str:
    return "(" + " + ".join(f"({w} >= {b!r})::INT" for b in bounds) + ")" if bounds else "0"


def transition(e: str = "e", as_: str = "m", bounds: list[float] | None = None, where: str = "TRUE") -> str:
    s = f", {slice_case(bounds, 'w')} slice_id" if bounds is not None else ""
    return f"{as_} AS MATERIALIZED (SELECT *{s} FROM (SELECT src, dst, {e}.w / t w, kind FROM {e} JOIN (SELECT src, sum(w) t FROM {e} WHERE {where} GROUP BY 1 HAVING sum(w) > 0) USING (src) WHERE {where}))"


def diced(p: int, q: int, r: int, e: str = "e") -> str:
    """Slices by equal count, destination and source partitions by equal count of vertices."""
    return (
        f"v AS MATERIALIZED (SELECT src id FROM {e} UNION SELECT dst FROM {e}), "
        f"vq AS MATERIALIZED (SELECT id, (ntile({q}) OVER (ORDER BY id) - 1)::INT dpart, (ntile({r}) OVER (ORDER BY id) - 1)::INT spart FROM v), "
        f"d AS MATERIALIZED (SELECT s.src, s.dst, s.w, s.kind, s.slice_id, b.dpart, a.spart FROM (SELECT *, (ntile({p}) OVER (ORDER BY w, src, dst, kind) - 1)::INT slice_id FROM {e}) s JOIN vq a ON s.src = a.id JOIN vq b ON s.dst = b.id)"
    )


def pair_draws(probs: str, trials: int, seed: int, tag: str, as_: str) -> str:
    """Trials over a CTE (k, l, rho): CTE (trial, k, l, rho)."""
    return (
        f"{as_}_c AS MATERIALIZED (SELECT *, sum(rho) OVER (ORDER BY k, l) hi, row_number() OVER (ORDER BY k DESC, l DESC) back FROM {probs}), "
        f"{as_} AS MATERIALIZED (SELECT trial, k, l, rho FROM (SELECT t.trial, c.*, row_number() OVER (PARTITION BY t.trial ORDER BY c.k, c.l) pick FROM (SELECT range trial, {uniform(repr(tag), 'range', str(seed))} u FROM range(1, {trials + 1})) t JOIN {as_}_c c ON t.u < c.hi OR c.back = 1) WHERE pick = 1)"
    )


def cut_draws(weights: str, z: int, seed: int, tag: str, as_: str, by: tuple[str, ...] = ()) -> str:
    """Draws over a CTE (by, vertex, g): CTE (by, vertex, rho, mult)."""
    cols = "".join(f"{c}, " for c in by)
    part = f"PARTITION BY {', '.join(by)} " if by else ""
    join = " AND ".join([*(f"t.{c} = c.{c}" for c in by), "t.u * c.tot < c.hi", "(t.u * c.tot >= c.hi - c.g)"])
    groups = f"(SELECT DISTINCT {', '.join(by)} FROM {weights} WHERE g > 0)" if by else "(SELECT 1)"
    return (
        f"{as_}_c AS MATERIALIZED (SELECT *, sum(g) OVER ({part}ORDER BY vertex % 64, vertex) hi, sum(g) OVER ({part}) tot FROM {weights} WHERE g > 0), "
        f"{as_}_t AS MATERIALIZED (SELECT {cols}range draw_, {uniform(repr(tag), *by, 'range', str(seed))} u FROM {groups}, range(1, {z + 1})), "
        f"{as_} AS MATERIALIZED (SELECT {''.join(f't.{c}, ' for c in by)}c.vertex, any_value(c.g / c.tot) rho, count(*) mult FROM {as_}_t t JOIN {as_}_c c ON {join} GROUP BY {''.join(f't.{c}, ' for c in by)}c.vertex)"
    )


def flow(k: int, m: str, x: str, pairs: int | None, cuts: int | None, seed: int, where: str = "TRUE", uniform_slices: bool = False) -> str:
    """CTE f{k} (id, f): one exact or drawn product of the matrix CTE with the vector CTE (id, s)."""
    if pairs is None and cuts is None:
        return f"f{k} AS MATERIALIZED (SELECT dst id, sum(w * s) f FROM {m} JOIN {x} ON src = id WHERE {where} GROUP BY 1)"
    out = []
    if pairs is not None:
        d = "1.0" if uniform_slices else "sqrt(sum(w * w))"
        out.append(f"p{k} AS MATERIALIZED (SELECT slice_id k, 0 l, d / sum(d) OVER () rho FROM (SELECT slice_id, {d} d FROM {m} GROUP BY 1))")
        out.append(pair_draws(f"p{k}", pairs, seed, f"p{k}", f"t{k}"))
        trials = f"(SELECT trial, k, 1 / ({pairs} * rho) coef FROM t{k})"
        slice_ = "slice_id"
    else:
        trials, slice_ = "(SELECT 1 trial, 0 k, 1.0 coef)", "0"
    if cuts is None:
        out.append(f"f{k} AS MATERIALIZED (SELECT dst id, sum(w * coef * s) f FROM {m} JOIN (SELECT k, sum(coef) coef FROM {trials} GROUP BY 1) ON slice_id = k JOIN {x} ON src = id GROUP BY 1)")
        return ", ".join(out)
    out.append(f"g{k} AS MATERIALIZED (SELECT trial, vertex, d * abs(s) g FROM (SELECT {slice_} sl, src vertex, sqrt(sum(w * w)) d FROM {m} GROUP BY 1, 2) JOIN {trials} ON k = sl JOIN {x} ON vertex = id)")
    out.append(cut_draws(f"g{k}", cuts, seed, f"c{k}", f"c{k}", ("trial",)))
    out.append(f"u{k} AS MATERIALIZED (SELECT k sl, vertex, sum(coef * mult / ({cuts} * rho)) scale FROM c{k} JOIN {trials} USING (trial) GROUP BY 1, 2)")
    out.append(f"f{k} AS MATERIALIZED (SELECT dst id, sum(w * scale * s) f FROM {m} JOIN u{k} ON sl = {slice_} AND vertex = src JOIN {x} ON src = id GROUP BY 1)")
    return ", ".join(out)


def pagerank(g: str, iters: int = 5, d: float = 0.85, pairs: int | None = None, cuts: int | None = None, seed: int = 1, bounds: list[float] | None = None, keep: str | None = None, schedule: tuple = (), where: str = "TRUE", dangling: bool = False, as_: str = "r", uniform_slices: bool = False) -> str:
    """CTEs of a whole ranking; the last is {as_}{iters} (id, s)."""
    parts = [graph(g) if g in GRAPH else g, f"v AS MATERIALIZED (SELECT src id FROM e WHERE {where} UNION SELECT dst FROM e WHERE {where})", "n AS (SELECT count(*) n FROM v)", transition(bounds=bounds, where=where)]
    m = "m"
    if keep:
        parts.append(f"mk AS MATERIALIZED (SELECT * FROM m WHERE {keep})")
        m = "mk"
    parts.append(f"{as_}0 AS MATERIALIZED (SELECT id, 1.0::DOUBLE / n s FROM v, n)")
    for k in range(iters):
        cond = f"w >= {schedule[min(k, len(schedule) - 1)]!r}" if schedule else "TRUE"
        parts.append(flow(k, m, f"{as_}{k}", pairs, cuts, seed, cond, uniform_slices))
        lost = f" + {d} * (SELECT coalesce(sum(s), 0) FROM {as_}{k} WHERE id NOT IN (SELECT src FROM m)) / n" if dangling else ""
        parts.append(f"{as_}{k + 1} AS MATERIALIZED (SELECT v.id, {1 - d!r} / n{lost} + {d} * coalesce(f, 0) s FROM v CROSS JOIN n LEFT JOIN f{k} ON v.id = f{k}.id)")
    return ", ".join(parts)


def product(a: str, b: str, as_: str) -> str:
    return f"{as_} AS MATERIALIZED (SELECT x.src src, y.dst dst, sum(x.w * y.w) w FROM {a} x JOIN {b} y ON x.dst = y.src GROUP BY 1, 2)"


def drawn_product(a: str, b: str, as_: str, pairs: int | None, cuts: int | None, q: int, seed: int, tag: str = "", probs: str | None = None, ids: str | None = None) -> str:
    """CTE {as_} (src, dst, w) of a drawn product of matrix CTEs with slice_id; `ids`: the CTE whose vertices are cut into
    strips, or each factor's own."""
    out, n, named = [], as_, ids
    if pairs is not None:
        out.append(f"{n}p AS MATERIALIZED ({probs})" if probs else f"{n}p AS MATERIALIZED (SELECT k, l, x * y / sum(x * y) OVER () rho FROM (SELECT slice_id k, sqrt(sum(w * w)) x FROM {a} GROUP BY 1), (SELECT slice_id l, sqrt(sum(w * w)) y FROM {b} GROUP BY 1))")
        out.append(pair_draws(f"{n}p", pairs, seed, f"p{tag}", f"{n}t"))
        trials, sa, sb = f"(SELECT trial, k, l, 1 / ({pairs} * rho) coef FROM {n}t)", "slice_id", "slice_id"
    else:
        trials, sa, sb = "(SELECT 1 trial, 0 k, 0 l, 1.0 coef)", "0", "0"
    if cuts is None:
        out.append(f"{n} AS MATERIALIZED (SELECT a.src, b.dst, sum(a.w * b.w * coef) w FROM {a} a JOIN (SELECT k, l, sum(coef) coef FROM {trials} GROUP BY 1, 2) ON a.slice_id = k JOIN {b} b ON a.dst = b.src AND b.slice_id = l GROUP BY 1, 2)")
        return ", ".join(out)
    ids = lambda x: f"(SELECT id, (ntile({q}) OVER (ORDER BY id) - 1)::INT part FROM (SELECT src id FROM {x} UNION SELECT dst FROM {x}))"
    out.append(f"{n}a AS MATERIALIZED (SELECT {sa} sl, part i, src, dst, w FROM {a} JOIN {ids(named or a)} ON id = src)")
    out.append(f"{n}b AS MATERIALIZED (SELECT {sb} sl, part j, src, dst, w FROM {b} JOIN {ids(named or b)} ON id = dst)")
    out.append(f"{n}g AS MATERIALIZED (SELECT trial, k, l, coef, i, j, x.vertex, x * y g FROM {trials} t JOIN (SELECT sl, i, dst vertex, sqrt(sum(w * w)) x FROM {n}a GROUP BY 1, 2, 3) x ON x.sl = k JOIN (SELECT sl, j, src vertex, sqrt(sum(w * w)) y FROM {n}b GROUP BY 1, 2, 3) y ON y.sl = l AND x.vertex = y.vertex)")
    out.append(cut_draws(f"{n}g", cuts, seed, f"c{tag}", f"{n}c", ("trial", "i", "j")))
    out.append(f"{n}u AS MATERIALIZED (SELECT k, l, i, j, vertex, sum(coef * mult / ({cuts} * rho)) scale FROM {n}c JOIN {trials} USING (trial) GROUP BY 1, 2, 3, 4, 5)")
    out.append(f"{n} AS MATERIALIZED (SELECT a.src, b.dst, sum(a.w * b.w * scale) w FROM {n}a a JOIN {n}u u ON a.sl = k AND a.i = u.i AND a.dst = vertex JOIN {n}b b ON b.sl = l AND b.j = u.j AND b.src = vertex GROUP BY 1, 2)")
    return ", ".join(out)


def labels(e: str, rounds: int) -> str:
    """CTE l{rounds} (id, label): least label around, unrolled, each round followed by a jump."""
    out = [f"b AS MATERIALIZED (SELECT src, dst FROM {e} UNION SELECT dst, src FROM {e})", "l0 AS MATERIALIZED (SELECT DISTINCT src id, src label FROM b)"]
    for k in range(rounds):
        out.append(f"h{k} AS MATERIALIZED (SELECT id, least(any_value(o.label), min(n.label)) label FROM (SELECT l.id, l.label, dst FROM l{k} l JOIN b ON l.id = src) o JOIN l{k} n ON o.dst = n.id GROUP BY o.id)".replace("SELECT id, least", "SELECT o.id, least"))
        out.append(f"l{k + 1} AS MATERIALIZED (SELECT h.id, least(h.label, j.label) label FROM h{k} h JOIN h{k} j ON h.label = j.id)")
    return ", ".join(out)
