"""Applications: ranking, sparse products, components, matrix power, diffusion kernel, classification.

Each takes an edge table and a PruneSpec; edges are written once, then each iteration reads them once.
"""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans import model, partition
from ..plans.prune import PruneSpec, by_kind, keep_slices, progressive, sample_cuts, slice_pair_draws
from ..plans.store import Store
from ..plans.tables import written
from . import gas
from .linalg import drawn_product, matrix_product, spread

EXACT = PruneSpec()
_VECTOR = {"keep": True, "renorm": True, "schedule": True, "kinds": True, "pairs": True, "cuts": True, "prob": ("uniform",)}
_PRODUCT = {"keep": True, "renorm": True, "kinds": True, "pairs": True, "cuts": True, "prob": ("uniform", "optimal")}


def weight_bounds(edges: DataFrame, slices: int, column: str = "w") -> list[float]:
    """Bounds between weight slices at about the quantiles of distinct weights, from mergeable sketches."""
    if slices < 2:
        return []
    got = edges.select(column).distinct().select(F.percentile_approx(column, [k / slices for k in range(1, slices)], 10_000)).first()[0] or []
    return sorted(set(got))


def prepared(edges: DataFrame, prune: PruneSpec, normalize: bool = True, bounds: list[float] | None = None, grid: tuple[int, int, int] | None = None) -> Store:
    """The matrix an iteration reads: kinds filtered, weights normalized by source, sliced, kept slices chosen, in
    strips of destinations and sources. `grid`: (p, q, r) slices, destination and source partitions."""
    e = by_kind(edges, prune.kinds) if prune.kinds else edges
    e = model.transition(e) if normalize else e
    slices = grid[0] if grid else prune.slices
    if prune.pairs is not None or prune.keep is not None or (grid and grid[0] > 1):
        e = written(e, "weights")
        bounds = weight_bounds(e, slices) if bounds is None else bounds
        if prune.keep is not None:
            e = keep_slices(partition.slice_by_bounds(e, bounds), prune.keep, prune.renorm).drop("slice_id")
    else:
        bounds = None
    if not grid:
        return Store(e, bounds)
    e = written(e, "weights")
    ranges = partition.vertex_ranges(e, grid[1])
    if grid[2] > 1:
        e = partition.with_parts(e, partition.vertex_ranges(e, grid[2], "src"), "src", "spart")
        return Store(e, bounds, ranges, ("spart",))
    return Store(e, bounds, ranges)


def _flow(m: Store, x: DataFrame, prune: PruneSpec, k: int, factor: float, grid: tuple[int, int, int] | None) -> DataFrame:
    if prune.schedule:
        return spread(progressive(m.edges, prune.schedule, k), x).select("id", (F.col("state") * factor).alias("state"))
    tag = str(k) if prune.redraw else "0"
    if grid is None:
        return m.flow(x, prune, tag, factor)
    # one group of destinations after the other: only a strip of each slice is read at a time
    x, out = written(x, "rank"), None
    for part in range(grid[1]):
        one = written(m.flow(x, prune, tag, factor, [part]), "strip")
        out = one if out is None else out.union(one)
    return out


def pagerank(edges: DataFrame, d: float = 0.85, iters: int = 5, prune: PruneSpec = EXACT, dangling: str = "ignore", tol: float | None = None, bounds: list[float] | None = None, start: DataFrame | None = None, grid: tuple[int, int, int] | None = None, store: Store | None = None) -> DataFrame:
    """(id, state): rank after `iters` iterations (or once no rank moves by `tol`): (1 - d) / n plus d times what flows
    in along normalized edges. `dangling='uniform'` deals the rank of vertices without out-edges to all. With `grid`
    (p, q, r) strips are read and updated one after the other; with `store` the matrix is there already."""
    prune.checked("pagerank", **_VECTOR)
    if store is not None:
        m, ids = store, store.vertices
    else:
        e0 = written((by_kind(edges, prune.kinds) if prune.kinds else edges).select("src", "dst", "w"), "graph")
        ids = written(model.EdgeCube(e0).vertices, "vertices")
        m = prepared(e0, replace(prune, kinds=None), True, bounds, grid)
    n = ids.count()
    state = ids.select("id", F.lit(1.0 / n if n else 0.0).alias("state")) if start is None else ids.join(start, "id", "left").select("id", F.coalesce("state", F.lit(1.0 / max(n, 1))).alias("state"))
    tips = m.edges.select(F.col("src").alias("id")).distinct() if dangling == "uniform" else None
    for k in range(iters):
        base = F.lit((1 - d) / n if n else 0.0)
        if tips is not None:
            lost = state.join(tips, "id", "left_anti").agg(F.coalesce(F.sum("state"), F.lit(0.0))).first()[0]
            base = base + F.lit(d * lost / n)
        flow = _flow(m, state, prune, k, d, grid).withColumnRenamed("state", "flow")
        new = ids.join(flow, "id", "left").select("id", (base + F.coalesce("flow", F.lit(0.0))).alias("state"))
        cut = tol is not None or prune.cuts is not None or k % 5 == 4 or k == iters - 1
        new = written(new, "rank") if cut else new
        if tol is not None and new.join(state.withColumnRenamed("state", "old"), "id").agg(F.max(F.abs(F.col("state") - F.col("old")))).first()[0] < tol:
            return new
        state = new
    return state


def pagerank_by_kind(edges: DataFrame, d: float = 0.85, iters: int = 5, prune: PruneSpec = EXACT, bounds: list[float] | None = None) -> DataFrame:
    """(kind, id, state): the ranking of each kind's slice. Exact: all kinds in one job, kind is part of every key.
    Pruned: one kind after the other (kinds are few), each with its own weight slices, cuts and draws."""
    prune.checked("pagerank_by_kind", **_VECTOR)
    if prune.kinds:
        edges = by_kind(edges, prune.kinds)
    edges = written(edges.select("src", "dst", "w", "kind"), "graph")
    if prune.version != "exact":
        out = None
        for k in sorted(r["kind"] for r in edges.where("kind is not null").select("kind").distinct().collect()):
            one = pagerank(edges, d, iters, replace(prune, kinds=(k,)), bounds=bounds).select(F.lit(k).alias("kind"), "id", "state")
            out = one if out is None else out.union(one)
        return out
    e = written(edges.join(edges.groupBy("kind", "src").agg(F.sum("w").alias("t")).where("t > 0"), ["kind", "src"]).select("kind", "src", "dst", (F.col("w") / F.col("t")).alias("w")), "matrix")
    ids = edges.select("kind", F.explode(F.array("src", "dst")).alias("id")).distinct()
    ids = written(ids.join(F.broadcast(ids.groupBy("kind").agg(F.count(F.lit(1)).alias("n"))), "kind"), "vertices")
    state = ids.select("kind", "id", (1 / F.col("n")).alias("state"))
    for k in range(iters):
        flow = e.join(state, (e["kind"] == state["kind"]) & (F.col("src") == F.col("id"))).groupBy(e["kind"], F.col("dst").alias("id")).agg(F.sum(F.col("w") * F.col("state")).alias("flow"))
        state = ids.join(flow, ["kind", "id"], "left").select("kind", "id", ((1 - d) / F.col("n") + d * F.coalesce("flow", F.lit(0.0))).alias("state"))
        if k % 5 == 4 or k == iters - 1:
            state = written(state, "rank")
    return state


def influence(edges: DataFrame, kind: str, iters: int = 5) -> DataFrame:
    """Ranking on one kind's slice only."""
    return pagerank(edges, iters=iters, prune=PruneSpec(kinds=(kind,)))


def spmv(edges: DataFrame, x: DataFrame | None = None, iters: int = 1, prune: PruneSpec = EXACT, normalize: bool = True, bounds: list[float] | None = None, grid: tuple[int, int, int] | None = None, store: Store | None = None) -> DataFrame:
    """(id, state): y = A x, `iters` times; x is 1 everywhere by default."""
    prune.checked("spmv", **_VECTOR)
    e0 = edges if store is not None else written(edges, "graph")
    m = store or prepared(e0, prune, normalize, bounds, grid)
    ids = store.vertices if store is not None else model.EdgeCube(e0).vertices
    state = x if x is not None else ids.select("id", F.lit(1.0).alias("state"))
    for k in range(iters):
        state = _flow(m, written(state, "state") if prune.cuts is not None else state, prune, k, 1.0, grid)
        if k % 3 == 2:
            state = written(state, "state")
    return state


def connected_components(edges: DataFrame, vertices: DataFrame | None = None, pointer_jump: bool = True) -> DataFrame:
    """(id, label): least id of each weakly connected component. With `pointer_jump` labels also follow their own
    label each round, so that rounds grow with the logarithm of a path, not with its length."""
    if not pointer_jump:
        return gas.run(edges, gas.min_label(), both=True, vertices=vertices, max_iter=10_000)[0].withColumnRenamed("state", "label")
    both = written(model.symmetrize(edges.select("src", "dst")).distinct(), "links")
    ids = vertices if vertices is not None else both.select(F.col("src").alias("id")).distinct()
    label = written(ids.select("id", F.col("id").alias("label")), "labels")
    while True:
        near = both.join(label, F.col("dst") == F.col("id")).groupBy(F.col("src").alias("id")).agg(F.min("label").alias("near"))
        step = label.join(near, "id", "left").select("id", F.col("label").alias("old"), F.least("label", F.coalesce("near", "label")).alias("mid"))
        far = label.select(F.col("id").alias("mid"), F.col("label").alias("far"))
        new = written(step.join(far, "mid").select("id", "old", F.least("mid", "far").alias("label")), "labels")
        label = new.select("id", "label")
        if not new.where("old != label").limit(1).count():
            return label


def _products(e: DataFrame, prune: PruneSpec, bounds: list[float] | None, normalize: bool) -> tuple[DataFrame, list[float] | None]:
    """The matrix of a product, kinds filtered, normalized, sliced by the size of its cells and kept slices chosen."""
    e = by_kind(e, prune.kinds) if prune.kinds else e
    e = written((model.transition(e) if normalize else e).select("src", "dst", "w"), "matrix")
    if prune.pairs is None and prune.keep is None:
        return e, None
    bounds = weight_bounds(e.select(F.abs("w").alias("w")), prune.slices) if bounds is None else bounds
    e = _by_size(e, bounds)
    if prune.keep is not None:
        e = written(keep_slices(e, prune.keep, prune.renorm), "matrix")
    return e, bounds


def _by_size(c: DataFrame, bounds: list[float] | None) -> DataFrame:
    """Slices by the size of the cells, whose sign may be negative."""
    if bounds is None:
        return c
    return partition.slice_by_bounds(c.select("src", "dst", F.abs("w").alias("w"), F.col("w").alias("_w")), bounds).select("src", "dst", F.col("_w").alias("w"), "slice_id")


def _stripped(e: DataFrame, c: DataFrame, ranges: DataFrame | None, strips: int) -> DataFrame:
    """e x c, one strip of c's columns after the other: only its share of the cells is made at a time."""
    if ranges is None:
        return matrix_product(e, c)
    c, out = written(partition.with_parts(c.select("src", "dst", "w"), ranges, "dst", "dpart"), "columns"), None
    for k in range(strips):
        one = written(matrix_product(e, c.where(F.col("dpart") == k)), "strip")
        out = one if out is None else out.union(one)
    return out


def matrix_power(edges: DataFrame, k: int = 2, prune: PruneSpec = EXACT, method: str = "left", bounds: list[float] | None = None, normalize: bool = True, strips: int | None = None) -> DataFrame:
    """A to the power k by multiplying from the left, or by squaring. Kept slices are multiplied exactly. Drawn versions
    multiply from the left, each time with fresh draws, which keeps them unbiased; squaring a drawn matrix draws two
    samples a level."""
    prune.checked("matrix_power", **_PRODUCT)
    if strips and (prune.pairs or prune.cuts or method != "left"):
        raise ValueError("strips are for exact products from the left; drawn ones take q")
    e, bounds = _products(edges, prune, bounds, normalize)
    if prune.pairs is None and prune.cuts is None:
        if method == "left":
            out = e.select("src", "dst", "w")
            ranges = written(partition.vertex_ranges(e, strips), "ranges") if strips else None
            for _ in range(k - 1):
                out = written(_stripped(e, out, ranges, strips), "power")
            return out
        out, base = None, e.select("src", "dst", "w")
        while k:
            if k & 1:
                out = base if out is None else written(matrix_product(out, base), "power")
            k >>= 1
            base = written(matrix_product(base, base), "power") if k else base
        return out
    draws = {"pairs": prune.pairs, "cuts": prune.cuts, "q": prune.q, "seed": prune.seed, "prob": prune.prob}
    again = lambda c: _by_size(written(c, "power"), bounds)
    if method == "square":
        if k & (k - 1):
            raise ValueError("squaring takes powers of two")
        one = two = e
        level = 1
        while level < k:
            one, two = (again(drawn_product(x, y, **draws, tag=f"s{level}{t}")) for t, x, y in (("a", one, two), ("b", one, two)))
            level *= 2
        return one.select("src", "dst", "w")
    out, rows = e, written(partition.vertex_ranges(e, prune.q, "src"), "ranges") if prune.cuts is not None else None
    for t in range(k - 1):
        out = again(drawn_product(e, out, **draws, tag=f"l{t}", rows=rows))
    return out.select("src", "dst", "w")


def diffusion_kernel(edges: DataFrame, b: float = 0.5, terms: int = 4, prune: PruneSpec = EXACT, vector: DataFrame | None = None, bounds: list[float] | None = None, strips: int | None = None) -> DataFrame:
    """Sum over k <= terms of beta**k / k! * H**k with H = A - D and D the row sums; beta is b over the largest row
    sum, so that the cut series stays tame. Cells (src, dst, w), or the action on a vector (id, state), exact only.
    Slices are of the size of H's cells."""
    prune.checked("diffusion_kernel", **({} if vector is not None else _PRODUCT))
    edges = by_kind(edges, prune.kinds) if prune.kinds else edges
    edges = written(edges.select("src", "dst", "w"), "graph")
    rows = edges.groupBy("src").agg(F.sum("w").alias("t"))
    top = rows.agg(F.max("t")).first()[0] or 1.0
    beta = b / top
    cells = edges.union(rows.select("src", F.col("src").alias("dst"), -F.col("t"))).groupBy("src", "dst").agg((F.sum("w") * F.lit(beta)).alias("w"))
    h = written(cells, "laplacian")
    if vector is not None:
        flipped = h.select(F.col("dst").alias("src"), F.col("src").alias("dst"), "w")
        total = term = vector
        for k in range(1, terms + 1):
            term = spread(flipped, term).select("id", (F.col("state") / k).alias("state"))
            term = written(term, "term")
            total = total.union(term)
        return total.groupBy("id").agg(F.sum("state").alias("state"))
    one = h.select(F.explode(F.array("src", "dst")).alias("src")).distinct().select("src", F.col("src").alias("dst"), F.lit(1.0).alias("w"))
    hs, bounds = _products(h, replace(prune, kinds=None), bounds, False)
    first = hs.select("src", "dst", "w")
    total, term = one.union(first), hs
    drawn = prune.pairs is not None or prune.cuts is not None
    if drawn and strips:
        raise ValueError("strips are for exact products; drawn ones take q")
    ranges = written(partition.vertex_ranges(h, strips or prune.q, "src"), "ranges") if strips or prune.cuts is not None else None
    for k in range(2, terms + 1):
        c = drawn_product(hs, term, prune.pairs, prune.cuts, prune.q, prune.seed, prune.prob, f"k{k}", ranges, ranges) if drawn else _stripped(hs, term, ranges, strips or 0)
        c = written(c.select("src", "dst", (F.col("w") / k).alias("w")), "term")
        total = total.union(c)
        term = _by_size(c, bounds)
    return total.groupBy("src", "dst").agg(F.sum("w").alias("w"))


def classify(edges: DataFrame, labels: DataFrame, d: float = 0.85, iters: int = 3, prune: PruneSpec = EXACT) -> DataFrame:
    """(id, class, score): labels (id, class, y) flow along each kind's normalized edges, F <- (1 - d) Y + d M F; kinds
    are added with the share of their edges between labelled vertices that agree as weight. All kinds and classes run
    in one job. Slices are the kinds.

    Pruned: `keep` an interval of weights, or the densest kinds; `pairs` draws kinds by weight times density and rescales
    their share of the score; `cuts` draws, for each kind and class, sources by norm times score in each iteration."""
    prune.checked("classify", keep=True, kinds=True, pairs=True, cuts=True)
    edges = written(edges.select("src", "dst", "w", "kind"), "graph")
    m = edges.join(edges.groupBy("kind", "src").agg(F.sum("w").alias("t")).where("t > 0"), ["kind", "src"]).select("kind", "src", "dst", (F.col("w") / F.col("t")).alias("w"))
    if prune.kinds:
        m = by_kind(m, prune.kinds)
    if isinstance(prune.keep, tuple):
        m = m.where((F.col("w") >= prune.keep[0]) & (F.col("w") < prune.keep[1]))
    m = written(m, "matrix")
    if isinstance(prune.keep, int):
        best = m.groupBy("kind").agg(F.sum(F.col("w") * F.col("w")).alias("d")).orderBy(F.desc("d"), "kind").limit(prune.keep).select("kind")
        m = m.join(F.broadcast(best), "kind", "left_semi")
    y = labels.select("id", "class", "y")
    a, b = y.select(F.col("id").alias("src"), "class", F.col("y").alias("ya")), y.select(F.col("id").alias("dst"), "class", F.col("y").alias("yb"))
    agree = edges.select("src", "dst", "kind").join(a, "src").join(b, ["dst", "class"]).groupBy("kind").agg(F.avg(F.when(F.col("ya") == F.col("yb"), 1.0).otherwise(0.0)).alias("weight"))
    agree = written(agree.where("kind is not null"), "agreement")
    if prune.pairs is not None:
        norm = {r["kind"]: r["n"] ** 0.5 for r in m.groupBy("kind").agg(F.sum(F.col("w") * F.col("w")).alias("n")).collect()}  # a row for each kind
        g = [(r["kind"], 0, r["weight"] * norm[r["kind"]]) for r in agree.collect() if norm.get(r["kind"]) and r["weight"]]
        total = sum(x for *_, x in g)
        coef: dict[str, float] = {}
        for _, k, _, rho in slice_pair_draws([(k, 0, x / total) for k, _, x in g], prune.pairs, prune.seed, "pc"):
            coef[k] = coef.get(k, 0.0) + 1.0 / (prune.pairs * rho)
        m = m.where(F.col("kind").isin(list(coef)))
        agree = agree.join(F.broadcast(m.sparkSession.createDataFrame(list(coef.items()), "kind string, coef double")), "kind").select("kind", (F.col("weight") * F.col("coef")).alias("weight"))
    kinds = m.where("kind is not null").select("kind").distinct()
    seed = written(kinds.crossJoin(y).select("kind", "id", "class", F.col("y").alias("f")), "labels")  # kinds are few
    norms = written(m.groupBy("kind", F.col("src").alias("vertex")).agg(F.sqrt(F.sum(F.col("w") * F.col("w"))).alias("density")), "cuts") if prune.cuts is not None else None
    state = seed
    for k in range(iters):
        x = state.select(F.col("kind").alias("_k"), "id", "class", "f")
        if norms is not None:
            g = norms.join(state.withColumnRenamed("id", "vertex"), ["kind", "vertex"]).select("kind", "class", "vertex", "f", (F.col("density") * F.abs("f")).alias("g"))
            drawn = sample_cuts(g, prune.cuts, prune.seed, ["kind", "class"], f"c{k}", carry="f")
            x = drawn.select(F.col("kind").alias("_k"), F.col("vertex").alias("id"), "class", (F.col("f") * F.col("mult") / (prune.cuts * F.col("rho"))).alias("f"))
        flow = m.join(x, (F.col("kind") == F.col("_k")) & (F.col("src") == F.col("id"))).groupBy("kind", F.col("dst").alias("id"), "class").agg(F.sum(F.col("w") * F.col("f") * d).alias("f"))
        state = written(seed.withColumn("f", F.col("f") * (1 - d)).union(flow.select("kind", "id", "class", "f")).groupBy("kind", "id", "class").agg(F.sum("f").alias("f")), "scores")
    return state.join(F.broadcast(agree), "kind").groupBy("id", "class").agg(F.sum(F.col("weight") * F.col("f")).alias("score"))


def classify_lines(members: DataFrame, labels: DataFrame, d: float = 0.85, iters: int = 3) -> DataFrame:
    """As `classify`, over the documents that share lines, each pair weighted by the lines it shares, without a table of
    pairs: `members` (src: document, dst: line, kind of the document).

    What a document gets from a line is the line's sum less its own share, so an iteration costs two sums over
    members, whatever the size of a line's group; sums are made before they are dealt. A kind's weight is the share of
    its shared lines between labelled documents that agree."""
    m = written(members.select(F.col("src").alias("doc"), F.col("dst").alias("line"), "kind"), "members")
    size = m.groupBy("line").agg(F.count_distinct("doc").alias("n"))
    own = written(m.where("kind is not null").join(size, "line").groupBy("kind", "doc").agg(F.sum(F.col("n") - 1).alias("t"), F.count(F.lit(1)).alias("lines")), "totals")
    y = written(labels.select("id", "class", "y"), "labels")
    voted = m.join(y, F.col("doc") == F.col("id")).groupBy("line", "class", "kind", "y").agg(F.count(F.lit(1)).alias("n"))
    same = voted.groupBy("line", "class", "y").agg(F.sum("n").alias("same"))
    every = voted.groupBy("line", "class").agg(F.sum("n").alias("every"))
    met = voted.where("kind is not null").join(same, ["line", "class", "y"]).join(every, ["line", "class"])
    agree = met.groupBy("kind").agg(F.sum(F.col("n") * (F.col("same") - 1)).alias("hit"), F.sum(F.col("n") * (F.col("every") - 1)).alias("all")).where(F.col("all") > 0)
    agree = written(agree.select("kind", (F.col("hit") / F.col("all")).alias("weight")), "agreement")
    kinds = own.select("kind").distinct()
    seed = written(kinds.crossJoin(y).select("kind", "id", "class", F.col("y").alias("f")), "labels")  # kinds are few
    state = seed
    docs = own.select(F.col("kind").alias("_k"), "doc", "t", "lines")
    for _ in range(iters):
        given = docs.join(state, (F.col("_k") == F.col("kind")) & (F.col("doc") == F.col("id"))).select("kind", "doc", "class", (F.col("f") * d / F.col("t")).alias("x"), "lines")
        given = written(given, "shares")
        sums = m.withColumnRenamed("kind", "_k").join(given, (F.col("_k") == F.col("kind")) & (m["doc"] == given["doc"])).groupBy("line", "kind", "class").agg(F.sum("x").alias("s"), F.count(F.lit(1)).alias("c"))
        got = m.select("line", "doc").join(sums, "line").select("kind", F.col("doc").alias("id"), "class", "s", "c")
        got = got.union(given.select("kind", F.col("doc").alias("id"), "class", -F.col("x") * F.col("lines"), -F.col("lines")))
        flow = got.groupBy("kind", "id", "class").agg(F.sum("s").alias("f"), F.sum("c").alias("c")).where("c > 0").drop("c")
        state = written(seed.withColumn("f", F.col("f") * (1 - d)).union(flow).groupBy("kind", "id", "class").agg(F.sum("f").alias("f")), "scores")
    return state.join(F.broadcast(agree), "kind").groupBy("id", "class").agg(F.sum(F.col("weight") * F.col("f")).alias("score"))


def top_k(state: DataFrame, k: int = 10) -> DataFrame:
    return state.orderBy(F.desc("state"), "id").limit(k)
