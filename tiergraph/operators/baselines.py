"""Exact engines in other styles: the same answers by other plans."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans import model
from ..plans.partition import vertex_ranges, with_parts
from ..plans.tables import written
from .linalg import spread


def _vertex_centric(e: DataFrame):
    """Whole adjacency of a vertex in one row, exploded each iteration: a hub is one row."""
    lists = written(e.groupBy("src").agg(F.collect_list(F.struct("dst", "w")).alias("out")), "adjacency")
    return lambda x: lists.join(x, F.col("src") == F.col("id")).select("state", F.explode("out").alias("o")).groupBy(F.col("o.dst").alias("id")).agg(F.sum(F.col("o.w") * F.col("state")).alias("state"))


def _interval_shards(e: DataFrame, intervals: int = 4):
    """Shards by destination interval, sorted by source, taken one interval after the other."""
    d = with_parts(e, vertex_ranges(e, intervals, "dst"), "dst", "interval")
    d = written(d.repartition("interval").sortWithinPartitions("interval", "src"), "shards")

    def step(x: DataFrame) -> DataFrame:
        out = None
        for k in range(intervals):
            part = spread(d.where(F.col("interval") == k), x)
            out = part if out is None else out.union(part)
        return out

    return step


def _edge_stream(e: DataFrame):
    """Unordered edges make update rows, which are stored, then gathered."""
    e = written(e, "stream")

    def step(x: DataFrame) -> DataFrame:
        updates = written(e.join(x, F.col("src") == F.col("id")).select("dst", (F.col("w") * F.col("state")).alias("u")), "updates")
        return updates.groupBy(F.col("dst").alias("id")).agg(F.sum("u").alias("state"))

    return step


def _naive(e: DataFrame):
    """One join over the edges as they come."""
    return lambda x: spread(e, x)


STYLES = {"vertex_centric": _vertex_centric, "interval_shards": _interval_shards, "edge_stream": _edge_stream, "naive": _naive}


class Prepared:
    """The graph as a style keeps it: its vertices, their number, and the step that a vector takes along normalized edges."""

    def __init__(self, style: str, edges: DataFrame, normalized: bool = False):
        e = edges.select("src", "dst", "w") if normalized else written(edges.select("src", "dst", "w"), "graph")
        self.ids = written(model.EdgeCube(e).vertices, "vertices")
        self.n = self.ids.count()
        e = e if normalized else written(model.transition(e).select("src", "dst", "w"), "normalized")
        self.step = STYLES[style](e)


def pagerank(style: str, edges: DataFrame, d: float = 0.85, iters: int = 5, prepared: Prepared | None = None) -> DataFrame:
    p = prepared or Prepared(style, edges)
    ids, n = p.ids, p.n
    state = ids.select("id", F.lit(1.0 / max(n, 1)).alias("state"))
    for k in range(iters):
        flow = p.step(state).withColumnRenamed("state", "flow")
        state = ids.join(flow, "id", "left").select("id", (F.lit((1 - d) / max(n, 1)) + d * F.coalesce("flow", F.lit(0.0))).alias("state"))
        if k % 4 == 3 or k == iters - 1:
            state = written(state, "rank")
    return state


def spmv(style: str, edges: DataFrame, iters: int = 1) -> DataFrame:
    edges = written(edges.select("src", "dst", "w"), "graph")
    step = STYLES[style](model.transition(edges).select("src", "dst", "w"))
    state = model.EdgeCube(edges).vertices.select("id", F.lit(1.0).alias("state"))
    for _ in range(iters):
        state = step(state)
    return state


def components(style: str, edges: DataFrame) -> DataFrame:
    """Least label around each vertex, by the style's way of sending labels."""
    both = model.symmetrize(edges.select("src", "dst")).distinct()
    if style == "vertex_centric":
        lists = written(both.groupBy("src").agg(F.collect_list("dst").alias("out")), "adjacency")
        send = lambda x: lists.join(x, F.col("src") == F.col("id")).select(F.explode("out").alias("id"), "label")
    elif style == "interval_shards":
        e = both.withColumn("w", F.lit(1.0))
        d = written(with_parts(e, vertex_ranges(e, 4, "dst"), "dst", "interval").repartition("interval").sortWithinPartitions("interval", "src"), "shards")

        def send(x: DataFrame) -> DataFrame:
            """One interval after the other, each reduced to its own least labels."""
            out = None
            for k in range(4):
                part = d.where(F.col("interval") == k).join(x, F.col("src") == F.col("id")).groupBy(F.col("dst").alias("id")).agg(F.min("label").alias("label"))
                out = part if out is None else out.union(part)
            return out

    else:
        e = written(both, "stream")
        send = lambda x: written(e.join(x, F.col("src") == F.col("id")).select(F.col("dst").alias("id"), "label"), "updates") if style == "edge_stream" else e.join(x, F.col("src") == F.col("id")).select(F.col("dst").alias("id"), "label")
    label = written(both.select(F.col("src").alias("id")).distinct().withColumn("label", F.col("id")), "labels")
    while True:
        near = send(label).groupBy("id").agg(F.min("label").alias("near"))
        new = written(label.join(near, "id").select("id", F.col("label").alias("old"), F.least("label", "near").alias("label")), "labels")
        label = new.select("id", "label")
        if not new.where("old != label").limit(1).count():
            return label


def power(style: str, edges: DataFrame, k: int = 2, blocks: int = 4) -> DataFrame:
    """A to the power k, one block of columns at a time."""
    e = written(model.transition(edges).select("src", "dst", "w"), "matrix")
    if style == "interval_shards":  # A's rows too are taken one interval after the other
        rows = written(with_parts(e, vertex_ranges(e, blocks, "src"), "src", "interval").repartition("interval").sortWithinPartitions("interval", "dst"), "shards")
    out = e
    for _ in range(k - 1):
        cols = written(with_parts(out, vertex_ranges(out, blocks, "dst"), "dst", "block"), "columns")
        parts = None
        for b in range(blocks):
            one = cols.where(F.col("block") == b).select(F.col("src").alias("m"), F.col("dst").alias("j"), F.col("w").alias("y"))
            if style == "vertex_centric":
                lists = one.groupBy("m").agg(F.collect_list(F.struct("j", "y")).alias("out"))
                p = e.join(lists, F.col("dst") == F.col("m")).select("src", "w", F.explode("out").alias("o")).groupBy("src", F.col("o.j").alias("dst")).agg(F.sum(F.col("w") * F.col("o.y")).alias("w"))
            elif style == "interval_shards":
                p = None
                for r in range(blocks):
                    part = rows.where(F.col("interval") == r).withColumnRenamed("dst", "m").join(one, "m").groupBy("src", F.col("j").alias("dst")).agg(F.sum(F.col("w") * F.col("y")).alias("w"))
                    p = part if p is None else p.union(part)
            else:
                p = e.withColumnRenamed("dst", "m").join(one, "m")
                p = written(p.select("src", F.col("j").alias("dst"), (F.col("w") * F.col("y")).alias("u")), "updates") if style == "edge_stream" else p.select("src", F.col("j").alias("dst"), (F.col("w") * F.col("y")).alias("u"))
                p = p.groupBy("src", "dst").agg(F.sum("u").alias("w"))
            parts = p if parts is None else parts.union(p)
        out = written(parts, "power")
    return out
