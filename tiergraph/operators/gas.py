"""Vertex programs: messages along edges, combined for each vertex, applied to its state, until nothing changes."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..plans.model import symmetrize
from ..plans.tables import written


@dataclass
class VertexProgram:
    """Columns, not row functions: `init` of a vertex, `message` from (state, w), `combine` an aggregate of messages,
    `apply` of (state, combined; null without a message), `changed` of (old, new)."""

    init: Column
    message: Callable[[Column, Column], Column]
    combine: Callable[[Column], Column]
    apply: Callable[[Column, Column], Column]
    changed: Callable[[Column, Column], Column] = lambda old, new: old != new


@dataclass
class RunReport:
    iterations: int = 0
    changed: list[int] = field(default_factory=list)
    converged: bool = False


def run(edges: DataFrame, program: VertexProgram, max_iter: int = 100, both: bool = False, vertices: DataFrame | None = None, group: str | None = None, every: int = 1) -> tuple[DataFrame, RunReport]:
    """State (id, state) after convergence or `max_iter` rounds. `both` sends along edges in either direction; `group`
    (dpart) keeps partial combines of one destination partition together. One scalar a round reaches the driver."""
    e = edges.select("src", "dst", "w", *([group] if group else []))
    if both:
        e = symmetrize(e)
    e = written(e.repartition("src"), "edges")
    ids = vertices if vertices is not None else e.select(F.explode(F.array("src", "dst")).alias("id")).distinct()
    state = written(ids.select("id", program.init.alias("state")), "state")
    report = RunReport()
    while report.iterations < max_iter:
        sent = e.join(state, F.col("src") == F.col("id")).select("dst", *([group] if group else []), program.message(F.col("state"), F.col("w")).alias("msg"))
        if group:
            sent = sent.groupBy("dst", group).agg(program.combine(F.col("msg")).alias("msg"))
        got = sent.groupBy(F.col("dst").alias("id")).agg(program.combine(F.col("msg")).alias("msg"))
        new = state.join(got, "id", "left").select("id", F.col("state").alias("old"), program.apply(F.col("state"), F.col("msg")).alias("state"))
        new = written(new, "state")
        report.iterations += 1
        state = new.select("id", "state")
        if report.iterations % every == 0:
            n = new.agg(F.count(F.when(program.changed(F.col("old"), F.col("state")), 1))).first()[0]
            report.changed.append(n)
            if not n:
                report.converged = True
                break
    return state, report


def min_label() -> VertexProgram:
    """Each vertex takes the least label around it: connected components."""
    return VertexProgram(F.col("id"), lambda s, w: s, F.min, lambda s, m: F.least(s, F.coalesce(m, s)))
