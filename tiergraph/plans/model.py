"""The edge cube: a checked edge table with its metadata."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


@dataclass
class GraphMeta:
    vertices: int = 0
    edges: int = 0
    kinds: int = 0
    least_weight: float | None = None
    most_weight: float | None = None
    directed: bool = True


@dataclass
class EdgeCube:
    """Edges (src, dst, w, kind, and once sliced and partitioned slice_id, spart, dpart). Parallel edges are legal."""

    edges: DataFrame
    directed: bool = True
    parts: dict = field(default_factory=dict)

    @property
    def vertices(self) -> DataFrame:
        return self.edges.select(F.explode(F.array("src", "dst")).alias("id")).distinct()

    def meta(self) -> GraphMeta:
        e = self.edges.agg(F.count(F.lit(1)), F.count_distinct("kind"), F.min("w"), F.max("w")).first()
        return GraphMeta(self.vertices.count(), e[0], e[1], e[2], e[3], self.directed)


def load_graph(edges: DataFrame, src: str = "src", dst: str = "dst", weight: str | None = "w", kind: str | None = "kind", directed: bool = True, signed: bool = False) -> EdgeCube:
    """Casts to the canonical schema and checks while reading: null ends or weights, NaN and (unless `signed`) negative
    weights stop the job that meets them."""
    w: Column = F.lit(1.0) if weight is None else F.col(weight).cast("double")
    bad = w.isNull() | F.isnan(w) | (F.lit(False) if signed else w < 0)
    checked = F.when(bad, F.raise_error(F.concat(F.lit("bad edge weight: "), F.coalesce(w.cast("string"), F.lit("null"))))).otherwise(w)
    ends = lambda c: F.when(F.col(c).isNull(), F.raise_error(F.lit("null vertex id"))).otherwise(F.col(c).cast("long"))
    k = F.lit(None).cast("string") if kind is None or kind not in edges.columns else F.col(kind).cast("string")
    return EdgeCube(edges.select(ends(src).alias("src"), ends(dst).alias("dst"), checked.alias("w"), k.alias("kind")), directed)


def symmetrize(edges: DataFrame) -> DataFrame:
    """Each edge in both directions."""
    return edges.unionByName(flipped(edges))


def flipped(edges: DataFrame) -> DataFrame:
    """Each edge the other way round."""
    names = {"src": "dst", "dst": "src"}
    return edges.select(*[F.col(c).alias(names.get(c, c)) for c in edges.columns])


def degree_table(edges: DataFrame) -> DataFrame:
    """id, out_deg, in_deg, out_w, in_w."""
    ends = edges.select(F.explode(F.array(F.struct(F.col("src").alias("id"), F.lit(1).alias("o"), F.lit(0).alias("i"), F.col("w").alias("ow"), F.lit(0.0).alias("iw")), F.struct(F.col("dst").alias("id"), F.lit(0).alias("o"), F.lit(1).alias("i"), F.lit(0.0).alias("ow"), F.col("w").alias("iw")))).alias("e")).select("e.*")
    return ends.groupBy("id").agg(F.sum("o").cast("long").alias("out_deg"), F.sum("i").cast("long").alias("in_deg"), F.sum("ow").alias("out_w"), F.sum("iw").alias("in_w"))


def degree_stats(edges: DataFrame, directed: bool = True) -> DataFrame:
    """Vertices, edges, average degree (edges a vertex; twice that for undirected sets), largest in- and out-degree."""
    scale = 1 if directed else 2
    return degree_table(edges).agg(F.count(F.lit(1)).alias("vertices"), F.sum("out_deg").cast("long").alias("edges"), (scale * F.sum("out_deg") / F.count(F.lit(1))).alias("avg_deg"), F.max("in_deg").alias("max_in"), F.max("out_deg").alias("max_out"))


def transition(edges: DataFrame, by: str = "src") -> DataFrame:
    """Weights divided by the total of their source (or destination); vertices whose total is 0 lose their edges."""
    total = edges.groupBy(F.col(by).alias("_v")).agg(F.sum("w").alias("_t")).where("_t > 0")
    return edges.join(total, F.col(by) == F.col("_v")).withColumn("w", F.col("w") / F.col("_t")).drop("_v", "_t")
