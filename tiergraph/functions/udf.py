"""Functions for SQL, and Python twins that tests hold against the expressions."""

from __future__ import annotations

import hashlib

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def register(spark: SparkSession) -> None:
    """hashed_uniform(text) and weight_slice(w, bounds) as SQL functions, rmspe(exact, approx) as
    an aggregate, draw_trials(z, seed) and rmat_edges(scale, edges, seed) as table functions."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION hashed_uniform(x STRING) RETURNS DOUBLE RETURN cast(conv(substring(md5(x), 1, 13), 16, 10) AS DOUBLE) / 4503599627370496.0D")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION weight_slice(w DOUBLE, bounds ARRAY<DOUBLE>) RETURNS INT RETURN size(filter(bounds, b -> w >= b))")

    @F.udtf(returnType="trial int, u double")
    class DrawTrials:
        def eval(self, z: int, seed: int):
            for k in range(1, z + 1):
                yield k, int(hashlib.md5(f"t|{k}|{seed}".encode()).hexdigest()[:13], 16) / 2**52

    spark.udtf.register("draw_trials", DrawTrials)

    @F.udtf(returnType="src bigint, dst bigint")
    class RmatEdges:
        def eval(self, scale: int, edges: int, seed: int):
            ends = (0.45, 0.6, 0.75)
            for i in range(edges):
                s = d = 0
                for level in range(1, scale + 1):
                    u = int(hashlib.md5(f"{i}|{level}|{seed}".encode()).hexdigest()[:13], 16) / 2**52
                    cell = sum(u >= x for x in ends)
                    s, d = 2 * s + cell // 2, 2 * d + cell % 2
                yield s, d

    spark.udtf.register("rmat_edges", RmatEdges)

    @F.pandas_udf("double")
    def rmspe(exact: pd.Series, approx: pd.Series) -> float:
        x, y = exact.astype(float), approx.fillna(0.0).astype(float)
        return float(np.sqrt(np.where(x != 0, ((x - y) / x.where(x != 0, 1.0)) ** 2, 0.0).mean()))

    spark.udf.register("rmspe", rmspe)


def uniform_twin():
    """The uniform number of a text, in pandas."""

    @F.pandas_udf("double")
    def twin(x: pd.Series) -> pd.Series:
        return x.map(lambda t: int(hashlib.md5(t.encode()).hexdigest()[:13], 16) / 2**52)

    return twin


def norm_twin():
    """Frobenius norm as a grouped aggregate in pandas."""

    @F.pandas_udf("double")
    def twin(w: pd.Series) -> float:
        return float(np.sqrt((w.astype(float) ** 2).sum()))

    return twin


def block_product(a: DataFrame, b: DataFrame, block: int = 64) -> DataFrame:
    """A x B by dense blocks: the pieces of A and B that share a block of middle vertices meet in one task and are
    multiplied densely over their own rows and columns; partial cells are added afterwards."""
    import pyarrow as pa

    left = a.select(F.col("src").alias("i"), F.col("dst").alias("m"), F.col("w").alias("x"), F.floor(F.col("dst") / block).alias("g"))
    right = b.select(F.col("src").alias("m2"), F.col("dst").alias("j"), F.col("w").alias("y"), F.floor(F.col("src") / block).alias("h"))

    def product(p: pa.Table, q: pa.Table) -> pa.Table:
        schema = pa.schema([("src", pa.int64()), ("dst", pa.int64()), ("w", pa.float64())])
        if not p.num_rows or not q.num_rows:
            return schema.empty_table()
        i, ii = np.unique(p.column("i").to_numpy(), return_inverse=True)
        j, jj = np.unique(q.column("j").to_numpy(), return_inverse=True)
        m = np.unique(np.concatenate([p.column("m").to_numpy(), q.column("m2").to_numpy()]))
        x, y = np.zeros((len(i), len(m))), np.zeros((len(m), len(j)))
        np.add.at(x, (ii, np.searchsorted(m, p.column("m").to_numpy())), p.column("x").to_numpy())
        np.add.at(y, (np.searchsorted(m, q.column("m2").to_numpy()), jj), q.column("y").to_numpy())
        z = x @ y
        r, c = np.nonzero(z)
        return pa.table({"src": i[r], "dst": j[c], "w": z[r, c]}, schema)

    parts = left.groupBy("g").cogroup(right.groupBy("h")).applyInArrow(product, "src long, dst long, w double")
    return parts.groupBy("src", "dst").agg(F.sum("w").alias("w"))


