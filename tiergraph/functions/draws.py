"""Deterministic uniform numbers and importance draws that don't depend on partitioning."""

from __future__ import annotations

import hashlib

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window


def uniform(*parts: Column | str | int) -> Column:
    """A number in [0, 1) from the md5 of the parts, 52 bits; the same in any engine, on any retry."""
    text = F.concat_ws("|", *[(p if isinstance(p, Column) else F.lit(p)).cast("string") for p in parts])
    return F.conv(F.substring(F.md5(text), 1, 13), 16, 10).cast("double") / F.lit(4503599627370496.0)


def uniform_number(*parts) -> float:
    """`uniform` of values that the driver holds."""
    return int(hashlib.md5("|".join(map(str, parts)).encode()).hexdigest()[:13], 16) / 4503599627370496.0


def hashed(part: Column, space: int) -> Column:
    """A whole number in [0, space) from the md5 of a value."""
    return F.pmod(F.conv(F.substring(F.md5(part.cast("string")), 1, 13), 16, 10).cast("long"), F.lit(space))


def buckets_for(rows: int) -> int:
    """Buckets of the line of `rows` pieces: a quarter of a million in one task at most."""
    return 64 * max(1, -(-rows // (1 << 24)))


def draw(pieces: DataFrame, key: str, z: int, seed: int | str, tag: str, groups: list[str] | None = None, buckets: int = 64, carry: str | None = None) -> DataFrame:
    """z draws with replacement in each group, as a multiset: (groups, key, rho, mult, carry).

    `pieces` has (groups, key, weight) with weights of any scale, and perhaps a column to `carry` along; it is read
    twice. A group's pieces stand in the order (key modulo buckets, key); a trial takes the piece over whose share of
    the line its uniform number lies. Bucket totals (groups x buckets, which reach the driver) are summed over first
    and positions within a bucket next, so no group meets in one task. The line is cut into z cells; pieces and trials
    meet by cell, so a trial is compared with the few pieces of its cell. Weight 0 is never drawn.
    """
    groups = groups or []
    spark = pieces.sparkSession
    p = pieces.where(F.col("weight") > 0).withColumn("_b", F.pmod(F.col(key), F.lit(buckets)))
    sums = sorted(p.groupBy(*groups, "_b").agg(F.sum("weight").alias("_w")).where(F.expr(" and ".join([*(f"`{g}` is not null" for g in groups), "true"]))).collect(), key=lambda r: tuple(r[:-1]))
    lines: dict[tuple, float] = {}
    edge = []
    for r in sums:
        g = tuple(r[:-2])
        edge.append((*g, r["_b"], lines.get(g, 0.0)))
        lines[g] = lines.get(g, 0.0) + r["_w"]
    kind = {f.name: f.dataType.simpleString() for f in pieces.schema}
    of = "".join(f"`_g{g}` {kind[g]}, " for g in groups)
    edges = spark.createDataFrame([(*e, lines[e[: len(groups)]]) for e in edge], f"{of}_eb {kind[key]}, _lo double, _all double")
    begin = F.sum("weight").over(Window.partitionBy(*groups, "_b").orderBy(key)) - F.col("weight")
    on = F.col("_b") == F.col("_eb")
    for g in groups:
        on = on & (F.col(g) == F.col(f"_g{g}"))
    placed = p.withColumn("_at", begin).join(F.broadcast(edges), on)
    placed = placed.select(*groups, F.col(key), "weight", "_all", (F.col("_lo") + F.col("_at")).alias("_x"), *([carry] if carry else []))
    cell = lambda x: F.least(F.floor(x * z / F.col("_all")), F.lit(z - 1).cast("long"))
    placed = placed.withColumn("_cell", F.explode(F.sequence(cell(F.col("_x")), cell(F.col("_x") + F.col("weight")))))
    totals = spark.createDataFrame([(*g, t) for g, t in lines.items()], f"{of}_t double")
    thrown = F.broadcast(totals).crossJoin(spark.range(1, z + 1).withColumnRenamed("id", "_draw"))  # z rows for each of the few groups
    u = uniform(F.lit(tag), *[F.col(f"_g{g}") for g in groups], F.col("_draw"), seed)
    thrown = thrown.withColumn("_u", u).select(*[f"_g{g}" for g in groups], (F.col("_u") * F.col("_t")).alias("_point"), F.least(F.floor(F.col("_u") * z), F.lit(z - 1).cast("long")).alias("_c"))
    on = (F.col("_cell") == F.col("_c")) & (F.col("_point") >= F.col("_x")) & (F.col("_point") < F.col("_x") + F.col("weight"))
    for g in groups:
        on = on & (F.col(g) == F.col(f"_g{g}"))
    hit = placed.join(thrown, on)
    more = [F.first(carry).alias(carry)] if carry else []
    return hit.groupBy(*groups, key).agg(F.first(F.col("weight") / F.col("_all")).alias("rho"), F.count(F.lit(1)).alias("mult"), *more)


def trial_table(spark, trials: int, seed: int | str, tag: str = "") -> DataFrame:
    """(trial, u) for 1..trials."""
    return spark.range(1, trials + 1).select(F.col("id").alias("trial"), uniform(F.lit(tag), F.col("id"), seed).alias("u"))
