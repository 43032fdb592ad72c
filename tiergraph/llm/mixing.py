"""Mixing sources to target weights by entropy balancing."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .shared import grouped_rank, kept, words

#: Rates are held in these units, so that every sum is of whole numbers and reruns agree to the last document.
UNIT = 1 << 20


def source_targets(sources: DataFrame, weights: list[float], share: float = 1.5, most: float = 2.0) -> DataFrame:
    """Adds weight and target to (source, total): `share` of all sizes goes by weight, no target exceeds `most` times
    its source, and the excess goes to the others by weight until none is above. Weights repeat along the sources in
    code point order, null last."""
    ranked = grouped_rank(sources.withColumn("_null", F.col("source").isNull()), [], ["_null", "source"], "_rank").drop("_null")
    weight = F.element_at(F.array(*[F.lit(float(w)) for w in weights]), (F.col("_rank") % len(weights) + 1).cast("int"))
    ranked = kept(ranked.withColumn("weight", weight).drop("_rank"), "weights")
    cap = F.col("total") * F.lit(float(most))
    total = ranked.agg(F.coalesce(F.sum("total"), F.lit(0))).first()[0]
    level, stopped = 0.0, -1
    while True:
        above = F.col("weight") * F.lit(level) > cap
        at_cap, free, n = ranked.agg(
            F.coalesce(F.sum(F.when(above, F.col("total"))), F.lit(0)), F.coalesce(F.sum(F.when(~above, F.col("weight"))), F.lit(0.0)), F.count(F.when(above, 1))
        ).first()
        if n == stopped or not free:
            break
        level, stopped = (share * total - most * at_cap) / free, n
    return ranked.withColumn("target", F.least(F.col("weight") * F.lit(level), cap))


def _rate(tilt: Column, size: Column, scale: Column, most: float) -> Column:
    """Whole units of the tilted rate of a document of this size."""
    return F.floor(F.least(F.lit(float(most)), F.exp(F.least(tilt * size / scale, F.lit(50.0)))) * UNIT + 0.5).cast("long")


def entropy_rates(sizes: DataFrame, targets: DataFrame, most: float = 2.0, rounds: int = 60, close: float = 1e-7) -> DataFrame:
    """Solves the dual of entropy balancing: rates nearest to 1 in relative entropy, at most `most`, whose expected
    sizes meet each source's target. They are exponentially tilted: min(most, exp(tilt * size / mean size)).

    `sizes` holds (source, size, n), one row for each distinct size, so one round reads far less than the documents.
    Each round is one distributed Newton step for all sources at once, bisected where the step leaves its bracket.
    Returns (source, size, n, rate in units).
    """
    state = targets.where("total > 0").withColumns(
        {
            "tilt": F.lit(0.0),
            "low": F.lit(None).cast("double"),
            "high": F.lit(None).cast("double"),
            "scale": F.col("total") / F.col("docs"),
            "full": F.col("target") >= F.col("total") * F.lit(most) * (1 - 1e-9),
            "gap": F.lit(1.0),
        }
    )
    state = kept(state, "tilt-0")
    body = sizes.where("size > 0")
    wide = lambda c: c.cast("decimal(38,0)")
    for k in range(1, rounds + 1):
        s = state.select(F.col("source").alias("_s"), "tilt", "scale")
        joined = body.join(s, F.col("source").eqNullSafe(F.col("_s"))).select("source", "size", "n", "tilt", "scale")
        rate = _rate(F.col("tilt"), F.col("size"), F.col("scale"), most)
        mass = wide(F.col("n")) * wide(F.col("size")) * wide(F.col("rate"))
        sums = joined.withColumn("rate", rate).groupBy("source").agg(
            F.sum(mass.cast("decimal(38,0)")).cast("double").alias("mass"),
            F.sum(F.when(F.col("rate") < F.lit(int(most * UNIT)), (mass * wide(F.col("size"))).cast("decimal(38,0)"))).cast("double").alias("slope"),
        )
        at = state.join(sums.withColumnRenamed("source", "_s"), F.col("source").eqNullSafe(F.col("_s")), "left").drop("_s")
        over = F.col("mass") / UNIT - F.col("target")
        low = F.when(over < 0, F.col("tilt")).otherwise(F.col("low"))
        high = F.when(over > 0, F.col("tilt")).otherwise(F.col("high"))
        slope = F.coalesce(F.col("slope"), F.lit(0.0)) / UNIT / F.col("scale")
        newton = F.col("tilt") - F.when(slope > 0, over / slope)
        middle = F.when(low.isNull(), high * 2 - 1).when(high.isNull(), low * 2 + 1).otherwise((low + high) / 2)
        inside = newton.isNotNull() & F.coalesce(newton > low, newton > high - 4) & F.coalesce(newton < high, newton < low + 4)
        step = F.when(over == 0, F.col("tilt")).when(inside, newton).otherwise(middle)
        state = kept(
            at.select("source", "docs", "total", "weight", "target", F.when(F.col("full"), F.lit(0.0)).otherwise(step).alias("tilt"), low.alias("low"), high.alias("high"), "scale", "full", F.when(F.col("full"), F.lit(0.0)).otherwise(F.abs(over) / F.greatest(F.col("target"), F.lit(1.0))).alias("gap")),
            f"tilt-{k}",
        )
        worst = state.agg(F.max("gap")).first()[0]
        if worst is None or worst < close:
            break
    s = state.select(F.col("source").alias("_s"), "tilt", "scale", "full")
    out = sizes.join(s, F.col("source").eqNullSafe(F.col("_s")), "left")
    rate = F.when(F.col("full"), F.lit(int(most * UNIT)).cast("long")).otherwise(_rate(F.col("tilt"), F.col("size"), F.col("scale"), most))
    return out.select("source", "size", "n", F.when(F.col("size") > 0, rate).otherwise(F.lit(UNIT).cast("long")).alias("rate"))


def mix(docs: DataFrame, weights: tuple = (3, 1, 2), share: float = 1.5, most: float = 2.0) -> DataFrame:
    """How many copies of each document the mix takes: doc_id, source, size, source_size, target, copies, taken.

    Rates come from `entropy_rates`; whole copies from systematic rounding along (source, size, doc_id): running sums
    of the fractions step up a copy at each whole unit, and what is then left over is made up from the smallest
    documents on, so the words a source gives are off by less than a small document.
    A null source is a source; a null or empty text has size 0, rate 1 and one copy. Repeated rows are rows of their
    own. An empty table gives no rows. No document exceeds `most` times its size.
    """
    rows = kept(docs.select("doc_id", "source", F.size(words(F.col("text"))).cast("long").alias("size")), "sizes")
    sizes = kept(rows.groupBy("source", "size").agg(F.count(F.lit(1)).alias("n")), "histogram")
    totals = sizes.groupBy("source").agg(F.sum("n").alias("docs"), F.sum(F.col("n") * F.col("size")).alias("total"))
    targets = kept(source_targets(totals, list(weights), share, most), "targets")
    rates = entropy_rates(sizes, targets, most)
    before = Window.partitionBy("source").orderBy("size").rowsBetween(Window.unboundedPreceding, -1)
    zero = F.lit(0).cast("long")
    rates = rates.withColumns({"_part": F.col("rate") % UNIT, "_whole": F.floor(F.col("rate") / UNIT).cast("long")})
    rates = rates.withColumn("_base", F.coalesce(F.sum(F.col("n") * F.col("_part")).over(before), zero) + UNIT // 2)
    extra = lambda k: (F.floor((F.col("_base") + k * F.col("_part")) / UNIT) - F.floor(F.col("_base") / UNIT)).cast("long")
    rates = kept(rates.withColumn("_extra", extra(F.col("n"))), "rates")
    given = rates.groupBy("source").agg(F.sum(F.col("size") * (F.col("n") * F.col("_whole") + F.col("_extra"))).alias("given")).withColumnRenamed("source", "_g")
    t = targets.join(given, F.col("source").eqNullSafe(F.col("_g"))).select(F.col("source").alias("_t"), F.col("total").alias("source_size"), "target", F.round(F.col("target") - F.col("given")).cast("long").alias("_gap"))
    t = kept(t, "gaps")
    # What rounding left over is made up from the smallest documents on: a copy more, or one less, as long as it fits.
    more, room = F.col("_gap") > 0, F.lit(int(most))
    all_can = F.when(more, F.col("_whole") + 2 <= room).otherwise(F.col("_whole") >= 1)
    plain_can = F.when(more, F.col("_whole") + 1 <= room).otherwise(F.lit(False))  # those without an extra copy
    extra_can = F.when(more, F.lit(False)).otherwise(F.lit(True))
    able = F.when(F.col("size") == 0, zero).when(all_can, F.col("n")).when(plain_can, F.col("n") - F.col("_extra")).when(extra_can, F.col("_extra")).otherwise(zero)
    fix = rates.join(t, F.col("source").eqNullSafe(F.col("_t"))).withColumn("_able", able)
    spent = F.coalesce(F.sum(F.col("size") * F.col("_able")).over(before), zero)
    fits = F.greatest(zero, F.least(F.col("_able"), F.floor((F.abs("_gap") - spent) / F.greatest(F.col("size"), F.lit(1)))))
    fix = kept(fix.select(F.col("source").alias("_s"), F.col("size").alias("_z"), "_whole", "_part", "_base", "source_size", "target", more.alias("_more"), all_can.alias("_all"), plain_can.alias("_plain"), fits.alias("_fits")), "rounding")
    ranked = grouped_rank(rows, ["source", "size"], ["doc_id"], "_rank")
    joined = ranked.join(fix, F.col("source").eqNullSafe(F.col("_s")) & (F.col("size") == F.col("_z")))
    before_it = extra(F.col("_rank"))
    own = extra(F.col("_rank") + 1) - before_it
    place = F.when(F.col("_all"), F.col("_rank")).when(F.col("_plain"), F.when(own == 0, F.col("_rank") - before_it)).otherwise(F.when(own > 0, before_it))
    step = F.when(F.coalesce(place < F.col("_fits"), F.lit(False)), F.when(F.col("_more"), 1).otherwise(-1)).otherwise(0)
    copies = (F.col("_whole") + own + step).cast("long")
    return joined.select("doc_id", "source", "size", "source_size", "target", copies.alias("copies"), (copies * F.col("size")).alias("taken"))


def mixed_documents(docs: DataFrame, weights: tuple = (3, 1, 2), share: float = 1.5, most: float = 2.0) -> DataFrame:
    """The documents themselves, each as often as the mix takes it. Rows that share a doc_id, source and size are
    dealt the copies of their group, so a repeated row isn't multiplied by its repeats; rows alike in all columns get
    the same number."""
    picks = mix(docs, weights, share, most).groupBy("doc_id", "source", "size").agg(F.sum("copies").alias("_copies"), F.count(F.lit(1)).alias("_rows")).select(F.col("doc_id").alias("_d"), F.col("source").alias("_s"), F.col("size").alias("_z"), "_copies", "_rows")
    d = docs.withColumn("_size", F.size(words(F.col("text"))).cast("long"))
    d = d.join(picks, F.col("doc_id").eqNullSafe(F.col("_d")) & F.col("source").eqNullSafe(F.col("_s")) & (F.col("_size") == F.col("_z")))
    each = F.floor(F.col("_copies") / F.col("_rows")).cast("int") + F.when(F.xxhash64(*[c for c in docs.columns]) % F.col("_rows") < F.col("_copies") % F.col("_rows"), 1).otherwise(0)
    return d.withColumn("_n", each).where("_n > 0").withColumn("_k", F.explode(F.sequence(F.lit(1), F.col("_n")))).select(*docs.columns)
