"""Sharding by jump consistent hashing: a stable key finds its shard without a table of the ring."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .shared import grouped_rank

# Fixed values of the jump hash: the multiplier of its 64-bit generator, and two to the power 31.
MULTIPLIER = 2862933555777941757
SPAN = 2147483648.0

#: Jumps that are laid out eagerly; the few keys with more go on in a branch of their own.
EAGER = 24


def _next(high: Column, low: Column) -> tuple[Column, Column]:
    """(high, low) * MULTIPLIER + 1 modulo 2**64, on 32-bit halves in longs: nothing overflows, so ANSI mode is fine."""
    m = [(MULTIPLIER >> s) & 0xFFFF for s in (0, 16, 32, 48)]
    mask = F.lit(0xFFFFFFFF).cast("long")
    p1 = low * F.lit(m[1]).cast("long")
    total = low * F.lit(m[0]).cast("long") + F.shiftleft(p1.bitwiseAND(F.lit(0xFFFF)), 16) + F.lit(1).cast("long")
    top = F.shiftright(total, 32) + F.shiftright(p1, 16) + low * F.lit(m[2]).cast("long") + high * F.lit(m[0]).cast("long")
    top = top + F.shiftleft((low * F.lit(m[3]).cast("long") + high * F.lit(m[1]).cast("long")).bitwiseAND(F.lit(0xFFFF)), 16)
    return top.bitwiseAND(mask), total.bitwiseAND(mask)


def jump_hash(key: Column, shards: int) -> Column:
    """Shard 0..shards-1 of a 64-bit key. From n to n + 1 shards a key stays or moves to the new shard."""
    n = F.lit(float(shards))

    def step(s: Column, _: Column) -> Column:
        high, low = _next(s["high"], s["low"])
        leap = F.floor((s["next"] + 1.0) * (F.lit(SPAN) / (F.shiftright(high, 1) + F.lit(1).cast("long")).cast("double"))).cast("double")
        return F.when(s["next"] < n, F.struct(high.alias("high"), low.alias("low"), s["next"].alias("at"), leap.alias("next"))).otherwise(s)

    mask = F.lit(0xFFFFFFFF).cast("long")
    start = F.struct(F.shiftrightunsigned(key, 32).bitwiseAND(mask).alias("high"), key.bitwiseAND(mask).alias("low"), F.lit(-1.0).alias("at"), F.lit(0.0).alias("next"))
    done = F.aggregate(F.sequence(F.lit(1), F.lit(min(EAGER, shards + 1))), start, step)
    if shards >= EAGER:
        rest = lambda s: F.when(s["next"] < n, F.aggregate(F.sequence(F.lit(EAGER), F.lit(shards + 1)), s, step)).otherwise(s)
        done = F.element_at(F.transform(F.array(done), rest), 1)
    return done["at"].cast("int")


def stable_key(column: Column) -> Column:
    """64 bits of a key column of any type; a null key counts as the number -1."""
    return F.when(column.isNull(), F.xxhash64(F.lit(-1).cast("long"))).otherwise(F.xxhash64(column))


def shard_documents(docs: DataFrame, shards: int = 16, key: str = "doc_id", text: str = "text") -> DataFrame:
    """Each row's shard under `shards` and `shards + 1` shards, and its gapless slot in the former.

    Returns key, size (UTF-8 bytes of the text, none for null, plus 1), text_crc32, law, shard, slot, grown_shard.
    Rows with a null key share one shard. Slots follow (key, crc, size), so reruns agree; an empty table gives no rows.
    The text is read once and isn't shuffled: only the numbers are ranked.
    """
    body = F.coalesce(F.col(text), F.lit(""))
    k = stable_key(F.col(key))
    rows = docs.select(
        F.col(key).alias("doc_id"),
        (F.octet_length(body) + 1).cast("long").alias("size"),
        F.crc32(body.cast("binary")).alias("text_crc32"),
        F.lit("key").alias("law"),
        jump_hash(k, shards).alias("shard"),
        jump_hash(k, shards + 1).alias("grown_shard"),
    )
    return grouped_rank(rows, ["shard"], ["doc_id", "text_crc32", "size"], "slot").withColumn("slot", F.col("slot").cast("long"))
