"""Near-duplicates by fast similarity sketching, banding and verification on whole shingle sets."""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .arrow_text import mixed, raw, slices, whole, word_hashes
from .shared import kept, mapped

#: Coordinates of a sketch, and coordinates in a band. A pair at similarity 0.8 shares no band of 32 with probability
#: (1 - 0.8**4)**32 < 5e-8.
COORDINATES, BAND = 128, 4


def shingle_sets(body: np.ndarray, edges: np.ndarray, width: int) -> tuple[np.ndarray, np.ndarray]:
    """Distinct shingles of `width` words of each text, as 64-bit hashes in ascending order, and where each text's begin.

    A text of fewer words has its whole sequence as its one shingle; one without words has none.
    """
    h, _, upto = word_hashes(body, edges)
    counts = np.diff(upto)
    rolled = np.zeros(max(0, len(h) - width + 1), np.uint64)
    for k in range(width):
        rolled = mixed(rolled * np.uint64(0x9E3779B97F4A7C15) + h[k : k + len(rolled)])  # depends on the order of words
    lists = []
    for a, n in zip(upto[:-1].tolist(), counts.tolist(), strict=True):
        if n >= width:
            s = np.sort(rolled[a : a + n - width + 1])
            lists.append(s[np.concatenate([[True], s[1:] != s[:-1]])])
        elif n:
            few = hashlib.blake2b(h[a : a + n].tobytes(), digest_size=8, person=b"few").digest()
            lists.append(np.frombuffer(few, np.uint64))
        else:
            lists.append(rolled[:0])
    ends = np.cumsum([0, *map(len, lists)])
    return (np.concatenate(lists) if lists else rolled[:0]), ends


def sketches(sets: np.ndarray, ends: np.ndarray, size: int = COORDINATES) -> np.ndarray:
    """A sketch of `size` coordinates for each set: in each round every element is thrown into a bin at random, from
    round `size` on into the bin of the round's number, so that after 2 * size rounds every bin is filled. A bin keeps
    the least value of the earliest round that filled it; sets whose bins are full leave. Empty sets keep ones."""
    n = len(ends) - 1
    full = np.uint64(0xFFFFFFFFFFFFFFFF)
    table = np.full(n * size, full)
    lengths = np.diff(ends)
    active = np.flatnonzero(lengths)
    for k in range(2 * size):
        if not len(active):
            break
        own = lengths[active]
        element = sets[np.repeat(ends[active] - (np.cumsum(own) - own), own) + np.arange(own.sum())]
        h = mixed(element + np.uint64((k + 1) * 0x9E3779B97F4A7C15 % (1 << 64)))
        bins = ((h & np.uint64(0xFFFFFFFF)) * np.uint64(size) >> np.uint64(32)).astype(np.int64) if k < size else k - size
        np.minimum.at(table, np.repeat(active, own) * size + bins, np.uint64(k) << np.uint64(56) | h >> np.uint64(8))
        active = active[(table.reshape(n, size)[active] == full).any(axis=1)]
    return table.reshape(n, size)


def band_keys(sketch: np.ndarray, band: int = BAND) -> np.ndarray:
    """One 64-bit key for each band of a sketch; the band's number is part of it."""
    n, size = sketch.shape
    parts = sketch.reshape(n, size // band, band)
    key = np.broadcast_to(mixed(np.arange(1, size // band + 1, dtype=np.uint64)), parts.shape[:2]).copy()
    for k in range(band):
        key = mixed(key * np.uint64(0x9E3779B97F4A7C15) + parts[:, :, k])
    return key


def describe(docs: DataFrame, width: int, text: str = "text", carry: str | None = None) -> DataFrame:
    """doc_id, the long column `carry`, n_shingles, sig (128 bits that name the set; null for none) and the band keys of
    each document."""
    more = [carry] if carry else []

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in slices(batches, "text"):
            sets, ends = shingle_sets(*raw(whole(b.column("text"))), width)
            names = [hashlib.blake2b(sets[s:e].tobytes(), digest_size=16).digest() if e > s else None for s, e in zip(ends, ends[1:], strict=False)]
            keys = band_keys(sketches(sets, ends)).view(np.int64)
            lists = pa.ListArray.from_arrays(pa.array(np.arange(len(keys) + 1, dtype=np.int32) * keys.shape[1]), pa.array(keys.ravel()))
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), *[b.column(c) for c in more], pa.array(np.diff(ends)), pa.array(names, pa.binary()), lists], ["doc_id", *more, "n_shingles", "sig", "bands"])

    kinds = "".join(f"`{c}` long, " for c in more)
    return mapped(docs.select("doc_id", *more, docs[text].alias("text")), run, f"doc_id {docs.schema['doc_id'].dataType.simpleString()}, {kinds}n_shingles long, sig binary, bands array<long>")


def sets_of(docs: DataFrame, width: int) -> DataFrame:
    """sig and the whole set of each document."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in slices(batches, "text"):
            sets, ends = shingle_sets(*raw(whole(b.column("text"))), width)
            names = [hashlib.blake2b(sets[s:e].tobytes(), digest_size=16).digest() for s, e in zip(ends, ends[1:], strict=False)]
            yield pa.RecordBatch.from_arrays([pa.array(names, pa.binary()), pa.ListArray.from_arrays(pa.array(ends.astype(np.int32)), pa.array(sets.view(np.int64)))], ["sig", "shingles"])

    return mapped(docs.select("text"), run, "sig binary, shingles array<long>")


def components(edges: DataFrame) -> DataFrame:
    """(v, label): the least number reachable from each vertex of the links (a, b). Labels spread to neighbours and are
    followed to their own labels, so the rounds grow with the logarithm of the longest path in practice; each round is
    a written table."""
    both = kept(edges.select("a", "b").union(edges.select(F.col("b").alias("a"), F.col("a").alias("b"))).distinct(), "links", narrow=True)
    labels = kept(both.groupBy(F.col("a").alias("v")).agg(F.least(F.min("b"), F.col("v")).alias("label")), "labels", narrow=True)
    while True:
        around = labels.select(F.col("v").alias("b"), F.col("label").alias("near"))
        least = both.join(around, "b").groupBy(F.col("a").alias("v")).agg(F.min("near").alias("near"))
        step = labels.join(least, "v").select("v", F.least("label", "near").alias("new"), F.col("label").alias("old"))
        target = labels.select(F.col("v").alias("new"), F.col("label").alias("next"))
        # a label is a vertex of its own component, so its label is there
        labels = kept(step.join(target, "new").select("v", F.least("new", "next").alias("label"), "old"), "labels", narrow=True)
        if labels.where(F.col("label") != F.col("old")).limit(1).count() == 0:
            return labels.drop("old")
        labels = labels.drop("old")


def _linkable(percent: int, size, other, cap):
    """Whether a set of `size`, of which `cap` elements can be shared at all, can be similar enough to one of `other`."""
    return percent * (F.col(size) + F.col(other)) <= (100 + percent) * F.col(cap)


def _open(members: DataFrame) -> DataFrame:
    """Members of the buckets that still hold two components."""
    mixed_keys = members.groupBy("key").agg(F.min("label").alias("_low"), F.max("label").alias("_high")).where("_low < _high").select("key")
    return members.join(mixed_keys, "key", "left_semi")


def _confirmed(pairs: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """The pairs (a, b) whose whole sets are similar enough."""
    left, right = (sets.select(F.col("v").alias(c), F.col("shingles").alias(f"s{c}")) for c in "ab")
    both = F.size(F.array_intersect("sa", "sb"))
    close = pairs.join(left, "a").join(right, "b")
    return kept(close.where(100 * both >= percent * (F.size("sa") + F.size("sb") - both)).select("a", "b"), "new-links")


def _pair(x: str, y: str) -> list:
    return [F.least(x, y).alias("a"), F.greatest(x, y).alias("b")]


def near_duplicates(docs: DataFrame, width: int = 5, percent: int = 80, pivots: int = 16, rare: int = 16) -> DataFrame:
    """Class of each document under links of at least `percent` % Jaccard similarity of shingle sets of `width` words.

    Returns doc_id, n_shingles, component_id (the least doc_id reachable over links), kept (doc_id is it). Documents
    with equal sets are one vertex, so groups of copies cost nothing further.

    Vertices that share a band are candidates of each other. First each is compared with one pivot of its bucket, the
    vertex with the most company in its buckets, which is near the middle of a family of copies. In buckets that still
    hold two components, pairs that share a rare element (in at most `rare` open vertices) are compared next. A pair
    that shares none can only link if the elements of either that aren't rare suffice, so vertices for which they fall
    short of the smallest set of the bucket leave it. What is left meets further pivots of the bucket, from the smallest
    components on and four times as many each round, until all pairs of different components are compared or excluded:
    no bucket is capped and no link between members of a bucket is lost.
    Links are confirmed on the whole sets, which are read again for the candidates only.

    Texts without words are alone. A null doc_id is alone, with a null class, and kept. Repeated rows are copies of
    each other. An empty table gives no rows.
    """
    return classes(docs, width, percent, pivots, rare).drop("class")


def classes(docs: DataFrame, width: int = 5, percent: int = 80, pivots: int = 16, rare: int = 16, carry: str | None = None) -> DataFrame:
    """near_duplicates with the column `carry` (long) of `docs` and the number of each document's `class` (null without
    words or doc_id); the same component_id may stand for several classes where rows repeat a doc_id."""
    more = [carry] if carry else []
    rows = kept(describe(docs, width, carry=carry), "sketches")
    named = rows.where("sig is not null and doc_id is not null")
    heads = kept(named.groupBy("sig").agg(F.min("doc_id").alias("least"), F.first("bands").alias("bands"), F.first("n_shingles").alias("size")).withColumn("v", F.monotonically_increasing_id()), "vertices")
    placed = heads.select("v", "size", F.explode("bands").alias("key"))
    shared = placed.groupBy("key").agg(F.count(F.lit(1)).alias("company")).where("company > 1")
    members = kept(placed.join(shared, "key"), "buckets")
    company = members.groupBy("v").agg(F.sum("company").alias("score"))
    wanted = heads.join(company.select("v"), "v", "left_semi").select("v", "sig", F.col("least").alias("doc_id"))
    texts = docs.select("doc_id", "text").join(wanted.select("doc_id"), "doc_id", "left_semi")
    found = sets_of(texts, width).dropDuplicates(["sig"])
    sets = kept(wanted.select("v", "sig").join(found, "sig").select("v", "shingles"), "sets")

    now = kept(members.select("key", "v", "size").join(company, "v").withColumns({"label": F.col("v"), "cap": F.col("size")}), "open", narrow=True)
    links = labels = None

    def relabelled(open_: DataFrame, pairs: DataFrame) -> DataFrame:
        """The open members with the labels that the confirmed pairs bring."""
        nonlocal links, labels
        new = _confirmed(pairs, sets, percent)
        if links is not None and not new.limit(1).count():
            return open_
        links = new if links is None else links.union(new)
        labels = components(links)
        return open_.drop("label").join(labels, "v", "left").withColumn("label", F.coalesce("label", "v"))

    first, classes = True, 1
    while now.limit(1).count():
        small = F.lit(0) if first else -F.col("_rows")
        ranked = now if first else now.join(now.groupBy("label").agg(F.count(F.lit(1)).alias("_rows")), "label")
        best = F.max(F.struct(small.alias("small"), "score", "v", "label", "size", "cap")).alias("p")
        chosen = ranked.groupBy("key", F.pmod("v", F.lit(classes)).alias("_class")).agg(best)
        chosen = kept(chosen.select("key", F.col("p.v").alias("pivot"), F.col("p.label").alias("plabel"), F.col("p.size").alias("psize"), F.col("p.cap").alias("pcap")), "pivots", narrow=True)
        fits = (F.col("label") != F.col("plabel")) & (F.least("size", "psize") * 100 >= percent * F.greatest("size", "psize")) & _linkable(percent, "size", "psize", "cap") & _linkable(percent, "psize", "size", "pcap")
        pairs = now.withColumnRenamed("key", "_key").join(chosen, (F.col("_key") == F.col("key")) & fits).select(*_pair("v", "pivot")).distinct()
        rest = kept(_open(relabelled(now.join(chosen.select("key", F.col("pivot").alias("v")), ["key", "v"], "left_anti"), pairs)), "open", narrow=True)
        if not rest.limit(1).count():
            break
        own = kept(sets.join(rest.select("v", "label", "size").distinct(), "v").select("v", "label", "size", F.explode("shingles").alias("x")), "elements")
        few = kept(own.groupBy("x").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") <= rare), "rare")
        held = own.join(few.where("n > 1").select("x"), "x", "left_semi")
        pairs = held.join(held.select("x", F.col("v").alias("w"), F.col("label").alias("wlabel"), F.col("size").alias("wsize")), "x").where(F.expr("v < w and label != wlabel") & (F.least("size", "wsize") * 100 >= percent * F.greatest("size", "wsize"))).select(*_pair("v", "w")).distinct()
        rest = relabelled(rest, pairs)
        scarce = own.join(few.select("x"), "x", "left_semi").groupBy("v").agg(F.count(F.lit(1)).alias("scarce"))
        least = rest.groupBy("key").agg(F.min("size").alias("least"))
        capped = rest.join(scarce, "v", "left").withColumn("cap", F.col("size") - F.coalesce("scarce", F.lit(0))).drop("scarce").join(least, "key")
        now = kept(_open(capped.where(_linkable(percent, "size", "least", "cap")).drop("least")), "open", narrow=True)
        first, classes = False, pivots if first else 4 * classes
    known = heads.select("sig", "v", "least")
    if labels is not None:
        known = known.join(labels, "v", "left").withColumn("label", F.coalesce("label", "v"))
        known = known.join(known.groupBy("label").agg(F.min("least").alias("component_id")), "label")
    else:
        known = known.withColumns({"component_id": F.col("least"), "label": F.col("v")})
    known = kept(known.select("sig", "component_id", F.col("label").alias("class")), "classes")
    named_class = lambda c: F.when(F.col("doc_id").isNotNull(), c)
    out = rows.join(known, "sig", "left").select("doc_id", *more, "n_shingles", named_class(F.coalesce("component_id", "doc_id")).alias("component_id"), named_class(F.col("class")).alias("class"))
    out = out.withColumn("kept", F.coalesce(F.col("doc_id") == F.col("component_id"), F.lit(True)))
    return out.select("doc_id", *more, "n_shingles", "component_id", "kept", "class")
