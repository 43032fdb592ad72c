"""Language identification by bit-sliced Bloom filters of n-grams."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import regex
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .arrow_text import SLICE, mixed, raw, slices, whole
from .shared import mapped

#: Bytes of an n-gram (within lower-cased words and one space around them), hash functions, and bits of the filter for
#: each stored n-gram of the fullest language.
GRAM, HASHES, BITS_A_GRAM = 4, 3, 16

_LETTER = regex.compile(r"\p{L}")
_ASCII_LETTER = np.zeros(256, bool)
_ASCII_LETTER[[*range(65, 91), *range(97, 123)]] = True
_KEEP = np.full(256, 0x20, np.uint8)
_KEEP[97:123] = np.arange(97, 123)
_KEEP[65:91] = np.arange(97, 123)
_KEEP[128:] = np.arange(128, 256)


def grams(texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """All n-grams of texts as 32-bit numbers, and where each text's begin. Anything but letters (and bytes of
    non-ASCII characters) is a space; runs of spaces are one; every text has a space at its ends."""
    texts = pc.utf8_lower(texts)
    body, edges = raw(texts)
    n = len(edges) - 1
    spread = np.insert(_KEEP[body], edges, 0x20) if len(body) else np.full(n + 1, 0x20, np.uint8)
    edges = edges + np.arange(n + 1)
    keep = np.ones(len(spread), bool)
    keep[1:] = (spread[1:] != 0x20) | (spread[:-1] != 0x20)
    keep[edges] = True
    end = edges[1:] - 1
    # The run of spaces at a text's end gives way to the space that opens the next text.
    stays = np.zeros(len(spread), bool)
    stays[edges] = True
    end = np.maximum.accumulate(np.where(keep, np.arange(len(spread)), 0))[end]
    keep[end[(spread[end] == 0x20) & ~stays[end]]] = False
    upto = np.concatenate([[0], np.cumsum(keep)])
    tight = spread[keep].astype(np.uint32)
    at = upto[edges]
    if len(tight) < GRAM:
        return np.zeros(0, np.uint32), np.zeros(n + 1, np.int64)
    g = tight[: len(tight) - GRAM + 1].copy()
    for k in range(1, GRAM):
        g = g << np.uint32(8) | tight[k : len(g) + k]
    inside = np.ones(len(g), bool)
    for k in range(1, GRAM - 1):  # a gram may end with the space that opens the next text, not go beyond it
        inside[np.maximum(at[1:] - k, 0)[at[1:] - k < len(g)]] = False
    inside[at[at < len(g)][n:]] = False
    inside[len(g) :] = False
    return g[inside], np.concatenate([[0], np.cumsum(inside)])[np.minimum(at, len(g))]


def _slots(g: np.ndarray, bits: int) -> list[np.ndarray]:
    h = mixed(g.astype(np.uint64) + np.uint64(0x9E3779B97F4A7C15))
    step = mixed(h) | np.uint64(1)
    return [((h + np.uint64(k) * step) >> np.uint64(64 - bits)).astype(np.int64) for k in range(HASHES)]


def learning_rows(docs: DataFrame) -> Column:
    """Rows that may be learned from: those with a lang whose crc32 of doc_id as text isn't divisible by 5."""
    return F.col("lang").isNotNull() & (F.crc32(F.col("doc_id").cast("string").cast("binary")) % 5 != 0)


class Model:
    """Languages and a table of 2**bits slots; bit l of a slot's words stands for language l."""

    def __init__(self, langs: list[str], stored: list[np.ndarray]):
        self.langs = langs
        most = max([1, *map(len, stored)])
        self.bits = max(10, int(np.ceil(np.log2(most * BITS_A_GRAM))))
        self.words = max(1, -(-len(langs) // 64))
        self.table = np.zeros((self.words, 1 << self.bits), np.uint64)
        for k, g in enumerate(stored):
            for s in _slots(g, self.bits):
                self.table[k // 64][s] |= np.uint64(1 << k % 64)
        fill = [float(((self.table[k // 64] >> np.uint64(k % 64)) & np.uint64(1)).mean()) for k in range(len(langs))]
        self.false_rate = np.minimum(np.array(fill) ** HASHES, 0.99)

    def counts(self, g: np.ndarray, edges: np.ndarray) -> np.ndarray:
        """For each text and language, n-grams of the text that the language has, corrected for false positives."""
        slots, out = _slots(g, self.bits), np.zeros((len(edges) - 1, len(self.langs)))
        n = np.diff(edges)
        for w in range(self.words):
            t = self.table[w]
            mask = t[slots[0]]
            for s in slots[1:]:
                mask &= t[s]
            for k in range(w * 64, min(len(self.langs), w * 64 + 64)):
                hit = np.concatenate([[0], np.cumsum((mask >> np.uint64(k % 64)) & np.uint64(1), dtype=np.int64)])
                out[:, k] = hit[edges[1:]] - hit[edges[:-1]]
        return np.clip((out - n[:, None] * self.false_rate) / (1 - self.false_rate), 0, n[:, None])

    def predict(self, texts: pa.Array) -> tuple[list[str], np.ndarray]:
        """Best language and its share of the n-grams; `und` with 0 for a text without a letter. A tie goes to the
        language whose name is first."""
        body, edges = raw(texts)
        plain = np.concatenate([[0], np.cumsum(_ASCII_LETTER[body])]) if len(body) else np.zeros(1, np.int64)
        sure = (plain[edges[1:]] > plain[edges[:-1]]).tolist()
        g, at = grams(texts)
        share = self.counts(g, at) / np.maximum(1, np.diff(at))[:, None] if self.langs else np.zeros((len(texts), 1))
        best, langs = share.argmax(axis=1), self.langs or ["und"]
        names = [langs[b] if ok or _LETTER.search(texts[i].as_py()) else "und" for i, (b, ok) in enumerate(zip(best.tolist(), sure, strict=True))]
        return names, np.where([x == "und" for x in names], 0.0, share[np.arange(len(best)), best] if len(best) else 0.0)


def train(docs: DataFrame, sample: int = 4000, least_share: float = 2e-5) -> Model:
    """Fits the filters on at most about `sample` labelled rows for each language, chosen by a hash of doc_id.

    A language stores the n-grams with at least `least_share` of its own n-gram occurrences, so no language stores more
    than 1 / least_share and a language's filter is bounded. Every language with a labelled row is learned; the model
    grows with the label set, 64 languages a word of each slot, not with the documents.
    """
    rows = docs.where(learning_rows(docs)).select("doc_id", "lang", "text")
    counts = {r["lang"]: r["n"] for r in rows.groupBy("lang").agg(F.count(F.lit(1)).alias("n")).collect()}
    langs = sorted(counts)
    if not langs:
        return Model([], [])
    scale = 1 << 52  # fine enough that the sample stays near its size for any number of rows
    share = F.create_map(*[x for k in langs for x in (F.lit(k), F.lit(round(min(1.0, sample / counts[k]) * scale)).cast("long"))])
    chosen = rows.where(F.pmod(F.xxhash64("doc_id"), F.lit(scale)) < F.element_at(share, F.col("lang")))

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        number = {k: i for i, k in enumerate(langs)}
        held: list[np.ndarray] = []

        def out() -> pa.RecordBatch:
            keys, n = np.unique(np.concatenate(held) if held else np.zeros(0, np.uint64), return_counts=True)
            held.clear()
            return pa.RecordBatch.from_arrays([pa.array((keys >> np.uint64(32)).astype(np.int32)), pa.array((keys & np.uint64(0xFFFFFFFF)).astype(np.int64)), pa.array(n.astype(np.int64))], ["lang", "gram", "n"])

        for b in slices(batches, limit=SLICE // 2):
            g, edges = grams(whole(b.column("text")))
            own = np.array([number[x] for x in b.column("lang").to_pylist()], np.uint64)
            held.append(np.repeat(own, np.diff(edges)) << np.uint64(32) | g)
            if len(held) == 8:
                yield out()
        yield out()

    grouped = mapped(chosen.select("lang", "text"), count, "lang int, gram long, n long").groupBy("lang", "gram").agg(F.sum("n").alias("n"))
    totals = grouped.groupBy("lang").agg((F.sum("n") * F.lit(least_share)).alias("least")).select(F.col("lang").alias("_l"), "least")
    frequent = grouped.join(F.broadcast(totals), F.col("lang") == F.col("_l")).where("n >= least").select("lang", "gram").toPandas()
    return Model(langs, [frequent["gram"][frequent["lang"] == k].to_numpy().astype(np.uint32) for k in range(len(langs))])


def identify(docs: DataFrame, model: Model, text: str = "text") -> DataFrame:
    """`docs` with lang_pred and score (0 to 1). Null texts and texts without a letter are `und`, as are all texts of a
    model that learned nothing. Only the text is looked at; other columns pass through, of the same names are replaced."""
    shared = docs.sparkSession.sparkContext.broadcast(model)
    docs = docs.drop("lang_pred", "score")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in slices(batches, text, SLICE // 2):
            names, score = shared.value.predict(whole(b.column(text)))
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(names, pa.string()), pa.array(score, pa.float64())], [*b.schema.names, "lang_pred", "score"])

    return mapped(docs, run, ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in docs.schema) + ", lang_pred string, score double")


def predicted(docs: DataFrame, **options) -> DataFrame:
    """doc_id, held_out, lang_pred, score: trained on the rows that aren't held out, applied to all."""
    out = identify(docs.select("doc_id", "text"), train(docs, **options))
    return out.select("doc_id", (F.crc32(F.col("doc_id").cast("string").cast("binary")) % 5 == 0).alias("held_out"), "lang_pred", "score")
