"""Removal of repeated passages, of bytes or of words, decided by suffix arrays.

Comparing all suffixes of a corpus in one place isn't possible, so passages first find each other by anchors. Every
window of `length` units picks one anchor in it from its content alone, so equal windows pick the same one, at the same
distance. Anchors are grouped by the units that all windows which pick them share. Where a group's members have equal
surroundings, these are one member with a count; where they differ, suffix arrays (`suffixes`) of the differing units
around the shared core decide for each window whether it begins elsewhere.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .arrow_text import mixed, raw, slices, whole
from .shared import Scratch, kept, mapped
from .suffixes import repeated_windows

#: Members of a group beyond which its windows are compared one start at a time, as whole keys, by Spark's aggregation:
#: a group of any size is then spread over all tasks. The result is the same.
CROWD = 512
#: Bytes of text handled at once: some twenty numbers of 8 bytes are held for each.
HELD = 1 << 20

_rng = np.random.Generator(np.random.PCG64(77))
_TABLES = [_rng.integers(1, 1 << 63, 256, np.uint64) * np.uint64(2) + np.uint64(1) for _ in range(2)]
_BASES = [0x9E3779B97F4A7C15, 0xD1342543DE82EF95]
_WORD_BASES = [0xC2B2AE3D27D4EB4F, 0x9FB21C651E98DF25]
_IS_SPACE = np.zeros(256, bool)
_IS_SPACE[[0x20, *range(0x09, 0x0E)]] = True
_grown: dict[int, np.ndarray] = {}


def _powers(base: int, n: int) -> np.ndarray:
    have = _grown.get(base)
    if have is None or len(have) < n:
        have = np.full(max(n, 1 << 16), np.uint64(base))
        have[0] = 1
        have = have.cumprod(dtype=np.uint64)
        if len(have) <= 2 * HELD:
            _grown[base] = have
    return have


class Sums:
    """Hashes of any ranges of a line of numbers, equal for equal numbers wherever they lie."""

    def __init__(self, numbers: np.ndarray, base: int):
        self.back = _powers(pow(base, -1, 1 << 64), len(numbers) + 1)
        self.sums = np.zeros(len(numbers) + 1, np.uint64)
        np.cumsum(numbers * _powers(base, len(numbers) + 1)[: len(numbers)], out=self.sums[1:])

    def of(self, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        return mixed((self.sums[end] - self.sums[start]) * self.back[start] + (end - start).astype(np.uint64))


def located(body: np.ndarray, edges: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """First byte and end of each word as it stands (cases differ), and the number of words before each text."""
    inside = ~_IS_SPACE[body]
    first = inside.copy()
    first[1:] &= ~inside[:-1]
    last = inside.copy()
    last[:-1] &= ~inside[1:]
    cut = edges[(edges > 0) & (edges < len(body))]
    first[cut] = inside[cut]
    last[cut - 1] = inside[cut - 1]
    starts = np.flatnonzero(first)
    return starts, np.flatnonzero(last) + 1, np.searchsorted(starts, edges)


class ByteLine:
    """Texts one after the other as bytes. `step`: window starts that one member of a suffix array covers; `unit`: bytes
    in which a member spells a unit; `ranked`: units that rank an anchor; `spread`: windows that choose one together."""

    step, unit, ranked, kind, spread = 32, 1, 16, np.uint8, 200

    def __init__(self, body: np.ndarray, edges: np.ndarray):
        self.body, self.edges, self._sums = body, edges, {}

    def ranks(self) -> np.ndarray:
        n = len(self.body)
        eight = np.ndarray((n - 7,), "<u8", np.ascontiguousarray(self.body), strides=(1,))
        return mixed(eight[: n - self.ranked + 1] * np.uint64(_BASES[0]) + eight[self.ranked - 8 :][: n - self.ranked + 1] * np.uint64(_BASES[1]))

    def of(self, start: np.ndarray, end: np.ndarray, which: int) -> np.ndarray:
        if which not in self._sums:
            self._sums[which] = Sums(_TABLES[which][self.body], _BASES[which])
        return self._sums[which].of(start, end)

    def spelt(self, start: np.ndarray, end: np.ndarray) -> list[bytes]:
        body = self.body.tobytes()
        return [body[x:y] for x, y in zip(start.tolist(), end.tolist(), strict=True)]


class WordLine:
    """Texts one after the other as words, whatever white space is between them; a word is spelt as its 64-bit hash."""

    step, unit, ranked, kind, spread = 8, 8, 1, np.int64, 25

    def __init__(self, body: np.ndarray, edges: np.ndarray):
        starts, ends, self.edges = located(body, edges)
        self.hashes = [Sums(_TABLES[k][body], _BASES[k]).of(starts, ends) for k in range(2)]
        self._sums = [Sums(h, b) for h, b in zip(self.hashes, _WORD_BASES, strict=True)]

    def ranks(self) -> np.ndarray:
        return mixed(self.hashes[0])

    def of(self, start: np.ndarray, end: np.ndarray, which: int) -> np.ndarray:
        return self._sums[which].of(start, end)

    def spelt(self, start: np.ndarray, end: np.ndarray) -> list[bytes]:
        body = self.hashes[0].tobytes()
        return [body[8 * x : 8 * y] for x, y in zip(start.tolist(), end.tolist(), strict=True)]


def anchors(line: ByteLine | WordLine, length: int, spread: int) -> dict[str, np.ndarray]:
    """Runs of window starts that pick the same anchor: text number, first start (in the text), windows, distance of
    the anchor from the first start, hash of the shared core, and hash of all units of the run's windows."""
    edges = line.edges
    sizes = np.diff(edges)
    if not (sizes >= length).any():
        return {k: np.zeros(0, np.int64) for k in ("text", "lo", "cnt", "dist", "core", "ctx")}
    rank = line.ranks()
    key = rank & np.uint64(0xFFFFFFFF00000000) | np.arange(len(rank), dtype=np.uint64)
    rows = -(-len(key) // spread) + 1
    padded = np.full(rows * spread, np.uint64(0xFFFFFFFFFFFFFFFF))
    padded[: len(key)] = key
    padded = padded.reshape(rows, spread)
    head = np.minimum.accumulate(padded, axis=1).ravel()
    tail = np.minimum.accumulate(padded[:, ::-1], axis=1)[:, ::-1].ravel()
    count = int(edges[-1]) - length + 1
    owner = (np.minimum(tail[:count], head[spread - 1 : spread - 1 + count]) & np.uint64(0xFFFFFFFF)).astype(np.int64)
    long = np.flatnonzero(sizes >= length)
    many = sizes[long] - length + 1
    text = np.repeat(long, many)
    start = np.repeat(edges[long] - (np.cumsum(many) - many), many) + np.arange(many.sum())
    own = owner[start]
    new = np.ones(len(start), bool)
    new[1:] = (own[1:] != own[:-1]) | (text[1:] != text[:-1])
    first = np.flatnonzero(new)
    cnt = np.diff(np.append(first, len(start)))
    lo, at, t = start[first], own[first], text[first]
    core = line.of(at, at + length - spread + 1, 0)
    ctx = mixed(line.of(lo, lo + cnt - 1 + length, 1) + ((at - lo) * 1000 + cnt).astype(np.uint64))
    return {"text": t, "lo": lo - edges[t], "cnt": cnt, "dist": at - lo, "core": core.view(np.int64), "ctx": ctx.view(np.int64)}


def _ranges(line: ByteLine | WordLine, text: np.ndarray, lo: np.ndarray, cnt: np.ndarray, dist: np.ndarray, length: int, step: int) -> dict:
    """Members for the suffix arrays: each run's starts in ranges of `step` distances from the anchor, with the key of
    the units that all windows of the range share and the units to the left and right that only some have."""
    edges = line.edges
    at = edges[text] + lo + dist
    low_r, high_r = (dist - cnt + 1) // step, dist // step
    many = high_r - low_r + 1
    run = np.repeat(np.arange(len(lo)), many)
    r = np.repeat(low_r - (np.cumsum(many) - many), many) + np.arange(many.sum())
    near, far = r * step, r * step + step - 1
    p = at[run]
    start, end = p - near, p - far + length
    k1 = mixed(line.of(start, end, 0) + r.astype(np.uint64))
    k2 = mixed(line.of(start, end, 1) ^ mixed(r.astype(np.uint64) + np.uint64(1)))
    a, b = edges[text[run]], edges[text[run] + 1]
    left = np.maximum(a, p - far)
    right = np.minimum(b, p - near + length)
    f = np.maximum(lo[run], p - a - far)  # first and last start of the run in this range, in the text
    e = np.minimum(lo[run] + cnt[run] - 1, p - a - near)
    return {"run": run, "k1": k1.view(np.int64), "k2": k2.view(np.int64), "left": line.spelt(left, start), "right": line.spelt(end, right), "lo": f, "cnt": e - f + 1, "shift": f - (p - a - far)}


def _decide(keys: list, left: list[bytes], right: list[bytes], shift: np.ndarray, cnt: np.ndarray, step: int, kind) -> list[np.ndarray]:
    """For each member, which of its starts begin a window that begins in another member of its group."""
    width = 2 * step
    grid = np.zeros((len(keys), width), np.int64)
    number: dict = {}
    for i, k in enumerate(keys):
        x, y = np.frombuffer(left[i], kind), np.frombuffer(right[i], kind)
        grid[i, : step - 1 - len(x)] = 258
        grid[i, step - 1 - len(x) : step - 1] = x
        grid[i, step - 1] = 300 + number.setdefault(k, len(number))
        grid[i, step : step + len(y)] = y
        grid[i, step + len(y) : width - 1] = 259
        grid[i, width - 1] = 257
    # bytes are 0..255 (words any 64 bits), places outside a text 258 and 259, the border of members 257, cores from 300 on
    twice = repeated_windows(grid.ravel(), step).reshape(grid.shape)
    return [twice[i, s : s + c] for i, (s, c) in enumerate(zip(shift.tolist(), cnt.tolist(), strict=True))]


def _runs(flags: np.ndarray) -> list[tuple[int, int]]:
    d = np.diff(np.concatenate([[0], flags.astype(np.int8), [0]]))
    return list(zip(np.flatnonzero(d == 1).tolist(), (np.flatnonzero(d == -1) - np.flatnonzero(d == 1)).tolist(), strict=True))


def repeated_starts(docs: DataFrame, length: int, hold: Scratch, line: type = ByteLine) -> DataFrame:
    """Window starts that occur elsewhere, as (th, n_bytes, lo, cnt): runs of starts (of units) in the text with that
    hash and size. `line` says what the units are.

    `docs` has text, th (xxhash64 of it) and n_bytes; equal texts have equal runs, listed once. Tables in between are
    `hold`'s. A core that very many texts have is one key: sums of it are made before they are dealt, and the joins by
    it have plain tables on both sides, so that skewed partitions can be split.
    """
    if length < line.ranked + 1:
        raise ValueError(f"length must be over {line.ranked}")
    spread = min(line.spread, length - line.ranked + 1, max(1, length // 2))
    step = min(line.step, max(1, length // 2))
    least = length if line is ByteLine else 2 * length - 1
    texts = docs.select("text", "th", "n_bytes").where(F.col("n_bytes") >= least)

    def find(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in slices(batches, limit=HELD):
            x = anchors(line(*raw(whole(b.column("text")))), length, spread)
            t = pa.array(x["text"])
            yield pa.RecordBatch.from_arrays([pa.array(x["core"]), pa.array(x["ctx"]), b.column("th").take(t), b.column("n_bytes").take(t), *[pa.array(x[k].astype(np.int32)) for k in ("lo", "cnt", "dist")]], ["core", "ctx", "th", "n_bytes", "lo", "cnt", "dist"])

    found = hold(mapped(texts, find, "core long, ctx long, th long, n_bytes int, lo int, cnt int, dist int"), "anchors")
    twice = hold(found.groupBy("core").agg(F.count(F.lit(1)).alias("n")).where("n > 1").select("core"), "twice")
    met = hold(found.join(twice, "core", "left_semi"), "met")
    member = F.min(F.struct("th", "n_bytes", "lo", "cnt", "dist")).alias("m")
    groups = hold(met.groupBy("core", "ctx").agg(F.count(F.lit(1)).alias("n"), member), "groups")
    equal = hold(groups.where("n > 1").select("core", "ctx"), "equal")
    inner = met.join(equal, ["core", "ctx"], "left_semi").select("th", "n_bytes", "lo", "cnt").distinct()
    unlike = hold(groups.groupBy("core").agg(F.count(F.lit(1)).alias("kinds"), F.min("n").alias("least")).where("kinds > 1 and least = 1").select("core"), "unlike")
    wanted = groups.join(unlike, "core", "left_semi").select(F.col("m.th").alias("th"), F.col("m.n_bytes").alias("n_bytes"), F.struct("m.lo", "m.cnt", "m.dist", (F.col("n") > 1).alias("done")).alias("run"))
    per_text = hold(wanted.groupBy("th", "n_bytes").agg(F.collect_list("run").alias("runs")), "runs")
    read = texts.join(per_text, ["th", "n_bytes"]).dropDuplicates(["th", "n_bytes"])

    def spell(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in slices(batches, limit=HELD):
            lists = b.column("runs")
            runs, n = lists.flatten(), np.diff(lists.offsets.to_numpy())
            text = np.repeat(np.arange(b.num_rows), n)
            lo, cnt, dist = (runs.field(k).to_numpy().astype(np.int64) for k in ("lo", "cnt", "dist"))
            x = _ranges(line(*raw(whole(b.column("text")))), text, lo, cnt, dist, length, step)
            t, done = pa.array(text[x["run"]]), runs.field("done").take(pa.array(x["run"]))
            cols = [pa.array(x["k1"]), pa.array(x["k2"]), pa.array(x["left"], pa.binary()), pa.array(x["right"], pa.binary()), done, b.column("th").take(t), b.column("n_bytes").take(t), *[pa.array(x[k].astype(np.int32)) for k in ("lo", "cnt", "shift")]]
            yield pa.RecordBatch.from_arrays(cols, ["k1", "k2", "left", "right", "done", "th", "n_bytes", "lo", "cnt", "shift"])

    spelt = hold(mapped(read.select("text", "th", "n_bytes", "runs"), spell, "k1 long, k2 long, left binary, right binary, done boolean, th long, n_bytes int, lo int, cnt int, shift int"), "members")
    keys = hold(spelt.groupBy("k1", "k2").agg(F.count(F.lit(1)).alias("n"), F.min("done").alias("all_done")).where("n > 1 and not all_done").select("k1", "k2", "n"), "keys")
    parts = int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    small = spelt.join(keys.where(F.col("n") <= CROWD).select("k1", "k2"), ["k1", "k2"], "left_semi").repartition(parts, "k1", "k2").sortWithinPartitions("k1", "k2")

    def sort(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rest: pa.Table | None = None

        def solve(t: pa.Table) -> pa.RecordBatch:
            d = {k: t.column(k).to_pylist() for k in ("k1", "k2", "left", "right", "done", "th", "n_bytes", "lo")}
            got = _decide(list(zip(d["k1"], d["k2"], strict=True)), d["left"], d["right"], t.column("shift").to_numpy(), t.column("cnt").to_numpy(), step, line.kind)
            out = [(d["th"][i], d["n_bytes"][i], d["lo"][i] + s, c) for i, g in enumerate(got) if not d["done"][i] and g.any() for s, c in _runs(g)]
            kinds = (pa.int64(), pa.int32(), pa.int32(), pa.int32())
            return pa.RecordBatch.from_arrays([pa.array([o[k] for o in out], kind) for k, kind in enumerate(kinds)], ["th", "n_bytes", "lo", "cnt"])

        for b in batches:
            rest = pa.Table.from_batches([b]) if rest is None else pa.concat_tables([rest, pa.Table.from_batches([b])])
            while rest.num_rows > 4 * CROWD:
                k = np.stack([rest.column("k1").to_numpy()[: 3 * CROWD], rest.column("k2").to_numpy()[: 3 * CROWD]])
                upto = int(np.flatnonzero((k[:, 1:] != k[:, :-1]).any(axis=0))[-1]) + 1
                yield solve(rest.slice(0, upto))
                rest = rest.slice(upto)
        if rest is not None and rest.num_rows:
            yield solve(rest)

    decided = mapped(small, sort, "th long, n_bytes int, lo int, cnt int")
    crowded = spelt.join(keys.where(F.col("n") > CROWD).select("k1", "k2"), ["k1", "k2"], "left_semi")
    each = crowded.select("k1", "k2", "th", "n_bytes", "done", "left", "right", "lo", F.explode(F.expr("sequence(0, cnt - 1)")).alias("i"), "shift")
    at = F.col("shift") + F.col("i")
    own_left = F.expr(f"substring(left, cast({line.unit} * (shift + i - {step - 1}) + length(left) as int) + 1, {line.unit * step})")
    own_right = F.expr(f"substring(right, 1, cast({line.unit} * (shift + i) as int))")
    each = hold(each.select("k1", "k2", at.alias("at"), own_left.alias("l"), own_right.alias("r"), "th", "n_bytes", "done", (F.col("lo") + F.col("i")).alias("lo")), "crowded")
    same = ["k1", "k2", "at", "l", "r"]
    often = hold(each.groupBy(*same).agg(F.count(F.lit(1)).alias("n")).where("n > 1").select(*same), "often")
    single = each.join(often, same, "left_semi").where("not done").select("th", "n_bytes", "lo", F.lit(1).alias("cnt"))
    return inner.union(decided).union(single)


def _covered(runs: list, length: int) -> list[tuple[int, int]]:
    """Maximal covered spans of a text, ascending, in its units."""
    out: list[tuple[int, int]] = []
    for lo, cnt in sorted((r["lo"], r["cnt"]) for r in runs or ()):
        end = lo + cnt - 1 + length
        if out and lo <= out[-1][1]:
            out[-1] = (out[-1][0], max(out[-1][1], end))
        else:
            out.append((lo, end))
    return out


def _prepared(docs: DataFrame, text: str, carry: list[str]) -> DataFrame:
    """The columns `carry` under names that clash with none, and the text with its hash and size."""
    body = F.coalesce(F.col(f"`{text}`"), F.lit(""))
    return docs.select(*[F.col(f"`{c}`").alias(f"_c{k}") for k, c in enumerate(carry)], body.alias("text"), F.xxhash64(body).alias("th"), F.octet_length(body).cast("int").alias("n_bytes"))


def _listed(found: DataFrame, kind: str) -> DataFrame:
    return found.select("th", "n_bytes", F.lit(kind).alias("kind"), "lo", "cnt")


def remove_repeats(docs: DataFrame, length: int = 400, text: str = "text", digest: bool = False, words: int | None = None) -> DataFrame:
    """`docs` with the bytes that repeated strings of `length` bytes cover taken out of `text`.

    Strings are of the texts' UTF-8 bytes as given; a string counts as repeated if it starts anywhere else, in the same
    text or another, and matches never cross texts. Adds n_bytes, n_removed, n_spans and `spans array<struct<lo,hi>>`;
    the new text leaves out what removal breaks of a character. With `digest` the result is doc_id, n_bytes, n_removed,
    n_spans and kept_sha256 of the remaining bytes. With `words` there are also n_passages and n_passage_words: maximal
    passages of at least so many words that occur elsewhere, whatever their bytes, and the words in them; nothing is
    taken out for these. Null texts are empty; texts under `length` bytes stay; repeated rows are copies of each other;
    an empty table gives none. Other columns pass through, whatever they are called.
    """
    added = ["n_bytes", "n_removed", "n_spans", *(["n_passages", "n_passage_words"] if words else [])]
    keep = ["doc_id"] if digest else [c for c in docs.columns if c not in (*added, "spans")]
    carry = [c for c in keep if c != text]
    d = _prepared(docs, text, carry)
    with Scratch() as hold:
        found = _listed(repeated_starts(d, length, hold), "b")
        if words:
            found = found.union(_listed(repeated_starts(d, words, hold, WordLine), "w"))
        run = F.struct("lo", "cnt")
        of = lambda kind: F.collect_list(F.when(F.col("kind") == kind, run)).alias(f"{kind}_runs")
        starts = kept(found.groupBy("th", "n_bytes").agg(of("b"), of("w")), "starts")
    joined = d.join(starts, ["th", "n_bytes"], "left").drop("th")
    fixed_names = [f"_c{k}" for k in range(len(carry))]

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in slices(batches, limit=HELD):
            left, removed, spans, passages = [], [], [], []
            for x, runs, more in zip(whole(b.column("text")).cast(pa.binary()).to_pylist(), b.column("b_runs").to_pylist(), b.column("w_runs").to_pylist(), strict=True):
                s = _covered(runs, length)
                if s:
                    edges = [0, *[e for ab in s for e in ab], len(x)]
                    x = b"".join(x[a:e] for a, e in zip(edges[::2], edges[1::2], strict=True))
                left.append(x)
                removed.append(sum(e - a for a, e in s))
                spans.append([{"lo": a, "hi": e} for a, e in s])
                passages.append(_covered(more, words) if words else [])
            sums = [removed, list(map(len, spans)), *([list(map(len, passages)), [sum(e - a for a, e in s) for s in passages]] if words else [])]
            fixed = [b.column("n_bytes").cast(pa.int64()), *[pa.array(x, pa.int64()) for x in sums]]
            own = [b.column(c) for c in fixed_names]
            if digest:
                yield pa.RecordBatch.from_arrays([*own, *fixed[:3], pa.array([hashlib.sha256(x).hexdigest() for x in left], pa.string()), *fixed[3:]], [*fixed_names, *added[:3], "kept_sha256", *added[3:]])
            else:
                kind = pa.list_(pa.struct([("lo", pa.int32()), ("hi", pa.int32())]))
                texts = pa.array([x.decode("utf-8", "ignore") for x in left], pa.string())
                yield pa.RecordBatch.from_arrays([*own, texts, *fixed, pa.array(spans, kind)], [*fixed_names, "_text", *added, "spans"])

    kinds = {f.name: f.dataType.simpleString() for f in joined.schema.fields}
    head = "".join(f"{c} {kinds[c]}, " for c in fixed_names)
    longs = lambda names: ", ".join(f"{c} long" for c in names)
    if digest:
        out = mapped(joined, cut, f"{head}{longs(added[:3])}, kept_sha256 string" + (f", {longs(added[3:])}" if words else ""))
        return out.withColumnRenamed("_c0", "doc_id")
    out = mapped(joined, cut, f"{head}_text string, {longs(added)}, spans array<struct<lo:int,hi:int>>")
    place = {c: f"_c{k}" for k, c in enumerate(carry)} | {text: "_text"}
    return out.select(*[F.col(place[c]).alias(c) for c in keep], *added, "spans")
