"""Byte-pair encoding by speculation: longest matches are proposed, all adjacent pairs are verified at once, and only
words with a pair that fails are merged exactly."""

from __future__ import annotations

import hashlib
import heapq
import json
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame

from .arrow_text import SLICE, Memo, slices, whole
from .shared import mapped

NEVER = 1 << 40


def byte_letters() -> list[str]:
    """The printable stand-in of each byte in byte-level vocabularies: printable Latin-1 stands for itself, the rest
    get the code points from 256 on."""
    own = [*range(33, 127), *range(161, 173), *range(174, 256)]
    rest = iter(range(256, 512))
    return [chr(b) if b in own else chr(next(rest)) for b in range(256)]


class Tables:
    """What a vocabulary file says, as arrays: built once on the driver, sent to the executors."""

    def __init__(self, spec: str):
        j = json.loads(spec)
        model = j["model"]
        self.end = model["end_of_word_suffix"] or ""
        self.vocab: dict[str, int] = dict(model["vocab"])
        self.special = {t["content"]: t["id"] for t in j["added_tokens"]}
        self.size = max([*self.vocab.values(), *self.special.values()]) + 1
        self.splitter = json.dumps(j | {"added_tokens": [], "truncation": None, "padding": None, "model": model | {"vocab": {}, "merges": []}})
        self.strings = [""] * self.size
        for s, i in [*self.vocab.items(), *self.special.items()]:
            self.strings[i] = s
        merges = [tuple(m) if isinstance(m, list) else tuple(m.split(" ")) for m in model["merges"]]
        rules = [(self.vocab[a], self.vocab[b], self.vocab[a + b]) for a, b in merges]
        left, right, out = (np.array(x, np.int64) for x in zip(*rules, strict=True))
        key = left * self.size + right
        order = np.argsort(key, kind="stable")
        self.keys, self.ranks, self.merged = key[order], order.astype(np.int64), out[order]
        self.rule = {int(k): (r, int(o)) for r, (k, o) in enumerate(zip(key, out, strict=True))}
        # The last merge of each token, as exact merging of its own letters makes it; -1 for single letters.
        self.left, self.right, self.rank = (np.full(self.size, v, np.int64) for v in (-1, -1, -1))
        self.sound = np.zeros(self.size, bool)
        for s, i in self.vocab.items():
            letters = self.letters(s)
            if len(letters) == 1:
                self.sound[i] = letters[0] == i
                continue
            trace: list[tuple[int, int, int]] = []
            if None not in letters and self.merge(letters, trace) == [i]:
                self.left[i], self.right[i], self.rank[i] = trace[-1]
                self.sound[i] = True
        deep = self.sound & (self.rank >= 0)
        self.sound[deep] &= np.maximum(self.rank[self.left[deep]], self.rank[self.right[deep]]) < self.rank[deep]
        self.longest: dict[str, int] = {}
        for s, i in self.vocab.items():
            if self.sound[i]:
                bare = s.removesuffix(self.end) if self.end else s
                for head in (bare[:1], bare[:2], bare[:3], bare[:4], bare[:5]):
                    self.longest[head] = max(self.longest.get(head, 0), len(bare))
        self.known = {s: i for s, i in self.vocab.items() if self.sound[i]}

    def letters(self, token: str) -> list[int]:
        """Ids of a token's single letters, the last with the end mark if the token has it."""
        bare = token[: -len(self.end)] if self.end and token.endswith(self.end) and len(token) > len(self.end) else token
        parts = list(bare)
        if bare is not token:
            parts[-1] += self.end
        return [self.vocab.get(p) for p in parts]

    def merge(self, ids: list[int], trace: list | None = None) -> list[int]:
        """Exact merging: always the pair of least rank, the leftmost of these. Short words scan, long ones keep a heap."""
        n = len(ids)
        if n <= 48 and trace is None:
            return self._merge_short(ids)
        ids, after, before, alive = list(ids), list(range(1, n + 1)), list(range(-1, n - 1)), [True] * n
        heap = []

        def offer(i: int) -> None:
            j = after[i]
            if j < n and (r := self.rule.get(ids[i] * self.size + ids[j])):
                heapq.heappush(heap, (r[0], i, ids[i], ids[j], r[1]))

        for i in range(n - 1):
            offer(i)
        while heap:
            rank, i, a, b, out = heapq.heappop(heap)
            j = after[i] if alive[i] else n
            if j >= n or ids[i] != a or ids[j] != b:
                continue
            if trace is not None:
                trace.append((a, b, rank))
            ids[i], alive[j], after[i] = out, False, after[j]
            if after[j] < n:
                before[after[j]] = i
            if before[i] >= 0:
                offer(before[i])
            offer(i)
        return [t for t, x in zip(ids, alive, strict=True) if x]

    def _merge_short(self, ids: list[int]) -> list[int]:
        ids, size, rule, never = list(ids), self.size, self.rule, (NEVER, -1)
        rules = [rule.get(a * size + b, never) for a, b in zip(ids, ids[1:], strict=False)]
        while rules and (least := min(rules))[1] >= 0:
            i = rules.index(least)
            ids[i] = least[1]
            del ids[i + 1], rules[i]
            if i < len(rules):
                rules[i] = rule.get(ids[i] * size + ids[i + 1], never)
            if i:
                rules[i - 1] = rule.get(ids[i - 1] * size + ids[i], never)
        return ids

    def rank_of(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        key = a * self.size + b
        at = np.minimum(np.searchsorted(self.keys, key), len(self.keys) - 1)
        return np.where(self.keys[at] == key, self.ranks[at], NEVER)

    def compatible(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        """Whether merging the letters of a and b together never joins them across the border.

        All pairs are taken back in time together: the piece beside the border that was formed last is split again,
        and at each point the border pair must not have had a rule that would have come before that formation. Of
        equal ranks the left one comes first.
        """
        fine, live = np.ones(len(a), bool), np.arange(len(a))
        x, y, limit, of_b = a.copy(), b.copy(), np.full(len(a), NEVER), np.zeros(len(a), bool)
        while len(live):
            r = self.rank_of(x, y)
            bad = (r < limit) | ((r == limit) & of_b & (r < NEVER))
            fine[live[bad]] = False
            rx, ry = self.rank[x], self.rank[y]
            on = ~bad & ((rx >= 0) | (ry >= 0))
            live, x, y, rx, ry = live[on], x[on], y[on], rx[on], ry[on]
            of_b = ry >= rx
            limit = np.maximum(rx, ry)
            x, y = np.where(of_b, x, self.right[x]), np.where(of_b, self.left[y], y)
        return fine


class Codec:
    """Encodes and decodes as the vocabulary's own library does, without special tokens being added."""

    #: Words of ASCII text; other text is lower-cased and split by the library itself, whose Unicode tables count.
    PIECES = re.compile(r"\n|'s|'t|'re|'ve|'m|'ll|'d|[a-z]+|[0-9]|[^ \t\n\x0b\x0c\ra-z0-9]+")

    def __init__(self, tables: Tables, limit: int = 250_000):
        from tokenizers import Tokenizer

        self.t = tables
        self.splitter = Tokenizer.from_str(tables.splitter)
        self.byte = {b: c for b, c in enumerate(byte_letters()) if b < 128 and chr(b) != c}
        self.words = Memo(self.learn, limit)
        self.memo = Memo(self.chunks, limit)
        self.marks = re.compile("(" + "|".join(map(re.escape, sorted(tables.special, key=len, reverse=True))) + ")") if tables.special else None
        self.tokens = pa.array(tables.strings)
        self.decimals = pa.array([str(i) for i in range(tables.size)])
        self.exact = self.proposed = 0

    def split(self, chunks: list[str]) -> tuple[list[str], np.ndarray]:
        """The words of chunks without ASCII white space, in byte letters and one after the other, and each one's count."""
        counts, words = np.zeros(len(chunks), np.int64), [[] for _ in chunks]
        plain = [i for i, c in enumerate(chunks) if c.isascii()]
        k, own = 0, words[plain[0]] if plain else None
        for w in self.PIECES.findall("\n".join(chunks[i] for i in plain).lower()):
            if w == "\n":
                k += 1
                own = words[plain[k]]
            else:
                own.append(w.translate(self.byte))
        rest = [i for i, c in enumerate(chunks) if not c.isascii()]
        normal = [self.splitter.normalizer.normalize_str(chunks[i]) for i in rest]
        ends = np.cumsum(np.fromiter(map(len, normal), np.int64, len(normal)) + 1)
        pieces = self.splitter.pre_tokenizer.pre_tokenize_str(" ".join(normal)) if rest else []
        at = np.searchsorted(ends, np.fromiter((p[1][0] for p in pieces), np.int64, len(pieces)), side="right")
        for (w, _), k in zip(pieces, at.tolist(), strict=True):
            words[rest[k]].append(w)
        counts[:] = np.fromiter(map(len, words), np.int64, len(words))
        return [w for own in words for w in own], counts

    def propose(self, word: str) -> list[int] | None:
        """Greedy longest matches over the word's byte letters; None if a letter is missing."""
        known, longest, end, n, at, out = self.t.known, self.t.longest, self.t.end, len(word), 0, []
        while at < n:
            most = longest.get(word[at : at + 5]) or longest.get(word[at : at + 4]) or longest.get(word[at : at + 3]) or longest.get(word[at : at + 2]) or 1
            for k in range(min(at + most, n), at, -1):
                i = known.get(word[at:] + end if k == n else word[at:k])
                if i is not None:
                    out.append(i)
                    at = k
                    break
            else:
                return None
        return out

    def learn(self, letters: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """Token ids of new words in byte letters, and their counts."""
        tokens = [self.propose(w) for w in letters]
        self.proposed += len(letters)
        lengths = np.fromiter((len(t or ()) for t in tokens), np.int64, len(tokens))
        flat = np.fromiter((i for t in tokens for i in t or ()), np.int64, int(lengths.sum()))
        owner = np.repeat(np.arange(len(tokens)), lengths)
        inner = np.flatnonzero(owner[1:] == owner[:-1]) if len(flat) else np.zeros(0, np.int64)
        keys, back = np.unique(flat[inner] * self.t.size + flat[inner + 1], return_inverse=True)
        failed = np.fromiter((t is None for t in tokens), bool, len(tokens))
        failed[owner[inner[~self.t.compatible(keys // self.t.size, keys % self.t.size)[back]]]] = True
        again = np.flatnonzero(failed)
        self.exact += len(again)
        for i in again:
            tokens[i] = self.t.merge([x for x in self.t.letters(letters[i] + self.t.end) if x is not None])
            lengths[i] = len(tokens[i])
        return np.fromiter((i for t in tokens for i in t), np.int32, int(lengths.sum())), lengths

    def chunks(self, chunks: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """Token ids of new runs without white space, and their counts: special tokens in them, and words by the pattern."""
        odd = {i: self.marks.split(c) for i, c in enumerate(chunks) if "<|" in c and self.marks and self.marks.search(c)}
        words, counts = self.split(["" if i in odd else c for i, c in enumerate(chunks)])
        flat, ends = self.words.gather(self.words.places(words))
        upto = np.concatenate([[0], ends])[np.cumsum(counts)] if len(chunks) else np.zeros(0, np.int64)
        lengths = np.diff(np.concatenate([[0], upto]))
        if not odd:
            return flat, lengths
        parts = np.split(flat, upto[:-1])
        for i, pieces in odd.items():
            ids = [np.array([self.t.special[p]]) if k % 2 else self.words.gather(self.words.places(self.split([p])[0]))[0] for k, p in enumerate(pieces)]
            parts[i] = np.concatenate(ids)
            lengths[i] = len(parts[i])
        return np.concatenate(parts), lengths

    def forget(self) -> None:
        """Drops the remembered words."""
        self.words.clear()
        self.memo.clear()

    def encode(self, texts: pa.Array) -> pa.ListArray:
        flat, edges = self.memo.rows(texts, fold=True)
        return pa.ListArray.from_arrays(pa.array(edges.astype(np.int32)), pa.array(flat))

    def _joined(self, ids: pa.ListArray, strings: pa.Array) -> pa.Array:
        return pc.binary_join(pa.ListArray.from_arrays(ids.offsets, strings.take(ids.values)), " ")

    def decode(self, ids: pa.ListArray) -> pa.Array:
        """Tokens joined by a space: the vocabulary names no decoder, and special tokens stay."""
        return self._joined(ids, self.tokens)

    def written(self, ids: pa.ListArray) -> pa.Array:
        return self._joined(ids, self.decimals)


_codecs: dict[int, Codec] = {}


def _codec(shared) -> Codec:
    """The codec of a broadcast vocabulary, one for each Python worker."""
    if shared.id not in _codecs:
        _codecs.clear()
        _codecs[shared.id] = Codec(shared.tables)
    return _codecs[shared.id]


class _Shared:
    """A vocabulary's tables as a broadcast of fixed size (the file's, about 10 MB)."""

    def __init__(self, spark, path: str):
        with open(path, encoding="utf-8") as f:
            self.value = spark.sparkContext.broadcast(Tables(f.read()))
        self.id = self.value.id if hasattr(self.value, "id") else id(self.value)

    @property
    def tables(self) -> Tables:
        return self.value.value

    def __getstate__(self):
        return {"value": self.value, "id": self.id}


def encode(docs: DataFrame, path: str, text: str = "text") -> DataFrame:
    """`docs` with `ids array<int>`, the whole text's token ids; a null or empty text has none.

    Repeated rows are encoded alike; an empty table gives none. Columns of the same name are replaced; others pass through. No shuffle: each batch of texts is coded in its task.
    """
    shared = _Shared(docs.sparkSession, path)
    docs = docs.drop("ids")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        codec = _codec(shared)
        for b in slices(batches, text):
            yield pa.RecordBatch.from_arrays([*b.columns, codec.encode(whole(b.column(text)))], [*b.schema.names, "ids"])
        codec.forget()

    return mapped(docs, run, ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in docs.schema) + ", ids array<int>")


def decode(encoded: DataFrame, path: str, ids: str = "ids") -> DataFrame:
    """`encoded` with `decoded`, the text of its ids; null or no ids give an empty text. Repeated rows are decoded alike;
    an empty table gives none. A column of the same name is replaced; others pass through."""
    shared = _Shared(encoded.sparkSession, path)
    encoded = encoded.drop("decoded")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        codec = _codec(shared)
        for b in batches:
            for at in range(0, b.num_rows, 256):
                part = b.slice(at, 256)
                rows = pa.array([x or [] for x in part.column(ids).to_pylist()], pa.list_(pa.int32()))
                yield pa.RecordBatch.from_arrays([*part.columns, codec.decode(rows)], [*part.schema.names, "decoded"])

    return mapped(encoded, run, ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in encoded.schema) + ", decoded string")


def digests(docs: DataFrame, path: str, text: str = "text") -> DataFrame:
    """Encodes and decodes each whole text in one pass: doc_id, n_tokens, ids_sha256, decoded_sha256."""
    shared = _Shared(docs.sparkSession, path)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        codec = _codec(shared)
        sha = lambda a: pa.array([hashlib.sha256(x).hexdigest() for x in a.cast(pa.binary()).to_pylist()], pa.string())
        for b in slices(batches, "text", 2 * SLICE):
            ids = codec.encode(whole(b.column("text")))
            counts = pc.list_value_length(ids).cast(pa.int64())
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), counts, sha(codec.written(ids)), sha(codec.decode(ids))], ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"])
        codec.forget()

    kind = docs.schema["doc_id"].dataType.simpleString()
    return mapped(docs.select("doc_id", docs[text].alias("text")), run, f"doc_id {kind}, n_tokens long, ids_sha256 string, decoded_sha256 string")
