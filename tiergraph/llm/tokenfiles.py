"""Token ids as flat files of unsigned integers with 64-bit document offsets, read back by memory mapping.

A corpus is a folder: `part-00000.tokens` holds ids of 2 or 4 bytes, little-endian, documents in ascending order of
doc_id from part to part; `part-00000.offsets` holds n + 1 numbers of 8 bytes, where each document begins in its part
and the end; `part-00000.docs` the n doc_ids of 8 bytes (the least such number stands for a null one).
`manifest.json` names the id width and, for each part, its documents, its ids and its base: the ids of all parts before.
"""

from __future__ import annotations

import json
import os
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .arrow_text import SLICE, Memo, slices, whole
from .shared import mapped, new_path

NULL_ID = np.iinfo(np.int64).min


def _store(where: str):
    """File system and path of a folder, a local path or any URI that Arrow knows."""
    from pyarrow import fs

    if "://" not in where and not where.startswith("file:"):
        return fs.LocalFileSystem(), where
    return fs.FileSystem.from_uri(where.replace("file:/", "file:///", 1) if where.startswith("file:/") and not where.startswith("file://") else where)


def _put(where: str, name: str, tag: str, pieces: list[np.ndarray]) -> None:
    """Writes under a name of this attempt and renames, so that a lost or doubled task leaves one whole file."""
    store, path = _store(where)
    with store.open_output_stream(f"{path}/.{name}.{tag}") as out:
        for x in pieces:
            out.write(np.ascontiguousarray(x).data)
    store.move(f"{path}/.{name}.{tag}", f"{path}/{name}")


def open_numbers(where: str, name: str, kind) -> np.ndarray:
    """A file of numbers: memory-mapped where it is local, else read."""
    store, path = _store(where)
    if store.type_name == "local":
        full = f"{path}/{name}"
        return np.memmap(full, kind, "r") if os.path.getsize(full) else np.zeros(0, kind)
    with store.open_input_file(f"{path}/{name}") as f:
        return np.frombuffer(f.read(), kind)


class _Library:
    """The tokenizers library on whole texts, or word by word with a memory of words (see `folded` for what a word is)."""

    def __init__(self, spec: str, by_word: bool):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.tokenizer, self.by_word = Tokenizer.from_str(spec), by_word
        self.tokenizer.no_padding()
        self.tokenizer.no_truncation()
        self.model = self.tokenizer.model
        self.memo = Memo(self.words)

    def words(self, strings: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """Ids of distinct words. Small ASCII letters pass the normalizer and the splitter as they are, so such words go
        to the library's model at once."""
        ids: list = [[t.id for t in self.model.tokenize(s)] if s.isascii() and s.isalpha() and s.islower() else None for s in strings]
        others = [i for i, x in enumerate(ids) if x is None]
        flat, lengths = self.coded([strings[i] for i in others])
        for i, part in zip(others, np.split(flat, np.cumsum(lengths)[:-1]) if others else [], strict=True):
            ids[i] = part.tolist()
        lengths = np.fromiter(map(len, ids), np.int64, len(ids))
        return np.fromiter((t for x in ids for t in x), np.int32, int(lengths.sum())), lengths

    def coded(self, strings: list[str]) -> tuple[np.ndarray, np.ndarray]:
        run = getattr(self.tokenizer, "encode_batch_fast", self.tokenizer.encode_batch)
        ids = [e.ids for e in run(strings, add_special_tokens=False)]
        lengths = np.fromiter(map(len, ids), np.int64, len(ids))
        return np.fromiter((t for x in ids for t in x), np.int32, int(lengths.sum())), lengths

    def rows(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        if self.by_word:
            return self.memo.rows(texts, fold=True)
        flat, lengths = self.coded(texts.to_pylist())
        return flat, np.concatenate([[0], np.cumsum(lengths)])


_libraries: dict = {}


def write_tokens(docs: DataFrame, path: str, where: str, end_id: int | None = None, by_word: bool = False, text: str = "text") -> dict:
    """Encodes every whole text with the vocabulary file at `path` and writes the folder `where`; returns the manifest.

    `by_word` encodes each distinct word once and is for vocabularies that fold case, drop white space and end words
    at full stops and commas. Null texts are empty; `end_id` follows each document. Rows of equal doc_id follow
    the order of their texts. An empty table gives parts without documents. One range shuffle by doc_id; the driver
    gets one row for each part, from which the bases are summed.
    """
    spark = docs.sparkSession
    with open(path, encoding="utf-8") as f:
        spec = f.read()
    width = np.dtype("<u2" if len(json.loads(spec)["model"]["vocab"]) + len(json.loads(spec)["added_tokens"]) <= 1 << 16 else "<u4")
    shared = spark.sparkContext.broadcast(spec)
    store, folder = _store(where)
    store.create_dir(folder, recursive=True)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        task = TaskContext.get()
        part, tag = task.partitionId(), f"{task.taskAttemptId()}"
        key = (hash(shared.value), by_word)
        if key not in _libraries:
            _libraries.clear()
            _libraries[key] = _Library(shared.value, by_word)
        library, name = _libraries[key], f"part-{part:05d}"
        store, folder = _store(where)
        at, offsets, ids = 0, [np.zeros(1, "<u8")], [np.zeros(0, "<i8")]
        with store.open_output_stream(f"{folder}/.{name}.tokens.{tag}") as out:
            for b in slices(batches, "text", 2 * SLICE):
                flat, edges = library.rows(whole(b.column("text")))
                if end_id is not None:
                    flat = np.insert(flat, edges[1:], end_id)
                    edges = edges + np.arange(len(edges))
                out.write(flat.astype(width).data)
                offsets.append((at + edges[1:]).astype("<u8"))
                ids.append(b.column("doc_id").cast(pa.int64()).fill_null(NULL_ID).to_numpy(zero_copy_only=False).astype("<i8"))
                at += len(flat)
        store.move(f"{folder}/.{name}.tokens.{tag}", f"{folder}/{name}.tokens")
        _put(where, f"{name}.offsets", tag, offsets)
        _put(where, f"{name}.docs", tag, ids)
        yield pa.RecordBatch.from_pydict({"part": [part], "docs": [sum(map(len, ids))], "tokens": [at]})

    n = int(spark.conf.get("spark.sql.shuffle.partitions"))
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col(text).alias("text"))
    placed = rows.repartitionByRange(n, "doc_id").sortWithinPartitions("doc_id", "text")
    parts = {r["part"]: r for r in mapped(placed, run, "part long, docs long, tokens long").collect()}
    counts = [(parts[k]["docs"], parts[k]["tokens"]) for k in sorted(parts)]
    bases = [0, *np.cumsum([t for _, t in counts]).tolist()]
    manifest = {"bytes_per_id": width.itemsize, "end_id": end_id, "parts": [{"name": f"part-{k:05d}", "docs": d, "tokens": t, "base": b} for k, (d, t), b in zip(sorted(parts), counts, bases, strict=False)]}
    with store.open_output_stream(f"{folder}/manifest.json") as out:
        out.write(json.dumps(manifest).encode())
    return manifest


def read_tokens(spark: SparkSession, where: str) -> DataFrame:
    """The documents of a token folder: doc_id, start, n_tokens, ids_crc32 (of the ids as unsigned 32-bit little-endian)."""
    store, folder = _store(where)
    with store.open_input_file(f"{folder}/manifest.json") as f:
        manifest = json.loads(f.read())
    parts, kind = manifest["parts"], f"<u{manifest['bytes_per_id']}"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for k in b.column(0).to_pylist():
                part = parts[k]
                tokens, offsets, ids = (open_numbers(where, f"{part['name']}.{x}", t) for x, t in (("tokens", kind), ("offsets", "<u8"), ("docs", "<i8")))
                for at in range(0, len(ids), 4096):
                    own, edges = ids[at : at + 4096], offsets[at : at + 4097].astype(np.int64)
                    crc = [zlib.crc32(tokens[s:e].astype("<u4").data) for s, e in zip(edges, edges[1:], strict=False)]
                    yield pa.RecordBatch.from_arrays([pa.array(own, mask=own == NULL_ID), pa.array(edges[:-1] + part["base"]), pa.array(np.diff(edges)), pa.array(crc, pa.int64())], ["doc_id", "start", "n_tokens", "ids_crc32"])

    return mapped(spark.range(0, len(parts), 1, max(1, len(parts))), run, "doc_id long, start long, n_tokens long, ids_crc32 long")


def tokenize_to_files(docs: DataFrame, path: str, end_id: int = 1, by_word: bool = True) -> DataFrame:
    """Writes the corpus into a new folder of the shared one and reads it back."""
    where = new_path(docs.sparkSession, "tokens")
    write_tokens(docs, path, where, end_id, by_word)
    return read_tokens(docs.sparkSession, where)
