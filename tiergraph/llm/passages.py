"""Removal of repeated passages of words, whatever their length in bytes: `repeats` with words as units."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .arrow_text import slices, whole
from .repeats import HELD, WordLine, _prepared, located, repeated_starts
from .shared import Scratch, kept, mapped


def remove_passages(docs: DataFrame, width: int = 51, text: str = "text") -> DataFrame:
    """`docs` without the words of `text` that windows of `width` words found elsewhere cover, each with the space after.

    A word is a run of anything but ASCII white space, as it stands; passages that differ in white space alone are equal.
    A window counts as repeated if it starts anywhere else, in the same text or another; none crosses texts. Adds
    n_removed, the bytes cut. Null texts are empty; shorter texts stay; repeated rows are copies of each other; an empty
    table gives none. Other columns pass through, whatever they are called.
    """
    keep = [c for c in docs.columns if c != "n_removed"]
    carry = [c for c in keep if c != text]
    d = _prepared(docs, text, carry)
    with Scratch() as hold:
        found = repeated_starts(d, width, hold, WordLine)
        starts = kept(found.groupBy("th", "n_bytes").agg(F.collect_list(F.struct("lo", "cnt")).alias("runs")), "starts")
    joined = d.join(starts, ["th", "n_bytes"], "left").drop("th", "n_bytes")
    own = [f"_c{k}" for k in range(len(carry))]

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in slices(batches, limit=HELD):
            texts = whole(b.column("text"))
            left, removed = [], []
            for x, runs in zip(texts.cast(pa.binary()).to_pylist(), b.column("runs").to_pylist(), strict=True):
                if runs:
                    data = np.frombuffer(x, np.uint8)
                    starts, _, _ = located(data, np.array([0, len(x)]))
                    depth = np.zeros(len(starts) + 1, np.int64)
                    np.add.at(depth, [r["lo"] for r in runs], 1)
                    np.add.at(depth, [r["lo"] + r["cnt"] - 1 + width for r in runs], -1)
                    gone = np.zeros(len(x), bool)
                    gone[starts[0] :] = np.repeat(np.cumsum(depth)[:-1] > 0, np.diff(np.append(starts, len(x))))
                    x = data[~gone].tobytes()
                    removed.append(int(gone.sum()))
                else:
                    removed.append(0)
                left.append(x)
            yield pa.RecordBatch.from_arrays([*[b.column(c) for c in own], pa.array([x.decode() for x in left], pa.string()), pa.array(removed, pa.int64())], [*own, "_text", "n_removed"])

    kinds = {f.name: f.dataType.simpleString() for f in joined.schema.fields}
    out = mapped(joined, cut, "".join(f"{c} {kinds[c]}, " for c in own) + "_text string, n_removed long")
    place = {c: f"_c{k}" for k, c in enumerate(carry)} | {text: "_text"}
    return out.select(*[F.col(place[c]).alias(c) for c in keep], "n_removed")
