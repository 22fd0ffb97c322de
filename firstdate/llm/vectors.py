"""Sums of fixed-size integer vectors over all tasks of a job.

Each task emits its vector once, as blocks; the blocks are summed by streaming tasks that hold one
accumulator for each block, so no group is ever gathered.  The result has a fixed size and goes to the
driver, whatever the size of the input.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from . import kernel as K

BLOCK = 1 << 12


def summed(df: DataFrame, size: int, add: Callable[[pa.RecordBatch, np.ndarray], None]) -> np.ndarray:
    """int64 vector of ``size``; add(batch, vector) adds one Arrow batch of ``df`` to a task's vector."""

    def partial(batches: Iterator[pa.RecordBatch]):
        total = np.zeros(size, np.int64)
        for batch in batches:
            if batch.num_rows:
                add(batch, total)
        blocks = [b for b in range(0, size, BLOCK) if total[b : b + BLOCK].any()]
        for b in blocks:
            part = total[b : b + BLOCK]
            part = part.astype(np.uint32 if part.max() < 2**32 else np.int64)
            yield pa.RecordBatch.from_arrays([pa.array([b // BLOCK], pa.int32()), pa.array([part.tobytes()], pa.binary())], ["block", "part"])

    def merge(batches: Iterator[pa.RecordBatch]):
        held: dict[int, np.ndarray] = {}
        for batch in batches:
            for b, raw in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                raw, width = raw.as_py(), min(BLOCK, size - b * BLOCK)
                got = np.frombuffer(raw, np.uint32 if len(raw) == 4 * width else np.int64).astype(np.int64)
                held[b] = held[b] + got if b in held else got
        if held:
            yield pa.RecordBatch.from_arrays([pa.array(list(held), pa.int32()), pa.array([v.tobytes() for v in held.values()], pa.binary())], ["block", "part"])

    n = min(32, -(-size // BLOCK))
    out = np.zeros(size, np.int64)
    shape = "block int, part binary"
    for row in df.mapInArrow(K.tidy(partial), shape).repartition(n, "block").mapInArrow(K.tidy(merge), shape).collect():
        out[row[0] * BLOCK : row[0] * BLOCK + len(row[1]) // 8] = np.frombuffer(row[1], np.int64)
    return out
