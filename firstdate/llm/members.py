"""Filters of fixed size for 64-bit keys: they spare rows a shuffle, and the exact join comes after them."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from ..functions.ship import Shared
from . import kernel as K

#: Bits of a filter; beyond a few million keys it lets more rows through, which costs time and no result.
BITS = 1 << 26
_PART = 4096


def _place(keys: np.ndarray, bits: int) -> tuple[np.ndarray, np.ndarray]:
    at = keys.view(np.uint64) & np.uint64(bits - 1)
    return (at >> np.uint64(6)).astype(np.int64), np.uint64(1) << (at & np.uint64(63))


class Members:
    """Bits of the keys that were put in."""

    def __init__(self, words: np.ndarray):
        self.words = words

    def of(self, keys: np.ndarray) -> np.ndarray:
        """Mask of the keys that may be members; none that is a member is missed."""
        at, bit = _place(np.ascontiguousarray(keys), len(self.words) * 64)
        return (self.words[at] & bit) != 0


def members(keys: DataFrame, bits: int = BITS) -> Shared:
    """Shared filter of the first column of ``keys``, well-spread 64-bit values; tasks send only parts that have a bit."""
    size = bits // 64

    def partial(batches):
        total = np.zeros(size, np.uint64)
        for batch in batches:
            if batch.num_rows:
                np.bitwise_or.at(total, *_place(batch.column(0).to_numpy(zero_copy_only=False), bits))
        for b in range(0, size, _PART):
            if total[b : b + _PART].any():
                yield pa.RecordBatch.from_arrays([pa.array([b], pa.int32()), pa.array([total[b : b + _PART].tobytes()], pa.binary())], ["block", "part"])

    def merge(batches):
        held = {}
        for batch in batches:
            for b, raw in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                got = np.frombuffer(raw.as_py(), np.uint64)
                held[b] = held[b] | got if b in held else got
        if held:
            yield pa.RecordBatch.from_arrays([pa.array(list(held), pa.int32()), pa.array([v.tobytes() for v in held.values()], pa.binary())], ["block", "part"])

    out, shape = np.zeros(size, np.uint64), "block int, part binary"
    for row in keys.coalesce(32).mapInArrow(K.tidy(partial), shape).repartition(16, "block").mapInArrow(K.tidy(merge), shape).collect():
        got = np.frombuffer(row[1], np.uint64)
        out[row[0] : row[0] + len(got)] = got
    return Shared(keys.sparkSession, Members(out))


def kept(df: DataFrame, column: str, found: Shared, inside: bool = True) -> DataFrame:
    """Rows whose key may be a member, or those whose key is surely none."""
    at = df.columns.index(column)

    def run(batches):
        for batch in batches:
            yield batch.filter(pa.array(found.value.of(batch.column(at).to_numpy(zero_copy_only=False)) == inside))

    return df.mapInArrow(K.tidy(run), df.schema)
