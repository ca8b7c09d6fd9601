"""Bitmaps over a column of longs: they grow with its values up to a size that can be sent.

A set slot means that a value may be present, a clear one that it is absent.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tracemine.llm.common import packed, stage

#: Slots of a block, the unit that tasks hand on.
BLOCK_BITS = 16


#: Most slots of a bitmap: 2**31 bits are 256 MB.
MOST_BITS = 31


def bits_for(n: int, least: int) -> int:
    """Slots for ``n`` values so that few others share theirs, within what tasks can receive."""
    return min(max(least, (8 * max(n, 1)).bit_length()), MOST_BITS)


def slots(values: np.ndarray, bits: int) -> np.ndarray:
    """Slot of each value: the top bits of a multiplicative hash."""
    x = np.ascontiguousarray(values, np.int64).view(np.uint64) * np.uint64(0x9E3779B97F4A7C15)
    return (x >> np.uint64(64 - bits)).astype(np.int64)


def test(flags: np.ndarray, values: np.ndarray, bits: int) -> np.ndarray:
    slot = slots(values, bits)
    return (flags[slot >> 3] >> (7 - (slot & 7)).astype(np.uint8)) & 1 > 0


def _fold(bits: int):
    def fold(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: dict[int, np.ndarray] = {}
        for b in batches:
            slot = np.unique(slots(b["v"].to_numpy(), bits))
            block = slot >> BLOCK_BITS
            edge = np.flatnonzero(np.r_[True, block[1:] != block[:-1], True]) if len(block) else np.zeros(0, int)
            for lo, hi in zip(edge[:-1], edge[1:], strict=True):
                flags = seen.setdefault(int(block[lo]), np.zeros(1 << BLOCK_BITS, bool))
                flags[slot[lo:hi] & ((1 << BLOCK_BITS) - 1)] = True
        for k in sorted(seen):
            yield _row(k, np.packbits(seen[k]))

    return fold


def _row(block: int, flags: np.ndarray) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array([block], pa.int32()), pa.array([zlib.compress(flags.tobytes(), 1)], pa.binary())], names=["block", "flags"])


def _unpack(packed: bytes) -> np.ndarray:
    return np.frombuffer(zlib.decompress(packed), np.uint8)


def _merge(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    seen: dict[int, np.ndarray] = {}
    for b in batches:
        for block, packed in zip(b["block"].to_pylist(), b["flags"].to_pylist(), strict=True):
            flags = _unpack(packed)
            seen[block] = seen[block] | flags if block in seen else flags
    for k in sorted(seen):
        yield _row(k, seen[k])


#: Values that a task folds at least.
FOLDED = 1_000_000
#: Tasks whose bitmaps the driver may unite itself.
FEW = 16


def bitmap(df: DataFrame, column: str, bits: int) -> np.ndarray:
    """Packed flags of the slots that ``column`` takes: 2**bits bits on the driver.

    Tasks fold their own values first, so what is shuffled does not depend on hot values.
    ``df`` is read twice and should be a checkpoint.
    """
    values = df.select(F.col(column).cast("long").alias("v")).where("v IS NOT NULL")
    rows = values.count()
    folded = stage(packed(values, rows, FOLDED), _fold(bits), "block int, flags binary", None)
    if rows // FOLDED >= FEW:
        folded = stage(folded.repartition(FEW, "block"), _merge, "block int, flags binary")
    out = np.zeros((1 << (bits - BLOCK_BITS), 1 << (BLOCK_BITS - 3)), np.uint8)
    for r in folded.toLocalIterator():
        out[r["block"]] |= _unpack(r["flags"])
    return out.reshape(-1)
