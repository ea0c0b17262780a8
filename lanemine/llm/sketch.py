"""A count-min sketch over a whole table, built in two map-reduce steps and kept as bits.

Each task counts its own keys and sends, for every slice of every row of the sketch, the sorted cells
that it hit (gaps as bytes, some 1.3 bytes a cell). A reducer adds the partitions' counts of a slice,
saturating at two. What is left is one bit a cell: "two or more". The estimate of a key is the minimum over
the rows, so it never falls below the true count and a key met twice is never lost.

The merged bits are broadcast. Their size is set by the caller's estimate of the number of keys and is
at most ``MOST_CELLS`` bits in all (128 MB). Beyond some 10^9 keys the cells fill up: the filter then
lets more keys through to the exact step, and still loses none.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from lanemine.llm.common import mixed, odd_constants

MOST_CELLS = 1 << 30
ROWS = 2
SLICE = 1 << 20
FLUSH = 500_000


def cells_for(keys: float) -> int:
    """Cells a row: a power of two, five times the keys, within the bound."""
    return min(MOST_CELLS // ROWS, max(SLICE, 1 << int(np.ceil(np.log2(max(1.0, 5 * keys))))))


def cells_of(keys: np.ndarray, row: int, cells: int) -> np.ndarray:
    return mixed(keys * odd_constants(ROWS, 11)[row]) >> np.uint64(64 - int(cells).bit_length() + 1)


def packed_gaps(at: np.ndarray) -> bytes:
    """Sorted distinct numbers below 2^32 as gaps: a byte each, 255 marks one of the 4-byte gaps that follow the bytes."""
    gaps = np.diff(at.astype(np.int64), prepend=-1)
    wide = gaps >= 255
    return np.uint32(len(gaps)).tobytes() + np.where(wide, 255, gaps).astype(np.uint8).tobytes() + gaps[wide].astype(np.uint32).tobytes()


def unpacked_gaps(data: bytes) -> np.ndarray:
    n = int(np.frombuffer(data, np.uint32, 1)[0])
    gaps = np.frombuffer(data, np.uint8, n, 4).astype(np.int64)
    gaps[gaps == 255] = np.frombuffer(data, np.uint32, offset=4 + n)
    return np.cumsum(gaps) - 1


def sent(keys: np.ndarray, cells: int) -> Iterator[tuple[int, bytes, bytes]]:
    """(slice, cells hit once, cells hit more often) of one task's keys; slice numbers run on over the rows."""
    for row in range(ROWS):
        at, n = np.unique(cells_of(keys, row, cells), return_counts=True)
        cut = np.searchsorted(at, np.arange(0, cells + 1, SLICE, dtype=np.uint64))
        for s in range(len(cut) - 1):
            if cut[s] < cut[s + 1]:
                own, many = at[cut[s] : cut[s + 1]] - np.uint64(s * SLICE), n[cut[s] : cut[s + 1]] > 1
                yield row * (cells // SLICE) + s, packed_gaps(own[~many]), packed_gaps(own[many])


def repeated_bits(df: DataFrame, keys_of: Callable, cells: int) -> dict[int, bytes]:
    """Slice number -> its bits. keys_of(batch) -> uint64 keys of an Arrow batch, each key once for each row that holds it."""
    schema = "part int, once binary, more binary"

    def rows(keys: list[np.ndarray]) -> pa.RecordBatch:
        got = list(sent(np.concatenate(keys), cells))
        return pa.RecordBatch.from_arrays([pa.array([x[0] for x in got], pa.int32()), pa.array([x[1] for x in got], pa.binary()), pa.array([x[2] for x in got], pa.binary())], ["part", "once", "more"])

    def count(batches: Iterator) -> Iterator:
        held: list[np.ndarray] = []
        n = 0
        for batch in batches:
            for keys in keys_of(batch):
                held.append(keys)
                n += len(keys)
                if n >= FLUSH:
                    yield rows(held)
                    held, n = [], 0
        if n:
            yield rows(held)

    def merge(key: tuple[pa.Scalar, ...], parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        # a slice is met in pieces, so memory is one slice whatever the number of tasks
        total = np.zeros(SLICE, np.uint8)
        for part in parts:
            for once, more in zip(part.column("once").to_pylist(), part.column("more").to_pylist(), strict=True):
                at = unpacked_gaps(once)
                total[at] = np.minimum(total[at] + 1, 2)
                total[unpacked_gaps(more)] = 2
        bits = np.packbits(total >= 2).tobytes() if (total >= 2).any() else b""
        yield pa.RecordBatch.from_arrays([pa.array([key[0].as_py()], pa.int32()), pa.array([bits], pa.binary())], ["part", "bits"])

    out = df.mapInArrow(count, schema).groupBy("part").applyInArrow(merge, "part int, bits binary")
    return {r.part: bytes(r.bits) for r in out.collect() if r.bits}


class Repeated:
    """Looks keys up in broadcast bits; each Python worker unpacks its copy once."""

    def __init__(self, spark, bits: dict[int, bytes], cells: int) -> None:
        self.cells, self.held = cells, spark.sparkContext.broadcast(bits)
        self.rows = None

    def __getstate__(self) -> dict:
        return {"cells": self.cells, "held": self.held, "rows": None}

    def __call__(self, keys: np.ndarray) -> np.ndarray:
        """True where the estimate is two or more."""
        if self.rows is None:
            per, self.rows = self.cells // SLICE, []
            bits = self.held.value
            for r in range(ROWS):
                row = np.zeros(self.cells // 8, np.uint8)
                for s in range(per):
                    if got := bits.get(r * per + s):
                        row[s * SLICE // 8 : (s + 1) * SLICE // 8] = np.frombuffer(got, np.uint8)
                self.rows.append(row)
            del bits
            self.held.__dict__.pop("_value", None)  # the worker need not hold both forms
        out = np.ones(len(keys), bool)
        for row, bits in enumerate(self.rows):
            at = cells_of(keys, row, self.cells)
            out &= (bits[(at >> np.uint64(3)).astype(np.int64)] >> (np.uint8(7) - (at & np.uint64(7)).astype(np.uint8))) & 1 == 1
        return out
