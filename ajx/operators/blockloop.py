"""Nested loops over every pair of two relations, in a grid of blocks.

Both sides are dealt into parts by a hash of the whole row, and each part of the outer side meets each part of the inner
one in a task of its own: the task holds its outer rows and streams its inner ones.  The join values of all pairs are
compared, in numpy; the values play no part in who meets whom, and no pair is left out by order, range or index.
"""

from __future__ import annotations

import sys
from collections.abc import Iterator
from itertools import pairwise
from math import sqrt

import numpy as np
import pyarrow as pa
from pyspark import cloudpickle
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import IntegralType, StructField, StructType

from ajx.operators.chunks import tasks_for
from ajx.operators.reduce import sizes

#: A task's pairs, if there are many; few pairs make up to TASKS tasks of FEW_PAIRS or more, as they may all be results.
MOST_PAIRS, FEW_PAIRS, TASKS = 200_000_000_000, 100_000_000, 64
#: Outer rows that a task holds, pairs compared at a time, hits of these looked up one by one, result rows in a batch.
HELD_ROWS, STRIP, SPARSE, OUT_ROWS = 500_000, 640_000, 100, 100_000
SPREAD = np.uint64(0x9E3779B97F4A7C15)
PLACE, VALUE = "_k", "_v"
cloudpickle.register_pickle_by_value(sys.modules[__name__])  # the Python workers need not have this package


def loops(r1: DataFrame, r2: DataFrame, on: list[str]) -> bool:
    """Whole numbers on both sides can be compared in blocks."""
    return bool(on) and all(isinstance(r.schema[c].dataType, IntegralType) for r in (r1, r2) for c in on)


def grid(n1: int, n2: int) -> tuple[int, int]:
    """Parts of the outer and of the inner side: square blocks copy the fewest rows."""
    if not n1 or not n2:
        return 1, 1
    tasks = max(tasks_for(n1 * n2, MOST_PAIRS), min(TASKS, tasks_for(n1 * n2, FEW_PAIRS, 1)))
    outer = max(min(tasks, round(sqrt(tasks * n1 / n2))), tasks_for(n1, HELD_ROWS, 1))
    return outer, tasks_for(tasks, outer)


def _short(v: np.ndarray) -> np.ndarray:
    """16 bits of each value, spread so that neighbours and round numbers differ in them."""
    return ((np.ascontiguousarray(v, np.int64).view(np.uint64) * SPREAD) >> np.uint64(48)).astype(np.uint16)


def _hits(outer: np.ndarray, inner: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Places of equal values.  Strip by strip 16 bits of all pairs are compared, and the whole values where these agree."""

    def true(x: np.ndarray, y: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        same = outer[x] == inner[y]
        return x[same], y[same]

    width = len(inner)
    short, against = _short(outer), _short(inner)
    step = max(1, STRIP // width)
    cells = bytearray(step * width)
    flags = np.frombuffer(cells, bool).reshape(step, width)
    few: list[int] = []
    for lo in range(0, len(outer), step):
        strip = short[lo : lo + step, None]
        np.equal(strip, against, out=flags[: len(strip)])
        before, end = len(few), len(strip) * width
        p = cells.find(1, 0, end)
        while p >= 0 and len(few) - before < SPARSE:
            few.append(lo * width + p)
            p = cells.find(1, p + 1, end)
        if p >= 0:
            del few[before:]
            x, y = np.nonzero(flags[: len(strip)])
            yield true(x + lo, y)
        if len(few) >= OUT_ROWS:
            yield true(*np.divmod(np.array(few), width))
            few = []
    if few:
        yield true(*np.divmod(np.array(few), width))


def _block_loop(left: list[str], right: list[str]):
    """A function over batches sorted by PLACE: even places are outer rows, the next odd one the inner rows that meet them."""

    def rows(held: pa.Table, piece: pa.RecordBatch, found: list[tuple[np.ndarray, np.ndarray]]) -> Iterator[pa.RecordBatch]:
        x, y = (np.concatenate(z) for z in zip(*found, strict=True))
        for lo in range(0, len(x), OUT_ROWS):
            cols = [held.column(c).chunk(0).take(pa.array(x[lo : lo + OUT_ROWS])) for c in left] + [piece.column(c).take(pa.array(y[lo : lo + OUT_ROWS])) for c in right]
            yield pa.RecordBatch.from_arrays(cols, [*left, *right])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        at, parts, held, values = None, [], None, None
        for batch in batches:
            if not batch.num_rows:
                continue
            place = batch.column(PLACE).to_numpy(zero_copy_only=False)
            cuts = [0, *(np.flatnonzero(place[1:] != place[:-1]) + 1), len(place)]
            for lo, hi in pairwise(cuts):
                piece, k = batch.slice(lo, hi - lo), int(place[lo])
                if k % 2 == 0:
                    if k != at:
                        at, parts, held = k, [], None
                    parts.append(piece)
                elif k - 1 == at:
                    if held is None:
                        held = pa.Table.from_batches(parts).combine_chunks()
                        values = held.column(VALUE).to_numpy()
                    found, n = [], 0
                    for x, y in _hits(values, piece.column(VALUE).to_numpy(zero_copy_only=False)):
                        found.append((x, y))
                        n += len(x)
                        if n >= OUT_ROWS:
                            yield from rows(held, piece, found)
                            found, n = [], 0
                    if n:
                        yield from rows(held, piece, found)

    return run


def block_loop(r1: DataFrame, r2: DataFrame, on: list[str]) -> DataFrame:
    """r1's columns and r2's others.  The first join column is compared in the blocks, further ones on the pairs that agree in it."""
    first, *more = on
    r2 = r2.select(*(F.col(c).alias(f"_r_{c}") if c in on else F.col(c) for c in r2.columns))
    n = sizes({"outer": r1, "inner": r2})
    a, b = grid(n["outer"], n["inner"])
    left, right = r1.columns, [c for c in r2.columns if c != f"_r_{first}"]

    def dealt(df: DataFrame, v: str, keep: list[str], parts: int, copies: int, place) -> DataFrame:
        mine = F.pmod(F.xxhash64(*df.columns), F.lit(parts)).cast("long")
        known = df.filter(F.col(v).isNotNull())  # null equals nothing
        return known.select(*keep, F.col(v).cast("long").alias(VALUE), mine.alias("_i"), F.explode(F.sequence(F.lit(0), F.lit(copies - 1))).alias("_j")).withColumn(PLACE, place).drop("_i", "_j")

    outer = dealt(r1, first, left, a, b, 2 * (F.col("_i") * b + F.col("_j")))
    inner = dealt(r2, f"_r_{first}", right, b, a, 2 * (F.col("_j") * b + F.col("_i")) + 1)
    both = outer.unionByName(inner, allowMissingColumns=True)
    placed = both.repartitionById(a * b, F.shiftright(PLACE, 1).cast("int")).sortWithinPartitions(PLACE)
    schema = StructType([StructField(f.name, f.dataType) for f in [*r1.schema, *(r2.schema[c] for c in right)]])
    out = placed.mapInArrow(_block_loop(left, right), schema)
    for c in more:
        out = out.filter((F.col(c) <= F.col(f"_r_{c}")) & (F.col(c) >= F.col(f"_r_{c}")))
    return out.drop(*(f"_r_{c}" for c in more))
