"""The three-relation line: heavy values of the outer relation one after another, light ones in whole-value chunks.

Both parts are set-at-a-time: a loop over values or chunks becomes a key column.
"""

from __future__ import annotations

from pyspark.sql import DataFrame

from ajx.operators.chunks import CHUNK, ROWS_PER_TASK, chunk_heavy, degrees, light_map, meet_chunks, split_heavy_light, tasks_for


def shared(a: DataFrame, b: DataFrame) -> str:
    both = [c for c in a.columns if c in b.columns]
    if len(both) != 1:
        raise ValueError(f"relations of a line share one attribute, not {both}")
    return both[0]


def line3_heavy(r1: DataFrame, r2: DataFrame, r3: DataFrame, mem: int, rows: int | None = None, per_task: int = ROWS_PER_TASK) -> DataFrame:
    """Per heavy value of the first join attribute: middle rows with it meet r3 once; the outcome meets r1's chunks.

    rows: size of the largest relation, if known; from per_task on, hot values are split on both sides."""
    v2, v3 = shared(r1, r2), shared(r2, r3)
    hot, _ = split_heavy_light(r1, v2, mem)
    outer = chunk_heavy(hot, v2, mem, buckets=tasks_for(rows, per_task, 16))
    middle = r2.join(hot.select(v2).distinct(), v2, "left_semi")
    degree = degrees(middle, v2) if rows is not None and rows > per_task else None
    return meet_chunks(outer, middle.join(r3, v3), [v2], CHUNK, degree, per_task).drop(CHUNK)


def line3_light(r1: DataFrame, r2: DataFrame, r3: DataFrame, mem: int, buckets: int = 1) -> DataFrame:
    """Chunks of whole light values: the middle rows go to their value's chunk, r3's rows only to chunks that ask for them."""
    v2, v3 = shared(r1, r2), shared(r2, r3)
    where = light_map(r1, v2, mem, buckets=buckets)
    outer, middle = r1.join(where, v2), r2.join(where, v2)
    asked = middle.select(v3, CHUNK).distinct()
    far = r3.join(asked, v3)
    return middle.join(far, [CHUNK, v3]).join(outer, [CHUNK, v2]).drop(CHUNK)


def line3(r1: DataFrame, r2: DataFrame, r3: DataFrame, mem: int, buckets: int | None = None, rows: int | None = None, per_task: int = ROWS_PER_TASK) -> DataFrame:
    """buckets of the light chunks: from `rows` where not given."""
    return line3_heavy(r1, r2, r3, mem, rows, per_task).unionByName(line3_light(r1, r2, r3, mem, buckets or tasks_for(rows, per_task)))
