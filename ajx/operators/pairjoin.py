"""Joins of two relations: block nested loops, and merging with nested loops for values heavy on both sides only."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ajx.operators.chunks import CHUNK, ROWS_PER_TASK, chunk_heavy, chunk_plain, degrees, heavy_values, meet_chunks, tasks_for


def nested_loop_pair(r1: DataFrame, r2: DataFrame, v: str, mem: int) -> DataFrame:
    """r1 in chunks of mem tuples; every chunk meets a copy of r2.  The paper's baseline: N1/mem copies, whatever the data."""
    outer = chunk_plain(r1, mem)
    inner = r2.crossJoin(outer.select(CHUNK).distinct())
    return outer.join(inner, [CHUNK, v]).drop(CHUNK)


def common_heavy(r1: DataFrame, r2: DataFrame, v: str, mem: int) -> DataFrame:
    return heavy_values(r1, v, mem).select(v).join(heavy_values(r2, v, mem).select(v), v)


def hybrid_pair(r1: DataFrame, r2: DataFrame, v: str, mem: int, rows: int | None = None, per_task: int = ROWS_PER_TASK) -> DataFrame:
    """Values heavy on both sides by chunks of (value, number) with the other side copied per chunk; the rest by one join.

    rows: size of the larger relation, if known; from per_task on, the other side of a hot value is dealt out as well."""
    hot = common_heavy(r1, r2, v, mem)
    rest = r1.join(hot, v, "left_anti").join(r2, v)
    outer = chunk_heavy(r1.join(hot, v, "left_semi"), v, mem, buckets=tasks_for(rows, per_task, 16))
    inner = r2.join(hot, v, "left_semi")
    both = meet_chunks(outer, inner, [v], CHUNK, degrees(inner, v) if rows is not None and rows > per_task else None, per_task).drop(CHUNK)
    return rest.unionByName(both)


def hybrid_parts(r1: DataFrame, r2: DataFrame, v: str, mem: int) -> DataFrame:
    """Results by the rule that makes them: one row with the counts."""
    hot = common_heavy(r1, r2, v, mem).withColumn("hot", F.lit(1))
    tagged = r1.join(r2, v).join(hot, v, "left")
    return tagged.agg(F.count("hot").alias("both_heavy"), (F.count("*") - F.count("hot")).alias("merged"))
