"""Mixing sources to target weights by entropy balancing.

Every document of source s with x words gets the rate min(cap, exp(b_s * x / m_s)), m_s
the source's mean size: among all rates that give the source its target of words these
stay closest to one in relative entropy.  The multiplier b_s solves the convex dual

    sum over documents of words * min(cap, exp(b_s * x / m_s)) = target_s

by Newton steps inside a shrinking bracket.  A rate depends on source and size only, so
the steps run on the table of counts by (source, size); all sources step together, one
aggregation a step.

Rates become copies: a cell (source, size, salt) gets the whole part for each document and
a number of extra copies from error diffusion over the source's cells in order of size, so
what rounding moves is less than one copy of the largest document of that rate.  Which documents of
a cell get the extra one is decided by a hash of the id.  Salts split the rows of a size,
the more the more rows it has, so that a cell has about `cell_rows` rows at most.

Sources and targets are configuration: their number is checked against `max_sources`
before they come to the driver.  Null text has size 0.  A source whose sizes are all 0
gets nothing.  Null is a source of its own, last in order.  Rows with equal ids are
documents of their own.  An empty table gives an empty result.
"""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ajx.llm.common import WORD, stash, table

SALTS = 64


def water_fill(sizes: list[float], weights: list[float], total: float, cap: float) -> list[float]:
    """Share `total` by weight; what exceeds cap * size goes to the others by weight, until none is above."""
    targets = [0.0] * len(sizes)
    open_ = [i for i, n in enumerate(sizes) if n > 0]
    left = total
    while open_:
        unit = sum(weights[i] for i in open_)
        if unit <= 0:
            break
        full = [i for i in open_ if left * weights[i] / unit >= cap * sizes[i]]
        if not full:
            for i in open_:
                targets[i] = left * weights[i] / unit
            break
        for i in full:
            targets[i] = float(cap * sizes[i])
        left -= sum(targets[i] for i in full)
        open_ = [i for i in open_ if i not in full]
    return targets


def balance(cells: DataFrame, sources: list[tuple], cap: float, steps: int = 60, tolerance: float = 1e-9) -> dict[int, float]:
    """Multipliers by source number.  cells(s, size, n); sources: (s, words, documents, target).

    A source whose target is cap times its words has the limit solution, infinity; target 0 has minus infinity."""
    spark = cells.sparkSession
    mean = {s: words / docs for s, words, docs, _ in sources if words}
    goal = {s: target for s, words, _, target in sources if words}
    done: dict[int, float] = {s: -math.inf for s, words, _, target in sources if not words}
    bracket: dict[int, list[float]] = {}
    for s, words, _, target in sources:
        if words and target >= cap * words * (1 - 1e-12):
            done[s] = math.inf
        elif words and target <= 0:
            done[s] = -math.inf
        elif words:
            bracket[s] = [-math.inf, math.inf, 0.0]
    for _ in range(steps):
        live = [(s, bracket[s][2] / mean[s]) for s in bracket if s not in done]
        if not live:
            break
        at = spark.createDataFrame(live, "s int, b double")
        rate = F.exp(F.least(F.col("b") * F.col("size"), F.lit(700.0)))
        bent = rate < cap
        sums = (
            cells.join(F.broadcast(at) if len(live) <= 10_000 else at, "s")
            .groupBy("s")
            .agg(
                F.sum(F.col("n") * F.col("size") * F.least(rate, F.lit(float(cap)))).alias("mass"),
                F.sum(F.when(bent, F.col("n") * F.col("size") * F.col("size") * rate).otherwise(0.0)).alias("slope"),
            )
            .collect()
        )
        for row in sums:
            s, low_high_at = row["s"], bracket[row["s"]]
            low, high, b = low_high_at
            gap = row["mass"] - goal[s]
            if abs(gap) <= tolerance * goal[s]:
                done[s] = b
                continue
            low, high = (low, b) if gap > 0 else (b, high)
            slope = row["slope"] / mean[s]
            new = b - gap / slope if slope > 0 else math.nan
            if not low < new < high:  # a step out of the bracket: double while it is open, else halve
                new = 2 * b + (1 if gap < 0 else -1) if math.isinf(low) or math.isinf(high) else (low + high) / 2
            elif abs(new - b) > 8:
                new = b + math.copysign(8, new - b)
            bracket[s] = [low, high, new]
    # Sums of doubles depend on the order of tasks in their last digits: drop these, so that reruns agree.
    return {s: float(f"{b:.10e}") for s, b in ({s: v[2] for s, v in bracket.items()} | done).items()}


def mix(
    docs: DataFrame,
    id_col: str = "doc_id",
    text_col: str = "text",
    source_col: str = "source",
    weights: tuple[float, ...] = (3, 1, 2),
    share: float = 1.5,
    cap: int = 2,
    salts: int = SALTS,
    cell_rows: int = 100_000,
    max_sources: int = 1_000_000,
) -> DataFrame:
    """One row per document: id_col, source_col, size, source_size, target, copies, taken."""
    text = F.coalesce(F.col(text_col), F.lit(""))
    sized = docs.select(F.col(id_col).alias("id"), F.col(source_col).alias("source"), F.regexp_count(text, F.lit(WORD)).cast("long").alias("size"))
    sized = stash(sized.withColumn("draw", F.xxhash64("id", F.lit(7))))
    # A (source, size) of more rows than `salts` cells take gets more salts: there are at most rows / (salts * cell_rows) of these.
    hot = sized.groupBy("source", "size").agg(F.ceil(F.count("*") / cell_rows).alias("salts")).filter(F.col("salts") > salts)
    hot = F.broadcast(hot.select(F.col("source").alias("src"), F.col("size").alias("of"), "salts"))
    rows = sized.join(hot, F.col("source").eqNullSafe(F.col("src")) & (F.col("size") == F.col("of")), "left")
    rows = rows.select("id", "source", "size", F.pmod("draw", F.coalesce("salts", F.lit(salts))).cast("long").alias("salt"))
    counted = stash(rows.groupBy("source", "size", "salt").agg(F.count("*").alias("n")))
    totals = counted.groupBy("source").agg(F.sum(F.col("size") * F.col("n")).alias("words"), F.sum("n").alias("docs"))
    found = totals.limit(max_sources + 1).collect()
    if len(found) > max_sources:
        raise ValueError(f"more than {max_sources} sources")
    found.sort(key=lambda r: (r["source"] is None, (r["source"] or "").encode("utf-8")))
    sizes = [r["words"] for r in found]
    targets = water_fill(sizes, [weights[i % len(weights)] for i in range(len(found))], share * sum(sizes), cap)
    schema = "s int, source string, source_size long, target double"
    numbered = docs.sparkSession.createDataFrame(
        [(i, r["source"], r["words"], targets[i]) for i, r in enumerate(found)], schema
    )
    if len(found) <= 10_000:
        numbered = F.broadcast(numbered)
    cells = counted.withColumnRenamed("source", "src").join(numbered, F.col("src").eqNullSafe(F.col("source"))).drop("src")
    cells = stash(cells)
    multipliers = balance(
        cells.groupBy("s", "size").agg(F.sum("n").alias("n")),
        [(i, r["words"], r["docs"], targets[i]) for i, r in enumerate(found)],
        cap,
    )
    big = 1e300
    solved = docs.sparkSession.createDataFrame(
        [(s, max(-big, min(big, b / (found[s]["words"] / found[s]["docs"]) if found[s]["words"] else -big))) for s, b in multipliers.items()],
        "s int, b double",
    )
    if len(found) <= 10_000:
        solved = F.broadcast(solved)
    exponent = F.greatest(F.least(F.col("b") * F.col("size"), F.lit(700.0)), F.lit(-700.0))
    cells = cells.join(solved, "s").withColumn(
        "rate", F.when(F.col("size") == 0, F.least(F.lit(1.0), F.lit(float(cap)))).otherwise(F.least(F.exp(exponent), F.lit(float(cap))))
    )
    cells = cells.withColumn("whole", F.floor("rate")).withColumn("part", ((F.col("rate") - F.col("whole")) * F.col("n")).cast("decimal(30,12)"))
    # Running sums in two levels: one row a size over the source, then the salts within a size.
    above = cells.groupBy(F.col("s").alias("s0"), F.col("size").alias("size0")).agg(F.sum("part").alias("all_salts"))
    larger = Window.partitionBy("s0").orderBy(F.desc("size0")).rowsBetween(Window.unboundedPreceding, -1)
    above = above.select("s0", "size0", F.coalesce(F.sum("all_salts").over(larger), F.lit(0)).alias("base"))
    within = Window.partitionBy("s", "size").orderBy("salt").rowsBetween(Window.unboundedPreceding, 0)
    cells = cells.join(above, (F.col("s") == F.col("s0")) & (F.col("size") == F.col("size0"))).withColumn("upto", F.col("base") + F.sum("part").over(within)).withColumn(
        "extra", F.least(F.greatest(F.round("upto") - F.round(F.col("upto") - F.col("part")), F.lit(0)), F.col("n")).cast("long")
    )
    pick = Window.partitionBy("source", "size", "salt").orderBy(F.xxhash64("id"), "id")
    ranked = rows.withColumn("rank", F.row_number().over(pick)).withColumnRenamed("source", "src")
    same = F.col("src").eqNullSafe(F.col("source")) & (ranked["size"] == cells["size"]) & (ranked["salt"] == cells["salt"])
    out = ranked.join(cells.select("source", "size", "salt", "source_size", "target", "whole", "extra"), same)
    copies = (F.col("whole") + (F.col("rank") <= F.col("extra")).cast("int")).cast("long")
    return out.select(
        F.col("id").alias(id_col),
        F.col("src").alias(source_col),
        ranked["size"].alias("size"),
        "source_size",
        "target",
        copies.alias("copies"),
        (copies * ranked["size"]).alias("taken"),
    )


def op7_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text", "source")
    return mix(docs).select("doc_id", "size", "source_size", "target", "taken")
