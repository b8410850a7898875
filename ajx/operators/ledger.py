"""Block transfers of each method on an instance: closed sums over degree tables, ceilings included.

sc(n) = ceil(n / B) is one scan.  Sorting counts as `passes` scans (1 by default: the
logarithmic factor is left out).  Every function returns one row with the column `io`.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ajx.operators.chunks import degrees, light_map


def sc(n: Column, block: int) -> Column:
    return F.ceil(n / block)


def _n(df: DataFrame, name: str) -> DataFrame:
    return df.agg(F.count("*").alias(name))


def _sum(x: Column) -> Column:
    return F.coalesce(F.sum(x), F.lit(0)).cast("long")


def io_nested_loop(r1: DataFrame, r2: DataFrame, mem: int, block: int) -> DataFrame:
    both = _n(r1, "a").crossJoin(_n(r2, "b"))
    return both.select((sc(F.col("a"), block) + F.ceil(F.col("a") / mem) * sc(F.col("b"), block)).cast("long").alias("io"))


def io_naive3(r1: DataFrame, r2: DataFrame, r3: DataFrame, mem: int, block: int) -> DataFrame:
    t = _n(r1, "a").crossJoin(_n(r2, "b")).crossJoin(_n(r3, "c"))
    outer, middle = F.ceil(F.col("a") / mem), F.ceil(F.col("b") / mem)
    return t.select((sc(F.col("a"), block) + outer * sc(F.col("b"), block) + outer * middle * sc(F.col("c"), block)).cast("long").alias("io"))


def io_pair_hybrid(r1: DataFrame, r2: DataFrame, v: str, mem: int, block: int, passes: int = 1) -> DataFrame:
    """Sorting both, chunks of one side against scans of the other for values heavy on both, one pass over the rest."""
    a, b = degrees(r1, v).withColumnRenamed("_n", "_a"), degrees(r2, v).withColumnRenamed("_n", "_b")
    t = a.join(b, v, "full").select(F.coalesce("_a", F.lit(0)).alias("a"), F.coalesce("_b", F.lit(0)).alias("b"))
    hot = (F.col("a") >= mem) & (F.col("b") >= mem)
    sums = t.agg(
        _sum("a").alias("na"), _sum("b").alias("nb"),
        _sum(F.when(hot, F.ceil(F.col("a") / mem) * sc(F.col("b"), block) + sc(F.col("a"), block))).alias("loops"),
        _sum(F.when(~hot, F.col("a"))).alias("la"), _sum(F.when(~hot, F.col("b"))).alias("lb"),
    )
    total = passes * (sc(F.col("na"), block) + sc(F.col("nb"), block)) + F.col("loops") + sc(F.col("la"), block) + sc(F.col("lb"), block)
    return sums.select(total.cast("long").alias("io"))


def moved_pair(r1: DataFrame, r2: DataFrame, v: str, mem: int) -> DataFrame:
    """Rows that travel in the hybrid pair join, one row with `moved`: those of a value heavy on both sides go once for the
    first relation and once per chunk of it for the second; all others go once."""
    a, b = degrees(r1, v).withColumnRenamed("_n", "_a"), degrees(r2, v).withColumnRenamed("_n", "_b")
    t = a.join(b, v, "full").select(F.coalesce("_a", F.lit(0)).alias("a"), F.coalesce("_b", F.lit(0)).alias("b"))
    copies = F.when((F.col("a") >= mem) & (F.col("b") >= mem), F.ceil(F.col("a") / mem)).otherwise(1)
    return t.agg(_sum(F.col("a") + copies * F.col("b")).alias("moved"))


def moved_line3(r1: DataFrame, r2: DataFrame, r3: DataFrame, v2: str, v3: str, mem: int) -> DataFrame:
    """Rows that travel in the line join of three, one row with `moved`: the first relation's once, the middle ones of a heavy
    value once, and what they make with the third once per chunk; light chunks meet their middle rows and each light chunk
    meets the third relation's rows that its values reach."""
    n1, met = degrees(r1, v2).withColumnRenamed("_n", "_n1"), r2.join(degrees(r3, v3).withColumnRenamed("_n", "_k"), v3)
    per = met.groupBy(v2).agg(F.count("*").alias("_n2"), F.sum("_k").alias("_met"))
    copies = F.when(F.col("_n1") >= mem, F.ceil(F.col("_n1") / mem)).otherwise(1)
    return n1.join(per, v2).agg(_sum(F.col("_n1") + F.col("_n2") + copies * F.col("_met")).alias("moved"))


def io_line3(r1: DataFrame, r2: DataFrame, r3: DataFrame, v2: str, v3: str, mem: int, block: int) -> DataFrame:
    """(heavy, light, io): per heavy value its middle rows met r3, stored, read by each chunk; per light chunk one pass over r3."""
    hot = degrees(r1, v2).filter(F.col("_n") >= mem).withColumnRenamed("_n", "_n1")
    n2 = degrees(r2, v2).withColumnRenamed("_n", "_n2")
    met = r2.join(r3, v3).groupBy(v2).agg(F.count("*").alias("_met"))
    n3 = _n(r3, "_n3")
    t = hot.join(n2, v2, "left").join(met, v2, "left").na.fill(0).crossJoin(n3)
    per = (
        sc(F.col("_n2"), block) + sc(F.col("_n3"), block) + sc(F.col("_met"), block) + sc(F.col("_n1"), block)
        + F.ceil(F.col("_n1") / mem) * sc(F.col("_met"), block)
    )
    heavy = t.agg(_sum(per).alias("heavy"))
    where = light_map(r1, v2, mem, n_col=True)
    chunk = where.groupBy("_ck").agg(F.sum("_n").alias("_n1"))
    inner = where.join(degrees(r2, v2).withColumnRenamed("_n", "_k"), v2).groupBy("_ck").agg(F.sum("_k").alias("_n2"))
    u = chunk.join(inner, "_ck", "left").na.fill(0).crossJoin(n3)
    light = u.agg(_sum(sc(F.col("_n2"), block) + sc(F.col("_n3"), block)).alias("loops"), _sum("_n1").alias("_n1"))
    light = light.crossJoin(_n(r2, "all2")).select((F.col("loops") + sc(F.col("_n1"), block) + sc(F.col("all2"), block)).cast("long").alias("light"))
    return heavy.crossJoin(light).select("heavy", "light", (F.col("heavy") + F.col("light")).alias("io"))


def io_pivot_loops(left: DataFrame, right: DataFrame, pair: list[str], mem: int, block: int) -> DataFrame:
    """The loops per middle tuple of the pivot method, with writing and sorting both stored sides."""
    a = left.groupBy(*pair).agg(F.count("*").alias("_a"))
    b = right.groupBy(*pair).agg(F.count("*").alias("_b"))
    s = a.join(b, pair).agg(_sum(sc(F.col("_a"), block) + F.ceil(F.col("_a") / mem) * sc(F.col("_b"), block)).alias("loops"))
    t = s.crossJoin(_n(left, "ns")).crossJoin(_n(right, "nt"))
    return t.select((F.col("loops") + 2 * sc(F.col("ns"), block) + 2 * sc(F.col("nt"), block)).cast("long").alias("io"))


def io_line5_pivot(rels: list[DataFrame], attrs: list[str], mem: int, block: int) -> DataFrame:
    """attrs: the four join attributes in order."""
    r1, r2, r3, r4, r5 = rels
    v2, v3, v4, v5 = attrs
    left, right = r1.join(r2, v2).join(r3, v3), r5.join(r4, v5).join(r3, v4)
    a = io_line3(r1, r2, r3, v2, v3, mem, block).select(F.col("io").alias("x"))
    b = io_line3(r5, r4, r3, v5, v4, mem, block).select(F.col("io").alias("y"))
    c = io_pivot_loops(left, right, [v3, v4], mem, block)
    return a.crossJoin(b).crossJoin(c).crossJoin(_n(r3, "n3")).select((F.col("x") + F.col("y") + F.col("io") + sc(F.col("n3"), block)).cast("long").alias("io"))


def io_wrapped(outer_n: int, inner_io: int, mem: int, block: int) -> int:
    """An outer relation's chunks around a plan that costs inner_io."""
    return -(-outer_n // block) + -(-outer_n // mem) * inner_io


def io_pairwise(sizes: list[int], intermediates: list[int], block: int) -> int:
    """Reading both sides of every step and writing its outcome; intermediates[i] is the size after step i + 1."""
    total, left = 0, sizes[0]
    for right, out in zip(sizes[1:], intermediates):
        total += -(-left // block) + -(-right // block) + -(-out // block)
        left = out
    return total


def round_robin_cost(branch_costs: list[int]) -> int:
    """All branches take turns until the first ends: the number of branches times the cheapest."""
    return len(branch_costs) * min(branch_costs)


def chunk_stats(chunked: DataFrame, v: str | None = None, chunk: str = "_ck", keys: tuple[str, ...] = ()) -> DataFrame:
    """chunks, tuples, most tuples and most distinct values in a chunk."""
    per = chunked.groupBy(*keys, chunk).agg(F.count("*").alias("n"), (F.countDistinct(v) if v else F.lit(0)).alias("d"))
    return per.agg(F.count("*").alias("chunks"), F.sum("n").alias("tuples"), F.max("n").alias("most"), F.max("d").cast("long").alias("most_values"))
