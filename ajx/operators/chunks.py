"""Heavy and light values, and chunks of about M tuples, numbered without a window over a whole relation.

A value is heavy in a relation if at least `mem` of its tuples (in the same context) have it.
Heavy tuples are numbered within their value, light values are packed whole: a light
chunk holds fewer than 2 mem tuples and at most mem values.  Numbering runs per hash
bucket with offsets from the small table of bucket counts, so a value that holds most of
a relation is spread over `buckets` tasks.  `tasks_for` gives the number of buckets for a
measured number of rows or values; without one, 16.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

CHUNK = "_ck"
ROWS_PER_TASK = 1_000_000
BLOCK_ROWS, FEW_RESULTS = 256, 1_000_000


def tasks_for(n: int | None, per_task: int = ROWS_PER_TASK, least: int = 1) -> int:
    return max(least, -(-(n or 0) // per_task))


def degrees(df: DataFrame, v: str, ctx: tuple[str, ...] = ()) -> DataFrame:
    return df.groupBy(*ctx, v).agg(F.count("*").alias("_n")).filter(F.col(v).isNotNull())


def heavy_values(df: DataFrame, v: str, mem: int, ctx: tuple[str, ...] = ()) -> DataFrame:
    """(ctx.., v, _n) of the heavy values; at most #df / mem rows."""
    return degrees(df, v, ctx).filter(F.col("_n") >= mem)


def split_heavy_light(df: DataFrame, v: str, mem: int, ctx: tuple[str, ...] = ()) -> tuple[DataFrame, DataFrame]:
    """Tuples with a heavy value, and those without (null among them)."""
    hot, on = heavy_values(df, v, mem, ctx).drop("_n"), [*ctx, v]
    return df.join(hot, on, "left_semi"), df.join(hot, on, "left_anti")


def _numbered(df: DataFrame, keys: list[str], buckets: int, out: str) -> DataFrame:
    """Zero-based position within the keys' group: rank in the tuple's hash bucket plus the sizes of earlier buckets."""
    cols = sorted(df.columns)
    tagged = df.withColumn("_b", F.pmod(F.xxhash64(*cols), F.lit(buckets)))
    counts = tagged.groupBy(*keys, "_b").agg(F.count("*").alias("_n"))
    before = F.coalesce(F.sum("_n").over(Window.partitionBy(*keys).orderBy("_b").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    offsets = counts.withColumn("_o", before).drop("_n")
    ranked = tagged.withColumn("_r", F.row_number().over(Window.partitionBy(*keys, "_b").orderBy(*cols)))
    same = F.lit(True)
    for k in keys:
        same = same & ranked[k].eqNullSafe(offsets[k])
    joined = ranked.join(offsets, same & (ranked["_b"] == offsets["_b"]))
    return joined.select(*(ranked[c] for c in df.columns), (F.col("_o") + F.col("_r") - 1).alias(out))


def split_inner(inner: DataFrame, chunks: DataFrame, on: list[str], degree: DataFrame, per_task: int = ROWS_PER_TASK) -> tuple[DataFrame, DataFrame]:
    """Deal the inner rows of hot values out: both sides get `_in`, a part number within the value.

    degree: (on.., _n) rows of the inner side per value.  A value of more than per_task rows has _n / per_task parts, every
    other value one; the hot ones are at most rows / per_task, so their table is broadcast.  Chunk rows are copied to each part."""
    hot = F.broadcast(degree.filter(F.col("_n") > per_task).select(*on, F.ceil(F.col("_n") / per_task).cast("int").alias("_parts")))
    parts = F.coalesce("_parts", F.lit(1))
    dealt = inner.join(hot, on, "left").withColumn("_in", F.pmod(F.xxhash64(*inner.columns), parts).cast("int")).drop("_parts")
    copied = chunks.join(hot, on, "left").withColumn("_in", F.explode(F.sequence(F.lit(0), parts - 1))).drop("_parts")
    return dealt, copied


def meet_chunks(outer: DataFrame, inner: DataFrame, on: list[str], ck: str, degree: DataFrame | None = None, per_task: int = ROWS_PER_TASK) -> DataFrame:
    """Every chunk of a value meets the value's inner rows.  With `degree` both sides of a hot value are split."""
    key = [*on, ck]
    if degree is None:
        return inner.join(outer.select(*key).distinct(), on).join(outer, key)
    dealt, copied = split_inner(inner, outer.select(*key).distinct(), on, degree, per_task)
    copies = dealt.join(copied, [*on, "_in"])
    chunks = outer.join(copied, key)
    return copies.join(chunks, [*key, "_in"]).drop("_in")


def meet_dealt(outer: DataFrame, inner: DataFrame, on: list[str], v: str, hot: DataFrame, tasks: int, copy_outer: bool) -> DataFrame:
    """The join on `on`, dealt out by the number of results it makes, which the bytes of its inputs do not tell.

    hot: (v, _parts) for the values of v with more results than a task should make.  One side's rows of such a value are dealt
    over the parts, the other's copied to each.  The number of tasks is given, so that adaptive execution cannot join them up again."""
    hot, parts = F.broadcast(hot), F.coalesce("_parts", F.lit(1))
    dealt, copied = (inner, outer) if copy_outer else (outer, inner)
    dealt = dealt.join(hot, v, "left").withColumn("_in", F.pmod(F.xxhash64(*dealt.columns), parts).cast("int")).drop("_parts")
    copied = copied.join(hot, v, "left").withColumn("_in", F.explode(F.sequence(F.lit(0), parts - 1))).drop("_parts")
    key = [*on, "_in"]
    spread = [df.repartition(tasks, *key) for df in (dealt, copied)]
    return spread[0].join(spread[1].hint("merge"), key).drop("_in")


def meet_blocks(outer: DataFrame, inner: DataFrame, on: list[str], per_task: int, block: int = BLOCK_ROWS) -> DataFrame:
    """The join on `on`, dealt out by its results and made in blocks, for a join that makes far more rows than it reads.

    A value's inner rows are dealt into blocks of about `block` rows, its outer rows over parts, and each part meets each block in
    one task, outer row by outer row.  So a task makes about per_task results, holds one block at a time, and the same few inner
    rows come again with each outer row: written results repeat within any codec's window, however many inner rows a value has.
    Values with few results stay whole; the others are at most results / FEW_RESULTS, so their table is broadcast."""
    counts = [df.groupBy(*on).agg(F.count("*").alias(n)) for df, n in ((outer, "_o"), (inner, "_n"))]
    load = counts[0].join(counts[1], on).withColumn("_l", F.col("_o") * F.col("_n"))
    total = load.agg(F.sum("_l")).first()[0] or 0
    if total <= per_task:
        return outer.join(inner, on)
    cut = load.filter(F.col("_l") > min(per_task, FEW_RESULTS)).withColumn("_blocks", F.ceil(F.col("_n") / block))
    cut = F.broadcast(cut.select(*on, "_blocks", F.ceil(F.col("_l") / F.col("_blocks") / per_task).alias("_parts")))
    blocks, parts = (F.coalesce(c, F.lit(1).cast("long")) for c in ("_blocks", "_parts"))

    def placed(df: DataFrame, own: str, n, other: str, copies) -> DataFrame:
        mine = df.join(cut, on, "left").withColumn(own, F.pmod(F.xxhash64(*df.columns), n))
        return mine.withColumn(other, F.explode(F.sequence(F.lit(0).cast("long"), copies - 1))).drop("_blocks", "_parts")

    key, tasks = [*on, "_blk", "_part"], tasks_for(total, per_task)
    outer, inner = placed(outer, "_part", parts, "_blk", blocks), placed(inner, "_blk", blocks, "_part", parts)
    return outer.repartition(tasks, *key).join(inner.repartition(tasks, *key).hint("merge"), key).drop("_blk", "_part")


def chunk_heavy(df: DataFrame, v: str, mem: int, ctx: tuple[str, ...] = (), buckets: int = 16, out: str = CHUNK) -> DataFrame:
    """`out`: number of the tuple's chunk within its value; every chunk but a value's last has mem tuples."""
    return _numbered(df, [*ctx, v], buckets, out).withColumn(out, F.floor(F.col(out) / mem).cast("long"))


def chunk_plain(df: DataFrame, mem: int, ctx: tuple[str, ...] = (), buckets: int = 16, out: str = CHUNK) -> DataFrame:
    return _numbered(df, list(ctx), buckets, out).withColumn(out, F.floor(F.col(out) / mem).cast("long"))


def light_map(df: DataFrame, v: str, mem: int, ctx: tuple[str, ...] = (), buckets: int = 1, out: str = CHUNK, n_col: bool = False) -> DataFrame:
    """(ctx.., v, out) for the light values: chunk = tuples in smaller values of the same bucket, divided by mem."""
    light = degrees(df, v, ctx).filter(F.col("_n") < mem).withColumn("_b", F.pmod(F.xxhash64(v), F.lit(buckets)))
    order = Window.partitionBy(*ctx, "_b").orderBy(v).rowsBetween(Window.unboundedPreceding, -1)
    number = F.floor(F.coalesce(F.sum("_n").over(order), F.lit(0)) / mem).cast("long")
    packed = light.withColumn(out, F.col("_b") * F.lit(1 << 40) + number)
    return packed.select(*ctx, v, out, *(["_n"] if n_col else []))


def chunk_light(df: DataFrame, v: str, mem: int, ctx: tuple[str, ...] = (), buckets: int = 1, out: str = CHUNK) -> DataFrame:
    """The light tuples with their chunk."""
    return df.join(light_map(df, v, mem, ctx, buckets, out), [*ctx, v])
