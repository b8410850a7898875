"""SimHash near-duplicates: segment popcounts, a grid range-join on them, exact verification.

A 64-bit fingerprint is cut into 2-bit segments and mapped to the vector of their bit
counts.  Flipping one bit moves one count by one, so the Manhattan distance of two such
vectors never exceeds the Hamming distance of the fingerprints.  The vectors are kept in
unary code, two bits a segment, so that their Manhattan distance is one XOR and one bit
count.

The vector is divided into two halves.  If two fingerprints link (at most `max_bits`
apart) one half differs by at most r = max_bits // 2.  The grid has a cell for every
lattice point of a half; a fingerprint is entered at its own point and at those within
r // 2 steps, and two vectors at distance up to r always have such a point in common.
Links are therefore found by an equi-join on cells; the join condition checks the
Manhattan bound and then the Hamming distance.

Equal fingerprints are one row before the join, so a group of copies costs one row
whatever its size.

Copies of a Jaccard similarity near 0.8 differ in some 10 of 64 bits, further than a grid on
popcounts can search.  For them a text can have several independent fingerprints, each with
a grid of its own; texts link if any one of theirs does.  The links of one fingerprint are
found exactly; how many similar texts some fingerprint links is a matter of probability,
which grows with their number.  Null text counts as empty; texts without a word have fingerprint zero.
"""

from __future__ import annotations

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ajx.llm.common import drop_stash, stash, table
from ajx.llm.components import connected_components

EVEN = 0x5555555555555555
HALVES = (0x00000000FFFFFFFF, -0x100000000)


def _stream(hashes, k: int):
    """The k-th family of hashes made from one: a bijective mix with a constant of its own; family 0 is the hashes themselves."""
    import numpy as np

    if k == 0:
        return hashes
    x = hashes ^ np.uint64(k * 0x9E3779B97F4A7C15 & (1 << 64) - 1)
    for factor in (0xFF51AFD7ED558CCD, 0xC4CEB9FE1A85EC53):
        x = (x ^ (x >> np.uint64(33))) * np.uint64(factor)
    return x ^ (x >> np.uint64(33))


def text_fingerprints(text: str | None, shingle: int = 4, prints: int = 1, block: int = 1 << 15) -> list[int]:
    """`prints` fingerprints, signed: majority votes of the 64 bits of every shingle's XXH64 (seed 42), and of hashes mixed from it."""
    import numpy as np
    import xxhash

    words = (text or "").encode("utf-8", "surrogatepass").lower().split()
    if not words:
        return [0] * prints
    n = max(1, len(words) - shingle + 1)
    votes = np.zeros(64 * prints, np.int64)
    digest = xxhash.xxh64_intdigest
    for at in range(0, n, block):
        part = words[at : min(at + block, n) + shingle - 1]
        joined = b" ".join(part)
        ends = np.cumsum(np.fromiter(map(len, part), np.int64, len(part)) + 1)
        starts = np.concatenate(([0], ends[:-1]))
        k = max(1, len(part) - shingle + 1)
        lo, hi = starts[:k].tolist(), (ends[len(part) - k :] - 1).tolist()
        hashes = np.fromiter((digest(joined[i:j], 42) for i, j in zip(lo, hi)), np.uint64, k)
        every = np.stack([_stream(hashes, f) for f in range(prints)], axis=1)
        votes += np.unpackbits(every.view(np.uint8), axis=1, bitorder="little").sum(0, dtype=np.int64)
    bits = (2 * votes > n).astype(np.uint8)
    return np.packbits(bits, bitorder="little").view(np.int64).tolist()


def text_fingerprint(text: str | None, shingle: int = 4) -> int:
    """The first of the fingerprints, from the XXH64 values themselves."""
    return text_fingerprints(text, shingle)[0]


def with_fingerprint(docs: DataFrame, keep: list[str], text_col: str = "text", shingle: int = 4, prints: int = 1) -> DataFrame:
    """The columns `keep` and `fps` (array of longs)."""

    @F.pandas_udf(T.ArrayType(T.LongType()))
    def fingerprints(texts: pd.Series) -> pd.Series:
        return pd.Series([text_fingerprints(t, shingle, prints) for t in texts], dtype="object")

    return docs.select(*keep, fingerprints(F.col(text_col)).alias("fps"))


def unary_counts(fp: Column) -> Column:
    """Bit counts of the 2-bit segments in unary code: 00, 01, 11."""
    high = F.shiftrightunsigned(fp, 1)
    some, both = fp.bitwiseOR(high).bitwiseAND(F.lit(EVEN)), fp.bitwiseAND(high).bitwiseAND(F.lit(EVEN))
    return some.bitwiseOR(F.shiftleft(both, 1))


def _near(point: Column, half: int) -> Column:
    """Lattice points one step from a half's point: each segment's count up or down by one.

    Up: 00 to 01, 01 to 11; down: 01 to 00, 11 to 01.  Steps off the lattice repeat the
    point itself and are dropped."""
    steps = []
    for k in range(16):
        low = 1 << (2 * k + 32 * half)
        high = low << 1
        low, high = (x - (1 << 64) if x >= 1 << 63 else x for x in (low, high))
        has_low, has_high = point.bitwiseAND(F.lit(low)) != 0, point.bitwiseAND(F.lit(high)) != 0
        up = F.when(~has_low, point.bitwiseOR(F.lit(low))).when(~has_high, point.bitwiseOR(F.lit(high)))
        down = F.when(has_high, point.bitwiseXOR(F.lit(high))).when(has_low, point.bitwiseXOR(F.lit(low)))
        steps += [up, down]
    return F.filter(F.array(*steps), lambda x: x.isNotNull())


def fingerprint_links(fps: DataFrame, max_bits: int = 4) -> DataFrame:
    """(a, b), a < b: all pairs of different values of `fp` that are at most `max_bits` apart; max_bits <= 5."""
    reach = max_bits // 2
    if reach > 2:
        raise ValueError("two halves with one step on either side find links of up to 5 bits")
    points = fps.select("fp", unary_counts(F.col("fp")).alias("u"))
    cells = []
    for h, mask in enumerate(HALVES):
        own = points.withColumn("at", F.col("u").bitwiseAND(F.lit(mask)))
        rows = F.transform(_near(F.col("at"), h), lambda x: F.struct(x.alias("cell"), F.lit(1).alias("step")))
        rows = F.concat(F.array(F.struct(F.col("at").alias("cell"), F.lit(0).alias("step"))), rows)
        cells.append(own.select("fp", "u", F.lit(h).alias("half"), F.explode(rows).alias("c")))
    grid = cells[0].unionByName(cells[1]).select("fp", "u", "half", "c.cell", "c.step")
    x, y = grid.alias("x"), grid.alias("y")
    apart = F.col("x.u").bitwiseXOR(F.col("y.u"))
    here = F.bit_count(apart.bitwiseAND(F.when(F.col("x.half") == 0, HALVES[0]).otherwise(HALVES[1])))
    first = F.bit_count(apart.bitwiseAND(F.lit(HALVES[0])))
    meets = F.col("x.step") + F.col("y.step") == here  # one cell of those that a pair has in common, or two
    once = (F.col("x.step") <= F.col("y.step")) & ((F.col("x.half") == 0) | (first > reach))
    condition = (
        (F.col("x.cell") == F.col("y.cell"))
        & (F.col("x.half") == F.col("y.half"))
        & (F.col("x.fp") < F.col("y.fp"))
        & (F.bit_count(apart) <= max_bits)
        & meets
        & once
        & (F.bit_count(F.col("x.fp").bitwiseXOR(F.col("y.fp"))) <= max_bits)
    )
    return x.join(y.hint("merge"), condition).select(F.col("x.fp").alias("a"), F.col("y.fp").alias("b")).distinct()


def _edges(reps: DataFrame, prints: int, max_bits: int) -> DataFrame:
    """From (vertex, fps): edges of the graph whose classes are the near-duplicates; all ends are longs.

    With several fingerprints a text links to another if any one of theirs does.  A value of the k-th fingerprint is
    a vertex of its own, tied to the texts that have it and to the values at most `max_bits` apart, so texts that
    share a value cost one edge each and no pairs.  Values without a second text and without a link are left out."""
    if prints == 1:
        return fingerprint_links(reps.select(F.col("vertex").alias("fp")), max_bits)
    links = []
    for k in range(prints):
        found = fingerprint_links(reps.select(F.col("fps")[k].alias("fp")).distinct(), max_bits)
        links.append(stash(found.select(F.xxhash64(F.lit(k), "a").alias("a"), F.xxhash64(F.lit(k), "b").alias("b"))))
    linked = links[0]
    for more in links[1:]:
        linked = linked.unionAll(more)
    tied = stash(reps.select(F.posexplode("fps").alias("k", "fp"), F.col("vertex").alias("b")).select(F.xxhash64("k", "fp").alias("a"), "b"))
    shared = tied.groupBy("a").agg(F.count("*").alias("n")).filter("n > 1").select("a")
    busy = shared.unionAll(linked.select("a")).unionAll(linked.select("b")).distinct()
    edges = stash(linked.unionAll(tied.join(busy, "a", "left_semi").select("a", "b")))
    drop_stash(tied, *links)
    return edges


def near_duplicate_classes(
    docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", shingle: int = 4, max_bits: int = 4, prints: int = 1
) -> DataFrame:
    """One row per input row: id_col, fp (the first fingerprint), component_id (the smallest id reachable over links, nulls last).

    Texts link if at least one of their `prints` fingerprints is at most `max_bits` apart.  With more than one, a text stands
    for the 64-bit hash of its fingerprints (2**-64 for two given texts or values to be taken for one)."""
    vertex = F.col("fps")[0] if prints == 1 else F.xxhash64("fps")
    rows = stash(with_fingerprint(docs, [id_col], text_col, shingle, prints).withColumn("vertex", vertex))
    reps = stash(rows.groupBy("vertex").agg(F.min(id_col).alias("first_id"), F.first("fps").alias("fps")))
    classes = connected_components(_edges(reps.select("vertex", "fps"), prints, max_bits))
    grouped = reps.select("vertex", "first_id").join(classes, "vertex", "left").select(
        "vertex", "first_id", F.coalesce("component", "vertex").alias("root")
    )
    grouped = stash(grouped)
    linked = grouped.join(classes.select(F.col("component").alias("root")).distinct(), "root", "left_semi")
    least = linked.groupBy("root").agg(F.min("first_id").alias("least_id"))
    named = grouped.join(least, "root", "left").select("vertex", F.coalesce("least_id", "first_id").alias("component_id"))
    return rows.select(id_col, F.col("fps")[0].alias("fp"), "vertex").join(named, "vertex").select(id_col, "fp", "component_id")


def keep_one_per_class(docs: DataFrame, shingle: int = 4, max_bits: int = 4, prints: int = 1) -> DataFrame:
    """The rows of `docs` whose id is the smallest of their class.  Rows that share that id all stay."""
    classes = near_duplicate_classes(docs.select("doc_id", "text"), shingle=shingle, max_bits=max_bits, prints=prints)
    losers = classes.filter("doc_id <> component_id").select("doc_id").distinct()
    return docs.join(losers, "doc_id", "left_anti")


def op10_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    return near_duplicate_classes(docs).select(
        "doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id"
    )
