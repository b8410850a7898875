"""Lines of five to eight relations whose sizes are not balanced, and named shapes of the general scheme.

Two 3-lines that share the middle relation are stored (that store is part of the bound) and
met per middle tuple; longer lines wrap that plan in outer chunks, or store a 3-line as one
relation with four attributes and go on with the general scheme.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ajx.operators.chunks import CHUNK, _numbered, chunk_plain, meet_chunks, tasks_for
from ajx.operators.line3 import line3
from ajx.operators.pairjoin import hybrid_pair
from ajx.operators.peel import EmitConf, peel_join
from ajx.operators.reduce import Rels, reduced
from ajx.plans.cover import balanced_split, is_balanced, line_cover
from ajx.plans.hypergraph import JoinQuery, RelSpec, line_order, restrict
from ajx.sources.store import stored, stored_all


def line5_pivot(rels: list[DataFrame], conf: EmitConf, n: list[int] | None = None) -> DataFrame:
    """n: the relations' sizes, if known."""
    r1, r2, r3, r4, r5 = rels
    mem, rows = conf.mem_tuples, max(n) if n else None
    both = stored_all({"left": line3(r1, r2, r3, mem, conf.buckets, rows, conf.rows_per_task), "right": line3(r5, r4, r3, mem, conf.buckets, rows, conf.rows_per_task)})
    left, right = both["left"], both["right"]
    pair = [c for c in r3.columns if c in left.columns and c in right.columns]
    outer = _numbered(left, pair, tasks_for(rows, conf.rows_per_task, 16), CHUNK).withColumn(CHUNK, F.floor(F.col(CHUNK) / mem).cast("long"))
    degree = right.groupBy(*pair).agg(F.count("*").alias("_n"))
    return meet_chunks(outer, right, pair, CHUNK, degree, conf.rows_per_task).drop(CHUNK)


def _wrapped(outer: DataFrame, rest: DataFrame, mem: int) -> DataFrame:
    """Chunks of `outer` as the outer loop around `rest`."""
    on = [c for c in outer.columns if c in rest.columns]
    chunks = chunk_plain(outer, mem)
    asked = rest.join(chunks.select(*on, CHUNK).distinct(), on)
    return chunks.join(asked, [*on, CHUNK]).drop(CHUNK)


def line6_split(rels: list[DataFrame], conf: EmitConf, mirrored: bool = False, n: list[int] | None = None) -> DataFrame:
    rels = rels[::-1] if mirrored else rels
    return _wrapped(rels[5], line5_pivot(rels[:5], conf, n), conf.mem_tuples)


def line7_wrap(rels: list[DataFrame], conf: EmitConf, n: list[int] | None = None) -> DataFrame:
    inner = _wrapped(rels[6], line5_pivot(rels[1:6], conf, n), conf.mem_tuples)
    return _wrapped(rels[0], inner, conf.mem_tuples)


def line7_contract(rels: list[DataFrame], conf: EmitConf, n: list[int] | None = None) -> DataFrame:
    """The 3-line in the middle becomes one relation; the general scheme does the resulting five."""
    middle = stored(line3(*rels[2:5], conf.mem_tuples, conf.buckets, max(n) if n else None, conf.rows_per_task))
    five = {"R1": rels[0], "R2": rels[1], "S": middle, "R6": rels[5], "R7": rels[6]}
    q = JoinQuery(tuple(RelSpec(n, frozenset(df.columns)) for n, df in five.items()))
    return peel_join(q, five, conf, strategy="smallest", assume_reduced=True)


def line_join(q: JoinQuery, rels: Rels, conf: EmitConf, sizes: dict[str, int] | None = None, assume_reduced: bool = False) -> DataFrame:
    """The method for the line's length and sizes."""
    order = list(line_order(q) or ())
    if not order:
        raise ValueError("not a line")
    if not assume_reduced:
        rels = reduced(q, rels)
    if sizes is None:
        from ajx.operators.reduce import sizes as count

        sizes = count(rels)
    n, parts = [sizes[e] for e in order], [rels[e] for e in order]
    k = len(order)
    if k == 1:
        return parts[0]
    if k == 2:
        (v,) = [c for c in parts[0].columns if c in parts[1].columns]
        return hybrid_pair(*parts, v, conf.mem_tuples, max(n), conf.rows_per_task)
    if k == 3:
        return line3(*parts, conf.mem_tuples, conf.buckets, max(n), conf.rows_per_task)
    if k == 4:
        return peel_join(q, rels, conf, strategy=[order[3], order[0]] if n[1] <= n[2] else [order[0], order[3]], assume_reduced=True)
    fits = is_balanced(n)[0] if k % 2 else balanced_split(n) is not None
    if not fits and k == 5:
        return line5_pivot(parts, conf, n)
    if not fits and k == 6:
        return line6_split(parts, conf, is_balanced(n[:5])[0], n)
    if not fits and k == 7:
        return line7_wrap(parts, conf, n) if line_cover(n) == [1, 1, 0, 1, 0, 1, 1] else line7_contract(parts, conf, n)
    if not fits and k == 8:
        return line8_reduce(q, rels, conf, sizes)
    return peel_join(q, rels, conf, strategy="smallest", assume_reduced=True)


def line8_reduce(q: JoinQuery, rels: Rels, conf: EmitConf, sizes: dict[str, int]) -> DataFrame:
    """One end relation is the outer loop; the seven others go to the method for lines of seven.  The end is taken on the side
    whose odd interval of the cover is shorter, the smaller end on a tie."""
    order = list(line_order(q))
    cover = line_cover([sizes[e] for e in order])
    doubled = next((i for i in range(7) if cover[i] and cover[i + 1]), 0)
    left, right = doubled + 1, 7 - doubled
    end = order[0] if left < right or (left == right and sizes[order[0]] <= sizes[order[-1]]) else order[-1]
    rest = restrict(q, [e for e in order if e != end])
    inner = line_join(rest, {e: rels[e] for e in rest.names}, conf, sizes, assume_reduced=True)
    return _wrapped(rels[end], inner, conf.mem_tuples)


def star_join(q: JoinQuery, rels: Rels, conf: EmitConf, assume_reduced: bool = False) -> DataFrame:
    return peel_join(q, rels, conf, "stars_first", assume_reduced)


def equal_size_join(q: JoinQuery, rels: Rels, conf: EmitConf, assume_reduced: bool = False) -> DataFrame:
    return peel_join(q, rels, conf, "stars_first", assume_reduced)


def lollipop_join(q: JoinQuery, rels: Rels, conf: EmitConf, assume_reduced: bool = False) -> DataFrame:
    return peel_join(q, rels, conf, "lollipop", assume_reduced)


def dumbbell_join(q: JoinQuery, rels: Rels, conf: EmitConf, assume_reduced: bool = False) -> DataFrame:
    return peel_join(q, rels, conf, "stars_first", assume_reduced)
