"""What the methods are compared with: nested loops, merge and hash joins, reduce-then-pairwise, plain Spark chains."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ajx.operators.blockloop import block_loop, loops
from ajx.operators.chunks import meet_blocks
from ajx.operators.peel import EmitConf, peel_join
from ajx.operators.reduce import Rels, full_reduce
from ajx.plans.hypergraph import JoinQuery
from ajx.sources.store import drop_one
from ajx.sources.store import stored as _stored

#: Methods that can make nearly all results from a few input rows deal their last join out by results.
RESULTS_PER_TASK = 20_000_000


def nested_loop(r1: DataFrame, r2: DataFrame) -> DataFrame:
    """Every pair is looked at, the join value only filters.  Whole numbers are compared in blocks, other values row by row (small data)."""
    on = [c for c in r1.columns if c in r2.columns]
    if loops(r1, r2, on):
        return block_loop(r1, r2, on)
    other = r2.select(*(F.col(c).alias(f"_r_{c}") if c in on else F.col(c) for c in r2.columns))
    test = F.lit(True)
    for c in on:
        test = test & (F.col(c) <= F.col(f"_r_{c}")) & (F.col(c) >= F.col(f"_r_{c}"))
    return r1.crossJoin(other).filter(test).drop(*(f"_r_{c}" for c in on))


def nested_loop_k(rels: list[DataFrame]) -> DataFrame:
    out = rels[0]
    for r in rels[1:]:
        out = nested_loop(out, r)
    return out


def sort_merge(r1: DataFrame, r2: DataFrame) -> DataFrame:
    return r1.join(r2.hint("merge"), [c for c in r1.columns if c in r2.columns])


def hashed(r1: DataFrame, r2: DataFrame) -> DataFrame:
    return r1.join(r2.hint("shuffle_hash"), [c for c in r1.columns if c in r2.columns])


def connected_order(q: JoinQuery) -> list[str]:
    """Relations in an order in which each shares an attribute with an earlier one, where that is possible."""
    order, left = [q.names[0]], list(q.names[1:])
    while left:
        seen = frozenset().union(*(q[n].attrs for n in order))
        n = next((x for x in left if q[x].attrs & seen), left[0])
        order.append(n)
        left.remove(n)
    return order


def pairwise(q: JoinQuery, rels: Rels, stored: bool = True, reduce_first: bool = True, results_per_task: int = RESULTS_PER_TASK) -> DataFrame:
    """One join after another; `stored` writes every intermediate to disk, otherwise Spark pipelines what it can.  An intermediate
    is deleted once the next is stored.  The last join gives the results, which go to the consumer and are not written here."""
    rels = full_reduce(q, rels) if reduce_first else rels
    order = connected_order(q)
    out, kept = rels[order[0]], None
    for n in order[1:]:
        on = [c for c in out.columns if c in rels[n].columns]
        if stored and on and n == order[-1]:
            return meet_blocks(out, rels[n], on, results_per_task)
        out = out.join(rels[n], on) if on else out.crossJoin(rels[n])
        if stored and n != order[-1]:
            before, kept = kept, _stored(out)
            out = kept
            if before is not None:
                drop_one(before)
    return out


def skew_join(q: JoinQuery, rels: Rels) -> DataFrame:
    """A chain of sort-merge joins over unreduced inputs, in which Spark's adaptive execution splits skewed partitions
    (spark.sql.adaptive.skewJoin.enabled, on unless the session says otherwise)."""
    order = connected_order(q)
    out = rels[order[0]]
    for n in order[1:]:
        on = [c for c in out.columns if c in rels[n].columns]
        out = sort_merge(out, rels[n]) if on else out.crossJoin(rels[n])
    return out


def worst_branch(q: JoinQuery, rels: Rels, conf: EmitConf, results_per_task: int = RESULTS_PER_TASK) -> DataFrame:
    return peel_join(q, rels, replace(conf, results_per_task=results_per_task), strategy="worst")


def without_split(q: JoinQuery, rels: Rels, conf: EmitConf, results_per_task: int = RESULTS_PER_TASK) -> DataFrame:
    """The general scheme with no heavy branch: a chunk may hold a value of any size."""
    return peel_join(q, rels, replace(conf, skew=False, results_per_task=results_per_task))
