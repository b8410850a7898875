"""Consumers of results that are not stored."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ajx.operators import baselines, special
from ajx.operators.measures import instance_bounds, join_size, partial_join
from ajx.operators.peel import EmitConf, peel_join
from ajx.operators.reduce import Rels, reduced, sizes
from ajx.plans.hypergraph import JoinQuery, RelSpec, combined_groups, is_berge_acyclic
from ajx.plans.planner import Dispatch, dispatch


def emit_count(df: DataFrame) -> DataFrame:
    return df.agg(F.count("*").alias("n"))


def emit_aggregate(df: DataFrame, by: list[str], aggs: dict[str, Column]) -> DataFrame:
    return df.groupBy(*by).agg(*(c.alias(n) for n, c in aggs.items()))


def emit_foreach(df: DataFrame, fn: Callable) -> None:
    """fn gets an iterator over each partition's results; at least once if a task is repeated."""
    df.foreachPartition(fn)


def emit_write(df: DataFrame, path: str, fmt: str = "parquet", partition_by: list[str] | None = None) -> None:
    df.write.mode("overwrite").format(fmt).partitionBy(*(partition_by or [])).save(path)


def emit_limit(df: DataFrame, k: int) -> DataFrame:
    return df.limit(k)


def emit_exists(df: DataFrame) -> DataFrame:
    return df.limit(1).agg((F.count("*") > 0).alias("found"))


@dataclass
class EmitPlan:
    q: JoinQuery
    rels: Rels
    conf: EmitConf
    choice: Dispatch
    n: dict[str, int]
    groups: tuple[tuple[str, ...], ...] = ()

    def df(self) -> DataFrame:
        """The results; combined attributes come apart again."""
        out = self._combined()
        for group in self.groups:
            one = "_".join(group)
            out = out.withColumns({a: F.col(one)[a] for a in group}).drop(one)
        return out

    def _combined(self) -> DataFrame:
        m, args = self.choice.method, (self.q, self.rels, self.conf)
        if self.choice.shape.startswith("LINE") or m == "scan":
            return special.line_join(*args, self.n, assume_reduced=True)
        if m == "pairwise":
            return baselines.pairwise(self.q, self.rels, stored=False, reduce_first=False)
        return getattr(special, m, peel_join)(*args, assume_reduced=True)

    def count(self, pushdown: bool = False) -> DataFrame:
        """With pushdown the number comes from sums along the join tree and no result is made."""
        return join_size(self.q, self.rels) if pushdown else emit_count(self.df())

    def aggregate(self, by: list[str], aggs: dict[str, Column]) -> DataFrame:
        return emit_aggregate(self.df(), by, aggs)

    def distinct(self, attrs: list[str]) -> DataFrame:
        """The results' distinct combinations of some attributes, for consumers that repeats do not change (a range, a set).

        Made from the partial join of relations that hold the attributes; the others only filter, which the reduction has done."""
        if set(attrs) - self.q.attrs or not is_berge_acyclic(self.q):
            return self.df().select(*attrs).distinct()
        names, open_attrs = set(), set(attrs)
        while open_attrs:
            name = max(self.q.names, key=lambda n: len(self.q[n].attrs & open_attrs))
            names.add(name)
            open_attrs -= self.q[name].attrs
        return partial_join(self.q, self.rels, names).select(*attrs).distinct()

    def foreach(self, fn: Callable) -> None:
        emit_foreach(self.df(), fn)

    def ledger(self) -> DataFrame:
        """One row: the general scheme's bounds over this instance, in block transfers (`measures.instance_bounds`)."""
        return instance_bounds(self.q, self.rels, self.conf.mem_tuples, self.conf.block_tuples)

    def explain(self) -> str:
        c = self.choice
        return f"shape {c.shape}, method {c.method}, cost claim: {c.claim}; sizes {self.n}"


def combine_attributes(q: JoinQuery, rels: Rels) -> tuple[JoinQuery, Rels]:
    """Join attributes that occur in the same relations become one struct attribute, named after all of them.

    A tuple with a null in one of them joins nothing and goes here: structs of nulls would be equal."""
    for group in combined_groups(q):
        one = "_".join(group)
        rels = {n: df.dropna(subset=list(group)).withColumn(one, F.struct(*group)).drop(*group) if set(group) <= set(df.columns) else df for n, df in rels.items()}
        q = JoinQuery(tuple(RelSpec(r.name, (r.attrs - set(group)) | {one} if set(group) <= r.attrs else r.attrs, r.n) for r in q.rels))
    return q, rels


def acyclic_join(q: JoinQuery, rels: Rels, conf: EmitConf = EmitConf(), semantics: str = "set") -> EmitPlan:
    """Combine attributes that always occur together, reduce, measure, choose.  `set` semantics drops repeated tuples first; cyclic queries get a pairwise plan."""
    if semantics == "set":
        rels = {n: df.dropDuplicates() for n, df in rels.items()}
    groups = tuple(combined_groups(q))
    q, rels = combine_attributes(q, rels)
    rels = reduced(q, rels) if is_berge_acyclic(q) else rels
    n = sizes(rels)
    return EmitPlan(q, rels, conf, dispatch(q.sized(n)), n, groups)
