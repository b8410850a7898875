"""Sizes of joins, subjoins and partial joins without enumerating results, and the costs made of them."""

from __future__ import annotations

from functools import reduce as fold
from math import prod

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ajx.operators.reduce import Rels
from ajx.plans.families import all_subsets, peel_families
from ajx.plans.hypergraph import JoinQuery, RelSpec, components, drop_rels, restrict

WIDE = "decimal(38,0)"


def _message(q: JoinQuery, rels: Rels, name: str, up: str | None, seen: set[str]) -> DataFrame:
    """Tuples below relation `name`, summed by attribute `up` (or in all): (up, w)."""
    seen.add(name)
    df = rels[name].select(*sorted(q[name].attrs)).withColumn("_w", F.lit(1).cast(WIDE))
    for a in sorted(q[name].attrs):
        if a == up:
            continue
        for other in q.holders(a):
            if other not in seen:
                below = _message(q, rels, other, a, seen).withColumnRenamed("w", "_m")
                df = df.join(below, a).withColumn("_w", (F.col("_w") * F.col("_m")).cast(WIDE)).drop("_m")
    others = [o for o in (q.holders(up) if up else ()) if o not in seen]
    keys = [up] if up else []
    out = df.groupBy(*keys).agg(F.coalesce(F.sum("_w"), F.lit(0)).cast(WIDE).alias("w"))
    for other in others:  # further relations on the same attribute
        below = _message(q, rels, other, up, seen).withColumnRenamed("w", "_m")
        out = out.join(below, up).withColumn("w", (F.col("w") * F.col("_m")).cast(WIDE)).drop("_m")
    return out


def join_size(q: JoinQuery, rels: Rels) -> DataFrame:
    """One row `n`: the number of results, by sums passed up the join tree; parts multiply."""
    parts = [_message(q, rels, next(n for n in q.names if n in c), None, set()) for c in components(q)]
    out = parts[0]
    for p in parts[1:]:
        out = out.crossJoin(p.withColumnRenamed("w", "_m")).select((F.col("w") * F.col("_m")).cast(WIDE).alias("w"))
    return out.select(F.col("w").cast("long").alias("n"))


def subjoin(q: JoinQuery, rels: Rels, names) -> DataFrame:
    """The natural join of the chosen relations alone, with cross products between its parts.  For small data."""
    sub = restrict(q, names)
    out = None
    for part in components(sub):
        todo = [n for n in sub.names if n in part]
        df, attrs = rels[todo[0]], set(sub[todo.pop(0)].attrs)
        while todo:
            n = next(x for x in todo if sub[x].attrs & attrs)
            todo.remove(n)
            df, attrs = df.join(rels[n], sorted(sub[n].attrs & attrs)), attrs | sub[n].attrs
        out = df if out is None else out.crossJoin(df)
    return out


def subjoin_size(q: JoinQuery, rels: Rels, names) -> DataFrame:
    return join_size(restrict(q, names), rels)


def connectors(q: JoinQuery, rels: Rels, names) -> tuple[JoinQuery, Rels]:
    """The chosen relations plus, for each connected run of others that ties several of their attributes together, the
    distinct combinations of those attributes that the run admits.  Relations must be fully reduced."""
    chosen = restrict(q, names)
    out_rels, more = {n: rels[n] for n in chosen.names}, []
    others = drop_rels(q, set(names))
    for i, part in enumerate(components(others)):
        ends = sorted(restrict(q, part).attrs & chosen.attrs)
        if len(ends) < 2:
            continue
        todo = [n for n in others.names if n in part]
        first = todo.pop(0)
        df, attrs = rels[first], set(q[first].attrs)
        while todo:
            n = next(x for x in todo if q[x].attrs & attrs)
            todo.remove(n)
            df, attrs = df.join(rels[n], sorted(q[n].attrs & attrs)), attrs | q[n].attrs
            needed = {a for a in attrs if a in ends or any(a in q[x].attrs for x in todo)}
            df, attrs = df.select(*sorted(needed)).distinct(), needed
        name = f"_link{i}"
        more.append(RelSpec(name, frozenset(ends)))
        out_rels[name] = df.select(*ends).distinct()
    return JoinQuery((*chosen.rels, *more)), out_rels


def partial_size(q: JoinQuery, rels: Rels, names) -> DataFrame:
    """Distinct projections of full results on the chosen relations' attributes."""
    return join_size(*connectors(q, rels, names))


def partial_join(q: JoinQuery, rels: Rels, names) -> DataFrame:
    linked, tables = connectors(q, rels, names)
    return subjoin(linked, tables, linked.names).select(*sorted(restrict(q, names).attrs)).distinct()


def label(s: frozenset[str], q: JoinQuery) -> str:
    return ",".join(str(i + 1) for i, n in enumerate(q.names) if n in s)


def numbers(tables: dict[str, DataFrame]) -> dict[str, int]:
    """The single numbers of several one-row tables, in one job."""
    if not tables:
        return {}
    rows = [t.select(F.lit(k).alias("k"), F.col("n")) for k, t in tables.items()]
    return {r["k"]: r["n"] for r in fold(DataFrame.unionAll, rows).collect()}


def psi_table(q: JoinQuery, rels: Rels, mem: int, block: int, subsets=None) -> DataFrame:
    """A row per subset: s, k, subjoin, partial, psi_subjoin, psi_partial.  Relations must be fully reduced.

    Each connected part is measured once: a subjoin is the product of its parts, and a connected one equals its partial join."""
    chosen = sorted(subsets or all_subsets(q), key=lambda s: (len(s), label(s, q)))
    parts = {s: [label(frozenset(c), q) for c in components(restrict(q, s))] for s in chosen}
    pieces = {label(frozenset(c), q): frozenset(c) for s in chosen for c in components(restrict(q, s))}
    whole = numbers({k: subjoin_size(q, rels, c) for k, c in pieces.items()})
    apart = numbers({label(s, q): partial_size(q, rels, s) for s in chosen if len(parts[s]) > 1})
    rows = []
    for s in chosen:
        size = prod(whole[k] for k in parts[s])
        rows.append((label(s, q), len(s), size, apart.get(label(s, q), size)))
    spark = next(iter(rels.values())).sparkSession
    table = spark.createDataFrame(rows, "s string, k int, subjoin long, partial long")
    below = F.pow(F.lit(float(mem)), F.col("k") - 1) * block
    return table.withColumns({"psi_subjoin": F.round(F.col("subjoin") / below, 6), "psi_partial": F.round(F.col("partial") / below, 6)})


def family_table(q: JoinQuery, spark) -> DataFrame:
    rows = [(i, label(s, q)) for i, f in enumerate(peel_families(q)) for s in sorted(f, key=lambda s: label(s, q))]
    return spark.createDataFrame(rows, "family int, s string")


def instance_bounds(q: JoinQuery, rels: Rels, mem: int, block: int) -> DataFrame:
    """One row: lower (largest psi of a partial join), peel (cheapest family's largest subjoin value), coarse, gap."""
    sizes = psi_table(q, rels, mem, block)
    best = family_table(q, sizes.sparkSession).join(sizes, "s").groupBy("family").agg(F.max("psi_subjoin").alias("v")).agg(F.min("v").alias("peel"))
    edge = sizes.agg(F.max("psi_partial").alias("lower"), F.max("psi_subjoin").alias("coarse"))
    return edge.crossJoin(best).select("lower", "peel", "coarse", F.round(F.col("peel") / F.col("lower"), 6).alias("gap"))
