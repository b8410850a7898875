"""Full reduction: two sweeps of semi joins over the join tree, keys only."""

from __future__ import annotations

from pyspark.sql import DataFrame

from ajx.plans.hypergraph import JoinQuery, components
from ajx.sources.store import drop_one, stored

Rels = dict[str, DataFrame]


def join_tree(q: JoinQuery) -> list[tuple[str, str, tuple[str, ...]]]:
    """(child, parent, shared attributes), parents first, a root per component."""
    edges = []
    for part in components(q):
        root = next(n for n in q.names if n in part)
        seen, front = [root], [root]
        while front:
            here = front.pop(0)
            for n in q.names:
                shared = tuple(sorted(q[here].attrs & q[n].attrs))
                if n in part and n not in seen and shared:
                    edges.append((n, here, shared))
                    seen.append(n)
                    front.append(n)
    return edges


def full_reduce(q: JoinQuery, rels: Rels, passes: int = 2) -> Rels:
    """Relations without dangling tuples (after both passes).  A null in a join attribute matches nothing."""
    out, tree = dict(rels), join_tree(q)
    if passes >= 1:
        for child, parent, on in reversed(tree):
            out[parent] = out[parent].join(out[child].select(*on).distinct(), list(on), "left_semi")
    if passes >= 2:
        for child, parent, on in tree:
            out[child] = out[child].join(out[parent].select(*on).distinct(), list(on), "left_semi")
    return out


def reduced(q: JoinQuery, rels: Rels) -> Rels:
    """Fully reduced relations, each stored once: every later use is a scan.

    A relation is stored as soon as its children are, so that each input is computed once and every semi join reads two
    stored tables; lazy sweeps would put the plans of all inputs into that of each relation.  What the first sweep stored
    is deleted when the second has replaced it."""
    out, tree = dict(rels), join_tree(q)
    parents = {child: (parent, list(on)) for child, parent, on in tree}
    for name in [c for c, _, _ in reversed(tree)] + [n for n in q.names if n not in parents]:
        for child, (parent, on) in parents.items():
            if parent == name:
                out[name] = out[name].join(out[child].select(*on).distinct(), on, "left_semi")
        out[name] = stored(out[name])
    for child, parent, on in tree:
        first = out[child]
        out[child] = stored(first.join(out[parent].select(*on).distinct(), list(on), "left_semi"))
        drop_one(first)
    return out


def sizes(rels: Rels) -> dict[str, int]:
    """Tuple counts of all relations in one job."""
    from pyspark.sql import functions as F

    parts = [df.agg(F.lit(n).alias("rel"), F.count("*").alias("n")) for n, df in rels.items()]
    union = parts[0]
    for p in parts[1:]:
        union = union.unionAll(p)
    return {r["rel"]: r["n"] for r in union.collect()}
