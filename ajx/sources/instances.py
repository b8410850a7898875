"""Instances on which the methods' costs are reached, with exact sizes, from `spark.range`."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, SparkSession

from ajx.plans.cover import is_balanced
from ajx.plans.hypergraph import JoinQuery, dumbbell, line, lollipop, star
from ajx.sources.tables import range_rel


def cross(spark: SparkSession, **domains: int) -> DataFrame:
    """All combinations of the attributes' values 0..size-1."""
    total, parts, step = math.prod(domains.values()), {}, 1
    for a, d in domains.items():
        parts[a] = f"floor(id / {step}) % {d}"
        step *= d
    return range_rel(spark, total, **parts)


def pair(spark, n1: int, n2: int):
    """One join value."""
    return line(2, [n1, n2]), {"R1": cross(spark, v1=n1, v2=1), "R2": cross(spark, v2=1, v3=n2)}


def line3_fans(spark, n1: int, n3: int):
    """A single middle tuple between two fans."""
    return line(3, [n1, 1, n3]), {"R1": cross(spark, v1=n1, v2=1), "R2": cross(spark, v2=1, v3=1), "R3": cross(spark, v3=1, v4=n3)}


def line_domains(spark, domains: list[int]):
    """Every relation a cross product of neighbouring domains; sizes follow from the domains."""
    n = len(domains) - 1
    sizes = [domains[i] * domains[i + 1] for i in range(n)]
    return line(n, sizes), {f"R{i}": cross(spark, **{f"v{i}": domains[i - 1], f"v{i + 1}": domains[i]}) for i in range(1, n + 1)}


def solve_domains(sizes: list[int]) -> tuple[float, float]:
    """The interval for the first domain so that all domains z_i with z_i z_{i+1} = N_i are at least one; empty iff unbalanced (odd n)."""
    lows, highs, ratio, inverse = [1.0], [], 1.0, False
    for n in sizes:
        ratio, inverse = n / ratio, not inverse  # z_{i+1} = ratio / z_1 if inverse, else ratio * z_1
        if inverse:
            highs.append(ratio)
        else:
            lows.append(1 / ratio)
    return max(lows), min(highs)


def trap5(spark, n: int):
    """Every tuple of R1 meets every tuple of R4: their partial join is their cross product."""
    return line_domains(spark, [n, 1, 1, 1, n, 1])


def star_fans(spark, petals: list[int]):
    q = star(len(petals), [1, *petals])
    rels = {"R0": cross(spark, **{f"v{i}": 1 for i in range(1, len(petals) + 1)})}
    return q, rels | {f"R{i}": cross(spark, **{f"v{i}": 1, f"u{i}": n}) for i, n in enumerate(petals, 1)}


def balanced5(spark, z: list[int] = (4, 2, 4, 2, 4, 2)):
    return line_domains(spark, list(z))


def balanced6(spark, left: list[int] = (4, 2, 4), right: list[int] = (4, 2, 4)):
    """Two balanced sides that meet in a domain of one value."""
    return line_domains(spark, [*left, 1, *right][:7])


def equal_tree(spark, q: JoinQuery, n: int):
    """Packed attributes have n values, the others one."""
    from ajx.plans.cover import vertex_packing

    packed = vertex_packing(q)
    sizes = {r.name: n if r.attrs & packed else 1 for r in q.rels}
    return q.sized(sizes), {r.name: cross(spark, **{a: n if a in packed else 1 for a in sorted(r.attrs)}) for r in q.rels}


def unbalanced5(spark, n1: int, b: int, c: int, d: int, n5: int):
    """R2 and R4 cross products, R3 a mapping of dom(v3) (b * c values) onto dom(v4) (c values)."""
    q = line(5)
    r3 = range_rel(spark, b * c, v3="id", v4=f"id % {c}")
    rels = {
        "R1": range_rel(spark, n1, v1="id", v2=f"id % {max(1, n1 // 2)}"), "R2": cross(spark, v2=max(1, n1 // 2), v3=b * c), "R3": r3,
        "R4": cross(spark, v4=c, v5=d), "R5": range_rel(spark, n5, v5=f"id % {d}", v6="id"),
    }
    return q, rels


def unbalanced7(spark, k: int = 4):
    """R1, R6 many-to-one; R2, R7 one-to-many; R3, R5 cross products; R4 many-to-many; dom(v2) and dom(v7) of size one."""
    q = line(7)
    rels = {
        "R1": cross(spark, v1=k, v2=1), "R2": cross(spark, v2=1, v3=k), "R3": cross(spark, v3=k, v4=k), "R4": cross(spark, v4=k, v5=2),
        "R5": cross(spark, v5=2, v6=k), "R6": cross(spark, v6=k, v7=1), "R7": cross(spark, v7=1, v8=k),
    }
    return q, rels


def lollipop_a(spark, petals: list[int], n0: int, n_last: int):
    """Core no larger than the shared petal: the last star attribute has n0 values, all others one."""
    k = len(petals) + 1
    q = lollipop(k)
    core = {f"v{i}": 1 for i in range(1, k)} | {f"v{k}": n0}
    rels = {"R0": cross(spark, **core)} | {f"R{i}": cross(spark, **{f"v{i}": 1, f"u{i}": n}) for i, n in enumerate(petals, 1)}
    return q, rels | {f"R{k}": cross(spark, **{f"v{k}": n0, f"u{k}": 1}), f"R{k + 1}": cross(spark, **{f"u{k}": 1, f"u{k + 1}": n_last})}


def lollipop_b(spark, petals: list[int], n_shared: int, n_last: int):
    """Core at least as large as the shared petal: a star of fans, extended many-to-one and then one-to-many."""
    k = len(petals) + 1
    q = lollipop(k)
    core = {f"v{i}": 1 for i in range(1, k)} | {f"v{k}": n_shared}
    rels = {"R0": cross(spark, **core)} | {f"R{i}": cross(spark, **{f"v{i}": 1, f"u{i}": n}) for i, n in enumerate(petals, 1)}
    rels[f"R{k}"] = range_rel(spark, n_shared, **{f"v{k}": "id", f"u{k}": "0"})
    return q, rels | {f"R{k + 1}": range_rel(spark, n_last, **{f"u{k}": "0", f"u{k + 1}": "id"})}


def dumbbell_fans(spark, petal: int, n: int = 3, m: int = 6):
    """Unit join domains: every petal a fan, both cores and the shared petal single tuples."""
    q = dumbbell(n, m)
    own = {a for r in q.rels for a in r.attrs if len(q.holders(a)) == 1}
    return q, {r.name: cross(spark, **{a: petal if a in own else 1 for a in sorted(r.attrs)}) for r in q.rels}


def skewed(spark, mem: int, values: int = 6, mode: str = "mixed"):
    """A relation (v, t) whose groups have sizes around mem: mem - 1, mem, mem + 1, 2 mem, and one tuple; or all light, all heavy."""
    cycle = {"mixed": [mem - 1, mem, mem + 1, 2 * mem, 1, 3], "light": [mem - 1], "heavy": [2 * mem + 1]}[mode]
    sizes = [cycle[i % len(cycle)] for i in range(values)]
    rows = [(v, t) for v, s in enumerate(sizes) for t in range(s)]
    return spark.createDataFrame(rows, "v long, t long")


def of_domains(spark, q: JoinQuery, domains: dict[str, int]):
    """Every relation of q the cross product of its attributes' domains."""
    return {r.name: cross(spark, **{a: domains[a] for a in sorted(r.attrs)}) for r in q.rels}


def concept3(spark):
    """A line of three in which the subjoin of the ends is their cross product (9 rows) and the partial join is smaller (3 rows)."""
    rels = {"R1": range_rel(spark, 3, v1="id", v2="id"), "R2": range_rel(spark, 3, v2="id", v3="id"), "R3": range_rel(spark, 3, v3="id", v4="id")}
    return line(3, [3, 3, 3]), rels


def feasible(sizes: list[int]) -> bool:
    low, high = solve_domains(sizes)
    return low <= high * (1 + 1e-12)


def balanced(sizes: list[int]) -> bool:
    return is_balanced(sizes)[0]
