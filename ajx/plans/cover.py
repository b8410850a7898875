"""Edge covers, output bounds, packings, and the balance conditions of lines, lollipops and dumbbells."""

from __future__ import annotations

import math
from fractions import Fraction
from itertools import combinations, product

from ajx.plans.hypergraph import JoinQuery, RelSpec, line


def _solve(rows: list[list[Fraction]], rhs: list[Fraction]) -> list[Fraction] | None:
    """Exact solution of a square system, None if singular."""
    n = len(rows)
    a = [[*row, b] for row, b in zip(rows, rhs)]
    for c in range(n):
        pivot = next((r for r in range(c, n) if a[r][c] != 0), None)
        if pivot is None:
            return None
        a[c], a[pivot] = a[pivot], a[c]
        a[c] = [x / a[c][c] for x in a[c]]
        for r in range(n):
            if r != c and a[r][c] != 0:
                a[r] = [x - a[r][c] * y for x, y in zip(a[r], a[c])]
    return [row[-1] for row in a]


def fractional_cover(q: JoinQuery, max_relations: int = 12) -> dict[str, Fraction]:
    """The cover of least sum x(e) log N(e).  An optimum is a vertex with values 0, 1/2 or 1 times whole numbers at these
    sizes; vertices are found exactly, by choosing which constraints are tight."""
    if len(q.rels) > max_relations:
        raise ValueError(f"more than {max_relations} relations")
    names, k = q.names, len(q.rels)
    logs = [math.log2(max(q[n].n, 1)) for n in names]
    cover_rows = sorted({tuple(int(a in q[n].attrs) for n in names) for a in q.attrs})
    rows = [r for r in cover_rows if not any(o != r and all(x <= y for x, y in zip(o, r)) for o in cover_rows)]
    whole = integral_cover(q)
    best, best_cost = {n: Fraction(int(n in whole)) for n in names}, sum(l for n, l in zip(names, logs) if n in whole)
    from ajx.plans.hypergraph import is_berge_acyclic

    if is_berge_acyclic(q):
        return best  # the constraint matrix is totally unimodular
    tight = [(list(map(Fraction, r)), Fraction(1)) for r in rows]
    tight += [([Fraction(int(i == j)) for j in range(k)], Fraction(0)) for i in range(k)]
    for chosen in combinations(tight, k):
        x = _solve([c[0] for c in chosen], [c[1] for c in chosen])
        if x is None or any(v < 0 for v in x) or any(sum(v for v, on in zip(x, r) if on) < 1 for r in rows):
            continue
        cost = sum(float(v) * l for v, l in zip(x, logs))
        if cost < best_cost - 1e-12:
            best, best_cost = dict(zip(names, x)), cost
    return best


def agm_bound(q: JoinQuery) -> float:
    x = fractional_cover(q)
    return math.prod(q[n].n ** float(v) for n, v in x.items())


def integral_cover(q: JoinQuery) -> frozenset[str]:
    """The 0/1 cover of least product of sizes; of equal ones the smallest, then the first."""
    best, best_key = frozenset(q.names), None
    for bits in product((0, 1), repeat=len(q.rels)):
        chosen = [r for b, r in zip(bits, q.rels) if b]
        if frozenset().union(*(r.attrs for r in chosen)) if chosen else not q.attrs:
            if q.attrs <= frozenset().union(*(r.attrs for r in chosen)) if chosen else not q.attrs:
                key = (round(sum(math.log2(max(r.n, 1)) for r in chosen), 9), len(chosen), tuple(-b for b in bits))
                if best_key is None or key < best_key:
                    best, best_key = frozenset(r.name for r in chosen), key
    return best


def line_cover(sizes: list[int]) -> list[int]:
    """The 0/1 cover of a line by dynamic programming: ends are 1, no two zeros in a row."""
    n = len(sizes)
    logs = [math.log2(max(s, 1)) for s in sizes]
    cost: list[dict[int, tuple[float, int | None]]] = [{1: (logs[0], None)}]
    for i in range(1, n):
        ones = min((v[0], prev) for prev, v in cost[-1].items())
        now = {1: (ones[0] + logs[i], ones[1])}
        if 1 in cost[-1] and i < n - 1:
            now[0] = (cost[-1][1][0], 1)
        cost.append(now)
    out, at = [], 1
    for i in range(n - 1, -1, -1):
        out.append(at)
        at = cost[i][at][1]
    return out[::-1]


def intervals(x: list[int]) -> list[tuple[int, int]]:
    """Alternating runs 1,0,1,...,1 of a line cover as 1-based (first, last)."""
    out, start = [], 0
    for i in range(1, len(x) + 1):
        if i == len(x) or (x[i] == 1 and x[i - 1] == 1):
            out.append((start + 1, i))
            start = i
    return out


def _without_buds(rels: list[tuple[str, set[str]]]) -> list[tuple[str, set[str]]]:
    """Without relations whose attributes another one holds; of equal ones the first stays."""
    return [(n, a) for i, (n, a) in enumerate(rels) if not any(a < b or (a == b and j < i) for j, (_, b) in enumerate(rels))]


def greedy_cover(q: JoinQuery) -> list[str]:
    """Take a relation with an attribute of its own, remove it and all its attributes, and so on."""
    rels, out = [(r.name, set(r.attrs)) for r in q.rels if r.attrs], []
    while rels := _without_buds(rels):
        i = next((i for i, (_, a) in enumerate(rels) if any(all(x not in b for j, (_, b) in enumerate(rels) if j != i) for x in a)), None)
        if i is None:
            raise ValueError("no relation has an attribute of its own; the query is cyclic")
        name, gone = rels.pop(i)
        out.append(name)
        rels = [(n, a - gone) for n, a in rels if a - gone]
    return out


def vertex_packing(q: JoinQuery) -> frozenset[str]:
    """One unique attribute for each relation the greedy cover takes: no relation holds two."""
    rels, out = [(r.name, set(r.attrs)) for r in q.rels if r.attrs], set()
    for name in greedy_cover(q):
        rels = _without_buds(rels)
        own = dict(rels)[name]
        out.add(min(x for x in own if all(x not in b for n, b in rels if n != name)))
        rels = [(n, a - own) for n, a in rels if n != name and a - own]
    return frozenset(out)


def is_balanced(sizes: list[int]) -> tuple[bool, list[tuple[int, int]]]:
    """For all i < j of equal parity: the product of sizes i, i+2, .., j is at least that of those in between."""
    bad = []
    for i in range(len(sizes)):
        for j in range(i + 2, len(sizes), 2):
            if math.prod(sizes[i : j + 1 : 2]) < math.prod(sizes[i + 1 : j : 2]):
                bad.append((i + 1, j + 1))
    return not bad, bad


def balanced_split(sizes: list[int]) -> int | None:
    """For an even line: odd k, where the optimal cover has its two neighbouring ones, with balanced first k and remaining relations."""
    cover = line_cover(sizes)
    places = (k for k in range(1, len(sizes), 2) if cover[k - 1] and cover[k])
    return next((k for k in places if is_balanced(sizes[:k])[0] and is_balanced(sizes[k:])[0]), None)


def dumbbell_ok(core0: int, left: list[int], shared: int, core1: int, right: list[int]) -> bool:
    """Petal of one side times petal of the other times the shared petal is at least the product of the cores."""
    return all(a * shared * b >= core0 * core1 for a in left for b in right)


def lollipop_first(n_core: int, n_shared: int) -> str:
    """Which star to peel first: around the petal that is shared, or around the core."""
    return "shared" if n_core <= n_shared else "core"


def l7_violations(n: list[int]) -> list[str]:
    out = []
    if n[0] * n[2] * n[4] * n[6] < n[1] * n[3] * n[5]:
        out.append("whole")
    if n[0] * n[2] * n[4] < n[1] * n[3]:
        out.append("first five")
    if n[2] * n[4] * n[6] < n[3] * n[5]:
        out.append("last five")
    return out


def line_query(sizes: list[int]) -> JoinQuery:
    return line(len(sizes), sizes)


def single(name: str, attrs: str, n: int) -> RelSpec:
    return RelSpec(name, frozenset(attrs.split(",")), n)
