"""Families of relation subsets whose sizes bound the cost of a peeling order."""

from __future__ import annotations

import math
from functools import lru_cache
from itertools import chain, combinations

from ajx.plans.cover import agm_bound
from ajx.plans.hypergraph import JoinQuery, classify, components, drop_rels, find_stars, restrict

Family = frozenset[frozenset[str]]


def subsets(xs) -> list[frozenset[str]]:
    xs = sorted(xs)
    return [frozenset(c) for c in chain.from_iterable(combinations(xs, k) for k in range(len(xs) + 1))]


def all_subsets(q: JoinQuery) -> Family:
    return frozenset(s for s in subsets(q.names) if s)


def _minimal(families: set[Family]) -> frozenset[Family]:
    kept: list[Family] = []
    for f in sorted(families, key=len):
        if not any(k <= f for k in kept):
            kept.append(f)
    return frozenset(kept)


@lru_cache(maxsize=None)
def _families(rels: tuple[tuple[str, frozenset[str]], ...]) -> frozenset[Family]:
    from ajx.plans.hypergraph import RelSpec

    q = JoinQuery(tuple(RelSpec(n, a) for n, a in rels))
    if not q.rels:
        return frozenset({frozenset({frozenset()})})
    role = classify(q)
    bud = next((n for n in q.names if role[n] == "BUD"), None)
    if bud:
        return _families(_key(drop_rels(q, bud)))
    found: set[Family] = set()
    stars = find_stars(q)
    for s in stars:
        proper = [p for p in subsets(s.petals) if p != s.petals]
        own = set(subsets(s.petals | {s.core}))
        for a in _families(_key(drop_rels(q, s.petals))):
            first = {x | p for x in a for p in proper} | set(a)
            for d in _families(_key(drop_rels(q, s.petals | {s.core}))):
                found.add(frozenset(first | {x | p for x in d for p in subsets(s.petals)} | own))
    if not stars:
        for e in q.names:
            if role[e] in ("ISLAND", "LEAF"):
                for a in _families(_key(drop_rels(q, e))):
                    found.add(frozenset(set(a) | {x | {e} for x in a}))
    return _minimal(found)


def _key(q: JoinQuery) -> tuple[tuple[str, frozenset[str]], ...]:
    return tuple((r.name, r.attrs) for r in q.rels)


def peel_families(q: JoinQuery, max_relations: int = 9) -> list[Family]:
    """Inclusion-minimal families, without the empty subset."""
    if len(q.rels) > max_relations:
        raise ValueError(f"families are listed for at most {max_relations} relations")
    found = _minimal({frozenset(s for s in f if s) for f in _families(_key(q))})
    return sorted(found, key=lambda f: (len(f), sorted(map(sorted, f))))


def dominates(q: JoinQuery, t: frozenset[str], s: frozenset[str]) -> bool:
    """Whether t's size over its denominator is never below that of s, on fully reduced data."""
    if s < t and len(t) == len(s) + 1:  # one more relation, apart from s, with at least M tuples
        (e,) = t - s
        if not any(q[e].attrs & q[x].attrs for x in s):
            return True
    if len(t) > len(s):
        return False
    parts = [frozenset().union(*(q[n].attrs for n in c)) for c in components(q, t)]
    used: set[int] = set()
    for c in components(q, s):
        attrs = frozenset().union(*(q[n].attrs for n in c))
        touched = {i for i, p in enumerate(parts) if p & attrs}
        if touched & used or not attrs <= frozenset().union(*(parts[i] for i in touched)):
            return False
        used |= touched
    return True


def undominated(q: JoinQuery, family: Family) -> Family:
    """Members that no other member dominates; of members that dominate each other the first in order stays."""
    order = sorted(family, key=lambda s: (len(s), sorted(s)))
    kept: list[frozenset[str]] = []
    for i, s in enumerate(order):
        beaten = any(
            dominates(q, t, s) and (not dominates(q, s, t) or j < i) for j, t in enumerate(order) if j != i
        )
        if not beaten:
            kept.append(s)
    return frozenset(kept)


def pruned_families(q: JoinQuery) -> list[Family]:
    found = _minimal({undominated(q, f) for f in peel_families(q)})
    return sorted(found, key=lambda f: (len(f), sorted(map(sorted, f))))


def branch_value(family: Family, size_of, mem: int, block: int) -> float:
    """The largest size(S) / (M^(#S - 1) B) of the family."""
    return max(size_of(s) / (mem ** (len(s) - 1) * block) for s in family)


def best_family(q: JoinQuery, size_of, mem: int, block: int) -> tuple[float, Family]:
    return min(((branch_value(f, size_of, mem, block), f) for f in peel_families(q)), key=lambda x: (x[0], sorted(map(sorted, x[1]))))


def independent_sets(n: int, split: int | None = None) -> list[frozenset[int]]:
    """Non-empty sets of places 1..n without neighbours; for an even line split after place `split`, that place and the next may be together."""
    every = (frozenset(c) for k in range(1, n + 1) for c in combinations(range(1, n + 1), k))
    return [s for s in every if all(i + 1 not in s or i == split for i in s)]


def worst_case_size(q: JoinQuery, s: frozenset[str]) -> float:
    return math.prod(agm_bound(restrict(q, c)) for c in components(q, s))


def worst_case_value(q: JoinQuery, mem: int, block: int) -> float:
    return best_family(q, lambda s: worst_case_size(q, s), mem, block)[0]


def widest_domains(q: JoinQuery, s: frozenset[str]) -> dict[str, float]:
    """Domain sizes, at least 1, of the largest cross-product instance of q for the attributes of s.

    A relation's size bounds the product of its domains.  Relations are taken from the outside in: an attribute that no
    other relation holds gets all the room there is, as it uses up room of one relation only; what is left over caps the
    one attribute shared with the rest.  q must be Berge-acyclic and have sizes."""
    wanted = frozenset().union(*(q[n].attrs for n in s))
    room = {r.name: float(r.n) for r in q.rels}
    open_attrs = {r.name: set(r.attrs) for r in q.rels}
    cap, found = {a: math.inf for a in q.attrs}, {}
    while open_attrs:
        name, shared = next((n, sh) for n, sh in ((n, {a for a in xs if any(a in ys for m, ys in open_attrs.items() if m != n)}) for n, xs in sorted(open_attrs.items())) if len(sh) <= 1)
        for a in sorted(open_attrs[name] - shared):
            found[a] = max(1.0, min(cap[a], room[name])) if a in wanted else 1.0
            room[name] /= found[a]
        for a in shared:
            cap[a] = min(cap[a], room[name])
        del open_attrs[name]
    return found


def certify(q: JoinQuery, family: Family | None = None) -> dict[frozenset[str], dict[str, int] | None]:
    """For each subset: domains of a cross-product instance within q's sizes whose partial join is as large as the largest
    subjoin, or None where no such instance reaches it.  Where every member of a peel's family has one, the peel is optimal."""
    out: dict[frozenset[str], dict[str, int] | None] = {}
    for s in family if family is not None else all_subsets(q):
        domains = widest_domains(q, s)
        attrs = frozenset().union(*(q[n].attrs for n in s))
        reached = math.prod(domains[a] for a in attrs)
        whole = {a: math.floor(d + 1e-9) for a, d in domains.items()}
        out[s] = whole if reached >= worst_case_size(q, s) * (1 - 1e-9) else None
    return out
