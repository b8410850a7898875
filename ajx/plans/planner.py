"""Choice of peeling order and of method, from sizes alone."""

from __future__ import annotations

from dataclasses import dataclass

from ajx.plans.cover import balanced_split, dumbbell_ok, is_balanced, line_cover, lollipop_first
from ajx.plans.families import branch_value, peel_families, worst_case_size
from ajx.plans.hypergraph import JoinQuery, classify, drop_rels, find_stars, join_attrs, neighbours, shape


def leaf_value(q: JoinQuery, e: str, mem: int, block: int) -> float:
    """Worst-case cost if leaf e goes first: the best family of the rest, every member with and without e."""
    memo: dict[frozenset[str], float] = {}

    def size(s: frozenset[str]) -> float:
        if s not in memo:
            memo[s] = worst_case_size(q, s)
        return memo[s]

    rest = drop_rels(q, e)
    families = peel_families(rest) if rest.rels else [frozenset()]
    return min(branch_value(frozenset(set(f) | {s | {e} for s in f} | {frozenset({e})}), size, mem, block) for f in families)


def chooser(q: JoinQuery, strategy: str, conf):
    """best and worst by worst-case value; stars_first: petals before other leaves."""
    sizes = {r.name: r.n for r in q.rels}

    def choose(now: JoinQuery, leaves: list[str], stats) -> str:
        sized = now.sized(sizes)
        if strategy == "stars_first":
            petals = [p for s in find_stars(sized) for p in sorted(s.petals)]
            return next((p for p in petals if p in leaves), leaves[0])
        if strategy == "lollipop":
            return lollipop_leaf(sized, leaves)
        if strategy not in ("best", "worst"):
            raise ValueError(f"unknown strategy {strategy}")
        if len(leaves) == 1 or len(now.rels) > 8:
            return min(leaves, key=lambda e: (sizes[e], e))
        pick = min if strategy == "best" else max
        return pick(leaves, key=lambda e: (leaf_value(sized, e, conf.mem_tuples, conf.block_tuples), e))

    return choose


def lollipop_leaf(q: JoinQuery, leaves: list[str]) -> str:
    """Peel the star around the shared petal first if the core is not larger than it, else the core's petals."""
    role = classify(q)
    big = max(q.names, key=lambda n: len(join_attrs(q, n)))
    bridge = next((n for n in q.names if role[n] == "INNER" and n != big), None)
    if bridge is None:
        return leaves[0]
    outer = [e for e in leaves if bridge in neighbours(q, e)]
    petals = [e for e in leaves if big in neighbours(q, e)]
    first = outer if lollipop_first(q[big].n, q[bridge].n) == "shared" else petals
    return (first or leaves)[0]


@dataclass(frozen=True)
class Dispatch:
    shape: str
    method: str
    claim: str


def dispatch(q: JoinQuery) -> Dispatch:
    """The method for the query's shape and sizes, and what is known of its cost."""
    found = shape(q)
    worst = "worst case"
    if found.kind == "CYCLIC":
        return Dispatch("CYCLIC", "pairwise", "none")
    if found.kind == "SINGLE":
        return Dispatch("SINGLE", "scan", "linear")
    if found.kind == "LINE":
        n = [q[e].n for e in found.order]
        k = len(n)
        if k == 2:
            return Dispatch("LINE2", "hybrid_pair", "per instance")
        if k == 3:
            return Dispatch("LINE3", "line3", worst)
        if k == 4:
            return Dispatch("LINE4", "peel_last" if n[1] <= n[2] else "peel_first", worst)
        odd_ok = k % 2 == 1 and is_balanced(n)[0]
        split = balanced_split(n) if k % 2 == 0 else None
        if odd_ok or split:
            return Dispatch(f"LINE{k}", "peel", worst)
        if k == 5:
            return Dispatch("LINE5", "line5_pivot", worst)
        if k == 6:
            return Dispatch("LINE6", "line6_split", worst)
        if k == 7:
            return Dispatch("LINE7", "line7_wrap" if line_cover(n) == [1, 1, 0, 1, 0, 1, 1] else "line7_contract", worst)
        if k == 8:
            return Dispatch("LINE8", "line8_reduce", worst)
        return Dispatch(f"LINE{k}", "peel", "none")
    if found.kind == "STAR":
        return Dispatch("STAR", "star_join", worst)
    if len({r.n for r in q.rels}) == 1 and q.rels[0].n > 1:
        return Dispatch("EQUAL_TREE", "equal_size_join", worst)
    if found.kind == "LOLLIPOP":
        return Dispatch("LOLLIPOP", "lollipop_join", worst)
    if found.kind == "DUMBBELL":
        a, b = found.cores
        common = next(iter(neighbours(q, a) & neighbours(q, b)))
        left = [q[e].n for e in neighbours(q, a) - {common}]
        right = [q[e].n for e in neighbours(q, b) - {common}]
        ok = dumbbell_ok(q[a].n, left, q[common].n, q[b].n, right)
        return Dispatch("DUMBBELL", "dumbbell_join", worst if ok else "none")
    return Dispatch(found.kind, "peel", "none")


def pairwise_pays(intermediates: list[int], inputs: list[int]) -> bool:
    """Whether a plain chain of joins is the better plan: no intermediate larger than the largest input."""
    return max(intermediates, default=0) <= max(inputs)
