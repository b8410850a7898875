"""Structure, covers, families, bounds: worked examples and laws over random forests."""

import math
import random

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from ajx.plans import bounds, cover, families
from ajx.plans.hypergraph import (
    JoinQuery, RelSpec, classify, combine_attributes, components, dumbbell, find_stars, is_alpha_acyclic, is_berge_acyclic, join_query, line, lollipop, lw, shape, star, triangle,
)
from ajx.plans.planner import dispatch
from ajx.sources.instances import feasible


def random_forest(seed: int) -> JoinQuery:
    rng = random.Random(seed)
    rels, attrs = [], []
    for i in range(rng.randrange(1, 7)):
        own = {f"a{i}_{j}" for j in range(rng.randrange(0 if attrs else 1, 3))}
        link = {rng.choice(attrs)} if attrs and rng.random() < 0.85 else set()
        if not own | link:
            own = {f"a{i}"}
        rels.append(RelSpec(f"R{i}", frozenset(own | link), rng.randrange(2, 500)))
        attrs += sorted(own)
    return JoinQuery(tuple(rels))


def shown(fams):
    return [sorted("".join(x[1:] for x in sorted(s)) for s in f) for f in fams]


@settings(max_examples=60, deadline=None)
@given(st.integers(0, 10_000))
def test_forest_laws(seed):
    q = random_forest(seed)
    assert is_berge_acyclic(q) and is_alpha_acyclic(q)
    assert {"ISLAND", "BUD", "LEAF"} & set(classify(q).values())  # something can always be peeled
    x = cover.fractional_cover(q)
    assert all(v in (0, 1) for v in x.values())
    for a in q.attrs:
        assert sum(x[n] for n in q.holders(a)) >= 1
    same = q.sized({r.name: 64 for r in q.rels})
    greedy = cover.greedy_cover(same)
    assert len(greedy) == len(cover.integral_cover(same)) == len(cover.vertex_packing(same))


@settings(max_examples=150, deadline=None)
@given(st.lists(st.integers(2, 40), min_size=3, max_size=9))
def test_line_cover_is_optimal_and_balance_means_domains(sizes):
    x = cover.line_cover(sizes)
    whole = cover.integral_cover(cover.line_query(sizes))
    best = math.prod(s for i, s in enumerate(sizes) if f"R{i + 1}" in whole)
    assert math.prod(s for s, on in zip(sizes, x) if on) == best
    assert x[0] == x[-1] == 1 and not any(a == b == 0 for a, b in zip(x, x[1:]))
    if len(sizes) % 2:
        ok = cover.is_balanced(sizes)[0]
        assert feasible(sizes) == ok
        if ok:
            assert math.prod(sizes[::2]) == best


def test_shapes_and_cycles():
    kinds = [shape(q).kind for q in (line(2), line(6), star(3), lollipop(3), dumbbell(3, 6), triangle(), join_query("A(x,y)"))]
    assert kinds == ["LINE", "LINE", "STAR", "LOLLIPOP", "DUMBBELL", "CYCLIC", "SINGLE"]
    assert not is_berge_acyclic(join_query("A(x,y,u), B(x,y,v)")) and is_alpha_acyclic(join_query("A(x,y,u), B(x,y,v)"))
    assert is_berge_acyclic(combine_attributes(join_query("A(x,y,u), B(x,y,v)")))
    assert not is_alpha_acyclic(lw(3))
    assert [len(c) for c in components(join_query("A(x), B(y,z), C(z)"))] == [1, 2]
    assert {s.core for s in find_stars(line(4))} == {"R2", "R3"}


def test_printed_families():
    assert ["13", "2"] in shown(families.pruned_families(line(3)))
    assert shown(families.pruned_families(line(4))) == [["124", "13", "14", "24"], ["13", "134", "14", "24"]]
    assert shown(families.pruned_families(line(5))) == [["135", "14", "24", "25"]]
    assert len(families.peel_families(lollipop(3))) == 2
    assert [len(families.peel_families(line(n))) for n in (6, 7)] == [12, 48]
    odd = families.independent_sets(5)
    assert frozenset({1, 3, 5}) in odd and not any(i + 1 in s for s in odd for i in s)


def test_bounds_and_dispatch():
    assert bounds.bound_line5_unbalanced([25, 625, 25, 250, 50], 8, 4) == pytest.approx(976.5625 + 156.25 + 62.5)
    assert bounds.bound_line3([1500, 25, 100], 8, 4) == 4687.5
    assert cover.agm_bound(triangle([100] * 3)) == pytest.approx(1000)
    assert families.worst_case_value(cover.line_query([64, 64, 64]), 8, 4) == pytest.approx(bounds.bound_equal(64, 2, 8, 4))
    pick = lambda *n: dispatch(cover.line_query(list(n))).method
    assert pick(5, 5) == "hybrid_pair" and pick(5, 5, 5) == "line3"
    assert pick(25, 625, 25, 250, 50) == "line5_pivot" and pick(4, 2, 4, 2, 4) == "peel"
    assert pick(54, 25, 625, 25, 250, 50, 10) == "line7_wrap" and pick(25, 625, 25, 250, 50, 60, 382) == "line7_contract"
    assert dispatch(triangle()).method == "pairwise"


@settings(max_examples=100, deadline=None)
@given(st.lists(st.integers(2, 40), min_size=4, max_size=9), st.integers(0, 8), st.integers(0, 8))
def test_part_of_an_optimal_cover_is_optimal(sizes, i, j):
    x = cover.line_cover(sizes)
    i, j = sorted((i % len(sizes), j % len(sizes)))
    if x[i] and x[j] and j > i:
        part = sizes[i : j + 1]
        assert math.prod(s for s, on in zip(part, x[i:]) if on) == math.prod(s for s, on in zip(part, cover.line_cover(part)) if on)


@settings(max_examples=80, deadline=None)
@given(st.integers(0, 10_000))
def test_whole_query_has_a_certificate_within_sizes(seed):
    q = random_forest(seed)
    domains = families.widest_domains(q, frozenset(q.names))
    assert all(math.prod(domains[a] for a in r.attrs) <= r.n * (1 + 1e-9) for r in q.rels)
    assert math.prod(domains.values()) == pytest.approx(cover.agm_bound(q))
    for s, z in families.certify(q).items():
        if z:
            assert all(math.prod(z[a] for a in r.attrs) <= r.n for r in q.rels) and set(z) == set(q.attrs)


def test_certificates_of_lines():
    fine = families.certify(line(3, [16, 4, 16]), families.pruned_families(line(3))[0])
    assert all(fine.values()) and math.prod(fine[frozenset({"R1", "R3"})].values()) == 256
    short = families.certify(line(3, [16, 1, 2]))  # nothing can give the first two relations more than 16 rows
    assert short[frozenset({"R1", "R2"})] is not None
    unbalanced = families.certify(line(5, [2, 50, 2, 50, 2]))
    assert unbalanced[frozenset({"R2", "R4"})] is None and unbalanced[frozenset({"R1", "R3", "R5"})] is not None


def test_even_independent_sets():
    assert frozenset({2, 3}) not in families.independent_sets(4) and frozenset({1, 2, 4}) not in families.independent_sets(4, split=3)
    assert {frozenset({3, 4}), frozenset({1, 3, 4})} <= set(families.independent_sets(4, split=3))
