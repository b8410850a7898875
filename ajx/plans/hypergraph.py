"""Query structure: relations as attribute sets, acyclicity, roles, stars and shapes.  Driver side, constant size."""

from __future__ import annotations

import re
from collections import defaultdict
from dataclasses import dataclass, replace


class NotAcyclic(ValueError):
    """The query has a cycle that combining attributes does not remove."""


@dataclass(frozen=True)
class RelSpec:
    """A relation: its attributes and a bound on its number of tuples."""

    name: str
    attrs: frozenset[str]
    n: int = 1


@dataclass(frozen=True)
class JoinQuery:
    rels: tuple[RelSpec, ...]

    def __getitem__(self, name: str) -> RelSpec:
        return next(r for r in self.rels if r.name == name)

    @property
    def names(self) -> tuple[str, ...]:
        return tuple(r.name for r in self.rels)

    @property
    def attrs(self) -> frozenset[str]:
        return frozenset().union(*(r.attrs for r in self.rels)) if self.rels else frozenset()

    def holders(self, attr: str) -> tuple[str, ...]:
        return tuple(r.name for r in self.rels if attr in r.attrs)

    def sized(self, sizes: dict[str, int]) -> JoinQuery:
        return JoinQuery(tuple(replace(r, n=int(sizes.get(r.name, r.n))) for r in self.rels))


def join_query(spec: str | list[RelSpec]) -> JoinQuery:
    """From text such as "A(x,y), B(y,z)"; "A:100(x,y)" declares a size."""
    if not isinstance(spec, str):
        return JoinQuery(tuple(spec))
    rels = []
    for name, size, body in re.findall(r"(\w+)(?::(\d+))?\s*\(([^)]*)\)", spec):
        attrs = frozenset(a.strip() for a in body.split(",") if a.strip())
        rels.append(RelSpec(name, attrs, int(size or 1)))
    if len({r.name for r in rels}) != len(rels):
        raise ValueError("relation names repeat; rename self-joined relations")
    return JoinQuery(tuple(rels))


def is_berge_acyclic(q: JoinQuery) -> bool:
    """Whether the incidence graph of relations and attributes is a forest."""
    root: dict[str, str] = {}

    def find(x: str) -> str:
        while root.setdefault(x, x) != x:
            x = root[x]
        return x

    for r in q.rels:
        for a in r.attrs:
            x, y = find(f"r:{r.name}"), find(f"a:{a}")
            if x == y:
                return False
            root[x] = y
    return True


def is_alpha_acyclic(q: JoinQuery) -> bool:
    """Whether removing ears one after another empties the query."""
    edges = {r.name: set(r.attrs) for r in q.rels}
    while len(edges) > 1:
        for name, attrs in edges.items():
            others = [s for m, s in edges.items() if m != name]
            shared = {a for a in attrs if any(a in s for s in others)}
            if not shared or any(shared <= s for s in others):
                del edges[name]
                break
        else:
            return False
    return True


def combined_groups(q: JoinQuery) -> list[tuple[str, ...]]:
    """Groups of two or more attributes that occur in exactly the same two or more relations."""
    by: dict[tuple[str, ...], list[str]] = defaultdict(list)
    for a in sorted(q.attrs):
        by[q.holders(a)].append(a)
    return [tuple(group) for where, group in by.items() if len(group) > 1 and len(where) > 1]


def combine_attributes(q: JoinQuery) -> JoinQuery:
    rels = list(q.rels)
    for group in combined_groups(q):
        one = "+".join(group)
        rels = [replace(r, attrs=r.attrs - set(group) | {one}) if set(group) <= r.attrs else r for r in rels]
    return JoinQuery(tuple(rels))


def attr_roles(q: JoinQuery) -> dict[str, str]:
    return {a: "JOIN" if len(q.holders(a)) > 1 else "UNIQUE" for a in sorted(q.attrs)}


def join_attrs(q: JoinQuery, name: str) -> list[str]:
    return sorted(a for a in q[name].attrs if len(q.holders(a)) > 1)


def classify(q: JoinQuery) -> dict[str, str]:
    out = {}
    for r in q.rels:
        joined = len(join_attrs(q, r.name))
        alone = len(r.attrs) - joined
        out[r.name] = "ISLAND" if joined == 0 else "BUD" if joined == 1 and alone == 0 else "LEAF" if joined == 1 else "INNER"
    return out


def neighbours(q: JoinQuery, name: str) -> frozenset[str]:
    return frozenset(m for a in join_attrs(q, name) for m in q.holders(a)) - {name}


def drop_rels(q: JoinQuery, names) -> JoinQuery:
    names = {names} if isinstance(names, str) else set(names)
    return JoinQuery(tuple(r for r in q.rels if r.name not in names))


def drop_attr(q: JoinQuery, attr: str) -> JoinQuery:
    return JoinQuery(tuple(replace(r, attrs=r.attrs - {attr}) for r in q.rels))


def restrict(q: JoinQuery, names) -> JoinQuery:
    return JoinQuery(tuple(r for r in q.rels if r.name in set(names)))


def components(q: JoinQuery, names=None) -> list[frozenset[str]]:
    """Connected parts of the chosen relations, in order of their first relation."""
    left = [r.name for r in q.rels if names is None or r.name in set(names)]
    out = []
    while left:
        part, front = {left[0]}, [left[0]]
        while front:
            attrs = q[front.pop()].attrs
            for m in left:
                if m not in part and attrs & q[m].attrs:
                    part.add(m)
                    front.append(m)
        out.append(frozenset(part))
        left = [m for m in left if m not in part]
    return out


@dataclass(frozen=True)
class Star:
    core: str
    petals: frozenset[str]
    link: str | None


def find_stars(q: JoinQuery) -> list[Star]:
    """Cores without unique attribute whose attributes all lead to petals, except one at most."""
    role, out = classify(q), []
    for r in q.rels:
        if not r.attrs or any(len(q.holders(a)) == 1 for a in r.attrs):
            continue
        petals, links = set(), []
        for a in sorted(r.attrs):
            others = [m for m in q.holders(a) if m != r.name]
            if len(others) == 1 and role[others[0]] == "LEAF" and neighbours(q, others[0]) == {r.name}:
                petals.add(others[0])
            else:
                links.append(a)
        if petals and len(links) <= 1:
            out.append(Star(r.name, frozenset(petals), links[0] if links else None))
            if not links and len(petals) > 1:  # a standalone star may leave one petal outside
                for p in sorted(petals):
                    out.append(Star(r.name, frozenset(petals - {p}), join_attrs(q, p)[0]))
    return out


@dataclass(frozen=True)
class Shape:
    kind: str  # SINGLE LINE STAR LOLLIPOP DUMBBELL EQUAL_TREE GENERAL CYCLIC
    order: tuple[str, ...] = ()
    cores: tuple[str, ...] = ()


def line_order(q: JoinQuery) -> tuple[str, ...] | None:
    """Relations from end to end if the query is a path of binary relations with unary overlap, else None."""
    if len(q.rels) == 1:
        return q.names
    near = {r.name: neighbours(q, r.name) for r in q.rels}
    ends = [n for n in q.names if len(near[n]) == 1]
    if len(ends) != 2 or any(len(x) > 2 for x in near.values()) or any(len(q.holders(a)) > 2 for a in q.attrs):
        return None
    order = [ends[0]]
    while len(order) < len(q.rels):
        following = near[order[-1]] - set(order)
        if not following:
            return None
        order.append(next(iter(following)))
    return tuple(order)


def shape(q: JoinQuery) -> Shape:
    if not is_berge_acyclic(q):
        return Shape("CYCLIC")
    if len(q.rels) == 1:
        return Shape("SINGLE", q.names)
    if len(components(q)) == 1:
        order = line_order(q)
        if order and all(r.attrs and len(join_attrs(q, r.name)) <= 2 for r in q.rels):
            inner = [n for n in order[1:-1] if len(q[n].attrs) > 2]
            if not inner:
                return Shape("LINE", order)
        full = [s for s in find_stars(q) if s.link is None]
        if full and len(full[0].petals) == len(q.rels) - 1:
            return Shape("STAR", (), (full[0].core,))
        role = classify(q)
        cores = [n for n in q.names if role[n] == "INNER" and not any(len(q.holders(a)) == 1 for a in q[n].attrs)]
        big = [n for n in cores if len(q[n].attrs) > 2]
        linked = [s for s in find_stars(q) if s.link is not None]
        if len(big) == 1 and len(q.rels) == len(q[big[0]].attrs) + 2 and any(s.core == big[0] for s in linked):
            return Shape("LOLLIPOP", (), (big[0],))
        if len(big) == 2 and len(q.rels) == len(q[big[0]].attrs) + len(q[big[1]].attrs) - 1 + 2 and neighbours(q, big[0]) & neighbours(q, big[1]):
            return Shape("DUMBBELL", (), tuple(big))
    if len({r.n for r in q.rels}) == 1 and q.rels[0].n > 1:
        return Shape("EQUAL_TREE")
    return Shape("GENERAL")


def line(n: int, sizes: list[int] | None = None) -> JoinQuery:
    return JoinQuery(tuple(RelSpec(f"R{i}", frozenset({f"v{i}", f"v{i + 1}"}), (sizes or [1] * n)[i - 1]) for i in range(1, n + 1)))


def star(k: int, sizes: list[int] | None = None) -> JoinQuery:
    """R0 is the core; petal Ri joins it on vi and has the unique attribute ui."""
    sizes = sizes or [1] * (k + 1)
    core = RelSpec("R0", frozenset(f"v{i}" for i in range(1, k + 1)), sizes[0])
    return JoinQuery((core, *(RelSpec(f"R{i}", frozenset({f"v{i}", f"u{i}"}), sizes[i]) for i in range(1, k + 1))))


def lollipop(k: int, sizes: list[int] | None = None) -> JoinQuery:
    """A star of k petals whose last petal joins one more relation R{k+1}."""
    base, sizes = star(k), sizes or [1] * (k + 2)
    rels = [replace(r, n=sizes[i]) for i, r in enumerate(base.rels)]
    return JoinQuery((*rels, RelSpec(f"R{k + 1}", frozenset({f"u{k}", f"u{k + 1}"}), sizes[k + 1])))


def dumbbell(n: int, m: int, sizes: list[int] | None = None) -> JoinQuery:
    """Stars of n and m - n petals with cores R0 and R{m}, sharing petal Rn."""
    left = [RelSpec("R0", frozenset(f"v{i}" for i in range(1, n + 1)))]
    left += [RelSpec(f"R{i}", frozenset({f"v{i}", f"u{i}"})) for i in range(1, n + 1)]
    right = [RelSpec(f"R{i}", frozenset({f"w{i}", f"u{i}"})) for i in range(n + 1, m)]
    core = RelSpec(f"R{m}", frozenset({f"u{n}"} | {f"w{i}" for i in range(n + 1, m)}))
    rels = [*left, *right, core]
    return JoinQuery(tuple(replace(r, n=(sizes or [1] * len(rels))[i]) for i, r in enumerate(rels)))


def lw(n: int, sizes: list[int] | None = None) -> JoinQuery:
    """n relations, each with all of n attributes but one."""
    return JoinQuery(tuple(RelSpec(f"R{i}", frozenset(f"v{j}" for j in range(1, n + 1) if j != i), (sizes or [1] * n)[i - 1]) for i in range(1, n + 1)))


def triangle(sizes: list[int] | None = None) -> JoinQuery:
    return lw(3, sizes)
