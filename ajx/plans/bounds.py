"""Closed-form block-transfer bounds by query class, and their in-memory twins.  n: sizes, m: memory, b: block."""

from __future__ import annotations

import math

from ajx.plans.cover import agm_bound
from ajx.plans.hypergraph import JoinQuery


def bound_pair(n: list[int], m: int, b: int) -> float:
    return n[0] * n[1] / (m * b)


def bound_pair_instance(results: int, m: int, b: int) -> float:
    return results / (m * b)


def bound_triangle(n: list[int], m: int, b: int) -> float:
    return math.sqrt(math.prod(n) / m**3) * m / b


def bound_lw(n: list[int], m: int, b: int) -> float:
    return math.prod(x / m for x in n) ** (1 / (len(n) - 1)) * m / b


def bound_line3(n: list[int], m: int, b: int) -> float:
    return n[0] * n[2] / (m * b)


def bound_line4(n: list[int], m: int, b: int) -> float:
    return min(n[0] * n[1] * n[3], n[0] * n[2] * n[3]) / (m**2 * b)


def bound_line5_balanced(n: list[int], m: int, b: int) -> float:
    return n[0] * n[2] * n[4] / (m**2 * b) + (n[1] * n[4] + n[0] * n[3] + n[1] * n[3]) / (m * b)


def bound_line5_unbalanced(n: list[int], m: int, b: int) -> float:
    return n[0] * n[2] * n[4] / (m * b) + n[1] / b + n[3] / b


def bound_line7_wrap(n: list[int], m: int, b: int) -> float:
    return n[0] * n[1] * n[3] * n[5] * n[6] / (m**3 * b) + n[0] * n[2] * n[6] / (m**2 * b) + n[0] * n[4] * n[6] / (m**2 * b)


def bound_star_first_term(petals: list[int], m: int, b: int) -> float:
    return math.prod(petals) / (m ** (len(petals) - 1) * b)


def bound_equal(n: int, cover: int, m: int, b: int) -> float:
    return max(1.0, n / m) ** cover * m / b


def bound_naive3(n: list[int], m: int, b: int) -> float:
    return math.prod(n) / (m**2 * b)


def bound_stored(results: int, b: int) -> float:
    return results / b


def internal_bound(q: JoinQuery) -> float:
    return agm_bound(q)
