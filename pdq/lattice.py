"""The lattice of determinants, as bit masks over the attributes. No Spark here."""

from __future__ import annotations

import math
from itertools import combinations


def bits(mask: int) -> list[int]:
    return [i for i in range(mask.bit_length()) if mask >> i & 1]


def first_level(m: int, min_lhs: int = 1) -> set[tuple[int, int]]:
    """Candidates (determinant mask, dependent) of the least size."""
    return {(sum(1 << i for i in c), a) for a in range(m) for c in combinations([i for i in range(m) if i != a], min_lhs)}


def specialise(invalid: set[tuple[int, int]], m: int) -> set[tuple[int, int]]:
    """Candidates one attribute wider than the invalid ones, none of which contains a valid determinant of its dependent.

    A candidate comes up only when all its narrower ones are invalid, so what is valid later is minimal; violators never grow with the determinant.
    """
    out = set()
    for x, a in invalid:
        for b in range(m):
            y = x | 1 << b
            if b != a and y != x and (y, a) not in out and all((y & ~(1 << i), a) in invalid for i in bits(y)):
                out.add((y, a))
    return out


def impossible(k: int, a: int, n: int, v_max: int, modal: list[int]) -> bool:
    """Whether counts known so far show too many violators: k classes at most hold no more than k times the dependent's most frequent value."""
    return min(n, k) * modal[a] < n - v_max


def certain(k: int, n: int, v_max: int) -> bool:
    """Whether the classes alone show validity: each class has a record that doesn't violate."""
    return n - k <= v_max


def gap_rejects(k_xa: int, k_x: int, v_max: int) -> bool:
    """Whether distinct counts show too many violators: each further value of a class has a violator."""
    return k_xa - k_x > v_max


class Known:
    """What counts have shown: distinct values of attribute sets, and dependencies without a violator."""

    def __init__(self, n: int, distinct: list[int]):
        self.n, self.groups, self.exact = n, {1 << i: k for i, k in enumerate(distinct)}, []
        self.same = list(range(len(distinct)))

    def learn(self, x: int, a: int, k: int, v: int, groups: int | None) -> None:
        self.groups[x] = k
        if groups is not None:
            self.groups[x | 1 << a] = groups
        if v == 0:
            self.exact.append((x, a))

    def pair_up(self) -> None:
        """Attributes that determine each other go by the first of them."""
        unary = {(x, a) for x, a in self.exact if x.bit_count() == 1}
        for x, a in sorted(unary):
            b = x.bit_length() - 1
            if (1 << a, b) in unary:
                low = min(self.same[a], self.same[b])
                self.same[a] = self.same[b] = low

    def most(self, x: int) -> int:
        """No fewer than the classes of x."""
        if x in self.groups:
            return self.groups[x]
        return min([self.n, *[self.groups[y] * self.groups[1 << i] for i in bits(x) if (y := x & ~(1 << i)) in self.groups], math.prod(self.groups[1 << i] for i in bits(x))])

    def least(self, x: int) -> int:
        """No more than the classes of x."""
        return max([0, *[self.groups[y] for i in bits(x) if (y := x & ~(1 << i)) in self.groups]]) if x not in self.groups else self.groups[x]

    def redundant(self, x: int) -> bool:
        """Whether an attribute of x is determined by others of it, so that x has the classes of a narrower set."""
        return any(x >> a & 1 and y & x == y and not y >> a & 1 for y, a in self.exact)

    def canonical(self, x: int, a: int) -> tuple[int, int]:
        """The candidate of equal counts that stands for this one."""
        return sum({1 << self.same[i] for i in bits(x)}), self.same[a]
