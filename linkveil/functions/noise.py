"""Laplace noise that depends on (seed, party, query) alone, sensitivities, and an accountant.

Noise must be the same when a task runs again and whatever the partitioning, so it is drawn by a hash of its query and
never by rand(). With a public seed it is reproducible, for tests; ``keyed=True`` draws by a keyed SHA-256 for use.
"""

from __future__ import annotations

import hashlib
from math import log

from pyspark.sql import Column
from pyspark.sql import functions as F

from linkveil.functions.rules import MatchRule

STEPS = float(1 << 52)


def uniform(seed: Column | str, party: Column | str, query: Column, keyed: bool = False) -> Column:
    """A draw from (-1/2, 1/2)."""
    parts = [F.lit(x) if isinstance(x, str) else x for x in (seed, party)]
    text = F.concat_ws("|", *parts, query)
    digest = F.sha2(text, 256) if keyed else F.md5(text)
    return (F.conv(F.substring(digest, 1, 13), 16, 10).cast("double") + 0.5) / STEPS - 0.5


def laplace(seed: Column | str, party: Column | str, query: Column, scale: Column | float, keyed: bool = False) -> Column:
    """Laplace noise of mean 0 and the given scale."""
    u = uniform(seed, party, query, keyed)
    scale = F.lit(float(scale)) if isinstance(scale, int | float) else scale
    return -scale * F.signum(u) * F.log(1 - 2 * F.abs(u))


def laplace_value(seed: str, party: str, query: str, scale: float, keyed: bool = False) -> float:
    """The same draw on the driver, for the few split queries of a tree level."""
    digest = (hashlib.sha256 if keyed else hashlib.md5)(f"{seed}|{party}|{query}".encode()).hexdigest()
    u = (int(digest[:13], 16) + 0.5) / STEPS - 0.5
    return -scale * (1 if u > 0 else -1) * log(1 - 2 * abs(u))


def geometric(seed: Column | str, party: Column | str, query: Column, scale: Column | float, keyed: bool = False) -> Column:
    """Two-sided geometric noise, an integer: the discrete form, which floating-point attacks don't reach."""
    scale = F.lit(float(scale)) if isinstance(scale, int | float) else scale
    u = uniform(seed, party, query, keyed)
    alpha = F.exp(-1 / scale)
    # abs(noise) >= n has probability 2 * alpha^n / (1 + alpha)
    tail = (1 - 2 * F.abs(u)) * (1 + alpha) / 2
    size = F.greatest(F.lit(0), F.floor(F.log(tail) / F.log(alpha)))
    return (F.signum(u) * size).cast("long")


def bsp_sensitivity() -> int:
    """Counts of disjoint regions: a changed record leaves one and enters another."""
    return 2


def kd_overlap(rule: MatchRule, h: int) -> int:
    """Queries of a kd-tree of height ``h`` that one record is part of: two at a numeric level (sum and count), one at a
    categorical one."""
    return sum(2 if rule[level % len(rule)].numeric else 1 for level in range(h))


def kd_sensitivity(rule: MatchRule, h: int, with_counts: bool = True) -> int:
    """Of all split queries, and of the counts of the leaves too if they are published."""
    return 2 * kd_overlap(rule, h) + 2 * with_counts


class Accountant:
    """Adds up what each party has spent of its privacy budget and refuses to overrun it."""

    def __init__(self, budget: float):
        self.budget = budget
        self.spent: dict[str, float] = {}
        self.entries: list[tuple[str, str, int, float, float]] = []

    def spend(self, party: str, queries: str, sensitivity: int, scale: float) -> float:
        """Charge a set of queries of joint ``sensitivity`` answered with noise of ``scale``; gives its epsilon."""
        cost = sensitivity / scale
        if self.spent.get(party, 0.0) + cost > self.budget * (1 + 1e-12):
            raise ValueError(f"{party}: {queries} needs {cost:g}, {self.budget - self.spent.get(party, 0.0):g} is left")
        self.spent[party] = self.spent.get(party, 0.0) + cost
        self.entries.append((party, queries, sensitivity, scale, cost))
        return cost
