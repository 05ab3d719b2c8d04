"""Secure evaluation of record pairs in unknown pairs of regions.

The protocol is a black box to the rest: an evaluator gets record pairs, or blocks of either party, and gives the pairs that satisfy the rule. The ideal
one is a trusted stand-in that counts; the commutative and the homomorphic one run the arithmetic of their protocols, both sides in
one worker, to check and to cost them. Their keys and randomness are drawn afresh; the key sizes here are for tests, not for use.
"""

from __future__ import annotations

import hashlib
import secrets
from bisect import bisect_right
from collections.abc import Callable
from dataclasses import dataclass, field
from fractions import Fraction
from math import floor, inf, nextafter

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from linkveil.functions.rules import MatchRule
from linkveil.operators.blocking import BLOCK_KEYS, WIDE, block_sides, evals
from linkveil.runtime import ship
from linkveil.sources.profiles import ordered_ids

# A published safe prime (1024 bits, RFC 2409, group 2) and its order's generator base.
PRIME = int(
    "FFFFFFFFFFFFFFFFC90FDAA22168C234C4C6628B80DC1CD129024E088A67CC74020BBEA63B139B22514A08798E3404DDEF9519B3CD3A431B302B0A6DF25F14374FE1356D6D51C245E485B576625E7EC6F44C42E9A637ED6B0BFF5CB6F406B7EDEE386BFB5A899FA5AE9F24117C4B1FE649286651ECE65381FFFFFFFFFFFFFFFF", 16
)


def candidate_pairs(pairs: DataFrame, pt: DataFrame, pv: DataFrame, rule: MatchRule, block: int = 4096) -> DataFrame:
    """Record pairs (columns part_t, part_v, rid_t, rid_v, t_q1, v_q1, ...) of pairs of regions, joined on pairs of blocks."""
    t, v = block_sides(pairs, pt, pv, rule.names, block)
    return t.join(v, BLOCK_KEYS).drop("block_t", "block_v")


def _rule_on(rule: MatchRule) -> Column:
    renamed = [F.col(f"{s}_{a.name}") for a in rule for s in "tv"]
    out = None
    for a, (x, y) in zip(rule, zip(renamed[::2], renamed[1::2], strict=True), strict=True):
        near = (F.abs(x - y) if a.numeric else (x != y).cast("int")) <= a.threshold
        out = near if out is None else out & near
    return out


@dataclass(frozen=True)
class IdealEvaluator:
    """Answers by the rule itself; what a protocol would cost follows from the sizes."""

    name: str = "ideal"

    def matches(self, candidates: DataFrame, rule: MatchRule) -> DataFrame:
        return candidates.where(_rule_on(rule)).select("rid_t", "rid_v")

    def cost(self, rule: MatchRule) -> dict[str, int]:
        return {"exponentiations": 0, "bytes": 0}


def probes(values: list[int], width: int) -> list[int]:
    """Places in ``values``, distinct and ascending, one of which any range of that width meets if it meets a value at all."""
    out = [0] if values else []
    while out and out[-1] < len(values) - 1:
        out.append(max(out[-1] + 1, bisect_right(values, values[out[-1]] + width) - 1))
    return out


def near_places(n: int, asked: list[int], near: Callable[[int], bool]) -> tuple[int, int]:
    """The places [lo, hi) of ``n`` at which ``near`` holds, which are adjacent and hold one of ``asked`` if there are any."""

    def turn(lo: int, hi: int, before: bool) -> int:
        """First place in [lo, hi) at which ``near`` isn't ``before`` any more, else hi."""
        while lo < hi:
            mid = (lo + hi) >> 1
            lo, hi = (mid + 1, hi) if near(mid) == before else (lo, mid)
        return lo

    ends = [-1, *asked, n]
    for i, at in enumerate(asked, 1):
        if near(at):
            lo = turn(ends[i - 1] + 1, at, False)
            while i < len(asked) and near(ends[i + 1]):
                i += 1
            return lo, turn(ends[i] + 1, ends[i + 1], True)
    return 0, 0


def steps_within(theta: float, scale: int) -> int:
    """The most steps whose double, rounded as a difference of doubles is, is at most ``theta``."""
    middle = (Fraction(theta) + Fraction(nextafter(theta, inf))) / 2
    steps = floor(middle * scale)
    return steps if float(Fraction(steps, scale)) <= theta else steps - 1


def random_prime(bits: int) -> int:
    """A prime of so many bits, by 40 rounds of Miller and Rabin."""
    while True:
        n = secrets.randbits(bits) | 1 << (bits - 1) | 1
        d, s = n - 1, 0
        while d % 2 == 0:
            d, s = d // 2, s + 1
        for _ in range(40):
            x = pow(secrets.randbelow(n - 3) + 2, d, n)
            if x in (1, n - 1):
                continue
            for _ in range(s - 1):
                x = x * x % n
                if x == n - 1:
                    break
            else:
                break
        else:
            return n


class Paillier:
    """Additively homomorphic encryption; keys from two primes."""

    def __init__(self, p: int, q: int):
        self.n, self.n2 = p * q, (p * q) ** 2
        # of each prime: itself, its square, and what takes a power's residue to the plaintext's
        self.halves = [(x, x * x, pow((pow(1 + self.n, x - 1, x * x) - 1) // x, -1, x)) for x in (p, q)]
        self.q_inverse = pow(q, -1, p)

    def encrypt(self, m: int, r: int | None = None) -> int:
        """Of ``m`` with the randomness ``r``, fresh if none is given: equal values don't look equal."""
        r = secrets.randbelow(self.n - 1) + 1 if r is None else r
        return (1 + (m % self.n) * self.n) * pow(r, self.n, self.n2) % self.n2

    def decrypt(self, c: int, bits: int | None = None) -> int:
        """By the residues modulo both primes, or one where the plaintext is known to have ``bits`` bits at most and the prime more."""
        (p, p2, hp), (q, q2, hq) = self.halves
        m = (pow(c % p2, p - 1, p2) - 1) // p * hp % p
        if bits is not None and bits < p.bit_length() - 1:
            return m - p if m > p // 2 else m
        other = (pow(c % q2, q - 1, q2) - 1) // q * hq % q
        m = other + (m - other) * self.q_inverse % p * q
        return m - self.n if m > self.n // 2 else m

    def add(self, a: int, b: int) -> int:
        return a * b % self.n2

    def add_plain(self, a: int, m: int) -> int:
        return a * (1 + (m % self.n) * self.n) % self.n2

    def scale(self, a: int, k: int) -> int:
        return pow(a, k, self.n2)  # a negative power is one of the inverse


@dataclass(frozen=True)
class HomomorphicEvaluator:
    """Distances under additively homomorphic encryption.

    One party sends encryptions of each record's value and square, each with randomness of its own; the other forms the squared
    distance less the squared threshold, blinded by a random positive factor, whose sign the first one reads. The first party knows its own
    values, and those near one of the other party's are a range of them. So it opens what it needs to find the ends of the range, and
    has all signs by that; the other party sees nothing of it. Ciphertexts that stay closed aren't formed here, but count in ``cost``.
    ``scale``: values are rounded to that many steps, then decided as the rule does on doubles; by default every double from 2^-20 on is a
    whole number of steps, so a distance of just the threshold is decided alike. ``primes``: of the key, drawn afresh by default.
    """

    scale: int = 1 << 72
    blind_bits: int = 40
    primes: tuple[int, int] = field(default_factory=lambda: (random_prime(96), random_prime(97)), repr=False)
    name: str = "homomorphic"

    def session(self, t: pd.DataFrame, v: pd.DataFrame, rule: MatchRule) -> tuple[np.ndarray, np.ndarray]:
        """Places in ``t`` and ``v`` of the pairs that satisfy the rule, for one block of either party."""
        keys, every = Paillier(*self.primes), np.arange(len(t))
        if not len(t) or not len(v):
            return every[:0], every[:0]
        sides, sent = [], {}
        for a in rule:
            far = 1 + max(1.0, a.threshold)  # a party brings its fakes this near to the domain, still beyond the threshold, so a small key holds them
            steps = lambda x: [round(min(max(y, -far), 1 + far) * self.scale) for y in x] if a.numeric else [int(y) for y in x]  # noqa: B023, E731
            limit = steps_within(a.threshold, self.scale) if a.numeric else int(a.threshold)
            own, other = steps(t[f"t_{a.name}"].tolist()), steps(v[f"v_{a.name}"].tolist())
            span = max(map(abs, [*own, *other, limit, 1]))
            if 2 * span.bit_length() + self.blind_bits + 4 > keys.n.bit_length():
                raise ValueError("values need a larger key")
            ranks, places = np.unique(np.array(own, object), return_inverse=True)
            sides.append((ranks.tolist(), places, other, limit, 2 * span.bit_length() + 2 + self.blind_bits + 1))

        def near(k: int, i: int, b: int) -> bool:
            """Whether the value of T's record ``i`` is near ``b``, by the encryption of their squared distance less the squared limit."""
            if (k, i) not in sent:
                a = sides[k][0][sides[k][1][i]]
                sent[k, i] = pow(keys.encrypt(a), -1, keys.n2), keys.encrypt(a * a)
            minus, square = sent[k, i]
            limit, bits = sides[k][3:]
            c = keys.add_plain(keys.add(square, keys.scale(minus, 2 * b)), b * b - limit * limit)
            return keys.decrypt(keys.scale(c, 1 + secrets.randbits(self.blind_bits)), bits) <= 0

        def sort(k: int, of: np.ndarray) -> tuple:
            ranks, at, inverse = np.unique(sides[k][1][of], return_index=True, return_inverse=True)
            values = [sides[k][0][x] for x in ranks.tolist()]
            return inverse, of[at].tolist(), len(values), probes(values, 2 * sides[k][3])

        first, left, right = sort(0, every), [], []
        for j in range(len(v)):
            of = every
            for k, (_, _, other, _, _) in enumerate(sides):
                if not len(of):
                    break
                inverse, records, n, asked = first if k == 0 else sort(k, of)
                lo, hi = near_places(n, asked, lambda x: near(k, records[x], other[j]))  # noqa: B023
                of = of[(inverse >= lo) & (inverse < hi)]
            left.append(of)
            right.append(np.full(len(of), j))
        return np.concatenate(left), np.concatenate(right)

    def cost(self, rule: MatchRule) -> dict[str, int]:
        return {"exponentiations": 5 * len(rule), "bytes": 3 * 256 * len(rule)}


@dataclass(frozen=True)
class CommutativeEvaluator:
    """Equality on encrypted values: both parties raise hashed values to secret powers modulo a prime, in either order.

    For categorical attributes and numeric ones with threshold 0; the others go to ``distances``, another evaluator, so nothing is
    decided in clear. Two exponentiations a value. Equal values of one party look equal, which is the protocol's leak.
    """

    key_a: int = field(default_factory=lambda: secrets.randbits(256) | 1, repr=False)
    key_b: int = field(default_factory=lambda: secrets.randbits(256) | 1, repr=False)
    distances: HomomorphicEvaluator = field(default_factory=HomomorphicEvaluator)
    name: str = "commutative"

    def session(self, t: pd.DataFrame, v: pd.DataFrame, rule: MatchRule) -> tuple[np.ndarray, np.ndarray]:
        """Places in ``t`` and ``v`` of the pairs that satisfy the rule, for one block of either party: records meet on sealed values."""
        names = [a.name for a in rule if not a.numeric or a.threshold == 0]
        rest = MatchRule(tuple(a for a in rule if a.name not in names))

        def seal(name: str, value, first: int, second: int) -> int:
            h = pow(int.from_bytes(hashlib.sha256(f"{name}|{value}".encode()).digest(), "big"), 2, PRIME)
            return pow(pow(h, first, PRIME), second, PRIME)

        def sealed(df: pd.DataFrame, s: str, first: int, second: int) -> dict[tuple, np.ndarray]:
            of: dict[tuple, list[int]] = {}
            columns = []
            for n in names:
                known = {x: seal(n, x, first, second) for x in df[f"{s}_{n}"].unique()}
                columns.append([known[x] for x in df[f"{s}_{n}"]])
            for i, x in enumerate(zip(*columns, strict=True) if names else [()] * len(df)):
                of.setdefault(x, []).append(i)
            return {x: np.array(i) for x, i in of.items()}

        a, b = sealed(t, "t", self.key_a, self.key_b), sealed(v, "v", self.key_b, self.key_a)
        left, right = [np.zeros(0, np.int64)], [np.zeros(0, np.int64)]
        for x in a.keys() & b.keys():
            i, j = a[x], b[x]
            if len(rest):
                at, to = self.distances.session(t.iloc[i], v.iloc[j], rest)
            else:
                at, to = (y.ravel() for y in np.meshgrid(np.arange(len(i)), np.arange(len(j)), indexing="ij"))
            left.append(i[at])
            right.append(j[to])
        return np.concatenate(left), np.concatenate(right)

    def cost(self, rule: MatchRule) -> dict[str, int]:
        return {"exponentiations": 4 * len(rule), "bytes": 4 * 128 * len(rule)}


@dataclass(frozen=True)
class CircuitCostModel:
    """Gates and bytes of a generic circuit for one evaluation; a model only."""

    bits: int = 32
    gate_bytes: int = 32

    def cost(self, rule: MatchRule) -> dict[str, int]:
        gates = sum(4 * self.bits if a.numeric else 2 * max(1, (a.size - 1).bit_length()) for a in rule)
        return {"gates": gates, "bytes": gates * self.gate_bytes}


def by_sessions(sides: tuple[DataFrame, DataFrame], run: Callable[[pd.DataFrame, pd.DataFrame], tuple[np.ndarray, np.ndarray]], tasks: int | None = None) -> DataFrame:
    """Pairs (rid_t, rid_v) at the places that ``run`` finds, in one session for each pair of blocks."""

    def session(a: pd.DataFrame, b: pd.DataFrame) -> pd.DataFrame:
        i, j = run(a, b)
        return pd.DataFrame({"rid_t": a["rid_t"].to_numpy()[i], "rid_v": b["rid_v"].to_numpy()[j]})

    t, v = (x.repartition(tasks, *BLOCK_KEYS) if tasks else x for x in sides)
    return t.groupBy(*BLOCK_KEYS).cogroup(v.groupBy(*BLOCK_KEYS)).applyInPandas(session, "rid_t long, rid_v long")


def secure_match(pairs: DataFrame, pt: DataFrame, pv: DataFrame, rule: MatchRule, evaluator=None, block: int = 4096) -> DataFrame:
    """Matches (rid_t, rid_v) among the record pairs of ``pairs``. Fakes lie outside the domain and never match.

    An evaluator with sessions gets the records of a pair of blocks, of 1024 records a side at most or so, as each one costs much more than its rows
    and its pairs are held at once; the others get record pairs.
    """
    evaluator = evaluator or IdealEvaluator()
    if not hasattr(evaluator, "session"):
        return evaluator.matches(candidate_pairs(pairs, pt, pv, rule, block), rule)
    spark, block = pairs.sparkSession, min(block, 1024)
    ship(spark)
    number = lambda size: F.greatest(F.lit(1), F.ceil(F.col(size) / block)).cast("long")
    sessions = pairs.agg(F.coalesce(F.sum(number("size_t") * number("size_v")), F.lit(0))).first()[0]
    tasks = max(1, min(sessions, max(4 * spark.sparkContext.defaultParallelism, sessions // 64)))
    return by_sessions(block_sides(pairs, pt, pv, rule.names, block), lambda a, b: evaluator.session(a, b, rule), tasks)


def granted_match(allocated: DataFrame, pt: DataFrame, pv: DataFrame, rule: MatchRule, evaluator=None, block: int = 4096) -> DataFrame:
    """Matches within the granted evaluations of each pair, by ``evaluator``.

    A pair granted in part, the one at the boundary of the ranking, is evaluated in the order of hashed ids: so many whole records
    of T as the grant covers, each against all of V, then one more against the first of V. Nothing beyond the grant is formed.
    """
    found = secure_match(allocated.where((F.col("granted") > 0) & (F.col("granted") == evals())), pt, pv, rule, evaluator, block)
    boundary = allocated.where((F.col("granted") > 0) & (F.col("granted") < evals())).select("part_t", "part_v", "size_t", "size_v", "granted").take(2)
    if not boundary:
        return found
    if len(boundary) > 1:
        raise ValueError("more than one pair is granted in part")
    part_t, part_v, _, size_v, granted = boundary[0]
    whole, rest = divmod(granted, size_v)
    schema = "part_t long, part_v long, size_t long, size_v long"
    placed = lambda p, part: ordered_ids(p.where(F.col("part_id") == part).withColumns({"_rid": F.col("rid"), "_h": F.md5(F.col("rid").cast("string"))}).drop("rid"), ["_h", "_rid"]).withColumnRenamed("rid", "_n").withColumnRenamed("_rid", "rid")
    own = placed(pt, part_t)
    for t, v, size in ((own.where(F.col("_n") < whole), pv, (whole, size_v)), (own.where(F.col("_n") == whole), placed(pv, part_v).where(F.col("_n") < rest), (1, rest))):
        if min(size):
            one = allocated.sparkSession.createDataFrame([(part_t, part_v, *size)], schema)
            found = found.unionByName(secure_match(one, t, v, rule, evaluator, block))
    return found


def invocations(pairs: DataFrame) -> Column:
    return F.sum(evals()).cast(WIDE)


def session_matches(pairs: DataFrame, pt: DataFrame, pv: DataFrame, rule: MatchRule, block: int = 2048) -> DataFrame:
    """One session for each pair of blocks of a pair of regions, by cogrouped pandas batches, for protocols that need both sides;
    a session holds ``block`` records of a side or so, however large a region is."""
    specs = [(a.name, a.numeric, a.threshold) for a in rule]
    t, v = block_sides(pairs, pt, pv, rule.names, block)

    def run(a: pd.DataFrame, b: pd.DataFrame) -> tuple[np.ndarray, np.ndarray]:
        ok = np.ones((len(a), len(b)), bool)
        for name, numeric, theta in specs:
            x, y = a[f"t_{name}"].to_numpy()[:, None], b[f"v_{name}"].to_numpy()[None]
            ok &= (np.abs(x - y) if numeric else (x != y).astype(int)) <= theta
        return np.nonzero(ok)

    return by_sessions((t, v), run)


__all__ = ["CircuitCostModel", "CommutativeEvaluator", "HomomorphicEvaluator", "IdealEvaluator", "Paillier", "candidate_pairs", "granted_match", "secure_match", "session_matches"]
