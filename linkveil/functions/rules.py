"""Attributes, match rules, distances, and bounds of distances between boxes.

Every attribute has a public domain of ``size`` codes. A categorical attribute's values are its codes. A numeric
attribute's value is in [0, 1]: on a grid (``grid=True``) code c stands for the value c / (size - 1); otherwise code c
stands for the half-open bin from c / size to (c + 1) / size. All partitioning works on codes, so the number of cells is
bounded by the domain and not by the data; distances are taken between values.
"""

from __future__ import annotations

from dataclasses import dataclass, replace
from functools import reduce
from math import floor

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


@dataclass(frozen=True)
class AttributeSpec:
    name: str
    kind: str  # 'num' or 'cat'
    size: int
    threshold: float = 0.0
    grid: bool = True
    depth: int = 2  # node levels of its generalisation hierarchy, root included

    def __post_init__(self):
        if self.kind not in ("num", "cat") or self.size < 1 or self.threshold < 0 or self.depth < 1:
            raise ValueError(f"not an attribute: {self}")

    @property
    def numeric(self) -> bool:
        return self.kind == "num"

    @property
    def exact(self) -> bool:
        """Whether a code determines the value."""
        return self.grid or not self.numeric

    def low(self, code):
        """Least value of a code; a number or a column."""
        if not self.numeric:
            return code * 1.0
        return code / float(max(1, self.size - 1)) if self.grid else code / float(self.size)

    def high(self, code):
        """Greatest value of a code (of a bin: its open end, treated as closed)."""
        return (code + 1) / float(self.size) if self.numeric and not self.grid else self.low(code)

    def code(self, value: Column) -> Column:
        if not self.numeric:
            return value.cast("int")
        steps = F.round(value * (self.size - 1)) if self.grid else F.floor(value * self.size)
        return F.when(steps.isNotNull(), F.greatest(F.lit(0), F.least(F.lit(self.size - 1), steps))).cast("int")

    @property
    def reach(self) -> int:
        """How many codes apart two matching values can be at most."""
        if not self.numeric:
            return 0
        return floor(self.threshold * (self.size - 1) + 1e-9) if self.grid else floor(self.threshold * self.size + 1e-9) + 1


@dataclass(frozen=True)
class MatchRule:
    """A conjunction of thresholds, one for each attribute."""

    attributes: tuple[AttributeSpec, ...]

    def __len__(self) -> int:
        return len(self.attributes)

    def __iter__(self):
        return iter(self.attributes)

    def __getitem__(self, i: int) -> AttributeSpec:
        return self.attributes[i]

    @property
    def names(self) -> list[str]:
        return [a.name for a in self.attributes]

    @property
    def codes(self) -> list[str]:
        return [f"c{i + 1}" for i in range(len(self))]

    @property
    def exact(self) -> bool:
        return all(a.exact for a in self)

    def first(self, d: int) -> MatchRule:
        return replace(self, attributes=self.attributes[:d])


def every(conditions) -> Column:
    return reduce(lambda a, b: a & b, conditions)


def hamming(a: Column, b: Column) -> Column:
    return (a != b).cast("int")


def abs_distance(a: Column, b: Column) -> Column:
    return F.abs(a - b)


def distance(spec: AttributeSpec, a: Column, b: Column) -> Column:
    return abs_distance(a, b) if spec.numeric else hamming(a, b)


def decision_rule(rule: MatchRule, t: str = "t", v: str = "v") -> Column:
    """Whether two records match, from columns ``t.q1``, ``v.q1``, ...; a native expression, so filters see through it."""
    return every(distance(a, F.col(f"{t}.{a.name}"), F.col(f"{v}.{a.name}")) <= a.threshold for a in rule)


def drop_incomplete(df: DataFrame, rule: MatchRule) -> DataFrame:
    """Records with a missing value can't be compared and go."""
    return df.na.drop(subset=rule.names)


def normalise(value: Column, low: float, high: float) -> Column:
    """To [0, 1] by a public range; what lies outside is clamped, null stays null. Never by the data's own range, which would leak."""
    share = (value.cast("double") - low) / (high - low)
    return F.when(share.isNotNull(), F.greatest(F.lit(0.0), F.least(F.lit(1.0), share)))


def encode(value: Column, categories: list[str]) -> Column:
    """Code of a category by its place in a public list; null outside it."""
    at = F.array_position(F.array(*[F.lit(x) for x in categories]), value)
    return F.nullif(at, F.lit(0)).cast("int") - 1


def with_codes(df: DataFrame, rule: MatchRule) -> DataFrame:
    """Adds c1, c2, ...: the code of every attribute."""
    return df.withColumns({c: a.code(F.col(a.name)) for c, a in zip(rule.codes, rule, strict=True)})


def inf_distance(spec: AttributeSpec, lo1: Column, hi1: Column, lo2: Column, hi2: Column) -> Column:
    """Least distance of two points, one from each interval."""
    if spec.numeric:
        return F.greatest(F.lit(0.0), lo2 - hi1, lo1 - hi2)
    return F.when((lo1 <= hi2) & (lo2 <= hi1), 0).otherwise(1)


def sup_distance(spec: AttributeSpec, lo1: Column, hi1: Column, lo2: Column, hi2: Column) -> Column:
    """Greatest distance of two points, one from each interval."""
    if spec.numeric:
        return F.greatest(F.abs(hi2 - lo1), F.abs(hi1 - lo2))
    return F.when((lo1 == hi1) & (lo2 == hi2) & (lo1 == lo2), 0).otherwise(1)


def box_columns(rule: MatchRule, side: str, values: bool = True) -> list[tuple[Column, Column]]:
    """Ends of the box of ``side`` on every axis: values, or codes."""
    out = []
    for i, a in enumerate(rule, 1):
        lo, hi = F.col(f"{side}.lo{i}"), F.col(f"{side}.hi{i}")
        out.append((a.low(lo), a.high(hi)) if values else (lo, hi))
    return out


def blocking_label(rule: MatchRule, t: str = "t", v: str = "v") -> Column:
    """N if some axis is surely too far, M if every axis is surely near, else U. Open ends count as closed."""
    ends = list(zip(rule, box_columns(rule, t), box_columns(rule, v), strict=True))
    far = reduce(lambda a, b: a | b, (inf_distance(a, *p, *q) > a.threshold for a, p, q in ends))
    near = every(sup_distance(a, *p, *q) <= a.threshold for a, p, q in ends)
    return F.when(far, "N").when(near, "M").otherwise("U")


def array_label(rule: MatchRule, t: Column, v: Column) -> Column:
    """The same label from boxes held as arrays of structs (lo, hi), by higher-order functions."""
    spec = F.array(*[F.struct(F.lit(a.numeric).alias("num"), F.lit(float(a.threshold)).alias("theta")) for a in rule])
    axes = F.zip_with(F.zip_with(t, v, lambda a, b: F.struct(a.alias("t"), b.alias("v"))), spec, lambda x, s: F.struct(x["t"].alias("t"), x["v"].alias("v"), s["num"].alias("num"), s["theta"].alias("theta")))
    gap = lambda x: F.when(x["num"], F.greatest(F.lit(0.0), x["v"]["lo"] - x["t"]["hi"], x["t"]["lo"] - x["v"]["hi"])).otherwise(F.when((x["t"]["lo"] <= x["v"]["hi"]) & (x["v"]["lo"] <= x["t"]["hi"]), 0.0).otherwise(1.0))
    one = lambda x: (x["t"]["lo"] == x["t"]["hi"]) & (x["v"]["lo"] == x["v"]["hi"]) & (x["t"]["lo"] == x["v"]["lo"])
    far = lambda x: F.when(x["num"], F.greatest(F.abs(x["v"]["hi"] - x["t"]["lo"]), F.abs(x["t"]["hi"] - x["v"]["lo"]))).otherwise(F.when(one(x), 0.0).otherwise(1.0))
    return F.when(F.exists(axes, lambda x: gap(x) > x["theta"]), "N").when(F.forall(axes, lambda x: far(x) <= x["theta"]), "M").otherwise("U")
