"""k-anonymous partitions: greedy and lattice full-domain generalisation, and multidimensional median cuts.

All of them work on counted cells. Levels and splits are public, small and bounded by the domain, and live on the driver.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from linkveil.functions.hierarchy import generalisation_penalty, generalise, lattice, node_end, width
from linkveil.functions.rules import MatchRule
from linkveil.operators.trees import MAX_HEIGHT, Tree
from linkveil.runtime import bounded_broadcast, stage
from linkveil.sources.profiles import ordered_ids

LEFTOVER = -1


def class_codes(rule: MatchRule, levels: tuple[int, ...]) -> list[Column]:
    """First code of the node of every attribute at the given levels."""
    return [generalise(a, F.col(c), x) for a, c, x in zip(rule, rule.codes, levels, strict=True)]


def class_id(rule: MatchRule, levels: tuple[int, ...]) -> Column:
    """part_id of a full-domain class: its first codes as one number."""
    out = F.lit(0).cast("long")
    for a, g in zip(rule, class_codes(rule, levels), strict=True):
        out = out * a.size + g
    return out


def full_domain(df: DataFrame, rule: MatchRule, levels: tuple[int, ...]) -> DataFrame:
    """Adds part_id and the anonymised box lo1, hi1, ... of each row's class."""
    out = df.withColumn("part_id", class_id(rule, levels))
    for i, (a, g, x) in enumerate(zip(rule, class_codes(rule, levels), levels, strict=True), 1):
        out = out.withColumns({f"lo{i}": g, f"hi{i}": node_end(a, g, x)})
    return out


def _check(total: int, k: int) -> None:
    if k > total:
        raise ValueError(f"{total} records can't be {k}-anonymous")


def greedy_full_domain(cells: DataFrame, rule: MatchRule, k: int, max_suppressed: int = 0) -> tuple[tuple[int, ...], int]:
    """Raise the attribute of most distinct values by one level until at most ``max_suppressed`` records are in classes of
    fewer than k. Gives the levels and how many records are left over. One aggregation and one row a round."""
    levels = [0] * len(rule)
    _check(cells.agg(F.coalesce(F.sum("cnt"), F.lit(0))).first()[0], k)
    while True:
        named = [g.alias(c) for g, c in zip(class_codes(rule, tuple(levels)), rule.codes, strict=True)]
        classes = cells.select(*named, "cnt").groupBy(*rule.codes).agg(F.sum("cnt").alias("n"))
        row = classes.agg(F.coalesce(F.sum(F.when(F.col("n") < k, F.col("n"))), F.lit(0)), *[F.countDistinct(c) for c in rule.codes]).first()
        if row[0] <= max_suppressed:
            return tuple(levels), row[0]
        free = [i for i in range(len(rule)) if levels[i] < rule[i].depth - 1]
        levels[max(free, key=lambda i: (row[i + 1], -i))] += 1


def anonymous_nodes(cells: DataFrame, rule: MatchRule, k: int, only: list[tuple[int, ...]] | None = None) -> DataFrame:
    """Columns l1, ..., classes, smallest: the lattice entries whose classes all hold k records or more.

    Cells meet all entries in one broadcast of the lattice (public, bounded by the hierarchies) and are aggregated once for
    all entries; no scan for each.
    """
    spark = cells.sparkSession
    names = [f"l{i + 1}" for i in range(len(rule))]
    entries = spark.createDataFrame(only or lattice(rule), ", ".join(f"{n} int" for n in names))
    general = []
    for a, c, name in zip(rule, rule.codes, names, strict=True):
        g = F.col(c)
        for level in range(1, a.depth):
            g = F.when(F.col(name) == level, generalise(a, F.col(c), level)).otherwise(g)
        general.append(g.alias(c))
    classes = cells.crossJoin(F.broadcast(entries)).select(*names, *general, "cnt").groupBy(*names, *rule.codes).agg(F.sum("cnt").alias("n"))
    return classes.groupBy(*names).agg(F.count("*").alias("classes"), F.min("n").alias("smallest")).where(F.col("smallest") >= k)


def anonymous_nodes_pruned(cells: DataFrame, rule: MatchRule, k: int) -> set[tuple[int, ...]]:
    """The same entries by roll-up: if an entry is anonymous so are all that generalise it, so they aren't counted. The entries
    of one height that are left to count are one aggregation."""
    found: set[tuple[int, ...]] = set()
    for height in range(sum(a.depth - 1 for a in rule) + 1):
        level = [x for x in lattice(rule) if sum(x) == height]
        below = lambda x: [(*x[:i], x[i] - 1, *x[i + 1 :]) for i in range(len(rule)) if x[i]]
        known = {x for x in level if any(y in found for y in below(x))}
        rest = [x for x in level if x not in known]
        found |= known
        if rest:
            found |= {tuple(r[: len(rule)]) for r in anonymous_nodes(cells, rule, k, rest).collect()}  # at most the lattice
    return found


def choose_node(nodes: list[tuple[tuple[int, ...], int]], rule: MatchRule, choose: str = "height", level: str = "least_generalised") -> tuple[int, ...]:
    """One of the anonymous entries, each with its number of classes.

    'height': least sum of levels (or, literally, 'max_height'), ties by most classes, then in order; 'penalty': least sum of
    weighted levels, ties in order, so that two parties with alike data end at alike choices.
    """
    if not nodes:
        raise ValueError("no anonymous entry")
    if choose == "penalty":
        return min(nodes, key=lambda x: (generalisation_penalty(x[0], rule), x[0]))[0]
    sign = 1 if level == "least_generalised" else -1
    return min(nodes, key=lambda x: (sign * sum(x[0]), -x[1], x[0]))[0]


def lattice_full_domain(cells: DataFrame, rule: MatchRule, k: int, choose: str = "height", level: str = "least_generalised") -> tuple[int, ...]:
    rows = anonymous_nodes(cells, rule, k).collect()  # at most the lattice
    d = len(rule)
    return choose_node([(tuple(r[:d]), r["classes"]) for r in rows], rule, choose, level)


class LocalLattice:
    """All entries of a lattice from cells on the driver, for domains whose cells are few: class sizes and distinct values."""

    def __init__(self, cells: list[tuple], rule: MatchRule):
        self.rule = rule
        self.entries: dict[tuple[int, ...], tuple[list[int], list[int]]] = {}
        for levels in lattice(rule):
            widths = [width(a, x) for a, x in zip(rule, levels, strict=True)]
            sizes: dict[tuple, int] = {}
            for *codes, n in cells:
                key = tuple(c // w for c, w in zip(codes, widths, strict=True))
                sizes[key] = sizes.get(key, 0) + n
            self.entries[levels] = (list(sizes.values()), [len({k[i] for k in sizes}) for i in range(len(rule))])

    def greedy(self, k: int, max_suppressed: int = 0) -> tuple[int, ...]:
        levels = [0] * len(self.rule)
        while True:
            sizes, distinct = self.entries[tuple(levels)]
            if sum(n for n in sizes if n < k) <= max_suppressed:
                return tuple(levels)
            free = [i for i in range(len(self.rule)) if levels[i] < self.rule[i].depth - 1]
            levels[max(free, key=lambda i: (distinct[i], -i))] += 1

    def choose(self, k: int, choose: str = "height") -> tuple[int, ...]:
        return choose_node([(x, len(sizes)) for x, (sizes, _) in self.entries.items() if min(sizes) >= k], self.rule, choose)


def axis_counts(cells: DataFrame, rule: MatchRule, tree: Tree, depth: int) -> dict[tuple[int, int], dict[int, int]]:
    """Counts by code of every axis of every node of a depth, in one aggregation; bounded by nodes times domain."""
    unpivoted = F.explode(F.array(*[F.struct(F.lit(i).alias("axis"), F.col(c).alias("code")) for i, c in enumerate(rule.codes)]))
    keyed = cells.select(tree.node_at(depth).cast("int").alias("node"), unpivoted.alias("x"), "cnt")
    out: dict[tuple[int, int], dict[int, int]] = {}
    for node, axis, code, n in keyed.groupBy("node", "x.axis", "x.code").agg(F.sum("cnt")).collect():
        out.setdefault((node, axis), {})[code] = n
    return out


def _local_counts(cells: list[tuple], at: dict[tuple, int]) -> dict[tuple[int, int], dict[int, int]]:
    out: dict[tuple[int, int], dict[int, int]] = {}
    for *codes, n in cells:
        node = at[tuple(codes)]
        for axis, code in enumerate(codes):
            own = out.setdefault((node, axis), {})
            own[code] = own.get(code, 0) + n
    return out


def cut_at(counts: dict[int, int], k: int) -> int | None:
    """The code after which to cut: the left count nearest above half, else nearest below, with k or more on both sides."""
    total, run, above, below = sum(counts.values()), 0, None, None
    for code in sorted(counts):
        run += counts[code]
        if k <= run <= total - k:
            if 2 * run >= total:
                above = code if above is None else above
            else:
                below = code
    return above if above is not None else below


def median_cut(cells: DataFrame | list[tuple], rule: MatchRule, k: int, local_cells: int = 50_000) -> Tree:
    """Split every class on its widest axis that leaves k records on both sides, until none can be split.

    Level by level with all classes of a level at once; few cells (a bound of the public domain) come to the driver once.
    """
    if isinstance(cells, list):
        local = cells
    else:
        few = cells.select(*rule.codes, "cnt").limit(local_cells + 1).collect()
        local = [tuple(r) for r in few] if len(few) <= local_cells else None
    at = {r[:-1]: 1 for r in local or []}
    axis, split = [-1], [0]
    boxes = {1: tuple((0, a.size - 1) for a in rule)}
    live = {1}
    for depth in range(MAX_HEIGHT):
        tree = Tree(rule, depth, tuple(axis), tuple(split))
        counts = _local_counts(local, at) if local is not None else axis_counts(cells, rule, tree, depth)
        if depth == 0:
            _check(sum(counts.get((1, 0), {}).values()), k)
        axis += [-1] * ((2 << depth) - len(axis))
        split += [0] * ((2 << depth) - len(split))
        below, now = {}, set()
        for node, box in boxes.items():
            wide = sorted(range(len(rule)), key=lambda i: (-(box[i][1] - box[i][0]) / max(1, rule[i].size - 1), i)) if node in live else []  # noqa: B023
            for i in wide:
                cut = cut_at(counts.get((node, i), {}), k)
                if cut is not None:
                    axis[node], split[node] = i, cut
                    below[2 * node] = (*box[:i], (box[i][0], cut), *box[i + 1 :])
                    below[2 * node + 1] = (*box[:i], (cut + 1, box[i][1]), *box[i + 1 :])
                    now |= {2 * node, 2 * node + 1}
                    break
            else:
                below[2 * node] = box
        if not now:
            return Tree(rule, depth, tuple(axis[: 1 << depth]), tuple(split[: 1 << depth]))
        if local is not None:
            for codes, node in at.items():
                at[codes] = 2 * node + (axis[node] >= 0 and codes[axis[node]] > split[node])
        boxes, live = below, now
    raise ValueError(f"classes are deeper than {MAX_HEIGHT} cuts")


def classes_to_regions(df: DataFrame, rule: MatchRule, extent: str = "anonymized", weight: Column | None = None) -> DataFrame:
    """Regions (part_id, lo1, hi1, ..., cnt) of rows with part_id: the box of anonymised values that the rows bring as
    lo1, hi1, ..., or the tight box of their codes. One aggregation."""
    ends = []
    for i, c in enumerate(rule.codes, 1):
        lo, hi = (F.col(f"lo{i}"), F.col(f"hi{i}")) if extent == "anonymized" else (F.col(c), F.col(c))
        ends += [F.min(lo).alias(f"lo{i}"), F.max(hi).alias(f"hi{i}")]
    return df.groupBy("part_id").agg(*ends, F.sum(weight if weight is not None else F.lit(1)).cast("long").alias("cnt"))


def from_flat_anonymised(df: DataFrame, rule: MatchRule) -> DataFrame:
    """A flat relation that was anonymised elsewhere (lo1, hi1, ... on each row) as regions: equal boxes are one class."""
    ends = [f"{e}{i}" for i in range(1, len(rule) + 1) for e in ("lo", "hi")]
    return df.withColumn("part_id", F.xxhash64(*ends)).groupBy("part_id", *ends).agg(F.count("*").alias("cnt"))


def check_k(df: DataFrame, weight: Column | None = None) -> DataFrame:
    """Columns classes, smallest, records: whether every class is large enough can be read off."""
    sizes = df.groupBy("part_id").agg(F.sum(weight if weight is not None else F.lit(1)).alias("n"))
    return sizes.agg(F.count("*").alias("classes"), F.min("n").cast("long").alias("smallest"), F.sum("n").cast("long").alias("records"))


def permuted(df: DataFrame, rule: MatchRule, seed: str = "42") -> DataFrame:
    """Columns part_id, place, q1, ...: every attribute's own values, each in an order of its own within a class; places count from 1.

    Values stay exact and their joint distribution is lost, in place of values that are generalised. A class is permuted as a whole: records
    are ordered by class and a hash over ranges of all records, so no class is one task, and the orders meet on the place among all records.
    ``df``: rid, part_id, q1, ...
    """
    out = starts = None
    for a in rule:
        drawn = F.unhex(F.md5(F.concat_ws("|", F.lit(seed), F.lit(a.name), F.col("rid").cast("string"))))
        one = ordered_ids(df.select("part_id", F.col("rid").alias("_rid"), drawn.alias("_h"), a.name), ["part_id", "_h", "_rid"], ("_h", "_rid"))
        if out is None:
            # classes begin at the same place in every order
            out, starts = one, stage(one.groupBy("part_id").agg(F.min("rid").alias("_first")), "starts")
        else:
            out = out.join(one.drop("part_id"), "rid")
    placed = out.join(bounded_broadcast(starts, starts.count(), 100_000), "part_id")
    return placed.select("part_id", (F.col("rid") - F.col("_first") + 1).alias("place"), *rule.names)
