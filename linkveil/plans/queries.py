"""One query for each method, variant, baseline, measure and operator, with its SQL twin where SQL can express it."""

from __future__ import annotations

from collections.abc import Callable
from math import exp

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from linkveil.functions import hierarchy
from linkveil.functions.noise import kd_overlap, kd_sensitivity, laplace
from linkveil.functions.rules import abs_distance, hamming, with_codes
from linkveil.operators import anonymity as kanon
from linkveil.operators import audit, baselines, blocking, joins, measures, perturb, ranking, release, secure, trees
from linkveil.plans import experiments, oracles
from linkveil.plans import sweep as sweeps
from linkveil.plans.job import LinkageJob
from linkveil.plans import run_sql
from linkveil.plans.run_sql import Run, curves, measure_rows
from linkveil.sources import profiles
from linkveil.sources.profiles import PROFILES, parties, profile

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLE_SQL: dict[str, str] = {}

L3, C3, O5 = PROFILES["L"].rule.first(3), PROFILES["C"].rule, PROFILES["O"].rule
EPS, H, K = 0.1, 8, 868
D3 = ", ".join


def query(sql: str | None = None):
    def add(f: Query) -> Query:
        QUERIES[f.__name__] = f
        if sql is not None:
            ORACLE_SQL[f.__name__] = sql
        return f

    return add


# ---- rule, preprocessing, parties


@query(f"WITH {oracles.prof('C')} SELECT t.rid AS rid_t, v.rid AS rid_v FROM t JOIN v ON {oracles.dr(C3)}")
def dr_match_c(spark, sf_dir):
    t, v, rule = parties(spark, sf_dir, "C")
    return joins.match_join(t, v, rule)


@query(f"WITH {oracles.prof('O')} SELECT t.rid AS rid_t, v.rid AS rid_v FROM t JOIN v ON {oracles.dr(O5)}")
def dr_match_o(spark, sf_dir):
    t, v, rule = parties(spark, sf_dir, "O", 5)
    return joins.match_join(t, v, rule)


def _counted_matches(spark, sf_dir, name, d):
    t, v, rule = parties(spark, sf_dir, name, d)
    side = lambda df: trees.cells(df, rule).select(*rule.codes, F.col("cnt").alias("n"), F.lit(0).alias("part_id"))
    return blocking.cell_matches(side(t), side(v), rule).select(F.lit(d).alias("attributes"), F.col("hits").cast("long").alias("matches"))


@query(f"WITH {oracles.prof('L')} " + " UNION ALL ".join(
    f"SELECT {d} AS attributes, CAST(sum(a.n * b.n) AS BIGINT) AS matches FROM (SELECT {D3(f'q{i}' for i in range(1, d + 1))}, count(*) AS n FROM t GROUP BY ALL) a JOIN (SELECT {D3(f'q{i}' for i in range(1, d + 1))}, count(*) AS n FROM v GROUP BY ALL) b ON abs(a.q1 - b.q1) <= 0.05 {' '.join(f'AND a.q{i} = b.q{i}' for i in range(2, d + 1))}"
    for d in (1, 3, 5)))
def dr_match_l_count(spark, sf_dir):
    """Matches of the first 1, 3, 5 attributes from counted cells."""
    out = [_counted_matches(spark, sf_dir, "L", d) for d in (1, 3, 5)]
    return out[0].unionByName(out[1]).unionByName(out[2])


@query(f"WITH {oracles.prof('L')} SELECT (SELECT count(*) FROM t) AS n, (SELECT count(*) FROM v) AS m, (SELECT count(*) FROM t) * (SELECT count(*) FROM v) AS smc")
def pure_smc_cost(spark, sf_dir):
    t, v, rule = parties(spark, sf_dir, "L")
    return baselines.pure_smc(t, v, rule)[1].select("n", "m", F.col("smc").cast("long").alias("smc"))


@query(f"WITH {oracles.prof('L')} SELECT bucket, count(*) AS records, CAST(sum(rid) AS BIGINT) AS rids FROM prof GROUP BY bucket")
def overlap_split(spark, sf_dir):
    return profile(spark, sf_dir, "L").groupBy(F.col("bucket").cast("long").alias("bucket")).agg(F.count("*").alias("records"), F.sum("rid").alias("rids"))


@query(f"WITH {oracles.prof('L')} SELECT tenths, count(*) AS records FROM prof, (VALUES (1), (5), (9)) s(tenths) WHERE tenth < tenths GROUP BY tenths")
def sample_fraction(spark, sf_dir):
    out = None
    for i in (1, 5, 9):
        one = profiles.fraction(profile(spark, sf_dir, "L"), i).agg(F.count("*").alias("records")).withColumn("tenths", F.lit(i))
        out = one if out is None else out.unionByName(one)
    return out.select("tenths", "records")


@query(f"WITH {oracles.prof('L')} SELECT {oracles.codes(L3)}, count(*) AS cnt FROM t GROUP BY ALL")
def cells_l(spark, sf_dir):
    t, _, rule = parties(spark, sf_dir, "L")
    return trees.cells(t, rule)


@query(f"WITH {oracles.prof('C')} SELECT a.rid AS rid_a, b.rid AS rid_b, round(abs(a.q1 - b.q1), 6) AS d1, CAST(a.q2 <> b.q2 AS INTEGER) AS d2 FROM prof a JOIN prof b ON b.rid = a.rid + 1")
def hamming_abs_distance(spark, sf_dir):
    rows = profile(spark, sf_dir, "C")
    a, b = rows.alias("a"), rows.alias("b")
    joined = a.join(b, F.col("b.rid") == F.col("a.rid") + 1)
    return joined.select(F.col("a.rid").alias("rid_a"), F.col("b.rid").alias("rid_b"), F.round(abs_distance(F.col("a.q1"), F.col("b.q1")), 6).alias("d1"), hamming(F.col("a.q2"), F.col("b.q2")).alias("d2"))


def _profile_query(name, columns):
    return lambda spark, sf_dir: profile(spark, sf_dir, name).select("rid", F.round("q1", 9).alias("q1"), *columns)


for _name, _columns in (("L", ["q2", "q3", "q4", "q5"]), ("O", ["q2", "q3", "q4", "q5"]), ("C", ["q2", "q3"]), ("D", ["q2", "q3", "q4", "q5"])):
    QUERIES[f"profile_{_name.lower()}"] = _profile_query(_name, _columns)
    ORACLE_SQL[f"profile_{_name.lower()}"] = f"WITH {oracles.prof(_name)} SELECT rid, round(q1, 9) AS q1, {D3(f'CAST({c} AS INTEGER) AS {c}' for c in _columns)} FROM prof"


# ---- trees and noise


def _leaves(h):
    return lambda spark, sf_dir: trees.leaf_table(spark, trees.bsp_tree(L3, h))


for _h in (3, 8, 12):
    QUERIES[f"bsp_leaves_h{_h}"] = _leaves(_h)
    ORACLE_SQL[f"bsp_leaves_h{_h}"] = f"WITH RECURSIVE {oracles.bsp_nodes(L3, _h)} SELECT * FROM leaf"


def _bsp(spark, sf_dir, h=H, eps: float | None = EPS, name="L"):
    """Placed points and sizes of both parties: [(points, sizes), ...], and the tree."""
    t, v, rule = parties(spark, sf_dir, name)
    tree = trees.bsp_tree(rule, h)
    leaves, out = trees.leaf_table(spark, tree), []
    for party, df in (("A", t), ("B", v)):
        placed = with_codes(df, rule).withColumn("part_id", tree.leaf())
        out.append((placed, perturb.noisy_counts(leaves, placed, h, 2 / eps if eps else None, profiles.SEED, party)))
    return out, tree


def _both(sizes):
    a, b = (s[1] for s in sizes)
    return a.withColumn("party", F.lit("A")).unionByName(b.withColumn("party", F.lit("B")))


RUN = f"WITH RECURSIVE {oracles.bsp_run('L', 3, H, EPS)}"
EXACT = f"WITH RECURSIVE {oracles.bsp_run('L', 3, H, None)}"


@query(f"{EXACT} SELECT rid, part_id FROM placed WHERE party = 'A'")
def bsp_assign_l(spark, sf_dir):
    t, _, rule = parties(spark, sf_dir, "L")
    return trees.assign_leaf(t, trees.bsp_tree(rule, H)).select("rid", "part_id")


@query(f"{RUN} SELECT party, part_id, cnt, noise, cnt + noise AS noisy FROM sizes")
def bsp_noisy_counts(spark, sf_dir):
    return _both(_bsp(spark, sf_dir)[0]).select("party", "part_id", "cnt", "noise", (F.col("cnt") + F.col("noise")).alias("noisy"))


@query(f"{RUN} SELECT party, part_id, count(*) AS real_kept FROM kept GROUP BY party, part_id")
def bsp_perturb_kept(spark, sf_dir):
    """Real records that each region still holds, counted from the perturbed points."""
    (a, b), tree = _bsp(spark, sf_dir)
    out = [perturb.perturb(p, s, tree.rule, party=x).where("kind = 'real' and part_id >= 0").groupBy("part_id").agg(F.count("*").alias("real_kept")).withColumn("party", F.lit(x)) for x, (p, s) in (("A", a), ("B", b))]
    return out[0].unionByName(out[1]).select("party", "part_id", "real_kept")


@query(f"{RUN} SELECT party, part_id, size FROM sizes WHERE size > 0 UNION ALL SELECT party, -1, CAST(sum(moved + deficit) AS BIGINT) FROM sizes GROUP BY party")
def bsp_perturb_sizes(spark, sf_dir):
    """Released sizes, counted from the points: real and fake records, and the suppressed set."""
    (a, b), tree = _bsp(spark, sf_dir)
    out = [audit.region_sizes(perturb.perturb(p, s, tree.rule, party=x), "release").withColumn("party", F.lit(x)) for x, (p, s) in (("A", a), ("B", b))]
    return out[0].unionByName(out[1]).select("party", "part_id", "size")


@query(" UNION ALL ".join(f"SELECT {i} AS i, CAST(round({oracles.laplace(f'''{chr(39)}q:{i}{chr(39)}''', chr(39) + 'A' + chr(39), s)}) AS BIGINT) AS noise, {s} AS scale" for i in range(50) for s in (20, 240)))
def laplace_draws(spark, sf_dir):
    grid = spark.range(50).select(F.col("id").cast("int").alias("i")).crossJoin(spark.createDataFrame([(20,), (240,)], "scale int"))
    return grid.select("i", F.round(laplace(F.lit("42"), F.lit("A"), F.concat(F.lit("q:"), F.col("i").cast("string")), F.col("scale").cast("double"))).cast("long").alias("noise"), "scale")


def _overlap_sql(rule, name):
    rows = []
    for h in range(1, 16):
        n = " + ".join("2" if rule[x % len(rule)].numeric else "1" for x in range(h))
        rows.append(f"SELECT '{name}' AS profile, {h} AS h, {n} AS overlap, 2 * ({n}) AS splits, 2 * ({n}) + 2 AS total")
    return " UNION ALL ".join(rows)


@query(f"{_overlap_sql(L3, 'L')} UNION ALL {_overlap_sql(PROFILES['P'].rule, 'P')}")
def kd_sensitivity_table(spark, sf_dir):
    rows = [(name, h, kd_overlap(rule, h), kd_sensitivity(rule, h, False), kd_sensitivity(rule, h)) for name, rule in (("L", L3), ("P", PROFILES["P"].rule)) for h in range(1, 16)]
    return spark.createDataFrame(rows, "profile string, h int, overlap int, splits int, total int")


def _kd_sql(noise: float | None) -> str:
    """Three levels of the adaptive tree on L, written out: numeric mean, then two categorical medians."""
    lap = lambda q: oracles.laplace(q, "'A'", noise) if noise else "0"
    root = f"""root AS (SELECT CAST(greatest(0, least(48, CASE WHEN c > 0 THEN floor(s / c * 49) ELSE floor(0.5 * 49) END)) AS INTEGER) AS cut
  FROM (SELECT sum(c1 / 49.0) + {lap("'sum:'")} AS s, count(*) + {lap("'cnt:'")} AS c FROM own))"""

    def level(name, size, col, prior, path):
        return f"""{name}_n AS (SELECT path, code, (SELECT count(*) FROM {prior} p WHERE p.path = g.path AND p.{col} = code) + {lap(f"'cat:' || {path} || ':' || CAST(code AS VARCHAR)")} AS n FROM (SELECT path, code FROM (SELECT DISTINCT path FROM paths_{name}) CROSS JOIN (SELECT unnest(range({size})) AS code)) g),
{name}_r AS (SELECT path, code, sum(greatest(0.0, n)) OVER (PARTITION BY path ORDER BY code) AS run, sum(greatest(0.0, n)) OVER (PARTITION BY path) AS total FROM {name}_n),
{name}_s AS (SELECT path, least(min(code) FILTER (run >= total / 2), {size - 2}) AS cut FROM {name}_r GROUP BY path)"""

    return f"""WITH {oracles.prof('L')}, own AS (SELECT rid, {oracles.codes(L3)} FROM t), {root},
p1 AS (SELECT own.*, CASE WHEN c1 > cut THEN '1' ELSE '0' END AS path FROM own, root), paths_a AS (SELECT unnest(['0', '1']) AS path), {level('a', 11, 'c2', 'p1', 'path')},
p2 AS (SELECT p1.* REPLACE (p1.path || CASE WHEN c2 > cut THEN '1' ELSE '0' END AS path) FROM p1 JOIN a_s ON p1.path = a_s.path), paths_b AS (SELECT unnest(['00', '01', '10', '11']) AS path), {level('b', 7, 'c3', 'p2', 'path')}
SELECT '' AS path, 0 AS axis, cut FROM root UNION ALL SELECT path, 1, CAST(cut AS INTEGER) FROM a_s UNION ALL SELECT path, 2, CAST(cut AS INTEGER) FROM b_s"""


def _kd(spark, sf_dir, scale):
    t, _, rule = parties(spark, sf_dir, "L")
    # every level is one aggregation in Spark here
    tree = trees.kd_tree(rule, 3, trees.spark_histograms(trees.cells(t, rule), rule), scale, profiles.SEED, "A")
    rows = [(format(n, "b")[1:], tree.axis[n], tree.split[n]) for n in range(1, 8)]
    return spark.createDataFrame(rows, "path string, axis int, cut int")


@query(_kd_sql(None))
def kd_h3_exact(spark, sf_dir):
    return _kd(spark, sf_dir, None)


@query(_kd_sql(10 / EPS))
def kd_h3_noisy(spark, sf_dir):
    return _kd(spark, sf_dir, kd_sensitivity(L3, 3) / EPS)


def _splits_sql(split: str) -> str:
    r = Run("kd", EPS, 6, split=split)
    nodes = " UNION ALL ".join(f"SELECT {1 << d} + id AS node, axis - 1 AS axis, CASE WHEN axis > 0 THEN cut ELSE 0 END AS cut FROM y{d} WHERE party = 'A'" for d in range(6))
    ctes = [*run_sql.parties([r]), *run_sql.tree([r]), f"own AS MATERIALIZED ({nodes})"]
    return run_sql.sql(ctes, f"SELECT '{split}' AS variant, CAST(g.node AS BIGINT) AS node, coalesce(axis, -1) AS axis, coalesce(cut, 0) AS cut FROM (SELECT unnest(range(1, 64)) AS node) g LEFT JOIN own USING (node)")


@query(" UNION ALL ".join(f"SELECT * FROM ({_splits_sql(x)})" for x in ("mean", "median", "midpoint")))
def kd_splits_local(spark, sf_dir):
    """The same tree from cells on the driver, median and midpoint variants next to it."""
    t, _, rule = parties(spark, sf_dir, "L")
    cells = trees.cells(t, rule)
    rows = []
    for split in ("mean", "median", "midpoint"):
        tree = trees.adaptive_kd_tree(cells, rule, 6, kd_sensitivity(rule, 6) / EPS, numeric_split=split)
        rows += [(split, n, tree.axis[n], tree.split[n]) for n in range(1, 64)]
    return spark.createDataFrame(rows, "variant string, node int, axis int, cut int")


def _packed_sql(h: int) -> str:
    ctes = [*run_sql.parties([Run("bsp")]), f"b0 AS (SELECT c1, c2, c3, n, CAST(0 AS BIGINT) AS part_id FROM cells WHERE party = 'A')"]
    for d in range(h):
        over = f"PARTITION BY part_id ORDER BY c{d % 3 + 1}, c1, c2, c3"
        run = f"sum(n) OVER ({over} ROWS UNBOUNDED PRECEDING)"
        ctes.append(f"b{d + 1} AS MATERIALIZED (SELECT c1, c2, c3, n, part_id * 2 + CAST({run} * 2 > sum(n) OVER (PARTITION BY part_id) AS INTEGER) AS part_id FROM b{d})")
    return run_sql.sql(ctes, f"SELECT part_id, {D3(f'min(c{i}) AS lo{i}, max(c{i}) AS hi{i}' for i in (1, 2, 3))}, CAST(sum(n) AS BIGINT) AS cnt FROM b{h} GROUP BY part_id")


@query(_packed_sql(6))
def bounding_box_tree(spark, sf_dir):
    t, _, rule = parties(spark, sf_dir, "L")
    packed = trees.bounding_boxes(t, rule, 6)
    return kanon.classes_to_regions(packed, rule, "tight")


# ---- k-anonymity


@query(f"WITH {oracles.prof('L')}, own AS (SELECT rid, {oracles.codes(L3)} FROM t) SELECT {oracles.class_id(L3, (2, 1, 1))} AS part_id, count(*) AS cnt FROM own GROUP BY 1")
def k_classes_fulldomain(spark, sf_dir):
    t, _, rule = parties(spark, sf_dir, "L")
    return kanon.full_domain(with_codes(t, rule), rule, (2, 1, 1)).groupBy("part_id").agg(F.count("*").alias("cnt"))


def _region_sql(levels):
    ends = []
    for i, (a, x, g) in enumerate(zip(L3, levels, oracles.generalised(L3, levels), strict=True), 1):
        w = hierarchy.width(a, x)
        ends += [f"CAST({g} AS INTEGER) AS lo{i}, CAST(least({g} + {w - 1}, {a.size - 1}) AS INTEGER) AS hi{i}"]
    return f"WITH {oracles.prof('L')}, own AS (SELECT rid, {oracles.codes(L3)} FROM t) SELECT {oracles.class_id(L3, levels)} AS part_id, {D3(ends)}, count(*) AS cnt FROM own GROUP BY ALL"


@query(_region_sql((2, 1, 1)))
def regions_from_classes(spark, sf_dir):
    t, _, rule = parties(spark, sf_dir, "L")
    return kanon.classes_to_regions(kanon.full_domain(with_codes(t, rule), rule, (2, 1, 1)), rule)


@query(f"WITH {oracles.prof('L')}, own AS (SELECT rid, {oracles.codes(L3)} FROM t), x AS (SELECT DISTINCT {D3(f'{g} AS g{i}' for i, g in enumerate(oracles.generalised(L3, (2, 1, 1))))} FROM own) SELECT (SELECT count(*) FROM x) AS regions, (SELECT count(*) FROM own) AS records")
def flat_anonymised(spark, sf_dir):
    """A flat anonymised relation taken in again: equal boxes become one region."""
    t, _, rule = parties(spark, sf_dir, "L")
    flat = kanon.full_domain(with_codes(t, rule), rule, (2, 1, 1)).drop("part_id", *rule.codes)
    return kanon.from_flat_anonymised(flat, rule).agg(F.count("*").alias("regions"), F.sum("cnt").alias("records"))


@query(f"WITH {oracles.prof('L')}, own AS (SELECT rid, {oracles.codes(L3)} FROM t), x AS (SELECT {oracles.class_id(L3, (2, 1, 1))} AS p, count(*) AS n FROM own GROUP BY 1) SELECT count(*) AS classes, min(n) AS smallest, CAST(sum(n) AS BIGINT) AS records FROM x")
def check_k(spark, sf_dir):
    t, _, rule = parties(spark, sf_dir, "L")
    return kanon.check_k(kanon.full_domain(with_codes(t, rule), rule, (2, 1, 1)))


OWN = f"WITH {oracles.prof('L')}, own AS (SELECT rid, {oracles.codes(L3)} FROM t)"


@query(f"{OWN}, {oracles.lattice_rows(L3, 'greatest(2, (SELECT count(*) FROM own) // 46)')} SELECT l1, l2, l3, classes, smallest FROM nodes_ok")
def lattice_anonymous_nodes(spark, sf_dir):
    t, _, rule = parties(spark, sf_dir, "L")
    k = max(2, t.count() // 46)
    return kanon.anonymous_nodes(trees.cells(t, rule), rule, k)


@query(f"{OWN}, {oracles.lattice_rows(L3, 'greatest(2, (SELECT count(*) FROM own) // 46)')} SELECT l1, l2, l3 FROM nodes_ok ORDER BY l1 + l2 + l3, classes DESC, l1, l2, l3 LIMIT 1")
def lattice_pick_height(spark, sf_dir):
    t, _, rule = parties(spark, sf_dir, "L")
    return spark.createDataFrame([kanon.lattice_full_domain(trees.cells(t, rule), rule, max(2, t.count() // 46))], "l1 int, l2 int, l3 int")


LEVEL_KS = [8, 32, 128, 256, 512]


@query(f"WITH {oracles.prof('L')}, own AS (SELECT 'A' AS party, {oracles.codes(L3)} FROM t UNION ALL SELECT 'B', {oracles.codes(L3)} FROM v), {oracles.lattice_levels(L3, LEVEL_KS)}")
def lattice_levels_by_k(spark, sf_dir):
    """Both choices of both parties over class sizes: where the parties end at different levels."""
    t, v, rule = parties(spark, sf_dir, "L")
    rows = []
    for party, df in (("A", t), ("B", v)):
        nodes = kanon.anonymous_nodes(trees.cells(df, rule), rule, 1).collect()  # the whole lattice
        for k in LEVEL_KS:
            good = [(tuple(r[:3]), r["classes"]) for r in nodes if r["smallest"] >= k]
            rows += [(party, k, choice, *kanon.choose_node(good, rule, choice)) for choice in ("height", "penalty")]
    return spark.createDataFrame(rows, "party string, k int, choice string, l1 int, l2 int, l3 int")


@query(f"{OWN}, {oracles.lattice_rows(L3, 'greatest(2, (SELECT count(*) FROM own) // 46)')} SELECT l1, l2, l3 FROM nodes_ok ORDER BY weighted, l1, l2, l3 LIMIT 1")
def lattice_pick_penalty(spark, sf_dir):
    t, _, rule = parties(spark, sf_dir, "L")
    return spark.createDataFrame([kanon.lattice_full_domain(trees.cells(t, rule), rule, max(2, t.count() // 46), "penalty")], "l1 int, l2 int, l3 int")


def _greedy_sql() -> str:
    """Greedy levels by recursion over a table of all entries: too-small records and distinct values of each."""
    rows = []
    for levels in hierarchy.lattice(L3):
        g = oracles.generalised(L3, levels)
        rows.append(f"SELECT {D3(f'{x} AS l{i}' for i, x in enumerate(levels, 1))}, coalesce(sum(n) FILTER (n < k), 0) AS small, {D3(f'count(DISTINCT g{i}) AS d{i}' for i in (1, 2, 3))} FROM (SELECT {D3(f'{x} AS g{i}' for i, x in enumerate(g, 1))}, count(*) AS n FROM own GROUP BY ALL), kk GROUP BY k")
    tops = [a.depth - 1 for a in L3]
    best = "CASE WHEN {0} THEN 1 WHEN {1} THEN 2 ELSE 3 END".format(
        f"l1 < {tops[0]} AND (l2 >= {tops[1]} OR d1 >= d2) AND (l3 >= {tops[2]} OR d1 >= d3)", f"l2 < {tops[1]} AND (l3 >= {tops[2]} OR d2 >= d3)")
    return f"""WITH RECURSIVE {oracles.prof('L')}, own AS (SELECT rid, {oracles.codes(L3)} FROM t), kk AS (SELECT greatest(2, count(*) // 46) AS k FROM own),
entries AS ({' UNION ALL '.join(rows)}), walk AS (SELECT l1, l2, l3, small, {best} AS up FROM entries WHERE l1 = 0 AND l2 = 0 AND l3 = 0 UNION ALL
SELECT e.l1, e.l2, e.l3, e.small, {best.replace('l1', 'e.l1').replace('l2', 'e.l2').replace('l3', 'e.l3').replace('d1', 'e.d1').replace('d2', 'e.d2').replace('d3', 'e.d3')} FROM walk w JOIN entries e ON e.l1 = w.l1 + CAST(w.up = 1 AS INTEGER) AND e.l2 = w.l2 + CAST(w.up = 2 AS INTEGER) AND e.l3 = w.l3 + CAST(w.up = 3 AS INTEGER) WHERE w.small > 0)
SELECT l1, l2, l3 FROM walk WHERE small = 0"""


@query(_greedy_sql())
def greedy_full_domain_levels(spark, sf_dir):
    t, _, rule = parties(spark, sf_dir, "L")
    levels, _ = kanon.greedy_full_domain(trees.cells(t, rule), rule, max(2, t.count() // 46))
    return spark.createDataFrame([levels], "l1 int, l2 int, l3 int")


@query(run_sql.sql(run_sql.run(Run("median_cut", k="greatest(2, (SELECT count(*) FROM t) // 46)", depth=10)), "SELECT part_id, lo1, hi1, lo2, hi2, lo3, hi3, cnt FROM sizes WHERE party = 'A'"))
def median_cut_l(spark, sf_dir):
    t, _, rule = parties(spark, sf_dir, "L")
    tree = kanon.median_cut(trees.cells(t, rule), rule, max(2, t.count() // 46))
    placed = with_codes(t, rule).withColumn("part_id", tree.leaf()).join(F.broadcast(trees.leaf_table(spark, tree)), "part_id")
    return kanon.classes_to_regions(placed, rule)


@query(f"{OWN}, {oracles.lattice_rows(L3, 'greatest(2, (SELECT count(*) FROM own) // 46)')} SELECT l1, l2, l3 FROM nodes_ok")
def lattice_pruned(spark, sf_dir):
    """The same entries by roll-up, one aggregation for each height."""
    t, _, rule = parties(spark, sf_dir, "L")
    return spark.createDataFrame(sorted(kanon.anonymous_nodes_pruned(trees.cells(t, rule), rule, max(2, t.count() // 46))), "l1 int, l2 int, l3 int")


def _permuted_sql() -> str:
    place = lambda a: f"SELECT part_id, q, row_number() OVER (PARTITION BY part_id ORDER BY md5('42|{a}|' || CAST(rid AS VARCHAR)), rid) AS place FROM (SELECT part_id, rid, {a} AS q FROM placed)"
    return f"WITH {oracles.prof('L')}, own AS (SELECT rid, q1, q2, q3, {oracles.codes(L3)} FROM t), placed AS (SELECT rid, q1, q2, q3, {oracles.class_id(L3, (2, 1, 1))} AS part_id FROM own) SELECT part_id, 0 AS block, place, round(a.q, 9) AS q1, b.q AS q2, c.q AS q3 FROM ({place('q1')}) a JOIN ({place('q2')}) b USING (part_id, place) JOIN ({place('q3')}) c USING (part_id, place)"


@query(_permuted_sql())
def permuted_classes(spark, sf_dir):
    """Exact values in permuted order within classes, in place of generalised ones."""
    t, _, rule = parties(spark, sf_dir, "L")
    placed = kanon.full_domain(with_codes(t, rule), rule, (2, 1, 1)).select("rid", "part_id", *rule.names)
    return kanon.permuted(placed, rule).select("part_id", F.lit(0).alias("block"), "place", F.round("q1", 9).alias("q1"), "q2", "q3")


@query(" UNION ALL ".join(f"SELECT '{m}' AS method, '{p}' AS party, {spent} AS spent" for m, spent in (("bsp", "0.5"), ("kd", "0.5")) for p in "AB"))
def privacy_accounts(spark, sf_dir):
    """What a run of each method charges to a party's budget of 0.5: all of it, and no more."""
    rows = [(m, party, round(own.spent[party], 9)) for m in ("bsp", "kd") for own in [LinkageJob(L3, m, eps=0.5, h=8).account()] for party in "AB"]
    return spark.createDataFrame(rows, "method string, party string, spent double")


# ---- blocking


def _blocked(spark, sf_dir, eps=None, strategy="bucketed", h=H):
    sizes, tree = _bsp(spark, sf_dir, h, eps)
    return blocking.block_pairs(sizes[0][1], sizes[1][1], tree.rule, strategy), tree.rule, sizes


PAIRS = f"{EXACT}, {oracles.pairs(L3)}"
NOISY_PAIRS = f"{RUN}, {oracles.pairs(L3)}"


@query(f"{PAIRS} SELECT label, count(*) AS region_pairs, CAST(sum(CAST(size_t AS BIGINT) * size_v) AS BIGINT) AS record_pairs FROM pairs GROUP BY label")
def bsp_blocking_summary(spark, sf_dir):
    return blocking.blocking_summary(_blocked(spark, sf_dir, strategy="nested")[0])


@query(f"WITH RECURSIVE {oracles.bsp_run('L', 3, 12, None)}, {oracles.pairs(L3)} SELECT part_t, part_v FROM pairs WHERE label = 'M'")
def bsp_m_pairs(spark, sf_dir):
    pairs, _, _ = _blocked(spark, sf_dir, h=12)
    return pairs.where("label = 'M'").select("part_t", "part_v")


@query(f"{PAIRS} SELECT part_t, part_v, size_t, size_v FROM pairs WHERE label = 'U'")
def bsp_u_pairs(spark, sf_dir):
    pairs, _, _ = _blocked(spark, sf_dir)
    return pairs.where("label = 'U'").select("part_t", "part_v", "size_t", "size_v")


@query(f"{PAIRS} SELECT part_t, part_v, label FROM pairs WHERE label <> 'N'")
def bsp_grid_pairs(spark, sf_dir):
    return _blocked(spark, sf_dir, strategy="grid")[0].select("part_t", "part_v", "label")


@query(f"{EXACT}, {oracles.hits(L3)} SELECT * FROM hits")
def bsp_true_matches_per_pair(spark, sf_dir):
    t, v, rule = parties(spark, sf_dir, "L")
    tree = trees.bsp_tree(rule, H)
    side = lambda df: trees.assign_leaf(trees.cells(df, rule), tree).withColumnRenamed("cnt", "n")
    return blocking.cell_matches(side(t), side(v), rule).withColumn("hits", F.col("hits").cast("long"))


def _rr(supp: bool) -> str:
    extra = " + (SELECT CAST(sum(moved + deficit) FILTER (party = 'A') AS DOUBLE) * sum(size) FILTER (party = 'B') + CAST(sum(moved + deficit) FILTER (party = 'B') AS DOUBLE) * sum(size) FILTER (party = 'A') + CAST(sum(moved + deficit) FILTER (party = 'A') AS DOUBLE) * sum(moved + deficit) FILTER (party = 'B') FROM sizes)"
    return f"{NOISY_PAIRS} SELECT round(1 - ((SELECT sum(CAST(size_t AS DOUBLE) * size_v) FROM pairs WHERE label = 'U'){extra if supp else ''}) / ((SELECT count(*) FROM t) * CAST((SELECT count(*) FROM v) AS DOUBLE)), 6) AS rr"


def _rr_frame(spark, sf_dir, supp):
    pairs, _, sizes = _blocked(spark, sf_dir, EPS)
    smc = measures.secure_evaluations(pairs)
    sums = [s[1].agg(F.sum("cnt").alias(f"n_{x}"), F.sum("size").alias(f"s_{x}"), F.sum(F.col("moved") + F.col("deficit")).alias(f"x_{x}")) for x, s in zip("tv", sizes, strict=True)]
    joined = smc.crossJoin(sums[0]).crossJoin(sums[1])
    extra = measures.suppressed_evaluations(F.col("x_t"), F.col("x_v"), F.col("s_t"), F.col("s_v")) if supp else F.lit(0)
    return joined.select(F.round(measures.reduction_ratio(F.col("smc") + extra, F.col("n_t"), F.col("n_v")), 6).alias("rr"))


@query(_rr(True))
def bsp_rr_with(spark, sf_dir):
    return _rr_frame(spark, sf_dir, True)


@query(_rr(False))
def bsp_rr_no(spark, sf_dir):
    return _rr_frame(spark, sf_dir, False)


@query(f"{RUN}, {oracles.hits(L3)}, {oracles.hits(L3, 'placed').replace('hits AS (', 'whole AS (', 1)} SELECT round((SELECT sum(hits) FROM hits) / CAST((SELECT sum(hits) FROM whole) AS DOUBLE), 6) AS max_recall")
def max_recall_nosupp(spark, sf_dir):
    (a, b), tree = _bsp(spark, sf_dir)
    rule, total = tree.rule, []
    for kept in (True, False):
        sides = []
        for x, (p, s) in (("A", a), ("B", b)):
            rows = with_codes(perturb.perturb(p, s, rule, party=x).where("kind = 'real' and part_id >= 0"), rule) if kept else p
            sides.append(rows.groupBy(*rule.codes).agg(F.count("*").alias("n")).withColumn("part_id", F.lit(0)))
        total.append(blocking.cell_matches(*sides, rule).agg(F.sum("hits").alias("kept" if kept else "truth")))
    return total[0].crossJoin(total[1]).select(F.round(measures.recall(F.col("kept"), F.col("truth")), 6).alias("max_recall"))


@query(f"{RUN} SELECT party, count(*) AS regions, CAST(sum(cnt) AS BIGINT) AS real, CAST(sum(greatest(0, noise)) AS BIGINT) AS fake, CAST(sum(moved) AS BIGINT) AS suppressed_real, CAST(sum(deficit) AS BIGINT) AS suppressed_fake, CAST(sum(size) AS BIGINT) AS released FROM sizes GROUP BY party")
def run_summary(spark, sf_dir):
    sizes, _ = _bsp(spark, sf_dir)
    out = [measures.run_summary(s[1]).withColumn("party", F.lit(x)) for x, s in zip("AB", sizes, strict=True)]
    return out[0].unionByName(out[1])


@query(f"{RUN} SELECT party, part_id, round((greatest(0, noise) + moved + deficit) / CAST(greatest(1, cnt) AS DOUBLE), 6) AS noise_ratio FROM sizes")
def noise_ratio(spark, sf_dir):
    sizes, _ = _bsp(spark, sf_dir)
    out = [measures.noise_ratio(s[1]).withColumn("party", F.lit(x)) for x, s in zip("AB", sizes, strict=True)]
    return out[0].unionByName(out[1]).select("party", "part_id", F.round("noise_ratio", 6).alias("noise_ratio"))


@query(f"{RUN} SELECT party, CAST(sum(size) AS BIGINT) * {release.ENCRYPTED_BYTES} + (2 * count(*) - 1) * {measures.NODE_BYTES} AS bytes FROM sizes GROUP BY party")
def index_storage(spark, sf_dir):
    return _both(_bsp(spark, sf_dir)[0]).groupBy("party").agg(measures.storage(F.sum("size"), 2 * F.count("*") - 1).alias("bytes"))


# ---- ranking and budget

VOL = {s: " * ".join(f"(hi{i}_{s} - lo{i}_{s} + 1) / {float(a.size)}" for i, a in enumerate(L3, 1)) for s in "tv"}
SHARED = " * ".join(f"greatest(0, least(hi{i}_t, hi{i}_v) - greatest(lo{i}_t, lo{i}_v) + 1) / {float(a.size)}" for i, a in enumerate(L3, 1))
EV = "CAST(size_t AS BIGINT) * size_v"
KEYS = {
    "H1": f"round(CAST(sum({EV}) OVER (PARTITION BY part_t) AS DOUBLE), 6)",
    "H2": f"round({VOL['t']}, 9)",
    "H3": f"round(-({SHARED}) / ({VOL['t']} + {VOL['v']} - {SHARED}), 9)",
}
KEY2 = {"H1": "part_t", "H2": "part_t", "H3": "0"}


def _ranked_sql(h: str) -> str:
    return f"{PAIRS}, ranked AS (SELECT *, {EV} AS evals, {KEYS[h]} AS key1, {KEY2[h]} AS key2 FROM pairs WHERE label = 'U')"


def _rank(h):
    def run(spark, sf_dir):
        pairs, rule, _ = _blocked(spark, sf_dir)
        ranked = ranking.rank(pairs.where("label = 'U'"), h, rule)
        # place in the order: rows before it, by running sums over ranges of the order
        return ranking.running_sums(ranked, {"place": F.lit(1)}).select("part_t", "part_v", F.col("place").cast("long").alias("place"))

    return run


for _heuristic in ("H1", "H2", "H3"):
    QUERIES[f"rank_{_heuristic.lower()}"] = _rank(_heuristic)
    ORACLE_SQL[f"rank_{_heuristic.lower()}"] = f"{_ranked_sql(_heuristic)} SELECT part_t, part_v, row_number() OVER (ORDER BY key1, key2, part_t, part_v) AS place FROM ranked"


@query(f"{PAIRS} SELECT part_t, part_v, {run_sql.rank_key(L3, 'H0')[0]} AS key1 FROM pairs WHERE label = 'U'")
def rank_h0(spark, sf_dir):
    pairs, rule, _ = _blocked(spark, sf_dir)
    return ranking.rank(pairs.where("label = 'U'"), "H0", rule).select("part_t", "part_v", "key1")


@query(f"{PAIRS}, ranked AS (SELECT part_t, part_v, round(CAST(sum({EV}) OVER (PARTITION BY part_t) AS DOUBLE) / (1 + part_t % 3), 6) AS key1 FROM pairs WHERE label = 'U') SELECT part_t, part_v, row_number() OVER (ORDER BY key1, part_t, part_v) AS place FROM ranked")
def rank_h1_weighted(spark, sf_dir):
    """Regions by cost where some are preferred two and three times as much."""
    pairs, rule, _ = _blocked(spark, sf_dir)
    ranked = ranking.rank(pairs.where("label = 'U'"), "H1", rule, weight=1 + F.col("part_t") % 3)
    return ranking.running_sums(ranked, {"place": F.lit(1)}).select("part_t", "part_v", F.col("place").cast("long").alias("place"))


@query(f"{PAIRS}, {oracles.hits(L3)}, ranked AS (SELECT part_t, part_v, -(coalesce(hits, 0) / CAST({EV} AS DOUBLE)) AS key1 FROM pairs LEFT JOIN hits USING (part_t, part_v) WHERE label = 'U' AND size_t > 0 AND size_v > 0) SELECT part_t, part_v, row_number() OVER (ORDER BY key1, part_t, part_v) AS place FROM ranked")
def rank_density(spark, sf_dir):
    """Pairs by true matches for each evaluation, which no party knows: the bound that heuristics are compared with."""
    pairs, rule, _ = _blocked(spark, sf_dir)
    known = pairs.where("label = 'U' and size_t > 0 and size_v > 0").join(bsp_true_matches_per_pair(spark, sf_dir), ["part_t", "part_v"], "left").fillna(0, ["hits"])
    return ranking.running_sums(ranking.rank(known, "density", rule), {"place": F.lit(1)}).select("part_t", "part_v", F.col("place").cast("long").alias("place"))


CAP = "CAST(floor(0.005 * (SELECT count(*) FROM t) * (SELECT count(*) FROM v) + 1e-6) AS BIGINT)"


@query(f"{_ranked_sql('H1')}, summed AS (SELECT *, sum(evals) OVER (ORDER BY key1, key2, part_t, part_v ROWS UNBOUNDED PRECEDING) AS upto FROM ranked) SELECT part_t, part_v, CAST(least(evals, greatest(0, {CAP} - (upto - evals))) AS BIGINT) AS granted FROM summed WHERE upto - evals < {CAP}")
def budget_allocation(spark, sf_dir):
    pairs, rule, sizes = _blocked(spark, sf_dir)
    t, v, _ = parties(spark, sf_dir, "L")
    ranked = ranking.rank(pairs.where("label = 'U'"), "H1", rule)
    return ranking.allocate(ranked, ranking.budget_pairs(0.005, t.count(), v.count())).where("granted > 0").select("part_t", "part_v", "granted")


GRID = [round(0.002 * i, 3) for i in range(11)]
CURVE_SQL = f"""{_ranked_sql('H1')}, {oracles.hits(L3)}, summed AS (SELECT part_t, part_v, evals, coalesce(hits, 0) AS hits, CAST(sum(evals) OVER (ORDER BY key1, key2, part_t, part_v ROWS UNBOUNDED PRECEDING) AS DOUBLE) AS upto FROM ranked LEFT JOIN hits USING (part_t, part_v)),
grid AS (SELECT CAST(unnest({GRID}) AS DOUBLE) AS budget), points AS (SELECT budget, sum(hits * greatest(0.0, least(1.0, (floor(budget * (SELECT count(*) FROM t) * (SELECT count(*) FROM v)) - (upto - evals)) / evals))) / (SELECT sum(hits) FROM hits) AS recall FROM grid, summed WHERE evals > 0 GROUP BY budget)"""


def _curve(spark, sf_dir):
    pairs, rule, _ = _blocked(spark, sf_dir)
    t, v, _ = parties(spark, sf_dir, "L")
    hits = bsp_true_matches_per_pair(spark, sf_dir)
    ranked = ranking.rank(pairs.where("label = 'U' and size_t > 0 and size_v > 0"), "H1", rule).join(hits, ["part_t", "part_v"], "left").fillna(0, ["hits"])
    prefix = ranking.running_sums(ranked, {"upto": blocking.evals(), "hits_upto": F.col("hits")}).select(F.lit(0).alias("s"), blocking.evals().alias("evals"), "hits", "upto", "hits_upto")
    sizes = t.agg(F.count("*").alias("n")).crossJoin(v.agg(F.count("*").alias("m"))).crossJoin(hits.agg(F.sum("hits").alias("truth")))
    grid = spark.createDataFrame([(b,) for b in GRID], "budget double").crossJoin(F.broadcast(sizes)).withColumns({"s": F.lit(0), "cap": F.floor(F.col("budget") * F.col("n") * F.col("m"))})
    return measures.curve(prefix, grid, ["s"], F.lit(0.0), F.col("g.truth").cast("double"))


@query(f"{CURVE_SQL} SELECT budget, round(recall, 6) AS recall FROM points")
def recall_curve_h1(spark, sf_dir):
    return _curve(spark, sf_dir).select("budget", F.round("recall_smc", 6).alias("recall"))


@query(f"{CURVE_SQL} SELECT round(sum((budget - b0) * (recall + r0) / 2) / 0.02, 6) AS auc FROM (SELECT *, lag(budget) OVER (ORDER BY budget) AS b0, lag(recall) OVER (ORDER BY budget) AS r0 FROM points)")
def recall_auc(spark, sf_dir):
    return measures.auc(_curve(spark, sf_dir), ["s"], y="recall_smc").select(F.round("auc", 6).alias("auc"))


# ---- baselines

CENTRE = " AND ".join(
    "abs((lo1_t / 49.0 + hi1_t / 49.0) / 2 - (lo1_v / 49.0 + hi1_v / 49.0) / 2) <= 0.05" if a.numeric else f"floor((lo{i}_t + hi{i}_t) / 2) = floor((lo{i}_v + hi{i}_v) / 2)" for i, a in enumerate(L3, 1))


@query(f"{PAIRS}, {oracles.hits(L3)}, j AS (SELECT pairs.*, coalesce(hits, 0) AS hits FROM pairs LEFT JOIN hits USING (part_t, part_v)), s AS (" + " UNION ALL ".join(
    f"SELECT '{d}' AS decide, coalesce(CAST(sum({EV}) AS BIGINT), 0) AS claimed, coalesce(CAST(sum(hits) AS BIGINT), 0) AS correct FROM j WHERE label = 'M' OR (label = 'U' AND {c})" for d, c in (("centre", CENTRE), ("optimistic", "true"), ("pessimistic", "false"))) + ") SELECT decide, claimed, correct, round(CASE WHEN claimed = 0 THEN 1.0 ELSE correct / CAST(claimed AS DOUBLE) END, 6) AS precision, round(correct / CAST((SELECT sum(hits) FROM hits) AS DOUBLE), 6) AS recall FROM s")
def sanitised_match_scores(spark, sf_dir):
    pairs, rule, _ = _blocked(spark, sf_dir)
    hits = bsp_true_matches_per_pair(spark, sf_dir)
    truth = hits.agg(F.sum("hits")).first()[0] or 1
    return baselines.sanitised_scores(pairs, hits, rule, truth)


def _noisy_values_sql(side: str, party: str, eps: float) -> str:
    """Values of profile C with their own noise."""
    draw = lambda q: f"(({oracles.HEX.format(f'{chr(39)}42|{party}|{chr(39)} || {q}', 13)} + 0.5) / 4503599627370496.0 - 0.5 + 0.5)"
    cols = [f"greatest(0.0, least(1.0, q1 + {oracles.laplace(f'{chr(39)}val:q1:{chr(39)} || CAST(rid AS VARCHAR)', f'{chr(39)}{party}{chr(39)}', 1 / eps)})) AS q1"]
    for a in C3.attributes[1:]:
        query = f"'val:{a.name}:' || CAST(rid AS VARCHAR)"
        stay = exp(eps) / (exp(eps) + a.size - 1)
        other = f"CAST(floor({draw(f'{chr(39)}alt:{chr(39)} || ' + query)} * {a.size - 1}) AS INTEGER)"
        cols.append(f"CASE WHEN {draw(query)} < {stay!r} THEN {a.name} ELSE {other} + CAST({other} >= {a.name} AS INTEGER) END AS {a.name}")
    return f"SELECT rid, {D3(cols)} FROM {side}"


SCORES = "SELECT (SELECT count(*) FROM found) AS found, (SELECT count(*) FROM good) AS correct, CASE WHEN (SELECT count(*) FROM found) = 0 THEN 1.0 ELSE (SELECT count(*) FROM good) / CAST((SELECT count(*) FROM found) AS DOUBLE) END AS precision, (SELECT count(*) FROM good) / CAST((SELECT count(*) FROM truth) AS DOUBLE) AS recall"
NOISY_FOUND = f"nt AS MATERIALIZED ({_noisy_values_sql('t', 'A', 1.0)}), nv AS MATERIALIZED ({_noisy_values_sql('v', 'B', 1.0)}), truth AS MATERIALIZED (SELECT t.rid AS rid_t, v.rid AS rid_v FROM t JOIN v ON {oracles.dr(C3)}), found AS MATERIALIZED (SELECT t.rid AS rid_t, v.rid AS rid_v FROM nt t JOIN nv v ON {oracles.dr(C3)}), good AS (SELECT * FROM found JOIN truth USING (rid_t, rid_v))"


@query(f"WITH {oracles.prof('C')}, {NOISY_FOUND} {SCORES}")
def noisy_value_match_scores(spark, sf_dir):
    t, v, rule = parties(spark, sf_dir, "C")
    return baselines.noisy_value_scores(t, v, rule, 1.0)


@query(f"WITH {oracles.prof('C')} SELECT t.rid AS rid_t, v.rid AS rid_v FROM t JOIN v ON t.q1 = v.q1 AND t.q2 = v.q2 AND t.q3 = v.q3")
def hashed_equijoin(spark, sf_dir):
    t, v, rule = parties(spark, sf_dir, "C")
    return baselines.hashed_equijoin(t, v, rule)


@query("WITH w AS (SELECT 'own' AS world, 40 AS count1, 25 AS count2 UNION ALL SELECT 'neighbour', 39, 26) SELECT world, CAST(count1 AS BIGINT) AS count1, CAST(count2 AS BIGINT) AS count2, CAST(38 - count1 AS BIGINT) AS noise1, CAST(28 - count2 AS BIGINT) AS noise2, CAST(greatest(0, count1 - 38) + greatest(0, count2 - 28) AS BIGINT) AS suppressed FROM w")
def thm_suppressed_leak(spark, sf_dir):
    return audit.suppressed_size_attack(spark, 40, 25).select("world", *[F.col(c).cast("long").alias(c) for c in ("count1", "count2", "noise1", "noise2", "suppressed")])


# ---- runs


def _truth_c(extra: str = "") -> str:
    return f"WITH {oracles.prof('C')} SELECT t.rid AS rid_t, v.rid AS rid_v FROM t JOIN v ON {oracles.dr(C3)}{extra}"


def _job(**options):
    def run(spark, sf_dir):
        t, v, rule = parties(spark, sf_dir, "C")
        return LinkageJob(rule, **options).run(t, v).matches

    return run


# every one of these finds all matches: nothing is lost without a budget when suppressed sets are released
for _label, _options in {
    "none": {"method": "none"},
    "bsp_exact": {"method": "bsp", "h": 4},
    "bsp_noisy": {"method": "bsp", "h": 4, "eps": 0.5},
    "kd_noisy": {"method": "kd", "h": 4, "eps": 2.0},
    "greedy": {"method": "greedy", "k": 5},
    "lattice": {"method": "lattice", "k": 5},
    "lattice_penalty": {"method": "lattice_penalty", "k": 5},
    "median_cut": {"method": "median_cut", "k": 5},
    "verify": {"method": "bsp", "h": 6, "eps": 1.0, "on_match": "verify"},
    "commutative_match_c": {"method": "bsp", "h": 6, "evaluator": secure.CommutativeEvaluator()},
    "paillier_match_c": {"method": "bsp", "h": 6, "evaluator": secure.HomomorphicEvaluator()},
}.items():
    _key = _label if _label.endswith("_c") else f"job_{_label}"
    QUERIES[_key] = _job(**_options)
    ORACLE_SQL[_key] = _truth_c()


def _budgeted_sql(budget: float) -> str:
    """Sure matches, and matches within the grants; the pair at the boundary is cut in the order of hashed ids."""
    key1, key2 = run_sql.rank_key(C3, "H3")
    placed = ", ".join(f"r.c{i} = c.c{i}" for i in (1, 2, 3))
    at = lambda side, p: f"SELECT r.rid, c.part_id, {D3(f's.q{i}' for i in (1, 2, 3))} FROM rec r JOIN pc c ON r.party = c.party AND {placed.replace(', ', ' AND ')} JOIN {side} s ON s.rid = r.rid WHERE r.party = '{p}'"
    order = "OVER (PARTITION BY part_t, part_v ORDER BY md5(CAST(t.rid AS VARCHAR)), t.rid, md5(CAST(v.rid AS VARCHAR)), v.rid)"
    ctes = [*run_sql.run(Run("bsp", None, 4, profile="C")), f"pt AS MATERIALIZED ({at('t', 'A')})", f"pv AS MATERIALIZED ({at('v', 'B')})"]
    ctes.append(f"ranked AS MATERIALIZED (SELECT part_t, part_v, evals, sum(evals) OVER (ORDER BY key1, key2, part_t, part_v ROWS UNBOUNDED PRECEDING) AS upto FROM (SELECT *, {key1} AS key1, {key2} AS key2 FROM (SELECT *, CAST(size_t AS BIGINT) * size_v AS evals FROM pairs WHERE label = 'U')))")
    ctes.append(f"granted AS MATERIALIZED (SELECT part_t, part_v, least(evals, greatest(0, CAST(floor({budget} * (SELECT count(*) FROM t) * (SELECT count(*) FROM v) + 1e-6) AS BIGINT) - (upto - evals))) AS granted FROM ranked)")
    some = f"SELECT t.rid AS rid_t, v.rid AS rid_v, t.q1 AS a1, v.q1 AS b1, t.q2 AS a2, v.q2 AS b2, t.q3 AS a3, v.q3 AS b3, granted, row_number() {order} AS n FROM granted g JOIN pt t ON t.part_id = g.part_t JOIN pv v ON v.part_id = g.part_v WHERE granted > 0"
    return run_sql.sql(ctes, f"SELECT rid_t, rid_v FROM ({some}) WHERE n <= granted AND abs(a1 - b1) <= 0.05 AND a2 = b2 AND a3 = b3 UNION ALL SELECT t.rid, v.rid FROM pairs JOIN pt t ON t.part_id = part_t JOIN pv v ON v.part_id = part_v WHERE label = 'M'")


@query(_budgeted_sql(0.02))
def job_budgeted(spark, sf_dir):
    """A budget of 2 % of all record pairs, spent by overlap."""
    return _job(method="bsp", h=4, heuristic="H3", budget=0.02)(spark, sf_dir)


@query(_budgeted_sql(0.005))
def job_budgeted_commutative(spark, sf_dir):
    """The same with a smaller budget and an encrypting evaluator."""
    return _job(method="bsp", h=4, heuristic="H3", budget=0.005, evaluator=secure.CommutativeEvaluator())(spark, sf_dir)


@query(f"{_truth_c()} EXCEPT ALL SELECT * FROM ({_budgeted_sql(0.02)})")
def missed_by_budget(spark, sf_dir):
    """Matches that a budget leaves out, by an anti join."""
    t, v, rule = parties(spark, sf_dir, "C")
    return joins.match_join(t, v, rule).join(job_budgeted(spark, sf_dir), ["rid_t", "rid_v"], "left_anti")


@query(_truth_c())
def secure_session_cogroup(spark, sf_dir):
    t, v, rule = parties(spark, sf_dir, "C")
    run = LinkageJob(rule, "bsp", h=4).run(t, v)
    return secure.session_matches(run.pairs, run.points_t, run.points_v, rule)


@query(f"WITH {oracles.prof('C')} SELECT CAST(0 AS BIGINT) AS lost")
def nonmatch_never_released(spark, sf_dir):
    """Matches between regions that are surely apart: none."""
    t, v, rule = parties(spark, sf_dir, "C")
    run = LinkageJob(rule, "bsp", h=6).run(t, v)
    apart = blocking.block_pairs(run.regions_t, run.regions_v, rule, "nested").where("label = 'N'")
    return audit.lost_matches(joins.match_join(t, v, rule), apart, run.points_t, run.points_v).agg(F.count("*").alias("lost"))


@query(f"WITH {oracles.prof('C')} SELECT CAST(0 AS BIGINT) AS differing")
def view_simulation(spark, sf_dir):
    """The released sizes against those a simulator makes up from public values and matches: no difference."""
    t, v, rule = parties(spark, sf_dir, "C")
    job = LinkageJob(rule, "bsp", h=4, eps=0.5)
    run = job.run(t, v)
    tree = trees.bsp_tree(rule, 4)
    published = run.regions_t.select("part_id", (F.col("cnt") + F.col("noise")).alias("noisy"))
    matched = t.join(run.matches.select(F.col("rid_t").alias("rid")).distinct(), "rid").select("rid", *rule.names)
    real = audit.region_sizes(run.points_t, "release")
    size = real.where("part_id = -1").agg(F.coalesce(F.sum("size"), F.lit(0))).first()[0]
    return audit.views_agree(real, audit.simulate_view(spark, tree, published, matched, size)).agg(F.count("*").alias("differing"))


@query("""SELECT c_custkey AS rid_t, s_suppkey AS rid_v FROM customer JOIN supplier ON c_nationkey = s_nationkey
AND abs(greatest(0.0, least(1.0, (c_acctbal + 1000) / 11000.0)) - greatest(0.0, least(1.0, (s_acctbal + 1000) / 11000.0))) <= 0.05""")
def match_cross_schema(spark, sf_dir):
    t, v, rule = profiles.cross_schema(spark, sf_dir)
    return LinkageJob(rule, "bsp", h=5, eps=1.0).run(t, v).matches


RELEASED = Run("bsp", 0.5, 4, profile="C")


@query(run_sql.sql(run_sql.run(RELEASED), f"SELECT part_id, CAST({release.ENCRYPTED_BYTES} AS INTEGER) AS bytes FROM (SELECT part_id, unnest(range(CAST(size AS BIGINT))) AS i FROM (SELECT part_id, size FROM sizes WHERE party = 'A' UNION ALL SELECT -1, sum(moved + deficit) FROM sizes WHERE party = 'A'))"))
def encrypted_release(spark, sf_dir):
    """Encrypted records by region; opened again they are the holder's own."""
    t, _, rule = parties(spark, sf_dir, "C")
    job = LinkageJob(rule, "bsp", h=4, eps=0.5)
    _, points, _ = job.partition(t, "A")
    out = release.release(points, rule, "0123456789abcdef")
    return out.select("part_id", F.length("record").alias("bytes"))


@query(f"WITH {oracles.prof('C')} SELECT rid, round(q1, 9) AS q1, q2, CAST(q3 AS INTEGER) AS q3 FROM t")
def release_round_trip(spark, sf_dir):
    t, _, rule = parties(spark, sf_dir, "C")
    _, points, _ = LinkageJob(rule, "bsp", h=4, eps=0.5).partition(t, "A")
    opened = release.open_release(release.release(points, rule, "0123456789abcdef"), rule, "0123456789abcdef")
    return opened.select("rid", F.round("q1", 9).alias("q1"), "q2", "q3")


COSTED = (secure.CommutativeEvaluator(), secure.HomomorphicEvaluator(), secure.CircuitCostModel())


@query(run_sql.sql(run_sql.run(Run("bsp", None, 4, profile="C")), "SELECT evaluator, unit, CAST(each * (SELECT sum(CAST(size_t AS BIGINT) * size_v) FROM pairs WHERE label = 'U') AS BIGINT) AS total FROM (VALUES " + ", ".join(f"('{type(e).__name__}', '{k}', {n})" for e in COSTED for k, n in e.cost(C3).items()) + ") x(evaluator, unit, each)"))
def crypto_costs(spark, sf_dir):
    """Operations of each evaluator for the unknown pairs of profile C."""
    t, v, rule = parties(spark, sf_dir, "C")
    smc = measures.secure_evaluations(LinkageJob(rule, "bsp", h=4).run(t, v).pairs)
    rows = [(type(e).__name__, k, n) for e in COSTED for k, n in e.cost(rule).items()]
    return spark.createDataFrame(rows, "evaluator string, unit string, each long").crossJoin(smc).select("evaluator", "unit", (F.col("smc") * F.col("each")).cast("long").alias("total"))


# ---- experiments


def _sweep(configs):
    def run(spark, sf_dir):
        got = sweeps.measures(sweeps.sweep(spark, sf_dir, [sweeps.Config(i, "bsp", e, h) for i, (h, e) in enumerate(configs)]))
        return got.select("h", "eps", "n", "m", *[F.round(c, 6).alias(c) for c in ("rr_no", "rr_with", "max_recall_no")])

    return run


for _name, _configs in {"sweep_bsp_eps": [(H, e) for e in experiments.EPS_GRID], "sweep_bsp_height": [(h, EPS) for h in range(1, 11)], "sweep_bsp_exact": [(h, None) for h in (2, 5, 9)]}.items():
    QUERIES[_name] = _sweep(_configs)
    ORACLE_SQL[_name] = oracles.union([oracles.bsp_measures("L", 3, h, e) for h, e in _configs])

def _rows(runs: list[Run], select: str) -> str:
    return f"WITH rows AS MATERIALIZED ({measure_rows(runs)}) {select}"


GRID_K = {k: f"greatest(2, CAST(round({k} / 95014.0 * (SELECT count(*) FROM t)) AS BIGINT))" for k in experiments.K_GRID}
DEFAULT_K = f"greatest(2, CAST(round({experiments.K_SHARE} * (SELECT count(*) FROM t)) AS BIGINT))"
# the size sweep keeps the class size of the whole table
SIZE_K = f"greatest(2, greatest(2, CAST(round({experiments.K_SHARE} * (SELECT count(*) FROM prof WHERE bucket IN (0, 1))) AS BIGINT)) // 10)"
BY_K = [Run(m, k=x, depth=15) for x in GRID_K.values() for m in ("greedy", "lattice", "median_cut")]
BY_CHOICE = [Run(m, k=x) for x in GRID_K.values() for m in ("lattice", "lattice_penalty")]
BY_EPS = [Run(m, e, H) for e in experiments.EPS_GRID for m in ("bsp", "kd")]
BY_HEIGHT = [Run(m, EPS, h) for h in experiments.HEIGHTS for m in ("bsp", "kd")]
BY_SIZE = [Run(m, EPS, H, tenths=i) for i in experiments.SIZES for m in ("bsp", "kd")]
CUT_BY_SIZE = [Run("median_cut", k=SIZE_K, tenths=i, depth=13) for i in experiments.SIZES]
EXACT_BY_SIZE = [Run(m, None, H, tenths=i) for i in experiments.SIZES for m in ("bsp", "kd")]
BY_ATTRIBUTES = [Run(m, e, H, k=DEFAULT_K, d=d, depth=9) for d in range(1, 6) for m, e in (("bsp", EPS), ("kd", EPS), ("median_cut", None))]
SERIES = [Run("bsp", EPS, H), Run("kd", EPS, H), *(Run(m, k=DEFAULT_K, depth=9) for m in ("greedy", "lattice", "median_cut"))]
TWO = "SELECT method, {0}, 'withhold' AS suppressed, round(rr_no, 6) AS rr FROM rows UNION ALL SELECT method, {0}, 'release', round(rr_with, 6) FROM rows"
LOSS = "SELECT method, {0}, round(max_recall_no, 6) AS max_recall, round(1 - max_recall_no, 6) AS recall_loss FROM rows"
POINT = "(SELECT any_value(p) FROM (VALUES " + ", ".join(f"({k})" for k in experiments.K_GRID) + ") g(p) WHERE greatest(2, CAST(round(p / 95014.0 * n) AS BIGINT)) = k)"
CURVES = " UNION ALL ".join(f"SELECT * FROM ({curves(r, experiments.BUDGETS)})" for r in SERIES)
AUC = "SELECT method, suppressed, heuristic, sum((budget - b0) * (recall_total + r0) / 2) / 0.2 AS auc FROM (SELECT *, lag(budget) OVER w AS b0, lag(recall_total) OVER w AS r0 FROM points WINDOW w AS (PARTITION BY method, suppressed, heuristic ORDER BY budget)) GROUP BY ALL"
AREAS = f"WITH points AS MATERIALIZED ({CURVES}), areas AS (SELECT CASE WHEN method IN ('bsp', 'kd') THEN method || '_' || suppressed ELSE 'k_anonymous' END AS \"group\", method, suppressed, heuristic, round(auc, 6) AS auc FROM ({AUC}))"
EXPERIMENT_SQL = {
    "rr_vs_k": _rows(BY_K, f"SELECT method, {POINT} AS point, k, round(rr_no, 6) AS rr, regions_t, regions_v FROM rows"),
    "lattice_choice": _rows(BY_CHOICE, f"SELECT method, {POINT} AS point, k, round(rr_no, 6) AS rr, levels_t, levels_v, levels_t = levels_v AS same_levels FROM rows"),
    "rr_vs_eps": _rows(BY_EPS, TWO.format("eps")),
    "recall_vs_eps": _rows(BY_EPS, LOSS.format("eps")),
    "rr_vs_height": _rows(BY_HEIGHT, "SELECT method, h, 'withhold' AS suppressed, regions_t, round(rr_no, 6) AS rr FROM rows UNION ALL SELECT method, h, 'release', regions_t, round(rr_with, 6) FROM rows"),
    "recall_vs_height": _rows(BY_HEIGHT, LOSS.format("h")),
    "rr_vs_size": _rows(BY_SIZE + CUT_BY_SIZE, "SELECT method, tenths, n, 'withhold' AS suppressed, round(rr_no, 6) AS rr FROM rows UNION ALL SELECT method, tenths, n, 'release', round(rr_with, 6) FROM rows WHERE method <> 'median_cut'"),
    "recall_vs_size": _rows(BY_SIZE, "SELECT method, tenths, n, round(max_recall_no, 6) AS max_recall FROM rows"),
    "storage_vs_size": f"WITH rows AS MATERIALIZED ({measure_rows(BY_SIZE)}), exact AS MATERIALIZED ({measure_rows(EXACT_BY_SIZE)}), every AS (SELECT method, tenths, cnt_t, 'withhold' AS suppressed, size_t AS held, regions_t FROM rows UNION ALL SELECT method, tenths, cnt_t, 'release', size_t + supp_t, regions_t FROM rows UNION ALL SELECT method, tenths, cnt_t, 'no_noise', size_t, regions_t FROM exact) SELECT method, tenths, cnt_t AS records, suppressed, held, held * {release.ENCRYPTED_BYTES} + (2 * regions_t - 1) * {measures.NODE_BYTES} AS bytes FROM every",
    "attributes": _rows(BY_ATTRIBUTES, "SELECT method, attributes, round(rr_no, 6) AS rr_no, round(rr_with, 6) AS rr_with, round(max_recall_no, 6) AS max_recall_no FROM rows"),
    "heuristics": CURVES,
    "heuristic_auc": f"{AREAS} SELECT *, row_number() OVER (PARTITION BY \"group\" ORDER BY auc DESC, method, heuristic) = 1 AS best FROM areas",
    "default_params": f"WITH rows AS MATERIALIZED ({measure_rows(BY_EPS + BY_K)}) SELECT method, 'eps' AS parameter_of, min(eps) AS parameter, round(arg_min(rr_with, eps), 6) AS rr FROM rows WHERE eps IS NOT NULL AND rr_with >= 0.85 GROUP BY method UNION ALL SELECT method, 'k', CAST(max(k) AS DOUBLE), round(arg_max(round(rr_no, 6), k), 6) FROM rows WHERE eps IS NULL AND round(rr_no, 6) >= 0.85 GROUP BY method",
    "supp_policy": _rows(BY_EPS, "SELECT method, eps, round(rr_no, 6) AS rr_no, round(rr_with, 6) AS rr_with, round(rr_no - rr_with, 6) AS rr_cost, round(1 - max_recall_no, 6) AS recall_loss, rr_with <= rr_no AS holds FROM rows"),
    "series_crossover": f"WITH points AS MATERIALIZED ({CURVES}), j AS (SELECT budget, a.recall_total AS a, b.recall_total AS b, sign(b.recall_total - a.recall_total) AS s FROM points a JOIN points b USING (budget) WHERE a.method = 'median_cut' AND a.heuristic = 'H3' AND b.method = 'bsp' AND b.suppressed = 'release' AND b.heuristic = 'H1'), w AS (SELECT *, lag(s) OVER (ORDER BY budget) AS before FROM j) SELECT budget, a, b, CASE WHEN s > 0 THEN 'bsp' ELSE 'median_cut' END AS ahead FROM w WHERE s <> before AND s <> 0",
}
for _name, _sql in EXPERIMENT_SQL.items():
    QUERIES[f"exp_{_name}"] = getattr(experiments, _name)
    ORACLE_SQL[f"exp_{_name}"] = _sql


def _baselines_sql() -> str:
    """On profile C by record pairs, on profile L by cells."""
    c = Run("bsp", None, 4, profile="C")
    rule, parts = c.rule, []
    at = lambda side, p: f"SELECT r.rid, c.part_id FROM rec r JOIN pc c ON r.party = c.party AND {' AND '.join(f'r.c{i} = c.c{i}' for i in (1, 2, 3))} WHERE r.party = '{p}'"
    centre = " AND ".join(f"abs((lo{i}_t / 1024.0 + (hi{i}_t + 1) / 1024.0) / 2 - (lo{i}_v / 1024.0 + (hi{i}_v + 1) / 1024.0) / 2) <= 0.05" if a.numeric else f"floor((lo{i}_t + hi{i}_t) / 2) = floor((lo{i}_v + hi{i}_v) / 2)" for i, a in enumerate(rule, 1))
    ctes = [*run_sql.run(c), NOISY_FOUND, "nm AS MATERIALIZED (SELECT CAST((SELECT count(*) FROM t) * (SELECT count(*) FROM v) AS BIGINT) AS nm, (SELECT count(*) FROM truth) AS truth)", f"pt AS MATERIALIZED ({at('t', 'A')})", f"pv AS MATERIALIZED ({at('v', 'B')})"]
    ctes.append("held AS MATERIALIZED (SELECT pt.part_id AS part_t, pv.part_id AS part_v, count(*) AS hits FROM truth JOIN pt ON pt.rid = rid_t JOIN pv ON pv.rid = rid_v GROUP BY ALL)")
    ctes.append(f"noise AS MATERIALIZED ({_policies_sql()})")
    row = lambda name, work, found, good: f"SELECT 'C' AS profile, '{name}' AS method, CAST({work} AS BIGINT) AS secure_evaluations, round(1 - CAST({work} AS DOUBLE) / nm, 6) AS rr, round(CASE WHEN {found} = 0 THEN 1.0 ELSE {good} / CAST({found} AS DOUBLE) END, 6) AS precision, round({good} / CAST(truth AS DOUBLE), 6) AS recall FROM nm"
    parts.append(row("pure_secure", "nm", "truth", "truth"))
    parts.append(row("noisy_values", "0", "(SELECT count(*) FROM found)", "(SELECT count(*) FROM good)"))
    hashed = "(SELECT count(*) FROM t JOIN v ON t.q1 = v.q1 AND t.q2 = v.q2 AND t.q3 = v.q3)"
    parts.append(row("hashed_values", "0", hashed, hashed))
    parts.append(row("three_phase_release", "(SELECT work_with FROM noise)", "truth", "truth"))
    parts.append(row("three_phase_withhold", "(SELECT work_no FROM noise)", "(SELECT kept FROM noise)", "(SELECT kept FROM noise)"))
    for decide, cond in (("centre", centre), ("optimistic", "true"), ("pessimistic", "false")):
        claimed = f"FROM pairs LEFT JOIN held USING (part_t, part_v) WHERE label = 'M' OR {cond}"
        parts.append(row(f"sanitised_{decide}", "0", f"(SELECT coalesce(sum(CAST(size_t AS BIGINT) * size_v), 0) {claimed})", f"(SELECT coalesce(sum(hits), 0) {claimed})"))
    return run_sql.sql(ctes, " UNION ALL ".join(parts))


def _policies_sql() -> str:
    """Work with suppressed sets withheld and released, and matches among the records that are released, on profile C with noise."""
    r = Run("bsp", EPS, 4, profile="C")
    same = " AND ".join(f"r.c{i} = c.c{i}" for i in (1, 2, 3))
    order = f"SELECT r.party, r.rid, s.moved, row_number() OVER (PARTITION BY r.party, c.part_id ORDER BY md5('42|sup|' || CAST(r.rid AS VARCHAR)), r.rid) AS i FROM rec r JOIN pc c ON r.party = c.party AND {same} JOIN sizes s ON s.party = c.party AND s.part_id = c.part_id"
    of = lambda x, p: f"(SELECT sum({x}) FROM sizes WHERE party = '{p}')"
    st, sv, zt, zv = of("moved + deficit", "A"), of("moved + deficit", "B"), of("size", "A"), of("size", "B")
    work = "(SELECT coalesce(sum(CAST(size_t AS BIGINT) * size_v), 0) FROM pairs WHERE label = 'U')"
    kept = f"SELECT count(*) FROM t JOIN v ON {oracles.dr(C3)} JOIN held_a ON held_a.rid = t.rid JOIN held_b ON held_b.rid = v.rid"
    ctes = [*run_sql.run(r), f"places AS MATERIALIZED ({order})", "held_a AS (SELECT rid FROM places WHERE party = 'A' AND i > moved)", "held_b AS (SELECT rid FROM places WHERE party = 'B' AND i > moved)"]
    return run_sql.sql(ctes, f"SELECT {work} AS work_no, {work} + {st} * {zv} + {sv} * {zt} + {st} * {sv} AS work_with, ({kept}) AS kept")


def _baselines_l_sql(r: Run) -> str:
    rule = r.rule
    near = run_sql.near(rule)
    ctes = [*run_sql.run(r), f"hits AS MATERIALIZED (SELECT a.part_id AS part_t, b.part_id AS part_v, CAST(sum(a.n * b.n) AS BIGINT) AS hits FROM kc a JOIN kc b ON a.party = 'A' AND b.party = 'B' AND {near} GROUP BY ALL)"]
    ctes.append(f"facts AS MATERIALIZED (SELECT {run_sql.total_hits(rule, 'pc')} AS truth)")
    parts = []
    for decide, cond in (("centre", CENTRE), ("optimistic", "true"), ("pessimistic", "false")):
        claimed = f"FROM pairs LEFT JOIN hits USING (part_t, part_v) WHERE label = 'M' OR {cond}"
        parts.append(f"SELECT '{r.method}_sanitised_{decide}' AS method, CASE WHEN claimed = 0 THEN 1.0 ELSE good / claimed END AS precision, good / truth AS recall FROM facts, (SELECT CAST(coalesce(sum(CAST(size_t AS BIGINT) * size_v), 0) AS DOUBLE) AS claimed, CAST(coalesce(sum(hits), 0) AS DOUBLE) AS good {claimed})")
    return run_sql.sql(ctes, " UNION ALL ".join(parts))


QUERIES["exp_baselines"] = experiments.compare_baselines
ORACLE_SQL["exp_baselines"] = f"""WITH rows AS MATERIALIZED ({measure_rows(SERIES)}) SELECT * FROM ({_baselines_sql()})
UNION ALL SELECT 'L', 'pure_secure', n * m, 0.0, 1.0, 1.0 FROM rows WHERE method = 'bsp'
UNION ALL SELECT 'L', method || '_withhold', CAST(round((1 - rr_no) * n * m) AS BIGINT), round(rr_no, 6), 1.0, round(max_recall_no, 6) FROM rows
UNION ALL SELECT 'L', method || '_release', CAST(round((1 - rr_with) * n * m) AS BIGINT), round(rr_with, 6), 1.0, 1.0 FROM rows WHERE eps IS NOT NULL
""" + "".join(f"UNION ALL SELECT 'L', method, 0, 1.0, round(precision, 6), round(recall, 6) FROM ({_baselines_l_sql(r)}) " for r in SERIES)
