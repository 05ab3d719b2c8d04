"""The SQL surface and the general operators that the methods are built on, one query each."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.functions import udtf

from linkveil.functions import hierarchy
from linkveil.functions.rules import array_label, blocking_label, with_codes
from linkveil.operators import blocking, joins, release, trees
from linkveil.plans import experiments, oracles
from linkveil.plans.queries import C3, EXACT, EXPERIMENT_SQL, L3, ORACLE_SQL, QUERIES, query
from linkveil.runtime import new_path
from linkveil.sources import formats, profiles
from linkveil.sources.profiles import parties, profile, table
from linkveil.streaming import counts as streams

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")


@query(" UNION ALL ".join(f"SELECT '{t}' AS name, count(*) AS n FROM {t}" for t in TABLES))
def scan_all_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = None
    for name in TABLES:
        one = formats.scan(spark, sf_dir, name).agg(F.count("*").alias("n")).select(F.lit(name).alias("name"), "n")
        out = one if out is None else out.unionByName(one)
    return out


@query("SELECT 'parquet' AS kind, n_nationkey, n_name, n_regionkey FROM nation" + "".join(f" UNION ALL SELECT '{k}', n_nationkey, n_name, n_regionkey FROM nation" for k in ("orc", "json", "csv", "text")))
def roundtrip_csv_json_orc(spark, sf_dir):
    rows, out = table(spark, sf_dir, "nation"), None
    for kind in formats.FORMATS:
        one = formats.round_trip(rows, kind).withColumn("kind", F.lit(kind))
        out = one if out is None else out.unionByName(one)
    return out.select("kind", "n_nationkey", "n_name", "n_regionkey")


@query(f"{EXACT} SELECT part_id, count(*) AS n FROM placed WHERE party = 'A' AND part_id BETWEEN 10 AND 20 GROUP BY part_id")
def release_layout(spark, sf_dir):
    """Released points clustered by region: a read of a few regions is pushed down to the files."""
    t, _, rule = parties(spark, sf_dir, "L")
    points = trees.assign_leaf(t, trees.bsp_tree(rule, 8)).select("part_id", "rid")
    path = new_path(spark, "released")
    release.write_release(points, path)
    wanted = spark.range(10, 21).select(F.col("id").alias("part_id"))
    return release.read_release(spark, path, wanted).groupBy("part_id").agg(F.count("*").alias("n"))


@query("SELECT n_regionkey, count(*) AS customers, round(avg(c_acctbal), 4) AS balance FROM customer JOIN nation ON c_nationkey = n_nationkey WHERE c_acctbal > 0 GROUP BY n_regionkey HAVING count(*) > 1")
def sql_surface(spark, sf_dir):
    table(spark, sf_dir, "customer").createOrReplaceTempView("lv_customer")
    table(spark, sf_dir, "nation").createOrReplaceTempView("lv_nation")
    return spark.sql("SELECT n_regionkey, count(*) AS customers, round(avg(c_acctbal), 4) AS balance FROM lv_customer JOIN lv_nation ON c_nationkey = n_nationkey WHERE c_acctbal > 0 GROUP BY n_regionkey HAVING count(*) > 1")


@query("SELECT l_orderkey, l_linenumber, l_partkey FROM lineitem WHERE l_quantity BETWEEN 10 AND 12 AND l_returnflag IN ('A', 'R') AND NOT l_linestatus = 'O' AND l_shipdate IS NOT NULL AND (l_discount > 0.05 OR l_tax < 0.02)")
def filter_logic(spark, sf_dir):
    rows = table(spark, sf_dir, "lineitem")
    return rows.where(F.col("l_quantity").between(10, 12) & F.col("l_returnflag").isin("A", "R") & ~(F.col("l_linestatus") == "O") & F.col("l_shipdate").isNotNull() & ((F.col("l_discount") > 0.05) | (F.col("l_tax") < 0.02))).select("l_orderkey", "l_linenumber", "l_partkey")


@query("SELECT p_partkey, p_name, p_brand FROM part WHERE p_type LIKE '%A%' AND regexp_matches(p_brand, '[1-3]$')")
def filter_patterns(spark, sf_dir):
    rows = table(spark, sf_dir, "part")
    return rows.where(F.col("p_type").like("%A%") & F.col("p_brand").rlike("[1-3]$")).select("p_partkey", "p_name", "p_brand")


def _hinted(hint):
    def run(spark, sf_dir):
        orders, customers = table(spark, sf_dir, "orders"), table(spark, sf_dir, "customer")
        return orders.join(customers.hint(hint), orders.o_custkey == customers.c_custkey).groupBy("c_mktsegment").agg(F.count("*").alias("n"), F.round(F.sum("o_totalprice"), 2).alias("total"))

    return run


for _hint in ("broadcast", "shuffle_hash", "merge"):
    QUERIES[f"join_hint_{_hint}"] = _hinted(_hint)
    ORACLE_SQL[f"join_hint_{_hint}"] = "SELECT c_mktsegment, count(*) AS n, round(sum(o_totalprice), 2) AS total FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY c_mktsegment"


@query(f"WITH {oracles.prof('O')} SELECT t.q2, count(*) AS n FROM t JOIN v ON t.q2 = v.q2 AND t.q3 = v.q3 AND abs(t.q1 - v.q1) <= 0.01 GROUP BY t.q2")
def band_join_o(spark, sf_dir):
    t, v, _ = parties(spark, sf_dir, "O")
    return joins.band_join(t, v, "q1", 0.01, ["q2", "q3"]).groupBy(F.col("t.q2").alias("q2")).agg(F.count("*").alias("n"))


@query(f"WITH {oracles.prof('L')} SELECT t.q4, count(*) AS n FROM t JOIN v ON t.q2 = v.q2 AND t.q3 = v.q3 AND t.q4 = v.q4 AND t.q5 = v.q5 AND abs(t.q1 - v.q1) <= 0.05 GROUP BY t.q4")
def band_join_l(spark, sf_dir):
    """All record pairs of the five-attribute rule, counted by a bucketed band join of distinct values."""
    t, v, rule = parties(spark, sf_dir, "L", 5)
    return joins.match_counts(t, v, rule, ["q4"]).withColumn("n", F.col("n").cast("long"))


PAIRS = f"{EXACT}, {oracles.pairs(L3)}"


def _labelled(spark, sf_dir):
    t, v, rule = parties(spark, sf_dir, "L")
    tree = trees.bsp_tree(rule, 8)
    sides = [trees.leaf_table(spark, tree).join(trees.assign_leaf(trees.cells(df, rule), tree).groupBy("part_id").agg(F.sum("cnt").alias("size")), "part_id", "left").fillna(0, ["size"]) for df in (t, v)]
    return blocking.block_pairs(*sides, rule, "nested")


@query(f"{PAIRS} SELECT part_t, count(*) FILTER (label = 'N') AS n, count(*) FILTER (label = 'M') AS m, count(*) FILTER (label = 'U') AS u, coalesce(CAST(sum(CAST(size_t AS BIGINT) * size_v) FILTER (label = 'U') AS BIGINT), 0) AS work FROM pairs GROUP BY part_t")
def label_mix(spark, sf_dir):
    """Labels and secure work of each region of T, by conditional aggregates."""
    counts = [F.count_if(F.col("label") == x).alias(x.lower()) for x in "NMU"]
    work = F.coalesce(F.sum(F.when(F.col("label") == "U", blocking.evals())), F.lit(0)).cast("long")
    return _labelled(spark, sf_dir).groupBy("part_t").agg(*counts, work.alias("work"))


@query(f"{PAIRS} SELECT part_t, part_v, CAST(size_t AS BIGINT) * size_v AS evals FROM pairs WHERE label = 'U' ORDER BY evals DESC, part_t, part_v LIMIT 20")
def topk_pairs(spark, sf_dir):
    """The twenty most costly unknown pairs."""
    rows = _labelled(spark, sf_dir).where("label = 'U'").select("part_t", "part_v", blocking.evals().cast("long").alias("evals"))
    return rows.orderBy(F.desc("evals"), "part_t", "part_v").limit(20)


@query(f"WITH {oracles.prof('C')}, m AS (SELECT t.rid AS rid_t, v.rid AS rid_v FROM t JOIN v ON {oracles.dr(C3)}) SELECT round((SELECT count(*) FROM m WHERE EXISTS (SELECT 1 FROM v WHERE v.rid = m.rid_t)) / CAST((SELECT count(*) FROM m) AS DOUBLE), 6) AS recall")
def subquery_recall(spark, sf_dir):
    """Share of the matches whose T record is also in V, by scalar subqueries and EXISTS."""
    t, v, rule = parties(spark, sf_dir, "C")
    joins.match_join(t, v, rule).createOrReplaceTempView("lv_matches")
    v.createOrReplaceTempView("lv_v")
    return spark.sql("SELECT round((SELECT count(*) FROM lv_matches m WHERE EXISTS (SELECT 1 FROM lv_v WHERE lv_v.rid = m.rid_t)) / CAST((SELECT count(*) FROM lv_matches) AS DOUBLE), 6) AS recall")


@query(f"WITH {oracles.prof('O')} SELECT t.q2, count(*) AS n FROM t JOIN v ON t.q2 = v.q2 AND t.bucket = v.bucket AND t.q3 = v.q3 GROUP BY t.q2")
def salted_join(spark, sf_dir):
    """Join of few, skewed keys with salts; rows of one key and salt are counted before they meet."""
    t, v, _ = parties(spark, sf_dir, "O")
    key = F.concat_ws("|", "q2", "q3", "bucket").alias("k")
    left, right = t.select(key, "q2", "rid"), v.select(key)
    return joins.salted_counts(left, right, "k", 8, "rid", ["q2"]).withColumn("n", F.col("n").cast("long"))


@query("WITH s AS (SELECT o_orderkey AS id, o_totalprice AS lo, o_totalprice + 500 AS hi FROM orders WHERE o_orderkey % 7 = 0), u AS (SELECT o_orderkey AS id, o_totalprice AS lo, o_totalprice + 300 AS hi FROM orders WHERE o_orderkey % 7 = 1) SELECT a.id AS a, b.id AS b FROM s a JOIN u b ON a.lo <= b.hi AND b.lo <= a.hi")
def interval_overlap(spark, sf_dir):
    rows = table(spark, sf_dir, "orders")
    side = lambda r, w: rows.where(F.col("o_orderkey") % 7 == r).select(F.col("o_orderkey").alias("id"), F.col("o_totalprice").alias("lo"), (F.col("o_totalprice") + w).alias("hi"))
    return joins.interval_join(side(0, 500), side(1, 300), "lo", "hi", 500.0).select(F.col("a.id").alias("a"), F.col("b.id").alias("b"))


@query("WITH versions AS (SELECT user_id, ts, event_id AS version FROM events WHERE event_type = 'purchase'), e AS (SELECT event_id, user_id, ts FROM events WHERE event_type <> 'purchase') SELECT event_id, (SELECT max_by(version, (ts, version)) FROM versions x WHERE x.user_id = e.user_id AND x.ts <= e.ts) AS version FROM e")
def asof_event_tree(spark, sf_dir):
    """Each event with the latest version published for its user at that time."""
    rows = table(spark, sf_dir, "events")
    versions = rows.where("event_type = 'purchase'").select("user_id", "ts", F.col("event_id").alias("version"))
    events = rows.where("event_type != 'purchase'").select("event_id", "user_id", "ts")
    return joins.asof_join(events, versions, "ts", ["user_id"], "version").select("event_id", "version")


@query("WITH p AS (SELECT p_partkey AS rid, greatest(0.0, least(1.0, (p_retailprice - 900) / 100.0)) AS q1, (p_size - 1) / 49.0 AS q2, p_brand AS b, p_type AS ty FROM part) SELECT a.rid AS rid_a, b.rid AS rid_b FROM p a JOIN p b ON a.rid < b.rid AND a.b = b.b AND a.ty = b.ty AND abs(a.q1 - b.q1) <= 0.05 AND abs(a.q2 - b.q2) <= 0.05")
def self_match_p(spark, sf_dir):
    """Near pairs inside one table with two numeric attributes."""
    rows = table(spark, sf_dir, "part").select(F.col("p_partkey").alias("rid"), profiles.normalise(F.col("p_retailprice"), 900, 1000).alias("q1"), profiles.normalise(F.col("p_size"), 1, 50).alias("q2"), F.col("p_brand").alias("b"), F.col("p_type").alias("ty"))
    joined = joins.band_join(rows, rows, "q1", 0.05, ["b", "ty"]).where("t.rid < v.rid and abs(t.q2 - v.q2) <= 0.05")
    return joined.select(F.col("t.rid").alias("rid_a"), F.col("v.rid").alias("rid_b"))


@query("SELECT n_nationkey, n_name, s_suppkey, c_custkey FROM nation LEFT JOIN (SELECT min(s_suppkey) AS s_suppkey, s_nationkey FROM supplier GROUP BY 2) s ON n_nationkey = s_nationkey FULL JOIN (SELECT min(c_custkey) AS c_custkey, c_nationkey FROM customer WHERE c_acctbal > 5000 GROUP BY 2) c ON n_nationkey = c_nationkey")
def outer_joins(spark, sf_dir):
    nations = table(spark, sf_dir, "nation")
    s = table(spark, sf_dir, "supplier").groupBy("s_nationkey").agg(F.min("s_suppkey").alias("s_suppkey"))
    c = table(spark, sf_dir, "customer").where("c_acctbal > 5000").groupBy("c_nationkey").agg(F.min("c_custkey").alias("c_custkey"))
    return nations.join(s, nations.n_nationkey == s.s_nationkey, "left").join(c, nations.n_nationkey == c.c_nationkey, "full").select("n_nationkey", "n_name", "s_suppkey", "c_custkey")


def _hierarchy_sql():
    out = []
    for a in L3:
        for level in range(a.depth):
            w = hierarchy.width(a, level)
            out.append(f"SELECT '{a.name}' AS attr, {level} AS level, CAST(x // {w} AS INTEGER) AS node, CAST(x AS INTEGER) AS lo, CAST(least(x + {w - 1}, {a.size - 1}) AS INTEGER) AS hi FROM (SELECT unnest(range(0, {a.size}, {w})) AS x)")
    return " UNION ALL ".join(out)


@query(_hierarchy_sql())
def hierarchy_nodes(spark, sf_dir):
    return hierarchy.hierarchy_table(spark, L3)


@query(f"WITH h AS ({_hierarchy_sql()}) SELECT attr, level, node, CAST(unnest(range(lo, hi + 1)) AS INTEGER) AS code FROM h")
def hierarchy_expand(spark, sf_dir):
    """Codes below every node, by a lateral join."""
    hierarchy.hierarchy_table(spark, L3).createOrReplaceTempView("lv_hierarchy")
    return spark.sql("SELECT attr, level, node, code FROM lv_hierarchy, LATERAL explode(sequence(lo, hi)) AS s(code)")


@query(f"WITH {oracles.prof('L')} SELECT count(DISTINCT q1) AS d1, count(DISTINCT q2) AS d2, count(DISTINCT q3) AS d3, count(DISTINCT (q1, q2, q3)) AS cells FROM prof")
def distinct_codes(spark, sf_dir):
    return profile(spark, sf_dir, "L").agg(*[F.countDistinct(f"q{i}").alias(f"d{i}") for i in (1, 2, 3)], F.countDistinct("q1", "q2", "q3").alias("cells"))


@query(f"WITH {oracles.prof('O')} SELECT count(DISTINCT q1) AS d1, count(DISTINCT (q2, q3, q4, q5)) AS cells, true AS close FROM prof")
def approx_codes(spark, sf_dir):
    """Cells of an unknown domain by a sketch, held against the counts: within 15 %, three of its standard errors."""
    whole = F.struct("q2", "q3", "q4", "q5")
    got = profile(spark, sf_dir, "O").agg(F.countDistinct("q1").alias("d1"), F.countDistinct("q2", "q3", "q4", "q5").alias("cells"), F.approx_count_distinct("q1").alias("a"), F.approx_count_distinct(whole).alias("b"))
    return got.select("d1", "cells", ((F.abs(F.col("a") - F.col("d1")) <= 0.15 * F.col("d1")) & (F.abs(F.col("b") - F.col("cells")) <= 0.15 * F.col("cells"))).alias("close"))


@query("WITH c AS (SELECT l_returnflag, CAST(l_quantity AS INTEGER) AS q, count(*) AS n FROM lineitem GROUP BY 1, 2), r AS (SELECT *, sum(n) OVER (PARTITION BY l_returnflag ORDER BY q) AS run, sum(n) OVER (PARTITION BY l_returnflag) AS total FROM c) SELECT l_returnflag, min(q) AS median FROM r WHERE 2 * run >= total GROUP BY 1")
def weighted_median(spark, sf_dir):
    """Median of counted codes by a running sum over codes, not rows."""
    c = table(spark, sf_dir, "lineitem").groupBy("l_returnflag", F.col("l_quantity").cast("int").alias("q")).agg(F.count("*").alias("n"))
    by = Window.partitionBy("l_returnflag")
    r = c.withColumns({"run": F.sum("n").over(by.orderBy("q")), "total": F.sum("n").over(by)})
    return r.where("2 * run >= total").groupBy("l_returnflag").agg(F.min("q").alias("median"))


@query("SELECT l_returnflag, quantile_cont(l_quantity, 0.5) AS median FROM lineitem GROUP BY 1")
def udaf_median(spark, sf_dir):
    @F.pandas_udf("double")
    def median(x: pd.Series) -> float:
        return float(x.median())

    return table(spark, sf_dir, "lineitem").groupBy("l_returnflag").agg(median("l_quantity").alias("median"))


@query("SELECT l_returnflag, l_linestatus, CAST(grouping(l_returnflag) * 2 + grouping(l_linestatus) AS BIGINT) AS gid, count(*) AS n FROM lineitem GROUP BY CUBE (l_returnflag, l_linestatus)")
def cube_marginals(spark, sf_dir):
    return table(spark, sf_dir, "lineitem").cube("l_returnflag", "l_linestatus").agg(F.grouping_id().cast("long").alias("gid"), F.count("*").alias("n"))


@query(f"WITH {oracles.prof('L')} SELECT q4, q5, q3, count(*) AS n FROM prof GROUP BY ROLLUP (q4, q5, q3)")
def rollup_levels(spark, sf_dir):
    return profile(spark, sf_dir, "L").rollup("q4", "q5", "q3").agg(F.count("*").alias("n"))


@query("SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY GROUPING SETS ((l_returnflag), (l_linestatus), ())")
def grouping_sets(spark, sf_dir):
    table(spark, sf_dir, "lineitem").createOrReplaceTempView("lv_lineitem")
    return spark.sql("SELECT l_returnflag, l_linestatus, count(*) AS n FROM lv_lineitem GROUP BY GROUPING SETS ((l_returnflag), (l_linestatus), ())")


@query("SELECT o_orderstatus, count(*) FILTER (q = 1) AS p1, count(*) FILTER (q = 2) AS p2, count(*) FILTER (q = 3) AS p3 FROM (SELECT o_orderstatus, CAST(substr(o_orderpriority, 1, 1) AS INTEGER) AS q FROM orders) GROUP BY 1")
def pivot_counts(spark, sf_dir):
    rows = table(spark, sf_dir, "orders").select("o_orderstatus", F.concat(F.lit("p"), F.substring("o_orderpriority", 1, 1)).alias("q"))
    return rows.groupBy("o_orderstatus").pivot("q", ["p1", "p2", "p3"]).agg(F.count(F.lit(1))).fillna(0)


@query("SELECT r_regionkey, 'key' AS what, CAST(r_regionkey AS VARCHAR) AS value FROM region UNION ALL SELECT r_regionkey, 'name', r_name FROM region")
def unpivot_columns(spark, sf_dir):
    rows = table(spark, sf_dir, "region").select("r_regionkey", F.col("r_regionkey").cast("string").alias("key"), F.col("r_name").alias("name"))
    return rows.unpivot("r_regionkey", ["key", "name"], "what", "value")


@query("SELECT c_mktsegment, count(*) FILTER (c_acctbal > 0) AS positive, round(stddev_samp(c_acctbal), 4) AS spread, round(corr(c_acctbal, c_nationkey), 6) AS rho, max_by(c_custkey, c_acctbal) AS richest FROM customer GROUP BY 1")
def filtered_aggregates(spark, sf_dir):
    return table(spark, sf_dir, "customer").groupBy("c_mktsegment").agg(F.count_if(F.col("c_acctbal") > 0).alias("positive"), F.round(F.stddev("c_acctbal"), 4).alias("spread"), F.round(F.corr("c_acctbal", "c_nationkey"), 6).alias("rho"), F.max_by("c_custkey", "c_acctbal").alias("richest"))


@query("SELECT c_nationkey, array_to_string(list_sort(list(DISTINCT c_mktsegment)), ',') AS segments FROM customer GROUP BY 1")
def collected_lists(spark, sf_dir):
    return table(spark, sf_dir, "customer").groupBy("c_nationkey").agg(F.array_join(F.sort_array(F.collect_set("c_mktsegment")), ",").alias("segments"))


@query("SELECT c_custkey, row_number() OVER w AS rn, rank() OVER w2 AS rk, dense_rank() OVER w2 AS dr, ntile(4) OVER w AS nt, round(percent_rank() OVER w, 6) AS pr FROM customer WINDOW w AS (PARTITION BY c_nationkey ORDER BY c_acctbal, c_custkey), w2 AS (PARTITION BY c_nationkey ORDER BY c_mktsegment)")
def rank_windows(spark, sf_dir):
    w, w2 = Window.partitionBy("c_nationkey").orderBy("c_acctbal", "c_custkey"), Window.partitionBy("c_nationkey").orderBy("c_mktsegment")
    cast = lambda c, n: c.cast("long").alias(n)
    return table(spark, sf_dir, "customer").select("c_custkey", cast(F.row_number().over(w), "rn"), cast(F.rank().over(w2), "rk"), cast(F.dense_rank().over(w2), "dr"), cast(F.ntile(4).over(w), "nt"), F.round(F.percent_rank().over(w), 6).alias("pr"))


@query("SELECT o_orderkey, lag(o_orderkey) OVER w AS before, lead(o_orderkey) OVER w AS after, first_value(o_orderkey) OVER w AS first, last_value(o_orderkey) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS last FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey)")
def analytic_windows(spark, sf_dir):
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
    whole = w.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    k = "o_orderkey"
    return table(spark, sf_dir, "orders").select(k, F.lag(k).over(w).alias("before"), F.lead(k).over(w).alias("after"), F.first(k).over(w).alias("first"), F.last(k).over(whole).alias("last"))


@query("SELECT c_custkey, count(*) OVER (PARTITION BY c_nationkey ORDER BY c_acctbal RANGE BETWEEN 250 PRECEDING AND 250 FOLLOWING) AS near FROM customer")
def range_frame_band_count(spark, sf_dir):
    frame = Window.partitionBy("c_nationkey").orderBy("c_acctbal").rangeBetween(-250, 250)
    return table(spark, sf_dir, "customer").select("c_custkey", F.count("*").over(frame).alias("near"))


@query("SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 20 OFFSET 5")
def topk_orders(spark, sf_dir):
    return table(spark, sf_dir, "orders").select("o_orderkey", "o_totalprice").orderBy(F.desc("o_totalprice"), "o_orderkey").offset(5).limit(20)


@query(f"WITH {oracles.prof('C')} SELECT 'union' AS op, count(*) AS n FROM (SELECT rid FROM t UNION SELECT rid FROM v) UNION ALL SELECT 'intersect', count(*) FROM (SELECT rid FROM t INTERSECT SELECT rid FROM v) UNION ALL SELECT 'except', count(*) FROM (SELECT q2 FROM t EXCEPT ALL SELECT q2 FROM v) UNION ALL SELECT 'intersect_all', count(*) FROM (SELECT q2 FROM t INTERSECT ALL SELECT q2 FROM v)")
def setops_parties(spark, sf_dir):
    t, v, _ = parties(spark, sf_dir, "C")
    r, q = (t.select("rid"), v.select("rid")), (t.select("q2"), v.select("q2"))
    made = {"union": r[0].union(r[1]).distinct(), "intersect": r[0].intersect(r[1]), "except": q[0].exceptAll(q[1]), "intersect_all": q[0].intersectAll(q[1])}
    out = None
    for name, df in made.items():
        one = df.agg(F.count("*").alias("n")).select(F.lit(name).alias("op"), "n")
        out = one if out is None else out.unionByName(one)
    return out


@query("SELECT c_custkey, (SELECT count(*) FROM orders WHERE o_custkey = c_custkey) AS orders FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_totalprice > (SELECT avg(o_totalprice) FROM orders)) AND c_nationkey IN (SELECT n_nationkey FROM nation WHERE n_regionkey = 1)")
def subquery_exists(spark, sf_dir):
    for name in ("customer", "orders", "nation"):
        table(spark, sf_dir, name).createOrReplaceTempView(f"lv_{name}")
    return spark.sql("SELECT c_custkey, (SELECT count(*) FROM lv_orders WHERE o_custkey = c_custkey) AS orders FROM lv_customer WHERE EXISTS (SELECT 1 FROM lv_orders WHERE o_custkey = c_custkey AND o_totalprice > (SELECT avg(o_totalprice) FROM lv_orders)) AND c_nationkey IN (SELECT n_nationkey FROM lv_nation WHERE n_regionkey = 1)")


@query("SELECT p_partkey, substr(p_name, 1, 3) AS head, upper(p_brand) AS brand, lpad(CAST(p_size AS VARCHAR), 4, '0') AS size, concat_ws('|', p_brand, p_type) AS both, regexp_extract(p_brand, '([0-9]+)', 1) AS digits, length(p_name) AS n FROM part")
def fn_string(spark, sf_dir):
    return table(spark, sf_dir, "part").select("p_partkey", F.substring("p_name", 1, 3).alias("head"), F.upper("p_brand").alias("brand"), F.lpad(F.col("p_size").cast("string"), 4, "0").alias("size"), F.concat_ws("|", "p_brand", "p_type").alias("both"), F.regexp_extract("p_brand", "([0-9]+)", 1).alias("digits"), F.length("p_name").cast("long").alias("n"))


@query("SELECT c_custkey, md5(c_name) AS m, sha256(c_name) AS s, CAST('0x' || substr(md5(c_name), 1, 8) AS BIGINT) AS h FROM customer")
def fn_hash(spark, sf_dir):
    return table(spark, sf_dir, "customer").select("c_custkey", F.md5("c_name").alias("m"), F.sha2("c_name", 256).alias("s"), F.conv(F.substring(F.md5("c_name"), 1, 8), 16, 10).cast("long").alias("h"))


@query("SELECT o_orderkey, year(o_orderdate) AS y, month(o_orderdate) AS m, CAST(date_diff('day', DATE '1992-01-01', CAST(o_orderdate AS DATE)) AS BIGINT) AS d, CAST(epoch(date_trunc('month', o_orderdate)) AS BIGINT) AS s FROM orders")
def fn_date(spark, sf_dir):
    day = F.to_date("o_orderdate")
    utc = F.make_date(F.year("o_orderdate"), F.month("o_orderdate"), F.lit(1))
    return table(spark, sf_dir, "orders").select("o_orderkey", F.year("o_orderdate").cast("long").alias("y"), F.month("o_orderdate").cast("long").alias("m"), F.datediff(day, F.lit("1992-01-01").cast("date")).cast("long").alias("d"), (F.unix_date(utc).cast("long") * 86400).alias("s"))


@query("SELECT c_custkey, round(ln(1 + abs(c_acctbal)), 6) AS l, round(log2(1 + abs(c_acctbal)), 6) AS l2, sign(c_acctbal) * 1.0::DOUBLE AS s, round(pow(c_nationkey, 1.5), 6) AS p, greatest(c_acctbal, 0.0) AS g, least(c_acctbal, 0.0) AS e, CAST(floor(c_acctbal) AS BIGINT) AS f FROM customer")
def fn_math(spark, sf_dir):
    a = F.col("c_acctbal")
    return table(spark, sf_dir, "customer").select("c_custkey", F.round(F.log(1 + F.abs(a)), 6).alias("l"), F.round(F.log2(1 + F.abs(a)), 6).alias("l2"), F.signum(a).alias("s"), F.round(F.pow("c_nationkey", F.lit(1.5)), 6).alias("p"), F.greatest(a, F.lit(0.0)).alias("g"), F.least(a, F.lit(0.0)).alias("e"), F.floor(a).alias("f"))


@query("SELECT documents.doc_id, CASE WHEN quality IS NULL THEN 'unknown' WHEN quality = 1 THEN 'good' ELSE 'bad' END AS q, coalesce(toxic, -1) AS t, nullif(quality, 0) AS n FROM documents LEFT JOIN labels ON documents.doc_id = labels.doc_id")
def fn_cond(spark, sf_dir):
    joined = table(spark, sf_dir, "documents").select("doc_id").join(table(spark, sf_dir, "labels"), "doc_id", "left")
    return joined.select("doc_id", F.when(F.col("quality").isNull(), "unknown").when(F.col("quality") == 1, "good").otherwise("bad").alias("q"), F.coalesce("toxic", F.lit(-1)).alias("t"), F.nullif("quality", F.lit(0)).alias("n"))


@query("SELECT c_custkey, list_sum(list_transform(range(1, c_nationkey + 2), lambda x: x * x))::BIGINT AS squares, c_nationkey IN (1, 3, 5) AS odd, len(list_filter(range(c_nationkey), lambda x: x % 2 = 0)) AS evens, CAST(map_extract_value(MAP {1: 'one', 2: 'two'}, c_nationkey) AS VARCHAR) AS word FROM customer")
def fn_array(spark, sf_dir):
    """Higher-order functions over arrays and maps."""
    n = F.col("c_nationkey")
    squares = F.aggregate(F.transform(F.sequence(F.lit(1), n + 1), lambda x: (x * x).cast("long")), F.lit(0).cast("long"), lambda a, x: a + x)
    below = F.when(n > 0, F.sequence(F.lit(0), n - 1)).otherwise(F.array().cast("array<int>"))
    words = F.map_from_arrays(F.array(F.lit(1), F.lit(2)), F.array(F.lit("one"), F.lit("two")))
    return table(spark, sf_dir, "customer").select("c_custkey", squares.alias("squares"), F.exists(F.array(*[F.lit(i) for i in (1, 3, 5)]), lambda x: x == n).alias("odd"), F.size(F.filter(below, lambda x: x % 2 == 0)).cast("long").alias("evens"), F.try_element_at(words, n).alias("word"))


@query("SELECT l_returnflag, quantile_cont(l_extendedprice, 0.25) AS low, quantile_cont(l_extendedprice, 0.75) AS high FROM lineitem GROUP BY 1")
def quantiles_exact(spark, sf_dir):
    return table(spark, sf_dir, "lineitem").groupBy("l_returnflag").agg(F.percentile("l_extendedprice", 0.25).alias("low"), F.percentile("l_extendedprice", 0.75).alias("high"))


@query("SELECT l_returnflag, count(*) AS n, true AS close FROM lineitem GROUP BY 1")
def quantiles_sketched(spark, sf_dir):
    """Quartiles by a sketch of 1000 points: their ranks are off by a thousandth of the rows at most."""
    rows = table(spark, sf_dir, "lineitem").select("l_returnflag", "l_extendedprice")
    got = rows.groupBy("l_returnflag").agg(F.approx_percentile("l_extendedprice", [0.25, 0.5, 0.75], 1000).alias("q"))
    below = [F.count_if(F.col("l_extendedprice") <= F.col("q")[i]) for i in range(3)]
    ranks = rows.join(F.broadcast(got), "l_returnflag").groupBy("l_returnflag").agg(F.count("*").alias("n"), *[b.alias(f"r{i}") for i, b in enumerate(below)])
    near = [F.abs(F.col(f"r{i}") - share * F.col("n")) <= 0.001 * F.col("n") + 1 for i, share in enumerate((0.25, 0.5, 0.75))]
    return ranks.select("l_returnflag", "n", (near[0] & near[1] & near[2]).alias("close"))


@query("SELECT 'fraction' AS kind, count(*) AS total, true AS close FROM orders UNION ALL SELECT 'stratum', count(*), true FROM orders UNION ALL SELECT 'split', count(*), true FROM orders")
def sampled_rows(spark, sf_dir):
    """Built-in sampling by fraction, by stratum, by random split: sizes within six standard deviations of what is expected."""
    rows = table(spark, sf_dir, "orders")
    rates = {"F": 0.1, "O": 0.2}
    of_row = F.when(F.col("o_orderstatus") == "F", rates["F"]).when(F.col("o_orderstatus") == "O", rates["O"]).otherwise(0.0)
    kinds = {"fraction": (rows.sample(0.1, 42), F.lit(0.1)), "stratum": (rows.sampleBy("o_orderstatus", rates, 42), of_row), "split": (rows.randomSplit([0.3, 0.7], 42)[0], F.lit(0.3))}
    out = None
    for name, (df, rate) in kinds.items():
        wanted = rows.agg(F.count("*").alias("total"), F.sum(rate).alias("mean"), F.sum(rate * (1 - rate)).alias("var"))
        one = df.agg(F.count("*").alias("n")).crossJoin(wanted).select(F.lit(name).alias("kind"), "total", (F.abs(F.col("n") - F.col("mean")) <= 6 * F.sqrt("var") + 1).alias("close"))
        out = one if out is None else out.unionByName(one)
    return out


@query("SELECT event_id, CAST(json_extract_string(props, '$.k') AS VARCHAR) AS k FROM events")
def fn_json(spark, sf_dir):
    rows = table(spark, sf_dir, "events")
    return rows.select("event_id", F.coalesce(F.from_json("props", "k string").getField("k"), F.get_json_object("props", "$.k")).alias("k"))


@query(f"{EXACT}, {oracles.pairs(L3)} SELECT part_t, part_v, label FROM pairs WHERE part_t < 40")
def region_array_label(spark, sf_dir):
    """Labels from boxes held as arrays of structs; the same as from flat columns."""
    leaves = trees.leaf_table(spark, trees.bsp_tree(L3, 8))
    t, v = leaves.where("part_id < 40").alias("t"), leaves.alias("v")
    boxes = [F.array(*[F.struct(a.low(F.col(f"{s}.lo{i}")).alias("lo"), a.high(F.col(f"{s}.hi{i}")).alias("hi")) for i, a in enumerate(L3, 1)]) for s in "tv"]
    joined = t.join(F.broadcast(v))
    return joined.select(F.col("t.part_id").alias("part_t"), F.col("v.part_id").alias("part_v"), array_label(L3, *boxes).alias("label"), blocking_label(L3).alias("flat")).where("label = flat").drop("flat")


@query(f"{EXACT} SELECT rid, part_id FROM placed WHERE party = 'A'")
def udf_tree_walk(spark, sf_dir):
    """Leaves by an Arrow-batched function, to check the native expression."""
    t, _, rule = parties(spark, sf_dir, "L")
    tree = trees.bsp_tree(rule, 8)
    axis, split, h = tree.axis, tree.split, tree.height

    @F.pandas_udf("long")
    def walk(a: pd.Series, b: pd.Series, c: pd.Series) -> pd.Series:
        import numpy as np

        codes, node = np.stack([a, b, c], 1), np.ones(len(a), np.int64)
        ax, sp = np.array(axis), np.array(split)
        for _ in range(h):
            own = ax[node]
            right = (own >= 0) & (codes[np.arange(len(node)), np.maximum(own, 0)] > sp[node])
            node = 2 * node + right
        return pd.Series(node - (1 << h))

    return with_codes(t, rule).select("rid", walk(*rule.codes).alias("part_id"))


@query(f"WITH RECURSIVE {oracles.bsp_nodes(C3, 4)} SELECT part_id, lo1, hi1, lo2, hi2, lo3, hi3 FROM leaf")
def udtf_bsp_leaves(spark, sf_dir):
    """Leaves of a tree as a table function in SQL."""

    @udtf(returnType="part_id long, lo1 int, hi1 int, lo2 int, hi2 int, lo3 int, hi3 int")
    class Leaves:
        def eval(self, h: int):
            for part, box in trees.bsp_tree(C3, h).boxes().items():
                yield (part, *[x for side in box for x in side])

    spark.udtf.register("lv_bsp_leaves", Leaves)
    return spark.sql("SELECT * FROM lv_bsp_leaves(4)")


@query("SELECT c_custkey, CASE WHEN c_acctbal < 0 THEN 'N' WHEN c_acctbal <= 1000 THEN 'M' ELSE 'U' END AS label FROM customer")
def sql_udf(spark, sf_dir):
    """A function defined in SQL; it is inlined, not called."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION lv_label(gap DOUBLE, reach DOUBLE) RETURNS STRING RETURN CASE WHEN gap < 0 THEN 'N' WHEN gap <= reach THEN 'M' ELSE 'U' END")
    table(spark, sf_dir, "customer").createOrReplaceTempView("lv_customer")
    return spark.sql("SELECT c_custkey, lv_label(c_acctbal, 1000D) AS label FROM lv_customer")


@query("SELECT vec_id, round((CAST(embedding[1] AS DOUBLE) + 1) / 2, 5) AS q1 FROM embeddings WHERE embedding IS NOT NULL")
def profile_v(spark, sf_dir):
    return profile(spark, sf_dir, "V").select(F.col("rid").alias("vec_id"), F.round("q1", 5).alias("q1"))


@query(f"WITH {oracles.prof('P')} SELECT rid, round(q1, 9) AS q1, round(q2, 9) AS q2, CAST(q3 AS INTEGER) AS q3, q4 FROM prof")
def profile_p(spark, sf_dir):
    return profile(spark, sf_dir, "P").select("rid", F.round("q1", 9).alias("q1"), F.round("q2", 9).alias("q2"), "q3", "q4")


@query("SELECT count(*) AS n, count(DISTINCT (l_orderkey, l_linenumber, l_partkey, l_suppkey, l_shipdate)) AS ids FROM lineitem")
def hashed_record_ids(spark, sf_dir):
    """Ids of a table without a key at scale: a hash, no sort."""
    keys = ["l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_shipdate"]
    return profiles.hashed_ids(table(spark, sf_dir, "lineitem").select(*keys), keys).agg(F.count("*").alias("n"), F.countDistinct("rid").alias("ids"))


EVENT_CODES = "CAST(greatest(0, least(255, floor(greatest(0.0, least(1.0, value / 1000.0)) * 256))) AS INTEGER) AS c1, CAST(hour(ts) AS INTEGER) AS c2, CAST(user_id % 10 AS INTEGER) AS c3"


def _window_sql(slide: str | None) -> str:
    start = "date_trunc('day', ts)"
    rows = f"SELECT {start} AS w, * FROM own" + (f" UNION ALL SELECT {start} - INTERVAL 1 DAY, * FROM own" if slide else "")
    inside = " AND ".join(f"p.c{i} BETWEEN l.lo{i} AND l.hi{i}" for i in (1, 2, 3))
    return f"WITH RECURSIVE own AS (SELECT event_id, ts, {EVENT_CODES} FROM events), {oracles.bsp_nodes(streams.EVENT_RULE, 5)}, dealt AS ({rows}) SELECT CAST(epoch(w) AS BIGINT) AS window_start, part_id, count(*) AS cnt FROM dealt p JOIN leaf l ON {inside} GROUP BY 1, 2"


def _seconds(df: DataFrame) -> DataFrame:
    utc = F.date_diff(F.col("window_start").cast("date"), F.lit("1970-01-01").cast("date")).cast("long") * 86400
    return df.select(utc.alias("window_start"), "part_id", "cnt")


@query(_window_sql(None))
def window_counts_tumbling(spark, sf_dir):
    return _seconds(streams.batch_counts(spark, sf_dir))


@query(_window_sql("1 day"))
def window_counts_sliding(spark, sf_dir):
    return _seconds(streams.batch_counts(spark, sf_dir, "2 days", "1 day"))


EVENTS = """records AS (SELECT event_id AS rid, ts, user_id, greatest(0.0, least(1.0, value / 1000.0)) AS q1, CAST(hour(ts) AS INTEGER) AS q2, CAST(user_id % 10 AS INTEGER) AS q3 FROM events WHERE value IS NOT NULL AND ts IS NOT NULL AND user_id IS NOT NULL),
closed AS (SELECT max(ts) - INTERVAL 2 DAY AS upto FROM events)"""
FILE_OF = "CAST(floor((epoch_us(ts) - (SELECT min(epoch_us(ts)) FROM events)) / CAST((SELECT (max(epoch_us(ts)) - min(epoch_us(ts))) // 4 + 1 FROM events) AS DOUBLE)) AS INTEGER)"
INSIDE = " AND ".join(f"p.c{i} BETWEEN l.lo{i} AND l.hi{i}" for i in (1, 2, 3))
WINDOWS = f"WITH RECURSIVE {EVENTS}, {oracles.bsp_nodes(streams.EVENT_RULE, 5)}, coded AS (SELECT rid, ts, {oracles.codes(streams.EVENT_RULE)} FROM records), counts AS (SELECT date_trunc('day', ts) AS w, l.part_id, count(*) AS cnt FROM coded p JOIN leaf l ON {INSIDE} GROUP BY ALL), shut AS (SELECT * FROM counts WHERE w + INTERVAL 1 DAY <= (SELECT upto FROM closed))"


@query(f"{WINDOWS} SELECT CAST(epoch(w) AS BIGINT) AS window_start, part_id, cnt FROM shut")
def stream_window_counts(spark, sf_dir):
    """Closed windows of a stream; a subset of the batch counts, which tests compare."""
    return _seconds(streams.stream_counts(spark, sf_dir))


@query(f"""{WINDOWS}, full_ AS (SELECT w, leaf.part_id FROM (SELECT DISTINCT w FROM shut), leaf) SELECT CAST(epoch(f.w) AS BIGINT) AS window_start, f.part_id, coalesce(cnt, 0) + CAST(round({oracles.laplace("'leaf:' || strftime(f.w, '%Y%m%d%H%M%S') || ':' || CAST(f.part_id AS VARCHAR)", "'A'", 2.0)}) AS BIGINT) AS noisy FROM full_ f LEFT JOIN shut USING (w, part_id)""")
def stream_noisy_counts(spark, sf_dir):
    got = streams.stream_noisy_counts(spark, sf_dir)
    return got.select(F.unix_timestamp("window_start").alias("window_start"), "part_id", "noisy")


@query(f"WITH {EVENTS} SELECT rid, q1 FROM records")
def stream_distinct(spark, sf_dir):
    """Each record once, though the stream brings it twice."""
    path = streams.split_for_streaming(spark, sf_dir)
    rows = streams.event_profile(streams.read_events(spark, path))
    return streams.run_to_table(streams.once_each(rows.unionByName(rows)).select("rid", "q1"), "distinct", spark)


@query(f"WITH {EVENTS}, gaps AS (SELECT user_id, ts, CAST(coalesce(ts - lag(ts) OVER w >= INTERVAL 1 DAY, true) AS INTEGER) AS first FROM records WINDOW w AS (PARTITION BY user_id ORDER BY ts)), numbered AS (SELECT user_id, ts, sum(first) OVER (PARTITION BY user_id ORDER BY ts, first DESC ROWS UNBOUNDED PRECEDING) AS i FROM gaps) SELECT epoch_us(min(ts)) AS session_start, user_id, count(*) AS events FROM numbered GROUP BY user_id, i HAVING max(ts) + INTERVAL 1 DAY <= (SELECT upto FROM closed)")
def stream_sessions(spark, sf_dir):
    """Sessions that the watermark has closed."""
    rows = streams.event_profile(streams.read_events(spark, streams.split_for_streaming(spark, sf_dir)))
    got = streams.run_to_table(streams.session_activity(rows), "sessions", spark)
    return got.withColumn("session_start", F.unix_micros("session_start"))


@query(f"WITH {EVENTS} SELECT t.rid AS rid_t, v.rid AS rid_v FROM records t JOIN records v ON t.rid % 3 <> 2 AND v.rid % 3 <> 0 AND t.q2 = v.q2 AND t.q3 = v.q3 AND abs(t.q1 - v.q1) <= 0.05 AND v.ts BETWEEN t.ts - INTERVAL 1 HOUR AND t.ts + INTERVAL 1 HOUR")
def stream_stream_matches(spark, sf_dir):
    """Two parties' streams joined within an hour by the rule."""
    rows = streams.event_profile(streams.read_events(spark, streams.split_for_streaming(spark, sf_dir)))
    t, v = rows.where("rid % 3 != 2"), rows.where("rid % 3 != 0")
    return streams.run_to_table(streams.stream_matches(t, v, streams.EVENT_RULE), "matches", spark)


@query(f"WITH {EVENTS}, batches AS (SELECT DISTINCT user_id, {FILE_OF} AS i FROM records), placed AS (SELECT user_id, row_number() OVER (PARTITION BY user_id ORDER BY i) AS n FROM batches) SELECT user_id, n <= 2 AS charged, round(1.0 - 0.4 * least(n, 2), 6) AS remaining FROM placed")
def stream_budgets(spark, sf_dir):
    """What is left of each user's budget, as state of a stream."""
    rows = streams.event_profile(streams.read_events(spark, streams.split_for_streaming(spark, sf_dir)))
    return streams.run_to_table(streams.remaining_budget(rows, 1.0, 0.4), "budgets", spark, lambda batch, _: batch, "update").drop("batch").withColumn("remaining", F.round("remaining", 6))


@query(f"WITH {EVENTS}, j AS (SELECT {FILE_OF} AS i, epoch_ms(ts) < epoch_ms((SELECT upto FROM closed)) AS late FROM records) SELECT count(*) AS delivered, count(*) FILTER (i >= 2 OR NOT late) AS kept, count(*) FILTER (i < 2 AND late) AS late FROM j")
def stream_late_records(spark, sf_dir):
    """Records that come after the watermark has passed them: the newest file is delivered first, and holds from the batch after next."""
    rows = streams.event_profile(streams.read_events(spark, streams.split_for_streaming(spark, sf_dir, newest_first=True)))
    return streams.late_records(rows, spark)


@query(f"WITH best AS ({EXPERIMENT_SQL['heuristic_auc']}) SELECT \"group\", arg_max(method || '+' || heuristic, auc) AS series, max(auc) AS auc FROM best GROUP BY 1")
def best_series_by_auc(spark, sf_dir):
    areas = experiments.heuristic_auc(spark, sf_dir)
    return areas.groupBy("group").agg(F.max_by(F.concat_ws("+", "method", "heuristic"), "auc").alias("series"), F.max("auc").alias("auc"))


@query(f"SELECT eps, max(rr) FILTER (method = 'bsp') AS bsp, max(rr) FILTER (method = 'kd') AS kd FROM ({EXPERIMENT_SQL['rr_vs_eps']}) GROUP BY eps")
def pivot_rr(spark, sf_dir):
    return experiments.rr_vs_eps(spark, sf_dir).groupBy("eps").pivot("method", ["bsp", "kd"]).agg(F.max("rr"))


