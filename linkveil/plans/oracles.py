"""SQL twins of the registered queries, for another engine on the same tables.

Written apart from the DataFrame code: trees grow by recursion, leaves are found by range conditions, noise is drawn again from
its formula. Whole numbers, or doubles rounded to six digits.
"""

from __future__ import annotations

from itertools import product

from linkveil.functions.hierarchy import penalty_weights, width
from linkveil.functions.rules import MatchRule
from linkveil.sources.profiles import PROFILES

HEX = "CAST('0x' || substr(md5({0}), 1, {1}) AS BIGINT)"

PROFILE_SQL = {
    "L": """SELECT row_number() OVER (ORDER BY l_orderkey, l_linenumber, l_partkey, l_suppkey, l_shipdate) - 1 AS rid,
  (l_quantity - 1) / 49.0 AS q1, CAST(round(l_discount * 100) AS INTEGER) AS q2, l_linenumber - 1 AS q3,
  CASE l_returnflag WHEN 'A' THEN 0 WHEN 'N' THEN 1 WHEN 'R' THEN 2 END AS q4, CASE l_linestatus WHEN 'F' THEN 0 WHEN 'O' THEN 1 END AS q5 FROM lineitem""",
    "O": """SELECT o_orderkey AS rid, greatest(0.0, least(1.0, o_totalprice / 500000.0)) AS q1, CAST(substr(o_orderpriority, 1, 1) AS INTEGER) - 1 AS q2,
  list_position(['AUTOMOBILE', 'BUILDING', 'FURNITURE', 'HOUSEHOLD', 'MACHINERY'], c_mktsegment) - 1 AS q3, n_regionkey AS q4, list_position(['F', 'O', 'P'], o_orderstatus) - 1 AS q5
  FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey""",
    "C": """SELECT c_custkey AS rid, greatest(0.0, least(1.0, (c_acctbal + 1000) / 11000.0)) AS q1, n_regionkey AS q2,
  list_position(['AUTOMOBILE', 'BUILDING', 'FURNITURE', 'HOUSEHOLD', 'MACHINERY'], c_mktsegment) - 1 AS q3 FROM customer JOIN nation ON c_nationkey = n_nationkey""",
    "P": """SELECT p_partkey AS rid, greatest(0.0, least(1.0, (p_retailprice - 900) / 100.0)) AS q1, (p_size - 1) / 49.0 AS q2,
  list_position(['ECONOMY', 'LARGE', 'MEDIUM', 'PROMO', 'SMALL', 'STANDARD'], p_type) - 1 AS q3, CAST(regexp_extract(p_brand, '([0-9]+)$', 1) AS INTEGER) - 1 AS q4 FROM part""",
    "D": """SELECT documents.doc_id AS rid, greatest(0.0, least(1.0, log2(greatest(1, n_chars)) / 18.0)) AS q1, list_position(['de', 'en', 'es', 'fr'], lang) - 1 AS q2,
  CAST(regexp_extract(source, '([0-9]+)$', 1) AS INTEGER) AS q3, quality AS q4, toxic AS q5 FROM documents JOIN labels ON documents.doc_id = labels.doc_id""",
}


def prof(name: str) -> str:
    """CTEs prof, t and v of a profile."""
    bucket = HEX.format("'42:' || CAST(rid AS VARCHAR)", 8)
    tenth = HEX.format("'42:size:' || CAST(rid AS VARCHAR)", 8)
    return f"""raw AS ({PROFILE_SQL[name]}), prof AS (SELECT *, {bucket} % 3 AS bucket, {tenth} % 10 AS tenth FROM raw),
t AS (SELECT * FROM prof WHERE bucket IN (0, 1)), v AS (SELECT * FROM prof WHERE bucket IN (1, 2))"""


def dr(rule: MatchRule) -> str:
    return " AND ".join(f"abs(t.{a.name} - v.{a.name}) <= {a.threshold}" if a.numeric else f"t.{a.name} = v.{a.name}" for a in rule)


def codes(rule: MatchRule) -> str:
    """Code columns c1, ... of a profile's values."""
    out = []
    for i, a in enumerate(rule, 1):
        if not a.numeric:
            out.append(f"{a.name} AS c{i}")
        elif a.grid:
            out.append(f"CAST(round({a.name} * {a.size - 1}) AS INTEGER) AS c{i}")
        else:
            out.append(f"CAST(greatest(0, least({a.size - 1}, floor({a.name} * {a.size}))) AS INTEGER) AS c{i}")
    return ", ".join(out)


def bsp_nodes(rule: MatchRule, h: int) -> str:
    """Recursive CTE nodes and CTE leaf (part_id, lo1, hi1, ...)."""
    d = len(rule)
    start = ", ".join(f"0 AS lo{i}, {a.size - 1} AS hi{i}" for i, a in enumerate(rule, 1))
    turn = []
    for own in range(d):
        tries = " ".join(f"WHEN hi{(own + k) % d + 1} > lo{(own + k) % d + 1} THEN {(own + k) % d + 1}" for k in range(d))
        turn.append(f"WHEN {own} THEN CASE {tries} ELSE 0 END")
    ends = ", ".join(f"CASE WHEN axis = {i} AND b = 1 THEN (lo{i} + hi{i}) // 2 + 1 ELSE lo{i} END AS lo{i}, CASE WHEN axis = {i} AND b = 0 THEN (lo{i} + hi{i}) // 2 ELSE hi{i} END AS hi{i}" for i in range(1, d + 1))
    return f"""nodes AS (SELECT 0 AS depth, CAST(0 AS BIGINT) AS path, {start} UNION ALL
  SELECT depth + 1, path * 2 + b, {ends} FROM (SELECT *, CASE depth % {d} {' '.join(turn)} END AS axis FROM nodes WHERE depth < {h}) x, (VALUES (0), (1)) s(b) WHERE axis > 0 OR b = 0),
leaf AS (SELECT path AS part_id, * EXCLUDE (path, depth) FROM nodes WHERE depth = {h})"""


def laplace(query: str, party: str, scale: float) -> str:
    u = f"(({HEX.format(f'''{chr(39)}42|{chr(39)} || {party} || {chr(39)}|{chr(39)} || {query}''', 13)} + 0.5) / 4503599627370496.0 - 0.5)"
    return f"(-{scale} * sign({u}) * ln(1 - 2 * abs({u})))"


def bsp_run(name: str, d: int, h: int, eps: float | None) -> str:
    """CTEs of a run over both parties: placed, sizes (party, part_id, boxes, cnt, noise, size, moved, deficit), kept records."""
    rule = PROFILES[name].rule.first(d)
    inside = " AND ".join(f"p.c{i} BETWEEN l.lo{i} AND l.hi{i}" for i in range(1, d + 1))
    query = f"'leaf:' || lpad(bin(part_id), {h}, '0')" if h else "'leaf:'"
    noise = f"CAST(round({laplace(query, 'party', 2 / eps)}) AS BIGINT)" if eps else "CAST(0 AS BIGINT)"
    return f"""{prof(name)}, {bsp_nodes(rule, h)},
part AS (SELECT 'A' AS party, rid, {codes(rule)} FROM t UNION ALL SELECT 'B', rid, {codes(rule)} FROM v),
placed AS (SELECT p.*, l.part_id FROM part p JOIN leaf l ON {inside}),
counted AS (SELECT party, part_id, count(*) AS cnt FROM placed GROUP BY party, part_id),
noisy AS (SELECT x.party, leaf.*, coalesce(cnt, 0) AS cnt, {noise.replace('part_id', 'leaf.part_id').replace('|| party ||', '|| x.party ||')} AS noise FROM (VALUES ('A'), ('B')) x(party) CROSS JOIN leaf LEFT JOIN counted c ON c.party = x.party AND c.part_id = leaf.part_id),
sizes AS (SELECT *, greatest(0, cnt + noise) AS size, least(greatest(0, -noise), cnt) AS moved, greatest(0, greatest(0, -noise) - cnt) AS deficit FROM noisy),
kept AS (SELECT party, part_id, rid, {', '.join(f'c{i}' for i in range(1, d + 1))} FROM (SELECT p.*, s.moved, row_number() OVER (PARTITION BY p.party, p.part_id ORDER BY md5('42|sup|' || CAST(p.rid AS VARCHAR)), p.rid) AS n FROM placed p JOIN sizes s ON s.party = p.party AND s.part_id = p.part_id) WHERE n > moved)"""


def value(a, col: str, end: str) -> str:
    if not a.numeric:
        return f"CAST({col} AS DOUBLE)"
    if a.grid:
        return f"({col} / {float(max(1, a.size - 1))})"
    return f"({col} / {float(a.size)})" if end == "lo" else f"(({col} + 1) / {float(a.size)})"


def label(rule: MatchRule, t: str = "a", v: str = "b") -> str:
    far, near = [], []
    for i, a in enumerate(rule, 1):
        x0, x1, y0, y1 = value(a, f"{t}.lo{i}", "lo"), value(a, f"{t}.hi{i}", "hi"), value(a, f"{v}.lo{i}", "lo"), value(a, f"{v}.hi{i}", "hi")
        if a.numeric:
            far.append(f"greatest(0.0, {y0} - {x1}, {x0} - {y1}) > {a.threshold}")
            near.append(f"greatest(abs({y1} - {x0}), abs({x1} - {y0})) <= {a.threshold}")
        else:
            far.append(f"NOT ({t}.lo{i} <= {v}.hi{i} AND {v}.lo{i} <= {t}.hi{i})")
            near.append(f"{t}.lo{i} = {t}.hi{i} AND {v}.lo{i} = {v}.hi{i} AND {t}.lo{i} = {v}.lo{i}")
    return f"CASE WHEN {' OR '.join(far)} THEN 'N' WHEN {' AND '.join(near)} THEN 'M' ELSE 'U' END"


def pairs(rule: MatchRule) -> str:
    """CTE pairs over sizes of both parties."""
    return f"pairs AS (SELECT a.part_id AS part_t, b.part_id AS part_v, a.size AS size_t, b.size AS size_v, {label(rule)} AS label, {', '.join(f'a.lo{i} AS lo{i}_t, a.hi{i} AS hi{i}_t, b.lo{i} AS lo{i}_v, b.hi{i} AS hi{i}_v' for i in range(1, len(rule) + 1))} FROM sizes a, sizes b WHERE a.party = 'A' AND b.party = 'B')"


def hits(rule: MatchRule, of: str = "kept") -> str:
    near = " AND ".join(f"abs(a.c{i} - b.c{i}) <= {x.reach}" if x.numeric else f"a.c{i} = b.c{i}" for i, x in enumerate(rule, 1))
    cells = f"(SELECT party, part_id, {', '.join(f'c{i}' for i in range(1, len(rule) + 1))}, count(*) AS n FROM {of} GROUP BY ALL)"
    return f"hits AS (SELECT a.part_id AS part_t, b.part_id AS part_v, CAST(sum(a.n * b.n) AS BIGINT) AS hits FROM {cells} a JOIN {cells} b ON a.party = 'A' AND b.party = 'B' AND {near} GROUP BY a.part_id, b.part_id)"


def generalised(rule: MatchRule, levels: tuple[int, ...]) -> list[str]:
    return [f"(c{i} - c{i} % {width(a, x)})" for i, (a, x) in enumerate(zip(rule, levels, strict=True), 1)]


def class_id(rule: MatchRule, levels: tuple[int, ...]) -> str:
    out = "CAST(0 AS BIGINT)"
    for a, g in zip(rule, generalised(rule, levels), strict=True):
        out = f"({out} * {a.size} + {g})"
    return out


def lattice_rows(rule: MatchRule, k: str, table: str = "own") -> str:
    """CTE nodes_ok (l1, ..., classes, smallest, weighted): anonymous entries over records of ``table`` with c1, ..."""
    parts = []
    weights = penalty_weights(rule)
    for levels in product(*[range(a.depth) for a in rule]):
        named = ", ".join(f"{x} AS l{i}" for i, x in enumerate(levels, 1))
        parts.append(f"SELECT {named}, {sum(w * x for w, x in zip(weights, levels, strict=True))} AS weighted, count(*) AS classes, min(n) AS smallest FROM (SELECT {class_id(rule, levels)} AS p, count(*) AS n FROM {table} GROUP BY 1)")
    return f"nodes_ok AS (SELECT * FROM ({' UNION ALL '.join(parts)}) WHERE smallest >= {k})"


def bsp_measures(name: str, d: int, h: int, eps: float | None) -> str:
    """One row: n, m, ratios with suppressed sets withheld and released, greatest recall with them withheld."""
    rule = PROFILES[name].rule.first(d)
    part = lambda x, p: f"(SELECT CAST(coalesce(sum({x}), 0) AS DOUBLE) FROM sizes WHERE party = '{p}')"
    st, sv, zt, zv = part("moved + deficit", "A"), part("moved + deficit", "B"), part("size", "A"), part("size", "B")
    nm = "((SELECT count(*) FROM t) * CAST((SELECT count(*) FROM v) AS DOUBLE))"
    return f"""WITH RECURSIVE {bsp_run(name, d, h, eps)}, {pairs(rule)}, {hits(rule)}, {hits(rule, 'placed').replace('hits AS (', 'whole AS (', 1)},
smc AS (SELECT coalesce(sum(CAST(size_t AS DOUBLE) * size_v), 0) AS x FROM pairs WHERE label = 'U')
SELECT {h} AS h, CAST({eps if eps else 'NULL'} AS DOUBLE) AS eps, (SELECT count(*) FROM t) AS n, (SELECT count(*) FROM v) AS m, round(1 - x / {nm}, 6) AS rr_no,
round(1 - (x + {st} * {zv} + {sv} * {zt} + {st} * {sv}) / {nm}, 6) AS rr_with, round((SELECT sum(hits) FROM hits) / CAST((SELECT sum(hits) FROM whole) AS DOUBLE), 6) AS max_recall_no FROM smc"""


def union(parts: list[str]) -> str:
    return " UNION ALL ".join(f"SELECT * FROM ({x})" for x in parts)


def lattice_levels(rule: MatchRule, k_of: list[int]) -> str:
    """Chosen levels of both parties for every k and choice, over CTE own (party, c1, ...)."""
    parts, weights = [], penalty_weights(rule)
    names = ", ".join(f"l{i}" for i in range(1, len(rule) + 1))
    for levels in product(*[range(a.depth) for a in rule]):
        named = ", ".join(f"{x} AS l{i}" for i, x in enumerate(levels, 1))
        parts.append(f"SELECT party, {named}, {sum(w * x for w, x in zip(weights, levels, strict=True))} AS weighted, {sum(levels)} AS height, count(*) AS classes, min(n) AS smallest FROM (SELECT party, {class_id(rule, levels)} AS p, count(*) AS n FROM own GROUP BY 1, 2) GROUP BY party")
    picks = [f"SELECT party, k, '{c}' AS choice, {names}, row_number() OVER (PARTITION BY party, k ORDER BY {order}, {names}) AS r FROM entries, (SELECT unnest({k_of}) AS k) WHERE smallest >= k" for c, order in (("height", "height, classes DESC"), ("penalty", "weighted"))]
    return f"entries AS ({' UNION ALL '.join(parts)}) SELECT party, k, choice, {names} FROM ({' UNION ALL '.join(picks)}) WHERE r = 1"
