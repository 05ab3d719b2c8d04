"""SQL twins of whole runs: every partition method, noise, suppression, pairs and measures, for another engine.

A tree grows level by level in CTEs, each holding the nodes of a level and the cells that they hold; a full-domain
generalisation picks its entry from a table of the lattice. What follows is the same for all methods.

Runs of one kind go through one chain of CTEs. Their key ``party`` is A or B and the number of the run (none for the first); ``conf``
has a row for each, with the parameters of its run.
"""

from __future__ import annotations

from dataclasses import dataclass
from itertools import product

from linkveil.functions.hierarchy import penalty_weights, width
from linkveil.functions.noise import kd_sensitivity
from linkveil.functions.rules import MatchRule
from linkveil.plans.oracles import HEX, PROFILE_SQL, codes, label, laplace, value
from linkveil.sources.profiles import PROFILES

TREES = ("bsp", "kd")


@dataclass(frozen=True)
class Run:
    """One configuration. ``k`` is SQL over t; ``depth`` is how many levels of median cuts are written out, at least as many as are cut."""

    method: str
    eps: float | None = None
    h: int = 8
    k: str = "2"
    tenths: int = 10
    profile: str = "L"
    d: int = 3
    depth: int = 12
    split: str = "mean"  # of numeric axes in a kd-tree

    @property
    def rule(self) -> MatchRule:
        return PROFILES[self.profile].rule.first(self.d)

    @property
    def scale(self) -> float | None:
        if self.eps is None or self.method not in TREES:
            return None
        return (kd_sensitivity(self.rule, self.h) if self.method == "kd" else 2) / self.eps


def _c(rule: MatchRule, of: str = "") -> str:
    return ", ".join(f"{of}c{i}" for i in range(1, len(rule) + 1))


def _ends(rule: MatchRule, of: str = "") -> str:
    return ", ".join(f"{of}{e}{i}" for i in range(1, len(rule) + 1) for e in ("lo", "hi"))


def parties(runs: list[Run]) -> list[str]:
    """CTEs up to rec (party, rid, tenth, c1, ...), conf and cells (party, c1, ..., n)."""
    r = runs[0]
    bucket = HEX.format("'42:' || CAST(rid AS VARCHAR)", 8)
    tenth = HEX.format("'42:size:' || CAST(rid AS VARCHAR)", 8)
    rows = ", ".join(f"({i}, {x.tenths}, {x.depth if x.method == 'median_cut' else x.h}, {x.scale if x.scale else 'NULL'}, '{x.method}', {x.k!r})" for i, x in enumerate(runs))
    ks = " UNION ALL ".join(f"SELECT {k!r} AS name, CAST({k} AS BIGINT) AS k" for k in dict.fromkeys(x.k for x in runs))
    return [
        f"raw AS ({PROFILE_SQL[r.profile]})",
        f"prof AS MATERIALIZED (SELECT *, {bucket} % 3 AS bucket, {tenth} % 10 AS tenth FROM raw)",
        "t AS MATERIALIZED (SELECT * FROM prof WHERE bucket IN (0, 1))",
        "v AS MATERIALIZED (SELECT * FROM prof WHERE bucket IN (1, 2))",
        f"rec AS MATERIALIZED (SELECT 'A' AS party, rid, tenth, {codes(r.rule)} FROM t UNION ALL SELECT 'B', rid, tenth, {codes(r.rule)} FROM v)",
        f"kk AS MATERIALIZED ({ks})",
        f"conf AS MATERIALIZED (SELECT side || CASE cfg WHEN 0 THEN '' ELSE CAST(cfg AS VARCHAR) END AS party, side, cfg, tenths, h, CAST(scale AS DOUBLE) AS scale, method, k FROM (VALUES {rows}) x(cfg, tenths, h, scale, method, name) JOIN kk USING (name), (VALUES ('A'), ('B')) s(side))",
        f"tenth_cells AS MATERIALIZED (SELECT party AS side, tenth, {_c(r.rule)}, count(*) AS n FROM rec GROUP BY ALL)",
        f"cells AS MATERIALIZED (SELECT conf.party, {_c(r.rule)}, CAST(sum(n) AS BIGINT) AS n FROM tenth_cells x JOIN conf ON conf.side = x.side AND x.tenth < conf.tenths GROUP BY ALL)",
    ]


def _axis_sql(rule: MatchRule, depth: int, cheaper: bool) -> str:
    own = depth % len(rule)
    tries = []
    for step in range(len(rule)):
        i = (own + step) % len(rule)
        if not (step and cheaper and rule[i].numeric and not rule[own].numeric):
            tries.append(f"WHEN hi{i + 1} > lo{i + 1} THEN {i + 1}")
    return f"CASE {' '.join(tries)} ELSE 0 END"


def _kd_cuts(r: Run, d: int) -> list[str]:
    rule, parts = r.rule, []
    lap = lambda q: f" + coalesce({laplace(q, 'side', 'scale')}, 0)"
    for i, a in enumerate(rule, 1):
        if a.numeric and r.split == "midpoint":
            parts.append(f"SELECT party, path, CAST((lo{i} + hi{i}) // 2 AS BIGINT) AS cut FROM x{d} WHERE axis = {i}")
        elif a.numeric and r.split == "mean":
            centre = f"c{i} / {float(a.size - 1)}" if a.grid else f"(c{i} + 0.5) / {float(a.size)}"
            steps = a.size - 1 if a.grid else a.size
            middle = f"({value(a, f'lo{i}', 'lo')} + {value(a, f'hi{i}', 'hi')}) / 2"
            sums = f"SELECT x.party, x.path, any_value(x.side) AS side, any_value(x.scale) AS scale, any_value(x.lo{i}) AS lo{i}, any_value(x.hi{i}) AS hi{i}, coalesce(sum(p.n * ({centre})), 0) AS s, coalesce(sum(p.n), 0) AS m FROM x{d} x LEFT JOIN p{d} p ON p.party = x.party AND p.path = x.path WHERE x.axis = {i} GROUP BY x.party, x.path"
            noisy = f"""SELECT *, s{lap("'sum:' || path")} AS sn, m{lap("'cnt:' || path")} AS mn FROM ({sums})"""
            parts.append(f"SELECT party, path, CAST(floor((CASE WHEN mn > 0 THEN sn / mn ELSE {middle} END) * {steps}) AS BIGINT) AS cut FROM ({noisy})")
        else:
            every = f"SELECT party, path, side, scale, lo{i} AS first, unnest(range(lo{i}, hi{i} + 1)) AS code FROM x{d} WHERE axis = {i}"
            own = f"SELECT party, path, c{i} AS code, sum(n) AS n FROM p{d} GROUP BY ALL"
            noisy = f"""SELECT party, path, first, code, greatest(0.0, coalesce(n, 0){lap("'cat:' || path || ':' || CAST(code AS VARCHAR)")}) AS n FROM ({every}) LEFT JOIN ({own}) USING (party, path, code)"""
            run = f"SELECT *, sum(n) OVER (PARTITION BY party, path ORDER BY code) AS run, sum(n) OVER (PARTITION BY party, path) AS total FROM ({noisy})"
            parts.append(f"SELECT party, path, CAST(coalesce(min(code) FILTER (run >= total / 2), min(first)) AS BIGINT) AS cut FROM ({run}) GROUP BY party, path")
    return [f"cuts{d} AS MATERIALIZED ({' UNION ALL '.join(parts)})"]


def tree(runs: list[Run]) -> list[str]:
    """CTEs up to leaf (party, part_id, boxes) and pc (party, part_id, c1, ..., n); runs are of one method."""
    r = runs[0]
    rule, cut = r.rule, r.method == "median_cut"
    heights = sorted({x.depth if cut else x.h for x in runs})
    inside = lambda what: "CASE axis " + " ".join(f"WHEN {i} THEN {what.format(i=i)}" for i in range(1, len(rule) + 1)) + " ELSE 0 END"
    start = ", ".join(f"0 AS lo{i}, {a.size - 1} AS hi{i}" for i, a in enumerate(rule, 1))
    out = [f"n0 AS (SELECT party, '' AS path, CAST(0 AS BIGINT) AS id, {start} FROM conf)", "p0 AS (SELECT *, '' AS path FROM cells)"]
    for d in range(heights[-1]):
        live = f"(SELECT n.*, side, scale, k FROM n{d} n JOIN conf USING (party) WHERE h > {d})"
        if cut:
            by_axis = " UNION ALL ".join(f"SELECT party, path, {i} AS axis, c{i} AS code, sum(n) AS n FROM p{d} GROUP BY ALL" for i in range(1, len(rule) + 1))
            run = f"SELECT *, sum(n) OVER (PARTITION BY party, path, axis ORDER BY code) AS run, sum(n) OVER (PARTITION BY party, path, axis) AS total FROM ({by_axis})"
            cuts = f"SELECT party, path, axis, coalesce(min(code) FILTER (2 * run >= total), max(code) FILTER (2 * run < total)) AS cut FROM ({run}) JOIN conf USING (party) WHERE run >= k AND run <= total - k GROUP BY party, path, axis"
            extent = "CASE c.axis " + " ".join(f"WHEN {i} THEN (hi{i} - lo{i}) / {float(max(1, a.size - 1))}" for i, a in enumerate(rule, 1)) + " END"
            ranked = f"SELECT n.*, c.axis, c.cut, row_number() OVER (PARTITION BY n.party, n.path ORDER BY {extent} DESC, c.axis) AS r FROM {live} n LEFT JOIN ({cuts}) c ON c.party = n.party AND c.path = n.path"
            out.append(f"y{d} AS MATERIALIZED (SELECT * EXCLUDE (r, axis, cut), coalesce(axis, 0) AS axis, CAST(coalesce(cut, 0) AS BIGINT) AS cut FROM ({ranked}) WHERE r = 1)")
        elif r.method == "kd":
            out.append(f"x{d} AS MATERIALIZED (SELECT *, {_axis_sql(rule, d, True)} AS axis FROM {live})")
            out += _kd_cuts(r, d)
            clamp = f"greatest({inside('lo{i}')}, least({inside('hi{i} - 1')}, coalesce(c.cut, 0)))"
            out.append(f"y{d} AS MATERIALIZED (SELECT x.*, {clamp} AS cut FROM x{d} x LEFT JOIN cuts{d} c ON c.party = x.party AND c.path = x.path)")
        else:
            out.append(f"y{d} AS MATERIALIZED (SELECT *, {inside('(lo{i} + hi{i}) // 2')} AS cut FROM (SELECT *, {_axis_sql(rule, d, False)} AS axis FROM {live}))")
        ends = ", ".join(f"CASE WHEN axis = {i} AND b = 1 THEN cut + 1 ELSE lo{i} END AS lo{i}, CASE WHEN axis = {i} AND b = 0 THEN cut ELSE hi{i} END AS hi{i}" for i in range(1, len(rule) + 1))
        out.append(f"n{d + 1} AS MATERIALIZED (SELECT party, path || CAST(b AS VARCHAR) AS path, id * 2 + b AS id, {ends} FROM y{d}, (VALUES (0), (1)) s(b) WHERE axis > 0 OR b = 0)")
        code = "CASE y.axis " + " ".join(f"WHEN {i} THEN p.c{i}" for i in range(1, len(rule) + 1)) + " END"
        out.append(f"p{d + 1} AS MATERIALIZED (SELECT p.* EXCLUDE (path), p.path || CASE WHEN y.axis > 0 AND {code} > y.cut THEN '1' ELSE '0' END AS path FROM p{d} p JOIN y{d} y ON y.party = p.party AND y.path = p.path)")
    ended = lambda what, cols: " UNION ALL ".join(f"SELECT {cols} FROM {what}{h} x JOIN conf USING (party) WHERE h = {h}" for h in heights)
    if cut:  # the levels below the last cut added nothing but zeros
        cuts = " UNION ALL ".join(f"SELECT party, {d + 1} AS d FROM y{d} WHERE axis > 0" for d in range(heights[-1]))
        out.append(f"deepest AS MATERIALIZED (SELECT party, max(d) AS d FROM ({cuts} UNION ALL SELECT party, 0 FROM n0) GROUP BY party)")
        out.append(f"leaf AS MATERIALIZED (SELECT party, id >> (h - d) AS part_id, path, {_ends(rule)} FROM ({ended('n', f'party, h, id, path, {_ends(rule)}')}) JOIN deepest USING (party))")
    else:
        out.append(f"leaf AS MATERIALIZED ({ended('n', f'party, id AS part_id, path, {_ends(rule)}')})")
    out.append(f"pc AS MATERIALIZED (SELECT p.party, l.part_id, {_c(rule, 'p.')}, p.n FROM ({ended('p', f'party, path, {_c(rule)}, n')}) p JOIN leaf l ON l.party = p.party AND l.path = p.path)")
    return out


def _level_width(a, i: int) -> str:
    return f"CASE l{i} " + " ".join(f"WHEN {x} THEN {width(a, x)}" for x in range(a.depth)) + " END"


def full_domain(runs: list[Run]) -> list[str]:
    """CTEs up to lv (party, l1, ...), leaf and pc of the entry that a method picks."""
    rule = runs[0].rule
    weights, d = penalty_weights(rule), len(rule)
    ls = ", ".join(f"l{i}" for i in range(1, d + 1))
    grid = ", ".join(
        "(" + ", ".join(map(str, [*levels, *[width(a, x) for a, x in zip(rule, levels, strict=True)], sum(w * x for w, x in zip(weights, levels, strict=True)), sum(levels)])) + ")"
        for levels in product(*[range(a.depth) for a in rule])
    )
    ws, gs = (", ".join(f"{x}{i}" for i in range(1, d + 1)) for x in "wg")
    of = ", ".join(f"c{i} // w{i} AS g{i}" for i in range(1, d + 1))
    distinct = ", ".join(f"count(DISTINCT g{i}) AS d{i}" for i in range(1, d + 1))
    out = [
        f"lattice AS (SELECT * FROM (VALUES {grid}) x({ls}, {ws}, weighted, height))",
        f"classes AS MATERIALIZED (SELECT party, {ls}, weighted, height, {gs}, sum(n) AS n FROM (SELECT party, {ls}, weighted, height, {of}, n FROM cells, lattice) GROUP BY ALL)",
        f"entries AS MATERIALIZED (SELECT party, {ls}, any_value(weighted) AS weighted, any_value(height) AS height, count(*) AS classes, min(n) AS smallest, coalesce(sum(n) FILTER (n < k), 0) AS small, any_value(k) AS k, any_value(method) AS method, {distinct} FROM classes JOIN conf USING (party) GROUP BY party, {ls})",
    ]
    tops = [a.depth - 1 for a in rule]
    free = [f"l{i} < {tops[i - 1]}" for i in range(1, d + 1)]
    most = [" AND ".join([free[i - 1], *[f"(l{j} >= {tops[j - 1]} OR d{i} {'>=' if j > i else '>'} d{j})" for j in range(1, d + 1) if j != i]]) for i in range(1, d + 1)]
    up = "CASE " + " ".join(f"WHEN {m} THEN {i}" for i, m in enumerate(most, 1)) + " END"
    out.append(f"step AS MATERIALIZED (SELECT *, {up} AS up FROM entries WHERE method = 'greedy')")
    on = " AND ".join(f"e.l{i} = w.l{i} + CAST(w.up = {i} AS INTEGER)" for i in range(1, d + 1))
    cols = ", ".join(f"e.l{i}" for i in range(1, d + 1))
    zero = " AND ".join(f"l{i} = 0" for i in range(1, d + 1))
    out.append(f"walk AS (SELECT party, {ls}, small, up FROM step WHERE {zero} UNION ALL SELECT e.party, {cols}, e.small, e.up FROM walk w JOIN step e ON e.party = w.party AND {on} WHERE w.small > 0)")
    picks = [f"SELECT party, {ls} FROM (SELECT *, row_number() OVER (PARTITION BY party ORDER BY {order}, {ls}) AS r FROM entries WHERE smallest >= k AND method = '{m}') WHERE r = 1" for m, order in (("lattice", "height, classes DESC"), ("lattice_penalty", "weighted"))]
    out.append(f"lv AS MATERIALIZED (SELECT party, {ls} FROM walk WHERE small = 0 UNION ALL {' UNION ALL '.join(picks)})")
    firsts = ", ".join(f"c{i} - c{i} % ({_level_width(a, i)}) AS lo{i}, {_level_width(a, i)} AS w{i}" for i, a in enumerate(rule, 1))
    ident = "CAST(0 AS BIGINT)"
    for i, a in enumerate(rule, 1):
        ident = f"({ident} * {a.size} + lo{i})"
    ends = ", ".join(f"lo{i}, least(lo{i} + w{i} - 1, {a.size - 1}) AS hi{i}" for i, a in enumerate(rule, 1))
    out.append(f"boxed AS MATERIALIZED (SELECT *, {ident} AS part_id FROM (SELECT cells.*, {firsts} FROM cells JOIN lv USING (party)))")
    out.append(f"leaf AS MATERIALIZED (SELECT DISTINCT party, part_id, {ends} FROM boxed)")
    out.append(f"pc AS MATERIALIZED (SELECT party, part_id, {_c(rule)}, n FROM boxed)")
    return out


def kind(r: Run) -> str:
    return r.method if r.method in (*TREES, "median_cut") else "full_domain"


def run(*runs: Run) -> list[str]:
    """CTEs of runs of one kind up to sizes (party, side, cfg, part_id, boxes, cnt, noise, size, moved, deficit), kc and gc: cells that are
    kept and suppressed, and pairs."""
    runs, rule = list(runs), runs[0].rule
    query = "'leaf:' || lpad(bin(l.part_id), CAST(f.h AS INTEGER), '0')"
    noise = f"CAST(round(coalesce({laplace(query, 'f.side', 'f.scale')}, 0)) AS BIGINT)"
    out = [*parties(runs), *(full_domain(runs) if kind(runs[0]) == "full_domain" else tree(runs))]
    out.append(f"sizes AS MATERIALIZED (SELECT *, greatest(0, cnt + noise) AS size, least(greatest(0, -noise), cnt) AS moved, greatest(0, greatest(0, -noise) - cnt) AS deficit FROM (SELECT l.party, f.side, f.cfg, l.part_id, {_ends(rule, 'l.')}, CAST(coalesce(c.cnt, 0) AS BIGINT) AS cnt, {noise} AS noise FROM leaf l JOIN conf f ON f.party = l.party LEFT JOIN (SELECT party, part_id, sum(n) AS cnt FROM pc GROUP BY ALL) c ON c.party = l.party AND c.part_id = l.part_id))")
    same = " AND ".join(f"rec.c{i} = pc.c{i}" for i in range(1, len(rule) + 1))
    order = f"SELECT pc.party, pc.part_id, {_c(rule, 'rec.')}, s.moved, row_number() OVER (PARTITION BY pc.party, pc.part_id ORDER BY md5('42|sup|' || CAST(rid AS VARCHAR)), rid) AS r FROM rec JOIN conf f ON f.side = rec.party AND rec.tenth < f.tenths JOIN pc ON pc.party = f.party AND {same} JOIN sizes s ON s.party = pc.party AND s.part_id = pc.part_id WHERE s.moved > 0"
    out.append(f"lost AS MATERIALIZED (SELECT party, part_id, {_c(rule)}, count(*) AS n FROM ({order}) WHERE r <= moved GROUP BY ALL)")
    out.append(f"kc AS MATERIALIZED (SELECT * FROM (SELECT pc.* REPLACE (pc.n - coalesce(lost.n, 0) AS n) FROM pc LEFT JOIN lost USING (party, part_id, {_c(rule)})) WHERE n > 0)")
    out.append(f"gc AS MATERIALIZED (SELECT party, CAST(-1 AS BIGINT) AS part_id, {_c(rule)}, sum(n) AS n FROM lost GROUP BY ALL)")
    out.append(f"pairs AS MATERIALIZED (SELECT * FROM (SELECT a.cfg, a.part_id AS part_t, b.part_id AS part_v, a.size AS size_t, b.size AS size_v, {label(rule)} AS label, {', '.join(f'a.{e}{i} AS {e}{i}_t, b.{e}{i} AS {e}{i}_v' for i in range(1, len(rule) + 1) for e in ('lo', 'hi'))} FROM sizes a JOIN sizes b ON a.cfg = b.cfg AND a.side = 'A' AND b.side = 'B' AND a.size > 0 AND b.size > 0) WHERE label <> 'N')")
    return out


def near(rule: MatchRule) -> str:
    return " AND ".join(f"abs(a.c{i} - b.c{i}) <= {x.reach}" if x.numeric else f"a.c{i} = b.c{i}" for i, x in enumerate(rule, 1))


def total_hits(rule: MatchRule, of: str) -> str:
    own = f"(SELECT party, {_c(rule)}, sum(n) AS n FROM {of} GROUP BY ALL)"
    return f"(SELECT CAST(coalesce(sum(a.n * b.n), 0) AS DOUBLE) FROM {own} a JOIN {own} b ON a.party = 'A' AND b.party = 'B' AND {near(rule)})"


def sql(ctes: list[str], select: str) -> str:
    return f"WITH RECURSIVE {', '.join(ctes)} {select}"


def hits_by_run(rule: MatchRule, of: str) -> str:
    own = f"(SELECT cfg, side, {_c(rule)}, sum(n) AS n FROM {of} JOIN conf USING (party) GROUP BY ALL)"
    return f"SELECT a.cfg, CAST(sum(a.n * b.n) AS DOUBLE) AS hits FROM {own} a JOIN {own} b ON a.cfg = b.cfg AND a.side = 'A' AND b.side = 'B' AND {near(rule)} GROUP BY a.cfg"


def _measured(runs: list[Run]) -> str:
    """A row for each of ``runs``, which are of one kind and one profile, with what the experiments take from it."""
    rule = runs[0].rule
    of = lambda x, p: f"CAST(coalesce(sum({x}) FILTER (side = '{p}'), 0) AS BIGINT)"
    both = lambda x, name: ", ".join(f"{of(x, p)} AS {name}_{q}" for p, q in (("A", "t"), ("B", "v")))
    levels = "concat_ws(',', " + ", ".join(f"l{i}" for i in range(1, len(rule) + 1)) + ")"
    index = f"SELECT cfg, count(*) FILTER (side = 'A') AS regions_t, count(*) FILTER (side = 'B') AS regions_v, {both('cnt', 'cnt')}, {both('size', 'size')}, {both('moved + deficit', 'supp')} FROM sizes GROUP BY cfg"
    picked = f"SELECT cfg, max({levels}) FILTER (side = 'A') AS levels_t, max({levels}) FILTER (side = 'B') AS levels_v FROM lv JOIN conf USING (party) GROUP BY cfg" if kind(runs[0]) == "full_domain" else "SELECT DISTINCT cfg, '' AS levels_t, '' AS levels_v FROM conf"
    work = "SELECT cfg, sum(CAST(size_t AS DOUBLE) * size_v) AS smc FROM pairs WHERE label = 'U' GROUP BY cfg"
    rows = ", ".join(f"({i}, {x.h if x.method in TREES else 'NULL'}, {x.eps if x.eps else 'NULL'}, {x.d})" for i, x in enumerate(runs))
    ctes = [*run(*runs), f"truth AS MATERIALIZED ({hits_by_run(rule, 'pc')})", f"found AS MATERIALIZED ({hits_by_run(rule, 'kc')})"]
    measured = f"""SELECT f.method, o.h, CAST(o.eps AS DOUBLE) AS eps, f.tenths, o.attributes, f.k, cnt_t AS n, cnt_v AS m, i.* EXCLUDE (cfg), p.* EXCLUDE (cfg), coalesce(w.smc, 0) AS smc, coalesce(x.hits, 0) AS truth, coalesce(y.hits, 0) AS kept
FROM conf f JOIN (VALUES {rows}) o(cfg, h, eps, attributes) ON o.cfg = f.cfg AND f.side = 'A' JOIN ({index}) i ON i.cfg = f.cfg JOIN ({picked}) p ON p.cfg = f.cfg LEFT JOIN ({work}) w ON w.cfg = f.cfg LEFT JOIN truth x ON x.cfg = f.cfg LEFT JOIN found y ON y.cfg = f.cfg"""
    return sql([*ctes, f"measured AS ({measured})"], """SELECT * EXCLUDE (smc, truth, kept), 1 - smc / (CAST(n AS DOUBLE) * m) AS rr_no,
1 - (smc + CAST(supp_t AS DOUBLE) * size_v + CAST(supp_v AS DOUBLE) * size_t + CAST(supp_t AS DOUBLE) * supp_v) / (CAST(n AS DOUBLE) * m) AS rr_with, CASE WHEN truth = 0 THEN 1.0 ELSE kept / truth END AS max_recall_no FROM measured""")


def measure_rows(runs: list[Run]) -> str:
    """The measures of all ``runs``, those of one kind, profile and rule in one chain."""
    groups: dict[tuple, list[Run]] = {}
    for r in runs:
        groups.setdefault((kind(r), r.profile, r.d), []).append(r)
    return " UNION ALL ".join(f"SELECT * FROM ({_measured(g)})" for g in groups.values())


def _volume(rule: MatchRule, side: str) -> str:
    return " * ".join(f"(hi{i}_{side} - lo{i}_{side} + 1) / {float(a.size)}" for i, a in enumerate(rule, 1))


def rank_key(rule: MatchRule, heuristic: str, by: str = "") -> tuple[str, str]:
    """key1 and key2 of the order of evaluation over pairs with evals."""
    if heuristic == "H0":
        return "CAST(" + HEX.format("'42|' || CAST(part_t AS VARCHAR) || '|' || CAST(part_v AS VARCHAR)", 13) + " AS DOUBLE)", "0"
    if heuristic == "H1":
        return f"CAST(sum(evals) OVER (PARTITION BY {by}part_t) AS DOUBLE)", "part_t"
    if heuristic == "H2":
        return f"round(coalesce({_volume(rule, 't')}, 1.0), 9)", "part_t"
    shared = " * ".join(f"greatest(0, least(hi{i}_t, hi{i}_v) - greatest(lo{i}_t, lo{i}_v) + 1) / {float(a.size)}" for i, a in enumerate(rule, 1))
    own = f"CASE WHEN lo1_t IS NULL OR lo1_v IS NULL THEN 0.0 ELSE ({shared}) / ({_volume(rule, 't')} + {_volume(rule, 'v')} - ({shared})) END"
    return f"round(-({own}), 9)", "0"


def curves(r: Run, budgets, heuristics=("H0", "H1", "H2", "H3")) -> str:
    """Recall by budget of one method, for both policies of the suppressed set and all heuristics."""
    rule = r.rule
    ids = "part_t, part_v"
    hits = lambda x, y: f"SELECT a.part_id AS part_t, b.part_id AS part_v, CAST(sum(a.n * b.n) AS BIGINT) AS hits FROM {x} a JOIN {y} b ON a.party = 'A' AND b.party = 'B' AND {near(rule)} GROUP BY ALL"
    boxes = ", ".join(f"{e}{i}_{s}" for i in range(1, len(rule) + 1) for e in ("lo", "hi") for s in "tv")
    nulls = ", ".join("NULL" for _ in boxes.split(", "))
    out = run(r)
    out.append(f"hits AS MATERIALIZED ({hits('kc', 'kc')})")
    out.append(f"base AS MATERIALIZED (SELECT 'withhold' AS policy, part_t, part_v, size_t, size_v, {boxes}, coalesce(hits, 0) AS hits FROM pairs LEFT JOIN hits USING ({ids}) WHERE label = 'U')")
    series = "SELECT * FROM base"
    if r.scale:
        lost = f"SELECT * FROM ({hits('gc', '(SELECT * FROM kc UNION ALL SELECT * FROM gc)')}) UNION ALL SELECT * FROM ({hits('kc', 'gc')})"
        sides = "SELECT party, part_id, size FROM sizes WHERE size > 0 UNION ALL SELECT party, -1, CAST(sum(moved + deficit) AS BIGINT) FROM sizes GROUP BY party"
        extra = f"SELECT 'release', a.part_id, b.part_id, a.size, b.size, {nulls}, coalesce(l.hits, 0) FROM ({sides}) a JOIN ({sides}) b ON a.party = 'A' AND b.party = 'B' AND least(a.part_id, b.part_id) < 0 AND a.size > 0 AND b.size > 0 LEFT JOIN ({lost}) l ON l.part_t = a.part_id AND l.part_v = b.part_id"
        series += f" UNION ALL SELECT * REPLACE ('release' AS policy) FROM base UNION ALL {extra}"
    out.append(f"series AS MATERIALIZED (SELECT *, CAST(size_t AS BIGINT) * size_v AS evals FROM ({series}))")
    ranked = []
    for h in heuristics:
        key1, key2 = rank_key(rule, h, "policy, ")
        ranked.append(f"SELECT policy, '{h}' AS heuristic, part_t, part_v, evals, hits, {key1} AS key1, {key2} AS key2 FROM series")
    over = "OVER (PARTITION BY policy, heuristic ORDER BY key1, key2, part_t, part_v ROWS UNBOUNDED PRECEDING)"
    out.append(f"prefix AS MATERIALIZED (SELECT *, sum(evals) {over} AS upto, sum(hits) {over} AS hits_upto FROM ({' UNION ALL '.join(ranked)}))")
    out.append(f"grid AS (SELECT CAST(unnest({list(budgets)}) AS DOUBLE) AS budget)")
    out.append(f"facts AS MATERIALIZED (SELECT (SELECT count(*) FROM t) * CAST((SELECT count(*) FROM v) AS DOUBLE) AS nm, {total_hits(rule, 'pc')} AS truth, (SELECT CAST(coalesce(sum(hits), 0) AS DOUBLE) FROM hits JOIN pairs USING ({ids}) WHERE label = 'M') AS known)")
    out.append("ends AS (SELECT policy, heuristic, max(upto) AS last, CAST(sum(hits) AS DOUBLE) AS every FROM prefix GROUP BY ALL)")
    asked = "SELECT policy, heuristic, budget, floor(budget * nm + 1e-6) AS cap, last, every, truth, known FROM ends, grid, facts"
    got = "SELECT a.*, p.evals, p.upto, p.hits, p.hits_upto FROM asked a LEFT JOIN prefix p ON p.policy = a.policy AND p.heuristic = a.heuristic AND a.cap > p.upto - p.evals AND a.cap <= p.upto AND p.evals > 0"
    hit = "CASE WHEN cap <= 0 THEN 0.0 WHEN cap > last THEN every ELSE coalesce(hits_upto - hits * (1 - (cap - (upto - evals)) / CAST(evals AS DOUBLE)), 0.0) END"
    suppressed = "policy" if r.method in TREES else "'none'"
    return sql([*out, f"asked AS ({asked})"], f"SELECT '{r.method}' AS method, {suppressed} AS suppressed, heuristic, budget, round(hit / truth, 6) AS recall_smc, round((hit + known) / truth, 6) AS recall_total FROM (SELECT *, {hit} AS hit FROM ({got}))")
