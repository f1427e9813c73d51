"""The same cubes, trees and brackets in plain SQL for another engine, generated from the specs: an independent check of the operators.

Nodes come from one GROUP BY a level with a count of distinct children, traces from plain joins without running state tricks.
"""

from __future__ import annotations

from bracket.operators.refine import GRAIN
from bracket.plans.boxes import range_sql
from bracket.sources.cubes import Cube


#: Engines convert wide integers to doubles with a different last bit: variances are compared to seven digits.
#: The factor takes short decimals off the edges of rounding.
OFF_EDGE = 1.0000000123456789
COARSE = f"printf('%.6e', ({{0}}) * {OFF_EDGE!r}::DOUBLE)"


def z_sql(cube: Cube) -> str:
    spec, key, at = cube.spec, "0::BIGINT", [d.bits for d in cube.spec.dims]
    for row in spec.schedule:
        for i, n in enumerate(row):
            if n:
                at[i] -= n
                key = f"(({key}) * {1 << n} + ((d{i + 1} // {1 << at[i]}) % {1 << n}))"
    return key


def cells_sql(cube: Cube) -> str:
    codes = ", ".join(cube.spec.codes)
    val = "sum(m)::BIGINT" if cube.measure else "count(*)"
    known = " AND ".join(f"{c} IS NOT NULL" for c in cube.spec.codes)
    return f"SELECT {z_sql(cube)} AS z, {codes}, item_cnt, val FROM (SELECT {codes}, count(*) AS item_cnt, {val} AS val FROM ({cube.facts_sql()}) WHERE {known} GROUP BY {codes})"


def tree_ctes(cube: Cube, keep: str = "true") -> str:
    """CTEs cells, nodes and items of a cube (block regions)."""
    spec = cube.spec
    stats = "sum(item_cnt)::BIGINT AS n, count(*) AS c, sum(greatest(val, 0))::BIGINT AS pos, sum(least(val, 0))::BIGINT AS neg, sum(val::HUGEINT * val)::HUGEINT AS q, max(val) AS mx, min(val) AS mn"
    levels = []
    for level in range(spec.levels):
        rest = spec.rest(level)
        ends = ", ".join(f"min(d{i + 1}) // {1 << r} * {1 << r} AS lo_{i + 1}, least(min(d{i + 1}) // {1 << r} * {1 << r} + {(1 << r) - 1}, {spec.dims[i].size - 1}) AS hi_{i + 1}" for i, r in enumerate(rest))
        kids = f"count(DISTINCT z // {1 << spec.key_shift(level + 1)})"
        levels.append(f"SELECT {level} AS level, z // {1 << spec.key_shift(level)} AS key, {kids}::INT AS n_children, {ends}, {stats} FROM cells GROUP BY 2 HAVING {kids} > 1")
    shift = "CASE p.level " + " ".join(f"WHEN {k} THEN {1 << spec.key_shift(k)}::BIGINT" for k in range(spec.levels)) + " END"
    parent_shift = shift.replace("p.level", "b.parent_level")
    own = "CASE b.level " + " ".join(f"WHEN {k} THEN {1 << spec.key_shift(k)}::BIGINT" for k in range(spec.levels + 1)) + " END"
    corner = ", ".join(f"lo_{i + 1}, hi_{i + 1}" for i in range(spec.d))
    leaf = ", ".join(f"d{i + 1} AS lo_{i + 1}, d{i + 1} AS hi_{i + 1}" for i in range(spec.d))
    return f"""all_cells AS (SELECT * FROM ({cells_sql(cube)})),
cells AS (SELECT * FROM all_cells WHERE {keep}),
raw AS MATERIALIZED ({' UNION ALL '.join(levels)}),
blocks AS MATERIALIZED (
  SELECT level, key, n_children, {corner}, n, c, pos, neg, q, mx, mn FROM raw
  UNION ALL SELECT {spec.levels}, z, 0, {leaf}, item_cnt, 1, greatest(val, 0), least(val, 0), val::HUGEINT * val, val, val FROM cells
),
up AS (
  SELECT a.level, a.key, max(p.level) AS parent_level
  FROM (SELECT b.level, b.key, p.level AS pl, b.key * {own} // {shift} AS pk FROM blocks b JOIN (SELECT unnest(range({spec.levels}))::INT AS level) p ON p.level < b.level) a
  JOIN raw p ON p.level = a.pl AND p.key = a.pk GROUP BY 1, 2
),
placed AS (SELECT b.*, coalesce(up.parent_level, -1) AS parent_level FROM blocks b LEFT JOIN up USING (level, key)),
items AS MATERIALIZED (
  SELECT b.*, CASE WHEN b.parent_level >= 0 THEN b.key * {own} // {parent_shift} END AS parent_key FROM placed b
)"""


def nodes_sql(cube: Cube, keep: str = "true") -> str:
    spec = cube.spec
    corner = ", ".join(f"lo_{i + 1}, hi_{i + 1}" for i in range(spec.d))
    return f"""WITH {tree_ctes(cube, keep)},
deep AS (SELECT parent_level AS level, parent_key AS key, max(level) AS deepest_child_level FROM items GROUP BY 1, 2)
SELECT level, key AS prefix, parent_level, deepest_child_level, n_children, {corner}, n, c, pos, neg, q::DOUBLE AS q, mx, mn
FROM items JOIN deep USING (level, key) WHERE n_children > 0"""


def boxes_sql(cube: Cube, n: int, seed: int) -> str:
    cols = ", ".join(f"{lo} AS blo_{i + 1}, {hi} AS bhi_{i + 1}" for i, d in enumerate(cube.spec.dims) for lo, hi in [range_sql("qid", i, d.size, seed)])
    return f"SELECT qid, {cols} FROM range({n}) t(qid)"


def given_boxes_sql(boxes: list[list[tuple[int, int]]]) -> str:
    d = range(1, len(boxes[0]) + 1)
    rows = ", ".join(f"({k}::BIGINT, {', '.join(f'{a}, {b}' for a, b in box)})" for k, box in enumerate(boxes))
    return f"SELECT * FROM (VALUES {rows}) t(qid, {', '.join(f'blo_{i}, bhi_{i}' for i in d)})"


def visited_ctes(cube: Cube, n: int, seed: int, boxes: str | None = None) -> str:
    """boxes and seen: every item whose parent is cut, with kind, round and weight."""
    d = range(1, cube.spec.d + 1)
    meets = lambda a: " AND ".join(f"{a}.lo_{i} <= x.bhi_{i} AND {a}.hi_{i} >= x.blo_{i}" for i in d)
    inside = lambda a: " AND ".join(f"{a}.lo_{i} >= x.blo_{i} AND {a}.hi_{i} <= x.bhi_{i}" for i in d)
    part = lambda a: "1.0::DOUBLE" + "".join(f" * ((least({a}.hi_{i}, x.bhi_{i}) - greatest({a}.lo_{i}, x.blo_{i}) + 1)::DOUBLE / ({a}.hi_{i} - {a}.lo_{i} + 1)::DOUBLE)" for i in d)
    share = lambda a: f"CASE WHEN NOT ({meets(a)}) THEN 0.0::DOUBLE WHEN {inside(a)} THEN 1.0::DOUBLE ELSE {part(a)} END"
    return f"""boxes AS ({boxes or boxes_sql(cube, n, seed)}),
seen AS (
  SELECT x.qid, CASE WHEN b.parent_level < 0 THEN 0 ELSE b.level END AS round, b.level, b.key, b.parent_level, b.parent_key, b.n, b.c, b.pos, b.neg, b.q, b.mx, b.mn,
         CASE WHEN NOT ({meets('b')}) THEN 'out' WHEN {inside('b')} THEN 'in' ELSE 'cut' END AS kind,
         ({share('b')}) - CASE WHEN b.parent_level < 0 THEN 0.0::DOUBLE ELSE {share('p')} END AS w
  FROM boxes x CROSS JOIN items b LEFT JOIN raw p ON p.level = b.parent_level AND p.key = b.parent_key
  WHERE b.parent_level < 0 OR (({meets('p')}) AND NOT ({inside('p')}))
)"""


def trace_sql(cube: Cube, agg: str, n: int, seed: int, boxes: str | None = None) -> str:
    """Brackets of n random boxes: state of each round from all pairs up to it."""
    spec = cube.spec
    grains = lambda s: f"floor({s}::DOUBLE * w * {GRAIN} + 0.5)" if s in ("n", "c") else f"round({s}::DOUBLE * w * {GRAIN})"
    sums = ", ".join(
        f"coalesce(sum(CASE WHEN kind = 'in' THEN {s} END), 0) AS e_{s}, coalesce(sum(CASE WHEN kind = 'cut' THEN {s} ELSE 0 END - CASE WHEN parent_level < 0 THEN 0 ELSE {s} END), 0) AS p_{s}, coalesce(sum({grains(s)}::HUGEINT), 0) AS w_{s}"
        for s in ("n", "c", "pos", "neg", "q")
    )
    ctes = f"""WITH {tree_ctes(cube)},
{visited_ctes(cube, n, seed, boxes)},
rounds AS (SELECT qid, round FROM boxes CROSS JOIN (SELECT unnest(range(0, {spec.levels + 1}))::INT AS round)),
state AS (
  SELECT r.qid, r.round, {sums}, max(mx) FILTER (kind = 'in') AS e_mx, min(mn) FILTER (kind = 'in') AS e_mn, count(*) FILTER (kind <> 'out') AS seen
  FROM rounds r LEFT JOIN seen s ON s.qid = r.qid AND s.round <= r.round GROUP BY 1, 2
),
deep AS (SELECT parent_level AS level, parent_key AS key, max(level) AS deepest FROM items WHERE parent_level >= 0 GROUP BY 1, 2),
hang AS (
  SELECT r.qid, r.round, s.c, s.mx, s.mn FROM rounds r JOIN seen s ON s.qid = r.qid AND s.round <= r.round AND s.kind = 'cut'
  JOIN deep k ON k.level = s.level AND k.key = s.key AND k.deepest > r.round
),
hanging AS (SELECT qid, round, max(mx) AS p_mx, min(mn) AS p_mn FROM hang GROUP BY 1, 2),
best AS (
  SELECT qid, round, max(high) AS high, min(low) AS low FROM (
    SELECT qid, round, (e_pos + e_neg + sum(h.c::HUGEINT * h.mx) OVER up)::DOUBLE / (e_c + sum(h.c) OVER up)::DOUBLE AS high, (e_pos + e_neg + sum(h.c::HUGEINT * h.mn) OVER down)::DOUBLE / (e_c + sum(h.c) OVER down)::DOUBLE AS low
    FROM hang h JOIN state USING (qid, round)
    WINDOW up AS (PARTITION BY qid, round ORDER BY h.mx DESC RANGE UNBOUNDED PRECEDING), down AS (PARTITION BY qid, round ORDER BY h.mn RANGE UNBOUNDED PRECEDING)
  ) GROUP BY 1, 2
),
st AS (SELECT * FROM state LEFT JOIN hanging USING (qid, round) LEFT JOIN best USING (qid, round))"""
    h, low, k = "(e_pos + e_neg + p_pos)", "(e_pos + e_neg + p_neg)", "n" if agg == "avg_item" else "c"
    ratio = f"(w_pos + w_neg)::DOUBLE / w_{k}::DOUBLE"
    fin = "p_c = 0 AND e_c > 0"
    done = "(e_c::HUGEINT * e_q::HUGEINT - (e_pos + e_neg)::HUGEINT * (e_pos + e_neg)::HUGEINT)::DOUBLE / (e_c::DOUBLE * e_c::DOUBLE)"
    spread = "(greatest(e_mx, p_mx) - least(e_mn, p_mn))::DOUBLE"
    apart = "(e_q::DOUBLE - (e_pos + e_neg)::DOUBLE * (e_pos + e_neg)::DOUBLE / e_c::DOUBLE) / (e_c + p_c)::DOUBLE"
    now = "CASE WHEN e_c > 0 THEN (e_pos + e_neg)::DOUBLE / e_c::DOUBLE END"
    var_upper = f"CASE WHEN {fin} THEN {done} WHEN e_c + p_c > 0 THEN (e_q + p_q)::DOUBLE / greatest(e_c, 1)::DOUBLE END"
    var_lower = f"CASE WHEN {fin} THEN {done} WHEN e_c + p_c > 0 THEN 0.0 END"
    forms = {
        "count": ("e_n", f"w_n::DOUBLE / {GRAIN}", "e_n + p_n"),
        "sum": (low, f"(w_pos + w_neg)::DOUBLE / {GRAIN}", h),
        "avg": (
            f"CASE WHEN e_{k} + p_{k} > 0 THEN {low}::DOUBLE / (CASE WHEN {low} <= 0 THEN greatest(e_{k}, 1) ELSE e_{k} + p_{k} END)::DOUBLE END",
            f"CASE WHEN w_{k} <> 0 THEN {ratio} END",
            f"CASE WHEN e_{k} + p_{k} > 0 THEN {h}::DOUBLE / (CASE WHEN {h} >= 0 THEN greatest(e_{k}, 1) ELSE e_{k} + p_{k} END)::DOUBLE END",
        ),
        "avg_extremes": ("least(CASE WHEN e_c > 0 THEN (e_pos + e_neg)::DOUBLE / e_c::DOUBLE END, p_mn::DOUBLE)", f"CASE WHEN w_c <> 0 THEN {ratio} END", "greatest(CASE WHEN e_c > 0 THEN (e_pos + e_neg)::DOUBLE / e_c::DOUBLE END, p_mx::DOUBLE)"),
        "max": ("coalesce(e_mx, p_mn)::DOUBLE", "NULL::DOUBLE", "greatest(e_mx, p_mx)::DOUBLE"),
        "min": ("least(e_mn, p_mn)::DOUBLE", "NULL::DOUBLE", "coalesce(e_mn, p_mx)::DOUBLE"),
        "var": (var_lower, "NULL::DOUBLE", var_upper),
        "stddev": (f"sqrt({var_lower})", "NULL::DOUBLE", f"sqrt({var_upper})"),
        "avg_tight": (f"least({now}, low)", "NULL::DOUBLE", f"greatest({now}, high)"),
        "var_tight": (
            f"CASE WHEN {fin} THEN {done} WHEN e_c + p_c > 0 THEN CASE WHEN e_c > 0 THEN greatest(0.0, {apart}) ELSE 0.0 END END",
            "NULL::DOUBLE",
            f"CASE WHEN {fin} THEN {done} WHEN e_c + p_c > 0 THEN least((e_q + p_q)::DOUBLE / greatest(e_c, 1)::DOUBLE, {spread} * {spread} / 4) END",
        ),
    }
    forms["avg_item"] = forms["avg"]
    a, m, b = forms[agg]
    flags = "e_c = 0 AS may_be_empty, p_c = 0 AS is_exact, seen::BIGINT AS nodes_seen"
    if agg in ("count", "sum"):
        return f"{ctes} SELECT qid, round, ({a})::BIGINT AS lower, greatest(({a})::DOUBLE, least(({b})::DOUBLE, {m})) AS estimate, ({b})::BIGINT AS upper, {flags} FROM st"
    so_far = "OVER (PARTITION BY qid ORDER BY round ROWS UNBOUNDED PRECEDING)"
    some = "CASE WHEN NOT (p_c = 0 AND e_c = 0) THEN"
    form = COARSE if agg in ("var", "var_tight", "stddev", "avg_tight") else "{0}"
    return f"{ctes} SELECT qid, round, {some} {form.format(f'max({a}) {so_far}')} END AS lower, {some} {form.format(f'min({b}) {so_far}')} END AS upper, {flags} FROM st"


def exact_sql(cube: Cube, agg: str, n: int, seed: int) -> str:
    inside = " AND ".join(f"d{i} BETWEEN x.blo_{i} AND x.bhi_{i}" for i in range(1, cube.spec.d + 1))
    mean = "sum(val)::DOUBLE / count(val)::DOUBLE"
    var = "CASE WHEN count(val) > 0 THEN (count(val)::HUGEINT * sum(val::HUGEINT * val)::HUGEINT - sum(val)::HUGEINT * sum(val)::HUGEINT)::DOUBLE / (count(val)::DOUBLE * count(val)::DOUBLE) END"
    value = {
        "count": "coalesce(sum(item_cnt), 0)::BIGINT",
        "sum": "coalesce(sum(val), 0)::BIGINT",
        "avg": mean,
        "avg_item": "sum(val)::DOUBLE / sum(item_cnt)::DOUBLE",
        "max": "max(val)::DOUBLE",
        "min": "min(val)::DOUBLE",
        "var": COARSE.format(var),
        "stddev": COARSE.format(f"sqrt({var})"),
        "median": "quantile_cont(val::DOUBLE, 0.5)",
    }[agg]
    return f"WITH cells AS ({cells_sql(cube)}), boxes AS ({boxes_sql(cube, n, seed)}) SELECT qid, {value} AS value FROM boxes x LEFT JOIN cells ON {inside} GROUP BY qid"


def paged_ctes(cube: Cube, nodes_per_page: int, cells_per_page: int) -> str:
    """Page numbers by one ordering each."""
    return f"""pn AS (SELECT level, key, (row_number() OVER (ORDER BY level, key) - 1) // {nodes_per_page} AS page_no FROM raw),
pc AS (SELECT *, (row_number() OVER (ORDER BY z) - 1) // {cells_per_page} AS page_no FROM cells)"""


def ideal_sql(cube: Cube, n: int, seed: int, nodes_per_page: int, cells_per_page: int) -> str:
    inside = " AND ".join(f"d{i} BETWEEN x.blo_{i} AND x.bhi_{i}" for i in range(1, cube.spec.d + 1))
    return f"""WITH cells AS ({cells_sql(cube)}), pc AS (SELECT *, (row_number() OVER (ORDER BY z) - 1) // {cells_per_page} AS page_no FROM cells), boxes AS ({boxes_sql(cube, n, seed)})
SELECT qid, count(DISTINCT page_no) AS index_pages, coalesce(max(page_no) - min(page_no) + 1, 0)::BIGINT AS scan_pages FROM boxes x LEFT JOIN pc ON {inside} GROUP BY qid"""


def access_sql(cube: Cube, n: int, seed: int, nodes_per_page: int, cells_per_page: int) -> str:
    """Accesses to distinct pages, and those that follow the page before."""
    levels = cube.spec.levels
    return f"""WITH {tree_ctes(cube)}, {visited_ctes(cube, n, seed)}, {paged_ctes(cube, nodes_per_page, cells_per_page)},
met AS (
  SELECT DISTINCT s.qid, s.level = {levels} AS leaf, coalesce(pc.page_no, pn.page_no) AS page_no FROM seen s
  LEFT JOIN pn ON s.level < {levels} AND pn.level = s.level AND pn.key = s.key LEFT JOIN pc ON s.level = {levels} AND pc.z = s.key WHERE s.kind <> 'out'
)
SELECT qid, count(*) AS accesses, sum(CASE WHEN step = 1 THEN 1 ELSE 0 END)::BIGINT AS sequential
FROM (SELECT qid, page_no - lag(page_no) OVER (PARTITION BY qid, leaf ORDER BY page_no) AS step FROM met) GROUP BY qid"""


def update_cost_sql(base: Cube, delta: Cube, sizes: tuple[int, ...]) -> str:
    """Visits and distinct nodes of batches of a delta along the curve; a new cell's path ends above the leaves."""
    spec = base.spec
    shift = "CASE l " + " ".join(f"WHEN {k} THEN {1 << spec.key_shift(k)}::BIGINT" for k in range(spec.levels)) + " END"
    return f"""WITH {tree_ctes(base)}, delta AS (SELECT z, row_number() OVER (ORDER BY z) - 1 AS r FROM ({cells_sql(delta)})),
paths AS (
  SELECT size, r // size AS batch, z, l, z // {shift} AS prefix FROM delta CROSS JOIN (SELECT unnest([{', '.join(map(str, sizes))}]) AS size)
  LEFT JOIN items i ON i.level = {spec.levels} AND i.key = z JOIN (SELECT unnest(range({spec.levels})) AS l) ON l <= greatest(coalesce(i.parent_level, {spec.levels - 1}), 0)
),
each AS (SELECT size, batch, count(DISTINCT z) AS cells, count(*) AS visits, count(DISTINCT (l, prefix)) AS nodes FROM paths GROUP BY 1, 2)
SELECT size::INT AS batch_size, count(*) AS batches, sum(cells)::BIGINT AS cells, sum(visits)::BIGINT AS single_visits, sum(nodes)::BIGINT AS batch_nodes, 0::BIGINT AS lookups FROM each GROUP BY size"""


def visits_sql(cube: Cube, boxes: list[list[tuple[int, int]]]) -> str:
    """Nodes and cells that each box meets on the way to exactness."""
    return f"""WITH {tree_ctes(cube)}, {visited_ctes(cube, 0, 0, given_boxes_sql(boxes))} SELECT qid, count(*) FILTER (kind <> 'out') AS nodes FROM seen GROUP BY qid"""


def tree_pages_sql(cube: Cube, n: int, seed: int, nodes_per_page: int, cells_per_page: int) -> str:
    """Pages of a run to exactness."""
    levels = cube.spec.levels
    return f"""WITH {tree_ctes(cube)}, {visited_ctes(cube, n, seed)}, {paged_ctes(cube, nodes_per_page, cells_per_page)},
met AS (
  SELECT s.qid, s.level = {levels} AS leaf, coalesce(pc.page_no, pn.page_no) AS page_no FROM seen s
  LEFT JOIN pn ON s.level < {levels} AND pn.level = s.level AND pn.key = s.key LEFT JOIN pc ON s.level = {levels} AND pc.z = s.key WHERE s.kind <> 'out'
)
SELECT x.qid, count(DISTINCT page_no) FILTER (NOT leaf) AS inner_pages, count(DISTINCT page_no) FILTER (leaf) AS leaf_pages, count(leaf) AS nodes
FROM boxes x LEFT JOIN met USING (qid) GROUP BY x.qid"""
