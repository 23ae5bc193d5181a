"""DuckDB SQL for the registered queries, built from each workload's raw SQL.

The oracles share no logic with the engine: cells come from GROUP BY CUBE, generality
from NOT EXISTS over ancestors, visited sets from their declarative definitions.
"""

from __future__ import annotations

from fractions import Fraction

from minorlens.sources.workloads import WORKLOADS, Workload


def _bits(w: Workload) -> dict[str, int]:
    return {d: 1 << (len(w.dims) - 1 - i) for i, d in enumerate(w.dims)}


def _agree(w: Workload, above: str, below: str) -> str:
    """above is an ancestor of below or below itself."""
    parts = [f"(({above}.star_mask & {b}) <> 0 OR {above}.{d} IS NOT DISTINCT FROM {below}.{d})" for d, b in _bits(w).items()]
    return f"({above}.star_mask & {below}.star_mask) = {below}.star_mask AND " + " AND ".join(parts)


def _reached(value: str, relative: bool, n: str = "n", pos: str = "pos") -> str:
    r = Fraction(value)
    if relative:
        return f"(CAST({pos} AS HUGEINT) * tn * {r.denominator} >= CAST({n} AS HUGEINT) * tp * {r.numerator})"
    return f"(CAST({pos} AS HUGEINT) * {r.denominator} >= CAST({n} AS HUGEINT) * {r.numerator})"


def ctes(w: Workload, value: str | None = None, relative: bool = True, dims: tuple[str, ...] | None = None, tag: str = "") -> str:
    """raw, base (with bp), cells (with good, live): the common part, without WITH."""
    dims = dims or w.dims
    d = ", ".join(dims)
    good = _reached(value or w.lift, relative)
    return f"""raw{tag} AS ({w.sql}),
base0{tag} AS (SELECT {d}, CAST(sum(n) AS BIGINT) AS n, CAST(sum(pos) AS BIGINT) AS pos FROM raw{tag} GROUP BY {d}),
tot{tag} AS (SELECT CAST(coalesce(sum(n), 0) AS HUGEINT) AS tn, CAST(coalesce(sum(pos), 0) AS HUGEINT) AS tp FROM base0{tag}),
base{tag} AS (SELECT b.*, {good} AS bp FROM base0{tag} b, tot{tag}),
cube{tag} AS (SELECT {d}, CAST(GROUPING_ID({d}) AS BIGINT) AS star_mask, CAST(sum(n) AS BIGINT) AS n, CAST(sum(pos) AS BIGINT) AS pos, bool_or(bp) AS live FROM base{tag} GROUP BY CUBE ({d})),
cells{tag} AS (SELECT c.*, CAST(pos AS DOUBLE) / n AS prob, {good} AS good FROM cube{tag} c, tot{tag})"""


def cell_columns(w: Workload, alias: str = "", mask: bool = True) -> str:
    a = f"{alias}." if alias else ""
    return ", ".join(f"{a}{d}" for d in w.dims) + (f", {a}star_mask" if mask else "") + f", {a}n, {a}pos, CAST({a}pos AS DOUBLE) / {a}n AS prob"


#: Dimensions up to which ancestors are found by a join for each group-by, not by comparing cells.
JOINED = 6


def general(w: Workload, tag: str = "", source: str | None = None, good: str = "good") -> str:
    """Good cells without a good proper ancestor; source is the table that holds cells."""
    cells = source or f"cells{tag}"
    bits = _bits(w)
    if len(bits) > JOINED:
        return f"SELECT w.* FROM {cells} w WHERE w.{good} AND NOT EXISTS (SELECT 1 FROM {cells} a WHERE a.{good} AND a.star_mask <> w.star_mask AND {_agree(w, 'a', 'w')})"
    below = []
    for m in range(1, 1 << len(bits)):
        same = "".join(f" AND a.{d} IS NOT DISTINCT FROM x.{d}" for d, b in bits.items() if not m & b)
        below.append(f"SELECT x.* FROM {cells} x JOIN {cells} a ON a.star_mask = {m}{same} WHERE a.{good} AND x.{good} AND (x.star_mask & {m}) = x.star_mask AND x.star_mask <> {m}")
    found = " UNION ALL ".join(below)
    same = " AND ".join(["f.star_mask = w.star_mask", *[f"f.{d} IS NOT DISTINCT FROM w.{d}" for d in bits]])
    return f"SELECT w.* FROM {cells} w WHERE w.{good} AND NOT EXISTS (SELECT 1 FROM ({found}) f WHERE {same})"


def base_cells(w: Workload) -> str:
    return f"WITH {ctes(w)} SELECT {', '.join(w.dims)}, n, pos FROM base"


def base_probable(w: Workload) -> str:
    return f"WITH {ctes(w)} SELECT {', '.join(w.dims)}, n, pos FROM base WHERE bp"


def apex_stats(w: Workload) -> str:
    return f"WITH {ctes(w)} SELECT CAST(tn AS BIGINT) AS n, CAST(tp AS BIGINT) AS pos, CAST(tp AS DOUBLE) / CAST(tn AS DOUBLE) AS prob FROM tot"


def cube(w: Workload, where: str = "TRUE") -> str:
    return f"WITH {ctes(w)} SELECT {cell_columns(w)} FROM cells WHERE {where}"


def most_general(w: Workload, value: str | None = None, relative: bool = True) -> str:
    return f"WITH {ctes(w, value, relative)}, g AS ({general(w)}) SELECT {cell_columns(w)} FROM g"


def summary(w: Workload, value: str | None = None, relative: bool = True) -> str:
    return f"""WITH {ctes(w, value, relative)}, g AS ({general(w)}), sides AS (SELECT *, 1 AS s FROM cells WHERE star_mask = 0 AND good UNION ALL SELECT *, 2 AS s FROM g)
SELECT {cell_columns(w)}, CASE sum(s) WHEN 1 THEN 'base' WHEN 2 THEN 'general' ELSE 'both' END AS kind FROM sides GROUP BY {', '.join(w.dims)}, star_mask, n, pos"""


def summary_ratio(w: Workload) -> str:
    return f"""WITH {ctes(w)}, g AS ({general(w)}), k AS (SELECT
 (SELECT count(*) FROM cells WHERE good) AS probable, (SELECT count(*) FROM cells WHERE good AND star_mask = 0) AS base_probable, (SELECT count(*) FROM g) AS most_general,
 (SELECT count(*) FROM (SELECT {', '.join(w.dims)}, star_mask FROM g UNION SELECT {', '.join(w.dims)}, star_mask FROM cells WHERE good AND star_mask = 0)) AS summary)
SELECT *, CAST(base_probable AS DOUBLE) / probable AS base_probable_share, CAST(most_general AS DOUBLE) / probable AS most_general_share, CAST(summary AS DOUBLE) / probable AS summary_share FROM k"""


def _lookahead(w: Workload, order: tuple[str, ...] | None = None, tag: str = "") -> str:
    """Cells no proper prefix of which (in the sequence of dimensions) ends its branch."""
    order, bits = order or w.dims, _bits(w)
    ends = []
    for j in range(1, len(order) + 1):
        off = sum(bits[d] for d in order[-j:])
        same = "".join(f" AND a.{d} IS NOT DISTINCT FROM x.{d}" for d in order[:-j])
        ends.append(f"SELECT x.* FROM cells{tag} x JOIN cells{tag} a ON a.star_mask = (x.star_mask | {off}){same} WHERE a.star_mask <> x.star_mask AND (x.star_mask & {((1 << len(order)) - 1) - off}) = (a.star_mask & {((1 << len(order)) - 1) - off}) AND (a.good OR NOT a.live)")
    same = " AND ".join(["f.star_mask = w.star_mask", *[f"f.{d} IS NOT DISTINCT FROM w.{d}" for d in w.dims]])
    return f"SELECT w.* FROM cells{tag} w WHERE NOT EXISTS (SELECT 1 FROM ({' UNION ALL '.join(ends)}) f WHERE {same})"


def lookahead_visited(w: Workload, value: str | None = None, relative: bool = True, order: tuple[str, ...] | None = None) -> str:
    return f"WITH {ctes(w, value, relative)}, v AS ({_lookahead(w, order)}) SELECT {cell_columns(w)}, good AS probable FROM v"


def lookahead_encountered(w: Workload) -> str:
    return f"WITH {ctes(w)}, v AS ({_lookahead(w)}) SELECT {cell_columns(w)} FROM v WHERE good"


ORDERS = {"probability": "prob DESC, j", "probability_asc": "prob ASC, j", "support": "n DESC, j", "fixed": "j"}


def _dynamic(w: Workload, order: str, live: bool, tag: str = "") -> str:
    """CTEs k0, k1..: the cells generated at each level, and v, all of them."""
    dims, bits = w.dims, _bits(w)
    d = ", ".join(dims)
    key = lambda a: f"concat_ws('|', {a}.star_mask, " + ", ".join(f"coalesce(CAST({a}.{x} AS VARCHAR), '~')" for x in dims) + ")"
    rank = f"row_number() OVER (PARTITION BY pkey ORDER BY {ORDERS[order]}, {d}) AS rank"
    only = "AND c.live" if live else ""
    j_of = "CASE " + " ".join(f"WHEN (c.star_mask & {b}) = 0 THEN {i}" for i, (_, b) in enumerate(bits.items())) + " END"
    apex = (1 << len(dims)) - 1
    k = f"k{tag}_"
    out = [f"keyed{tag} AS (SELECT c.*, {key('c')} AS key FROM cells{tag} c)", f"{k}0 AS (SELECT * FROM keyed{tag} WHERE star_mask = {apex})"]
    one = apex.bit_count() - 1
    out.append(
        f"{k}1 AS (SELECT *, {rank} FROM (SELECT c.*, z.key AS pkey, {j_of} AS j FROM keyed{tag} c, {k}0 z WHERE bit_count(c.star_mask) = {one} AND NOT z.good AND z.live {only}))"
    )
    for level in range(2, len(dims) + 1):
        child = ", ".join(f"CASE WHEN (w.star_mask & {b}) = 0 THEN w.{x} WHEN (s.star_mask & {b}) = 0 THEN s.{x} END AS {x}" for x, b in bits.items())
        pairs = f"SELECT {child}, w.star_mask & s.star_mask AS star_mask, w.key AS pkey, s.j AS j FROM {k}{level - 1} w JOIN {k}{level - 1} s ON w.pkey = s.pkey AND s.rank > w.rank AND s.j <> w.j WHERE NOT w.good AND w.live"
        out.append(f"{k}{level} AS (SELECT *, {rank} FROM (SELECT c.*, p.pkey, p.j FROM (SELECT q.*, {key('q')} AS key FROM ({pairs}) q) p JOIN keyed{tag} c ON c.key = p.key WHERE TRUE {only}))")
    names = f"{d}, star_mask, n, pos, good"
    out.append(f"v{tag} AS (" + " UNION ALL ".join(f"SELECT {names} FROM {k}{i}" for i in range(len(dims) + 1)) + ")")
    return ", ".join(out)


def dynamic_visited(w: Workload, value: str | None = None, relative: bool = True, order: str = "probability", live: bool = True) -> str:
    return f"WITH {ctes(w, value, relative)}, {_dynamic(w, order, live)} SELECT {cell_columns(w)}, good AS probable FROM v"


def dynamic_encountered(w: Workload) -> str:
    return f"WITH {ctes(w)}, {_dynamic(w, 'probability', True)} SELECT {cell_columns(w)} FROM v WHERE good"


def counters(w: Workload, value: str | None = None, relative: bool = True) -> str:
    base_level = "NOT (star_mask = 0 AND NOT good)"
    return f"""WITH {ctes(w, value, relative)}, g AS ({general(w)}), l AS ({_lookahead(w)}), {_dynamic(w, 'probability', True)}
SELECT * FROM (VALUES ('cube_cells', (SELECT count(*) FROM cells)), ('probable', (SELECT count(*) FROM cells WHERE good)), ('base_probable', (SELECT count(*) FROM cells WHERE good AND star_mask = 0)),
 ('most_general', (SELECT count(*) FROM g)), ('lookahead_generated', (SELECT count(*) FROM l)), ('lookahead_searched', (SELECT count(*) FROM l WHERE {base_level})), ('lookahead_encountered', (SELECT count(*) FROM l WHERE good)),
 ('dynamic_generated', (SELECT count(*) FROM v)), ('dynamic_searched', (SELECT count(*) FROM v WHERE {base_level})), ('dynamic_encountered', (SELECT count(*) FROM v WHERE good))) t(counter, value)"""


def search_measures(w: Workload) -> str:
    sizes = lambda v: f"(SELECT count(*) FROM {v}) AS generated, (SELECT count(*) FROM {v} WHERE NOT (star_mask = 0 AND NOT good)) AS searched, (SELECT count(*) FROM {v} WHERE good) AS encountered"
    return f"""WITH {ctes(w)}, g AS ({general(w)}), l AS ({_lookahead(w)}), {_dynamic(w, 'probability', True)}, m AS (SELECT 'lookahead' AS search, {sizes('l')} UNION ALL SELECT 'dynamic', {sizes('v')}),
t AS (SELECT (SELECT count(*) FROM cells) AS cube_cells, (SELECT count(*) FROM g) AS most_general, (SELECT searched FROM m WHERE search = 'lookahead') AS first)
SELECT search, cube_cells, generated, searched, encountered, most_general, CAST(searched AS DOUBLE) / cube_cells AS search_fraction, 1 - CAST(searched AS DOUBLE) / first AS saving FROM m, t"""


def search_sweep(w: Workload, values: tuple[str, ...]) -> str:
    """Both searches' counters at several absolute bars."""
    heads, parts = [], []
    for i, v in enumerate(values):
        t = f"_{i}"
        heads += [ctes(w, v, False, tag=t), f"g{t} AS ({general(w, t)})", f"l{t} AS ({_lookahead(w, tag=t)})", _dynamic(w, "probability", True, t)]
        for name, cells in (("lookahead", f"l{t}"), ("dynamic", f"v{t}")):
            parts.append(f"SELECT '{v}' AS threshold, '{name}' AS search, (SELECT count(*) FROM {cells}) AS generated, (SELECT count(*) FROM {cells} WHERE NOT (star_mask = 0 AND NOT good)) AS searched, (SELECT count(*) FROM {cells} WHERE good) AS encountered, (SELECT count(*) FROM g{t}) AS most_general")
    return "WITH " + ", ".join(heads) + " " + " UNION ALL ".join(parts)


def cover(w: Workload, condition: str) -> str:
    return f"WITH {ctes(w)} SELECT {', '.join(w.dims)}, n, pos FROM base WHERE {condition}"


def cell_probability(w: Workload, condition: str) -> str:
    return f"WITH {ctes(w)} SELECT CAST(sum(n) AS BIGINT) AS n, CAST(sum(pos) AS BIGINT) AS pos, CAST(sum(pos) AS DOUBLE) / CAST(sum(n) AS DOUBLE) AS prob FROM base WHERE {condition} HAVING sum(n) IS NOT NULL"


def sibling_join(w: Workload) -> str:
    one = len(w.dims) - 1
    both = ", ".join(f"CASE WHEN (a.star_mask & {b}) = 0 THEN a.{d} ELSE b.{d} END AS {d}" for d, b in _bits(w).items())
    return f"WITH {ctes(w)}, one AS (SELECT * FROM cells WHERE bit_count(star_mask) = {one}) SELECT {both}, a.star_mask & b.star_mask AS star_mask FROM one a JOIN one b ON a.star_mask < b.star_mask"


def probable_path(w: Workload) -> str:
    names = (*w.dims, "star_mask")
    of = ", ".join(f"p_{c}" for c in names)
    first = ", ".join(f"c_{d} NULLS FIRST" for d in w.dims)
    steps = []
    for k in range(1, len(w.dims) + 1):
        start = ", ".join(f"g.{c} AS start_{c}" for c in names) if k == 1 else ", ".join(f"s.start_{c}" for c in names)
        own = ", ".join(f"b.c_{c}" for c in (*names, "n", "pos"))
        if k == 1:
            on = " AND ".join(f"g.{c} IS NOT DISTINCT FROM b.p_{c}" for c in names)
            steps.append(f"s1 AS (SELECT {start}, {own} FROM g JOIN best b ON {on})")
        else:
            on = " AND ".join(f"s.c_{c} IS NOT DISTINCT FROM b.p_{c}" for c in names)
            steps.append(f"s{k} AS (SELECT {start}, {own} FROM s{k - 1} s JOIN best b ON {on})")
    cols = ", ".join([f"start_{c}" for c in names] + [f"c_{c} AS {c}" for c in (*names, "n", "pos")])
    out = " UNION ALL ".join(f"SELECT {cols}, CAST({k} AS INT) AS step, CAST(c_pos AS DOUBLE) / c_n AS prob FROM s{k}" for k in range(1, len(w.dims) + 1))
    return f"""WITH {ctes(w)}, g AS ({general(w)}), l AS ({_links(w)}),
best AS (SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY {of} ORDER BY CAST(c_pos AS DOUBLE) / c_n DESC, c_star_mask, {first}) AS r FROM l) WHERE r = 1), {', '.join(steps)} {out}"""


def parents(w: Workload) -> str:
    bits = _bits(w)
    one = [f"SELECT {', '.join(x if x != d else f'NULL AS {x}' for x in w.dims)}, star_mask | {b} AS star_mask, star_mask AS child_mask FROM cells WHERE good AND (star_mask & {b}) = 0" for d, b in bits.items()]
    return f"WITH {ctes(w)} " + " UNION ALL ".join(one)


def _links(w: Workload) -> str:
    """Every cell (c_ and its columns) with each of its parents (p_ and its columns), one equality join a dimension."""
    cols = (*w.dims, "star_mask", "n", "pos", "good")
    picked = ", ".join(f"{t}.{c} AS {t}_{c}" for t in "pc" for c in cols)
    one = []
    for d, b in _bits(w).items():
        same = "".join(f" AND p.{x} IS NOT DISTINCT FROM c.{x}" for x in w.dims if x != d)
        one.append(f"SELECT {picked} FROM cells c JOIN cells p ON p.star_mask = (c.star_mask | {b}){same} WHERE (c.star_mask & {b}) = 0")
    return " UNION ALL ".join(one)


def _children(w: Workload) -> str:
    cols = ", ".join([f"p_{d} AS of_{d}" for d in w.dims] + ["p_star_mask AS of_star_mask"] + [f"c_{d} AS {d}" for d in w.dims])
    return f"SELECT {cols}, c_star_mask AS star_mask, c_n AS n, c_pos AS pos, CAST(c_pos AS DOUBLE) / c_n AS prob FROM ({_links(w)}) WHERE p_good"


def children(w: Workload) -> str:
    return f"WITH {ctes(w)} {_children(w)}"


def best_child(w: Workload) -> str:
    of = ", ".join([f"of_{d}" for d in w.dims] + ["of_star_mask"])
    first = ", ".join(f"{d} NULLS FIRST" for d in w.dims)
    return f"WITH {ctes(w)}, k AS ({_children(w)}) SELECT * EXCLUDE (r) FROM (SELECT *, row_number() OVER (PARTITION BY {of} ORDER BY prob DESC, star_mask, {first}) AS r FROM k) WHERE r = 1"


def non_monotone(w: Workload) -> str:
    names = (*w.dims, "star_mask")
    low, mid, high = (", ".join(f"{t}_{c} AS {name}_{c}" for c in names) for t, name in (("a.c", "low"), ("a.p", "mid"), ("b.p", "high")))
    same = " AND ".join(f"a.p_{c} IS NOT DISTINCT FROM b.c_{c}" for c in names)
    return f"WITH {ctes(w)}, l AS ({_links(w)}) SELECT {low}, {mid}, {high} FROM l a JOIN l b ON {same} WHERE a.c_good AND NOT a.p_good AND b.p_good"


def classify_counted(w: Workload) -> str:
    names, same = ", ".join((*w.dims, "star_mask")), " AND ".join(f"g.{c} IS NOT DISTINCT FROM w.{c}" for c in (*w.dims, "star_mask"))
    return f"""WITH {ctes(w)}, g AS ({general(w)}) SELECT {names}, CASE WHEN good AND (star_mask = 0 OR EXISTS (SELECT 1 FROM g WHERE {same})) THEN 'listed' WHEN good THEN 'probable' ELSE 'not_probable' END AS status FROM cells w"""


def classify(w: Workload) -> str:
    names = ", ".join((*w.dims, "star_mask"))
    return f"""WITH {ctes(w)}, g AS ({general(w)}) SELECT {names}, CASE
 WHEN good AND (star_mask = 0 OR NOT EXISTS (SELECT 1 FROM cells a WHERE a.good AND a.star_mask <> w.star_mask AND {_agree(w, 'a', 'w')})) THEN 'listed'
 WHEN NOT live OR NOT EXISTS (SELECT 1 FROM g WHERE {_agree(w, 'g', 'w')}) THEN 'not_probable' ELSE 'candidate' END AS status FROM cells w"""


def threshold_sweep(w: Workload, values: tuple[str, ...]) -> str:
    parts, heads = [], []
    for i, v in enumerate(values):
        heads.append(ctes(w, v, tag=f"_{i}"))
        parts.append(f"SELECT '{v}' AS threshold, (SELECT count(*) FROM cells_{i} WHERE good) AS probable, (SELECT count(*) FROM cells_{i} WHERE good AND star_mask = 0) AS base_probable, (SELECT count(*) FROM ({general(w, f'_{i}')})) AS most_general")
    return "WITH " + ", ".join(heads) + " " + " UNION ALL ".join(parts)


def dimension_sweep(w: Workload, sizes: tuple[int, ...], value: str) -> str:
    parts, heads = [], []
    for k in sizes:
        dims = w.dims[:k]
        sub = Workload(w.name, dims, w.view, w.sql, w.lift, w.population)
        heads.append(ctes(sub, value, False, dims, tag=f"_{k}"))
        parts.append(f"SELECT CAST({k} AS INT) AS dimensions, (SELECT count(*) FROM cells_{k} WHERE good) AS probable, (SELECT count(*) FROM ({general(sub, f'_{k}')})) AS most_general")
    return "WITH " + ", ".join(heads) + " " + " UNION ALL ".join(parts)


def supported(w: Workload, min_n: int) -> str:
    """Most general among cells that reach the bar and hold min_n rows."""
    return f"WITH {ctes(w)}, ok AS (SELECT * FROM cells WHERE good AND n >= {min_n}), g AS ({general(w, source='ok')}) SELECT {cell_columns(w)} FROM g"


def windows(step: str, size: str, closed: bool) -> str:
    """Base cells of events by tumbling (step = size) or sliding windows of whole days or hours."""
    w = WORKLOADS["events"]
    raw = w.sql.replace(" FROM events", ", ts FROM events")
    per = int(Fraction(_hours(size)) / Fraction(_hours(step)))
    start = f"time_bucket(INTERVAL '{step}', ts, TIMESTAMP '1970-01-01') - i * INTERVAL '{step}'"
    late = f" WHERE window_start + INTERVAL '{size}' <= (SELECT max(ts) FROM events) - INTERVAL '1 hour'" if closed else ""
    dims = "dow, k_bucket"
    return f"""WITH raw AS ({raw}), t AS (SELECT {start} AS window_start, {dims}, n, pos FROM raw, range({per}) r(i))
SELECT CAST(window_start AS VARCHAR) AS window_start, {dims}, CAST(sum(n) AS BIGINT) AS n, CAST(sum(pos) AS BIGINT) AS pos FROM t{late} GROUP BY window_start, {dims}"""


def _hours(length: str) -> int:
    n, unit = length.split()
    return int(n) * {"hour": 1, "hours": 1, "day": 24, "days": 24}[unit]
