"""SQL for DuckDB that repeats the engine's results from the raw tables, in its own way: covers without
a walk (a node counts if it meets the box, its parent is not inside, and it is inside or a leaf), alias
tables by comparing running sums, and the same keyed numbers from MD5."""

from __future__ import annotations

from .sources.boxes import LINE_BOXES, grid_bounds

LINES = """lines AS (
  SELECT row_number() OVER (ORDER BY l_orderkey, l_partkey, l_suppkey, l_linenumber, l_quantity, l_extendedprice, l_discount, l_tax, l_returnflag, l_linestatus, l_shipdate) AS pid,
    CAST(round(l_extendedprice * 100) AS BIGINT) AS a0, date_diff('day', DATE '1995-01-01', CAST(l_shipdate AS DATE)) AS a1, CAST(l_quantity AS BIGINT) AS a2,
    CAST(round(l_discount * 100) AS BIGINT) AS a3, CAST(round(l_tax * 100) AS BIGINT) AS a4, l_partkey AS a5, l_suppkey AS a6, CAST(l_linenumber AS BIGINT) AS ln FROM lineitem)"""
P2 = LINES + ", p AS (SELECT pid, a0 AS c0, a1 AS c1, a2 AS w FROM lines)"
ORDERS = "p AS (SELECT o_orderkey AS pid, CAST(round(o_totalprice * 100) AS BIGINT) AS c0, date_diff('day', DATE '1995-01-01', CAST(o_orderdate AS DATE)) AS c1, CAST(coalesce(q, 0) AS BIGINT) AS w FROM orders LEFT JOIN (SELECT l_orderkey, sum(l_quantity) AS q FROM lineitem GROUP BY 1) ON l_orderkey = o_orderkey)"
EVENTS = "p AS (SELECT event_id AS pid, CAST(floor(date_diff('microsecond', TIMESTAMP '2024-01-01 00:00:00', ts) / 1000000) AS BIGINT) AS c0, CAST(round(value * 100) AS BIGINT) AS c1, CAST(json_extract_string(props, '$.k') AS BIGINT) + 1 AS w FROM events)"


def space(d: int) -> str:
    return LINES + ", p AS (SELECT pid, " + ", ".join(f"a{i} AS c{i}" for i in range(d)) + ", ln AS w FROM lines)"


def boxes(bounds: dict, k: int = 1000) -> str:
    d = len(next(iter(bounds.values())))
    names = "qid, " + ", ".join(f"lo{i}, hi{i}" for i in range(d)) + ", k"
    rows = ", ".join("(" + ", ".join(f"CAST({x} AS BIGINT)" for x in (q, *(v for pair in b for v in pair), k)) + ")" for q, b in bounds.items())
    return f"boxes AS (SELECT * FROM (VALUES {rows}) AS t({names}))"


def u(*parts: str) -> str:
    return f"CAST(('0x' || substr(md5(concat_ws('|', {', '.join(parts)})), 1, 13)) AS BIGINT)"


def holds(d: int = 2, p: str = "p", b: str = "boxes") -> str:
    return " AND ".join(f"{p}.c{i} BETWEEN {b}.lo{i} AND {b}.hi{i}" for i in range(d))


def _rel(d: int, n: str, b: str = "boxes") -> tuple[str, str]:
    return " AND ".join(f"{n}.b_lo{i} <= {b}.hi{i} AND {n}.b_hi{i} >= {b}.lo{i}" for i in range(d)), " AND ".join(f"{n}.b_lo{i} >= {b}.lo{i} AND {n}.b_hi{i} <= {b}.hi{i}" for i in range(d))


def _bounds(d: int) -> str:
    return ", ".join(f"min(c{i}) AS b_lo{i}, max(c{i}) AS b_hi{i}" for i in range(d))


def median(leaf: int, d: int = 2, levels: int = 13) -> str:
    out = ["t0 AS (SELECT p.*, CAST(1 AS BIGINT) AS node, CAST(0 AS BIGINT) AS lo, (SELECT count(*) FROM p) AS hi FROM p)"]
    for k in range(levels):
        out.append(f"r{k} AS (SELECT *, row_number() OVER (PARTITION BY node ORDER BY c{k % d}, pid) AS rn, (hi - lo + 1) // 2 AS half FROM t{k})")
        out.append(f"t{k + 1} AS (SELECT pid, {', '.join(f'c{i}' for i in range(d))}, w, CASE WHEN hi - lo <= {leaf} THEN node WHEN rn <= half THEN 2 * node ELSE 2 * node + 1 END AS node, CASE WHEN hi - lo > {leaf} AND rn > half THEN lo + half ELSE lo END AS lo, CASE WHEN hi - lo > {leaf} AND rn <= half THEN lo + half ELSE hi END AS hi FROM r{k})")
    out.append(f"layout AS (SELECT lo + row_number() OVER (PARTITION BY node ORDER BY pid) - 1 AS pos, node AS leaf, pid, {', '.join(f'c{i}' for i in range(d))}, w FROM t{levels})")
    out.append(f"nodes AS (SELECT leaf >> s AS node, (leaf >> s) >> 1 AS parent, CAST(floor(log2((leaf >> s) + 0.5)) AS INTEGER) AS level, min(pos) AS lo, max(pos) + 1 AS hi, CAST(sum(w) AS BIGINT) AS wsum, bool_or(s = 0) AS is_leaf, {_bounds(d)} FROM layout, (SELECT CAST(range AS INTEGER) AS s FROM range({levels + 1})) WHERE leaf >> s > 0 GROUP BY leaf >> s)")
    return ", ".join(out)


def morton(leaf: int, d: int = 2, bits: int = 16) -> str:
    cells = ", ".join(f"((c{i} - (SELECT min(c{i}) FROM p)) * {1 << bits}) // (SELECT max(c{i}) - min(c{i}) + 1 FROM p) AS z{i}" for i in range(d))
    key = " | ".join(f"(((z{i} >> {b}) & 1) << {b * d + d - 1 - i})" for i in range(d) for b in range(bits))
    mark = 1 << (d * bits)
    return f"""cells AS (SELECT p.*, {cells} FROM p), keyed AS (SELECT *, CAST({key} AS BIGINT) AS z FROM cells),
placed AS (SELECT *, row_number() OVER (ORDER BY z, pid) - 1 AS pos FROM keyed),
tree AS (SELECT (z | {mark}) >> (({bits} - v) * {d}) AS node, v AS level, min(pos) AS lo, max(pos) + 1 AS hi, CAST(sum(w) AS BIGINT) AS wsum, {_bounds(d)} FROM placed, (SELECT CAST(range AS INTEGER) AS v FROM range({bits + 1})) GROUP BY 1, 2),
nodes AS (SELECT t.*, t.node >> {d} AS parent, (t.hi - t.lo <= {leaf} OR t.level = {bits}) AS is_leaf FROM tree t LEFT JOIN tree u ON u.node = t.node >> {d} WHERE t.level = 0 OR u.hi - u.lo > {leaf}),
layout AS (SELECT pos, node AS leaf, pid, {', '.join(f'c{i}' for i in range(d))}, w FROM placed JOIN nodes ON is_leaf AND pos >= lo AND pos < hi)"""


def packed(leaf: int, fanout: int = 25) -> str:
    return f"""size AS (SELECT CAST(ceil(count(*) / {leaf}.0) AS BIGINT) AS leaves FROM p), per AS (SELECT leaves, CAST(ceil(sqrt(leaves)) AS BIGINT) AS s FROM size),
slabs AS (SELECT p.*, (row_number() OVER (ORDER BY c0, pid) - 1) // ({leaf} * (SELECT CAST(ceil(leaves / CAST(s AS DOUBLE)) AS BIGINT) FROM per)) AS slab FROM p),
tiles AS (SELECT *, (row_number() OVER (PARTITION BY slab ORDER BY c1, pid) - 1) // {leaf} AS run FROM slabs),
leafed AS (SELECT *, dense_rank() OVER (ORDER BY slab, run) - 1 AS leaf FROM tiles),
layout AS (SELECT row_number() OVER (ORDER BY leaf, pid) - 1 AS pos, leaf, pid, c0, c1, w FROM leafed),
tip AS (SELECT CAST(ceil(round(log((SELECT max(leaf) + 1 FROM leafed)) / log({fanout}), 9)) AS INTEGER) AS top),
ups AS (SELECT l.*, CAST(v.range AS BIGINT) AS up, top FROM layout l, tip, range(0, 8) v WHERE v.range <= top),
nodes AS (SELECT up * {1 << 40} + leaf // CAST(pow({fanout}, up) AS BIGINT) AS node, any_value(CASE WHEN up < top THEN (up + 1) * {1 << 40} + leaf // CAST(pow({fanout}, up + 1) AS BIGINT) ELSE -1 END) AS parent, any_value(CAST(top - up AS INTEGER)) AS level, min(pos) AS lo, max(pos) + 1 AS hi, CAST(sum(w) AS BIGINT) AS wsum, bool_or(up = 0) AS is_leaf, {_bounds(2)} FROM ups GROUP BY 1)"""


def cover(d: int = 2) -> str:
    meets, inside = _rel(d, "n")
    _, above = _rel(d, "q")
    return f"cover AS (SELECT qid, n.node, n.lo, n.hi, n.wsum, ({inside}) AS interior FROM boxes JOIN nodes n ON {meets} LEFT JOIN nodes q ON q.node = n.parent WHERE NOT coalesce({above}, false) AND (({inside}) OR n.is_leaf))"


def alias(name: str, items: str, grp: str, item: str, w: str) -> str:
    """CTEs that end in <name>(grp, slot, slots, total, own, item, alias)."""
    return f"""{name}_a AS (SELECT {grp} AS grp, {item} AS item, CAST({w} AS BIGINT) AS w, row_number() OVER (PARTITION BY {grp} ORDER BY {item}) - 1 AS slot, count(*) OVER (PARTITION BY {grp}) AS slots, CAST(sum({w}) OVER (PARTITION BY {grp}) AS BIGINT) AS total FROM {items}),
{name}_b AS (SELECT *, w * slots AS sc, w * slots <= total AS light, abs(total - w * slots) AS gap FROM {name}_a WHERE total > 0),
{name}_c AS (SELECT *, CAST(sum(gap) OVER (PARTITION BY grp, light ORDER BY slot) AS BIGINT) AS e FROM {name}_b),
{name}_l AS (SELECT l.grp, l.slot, min_by(h.item, h.slot) AS alias FROM {name}_c l JOIN {name}_c h ON h.grp = l.grp AND NOT h.light AND h.e > l.e - l.gap WHERE l.light AND l.gap > 0 GROUP BY 1, 2),
{name}_h AS (SELECT h.grp, h.slot, any_value(l.e) AS over, min_by(n.item, n.slot) AS alias FROM {name}_c h JOIN {name}_c l ON l.grp = h.grp AND l.light AND l.e - l.gap < h.e AND h.e < l.e JOIN {name}_c n ON n.grp = h.grp AND NOT n.light AND n.slot > h.slot WHERE NOT h.light GROUP BY 1, 2),
{name} AS (SELECT c.grp, c.slot, c.slots, c.total, CASE WHEN light THEN sc WHEN h.over IS NOT NULL THEN c.total - (h.over - c.e) ELSE c.total END AS own, c.item, coalesce(l.alias, h.alias, c.item) AS alias
  FROM {name}_c c LEFT JOIN {name}_l l ON l.grp = c.grp AND l.slot = c.slot LEFT JOIN {name}_h h ON h.grp = c.grp AND h.slot = c.slot)"""


def drawn(name: str, rows: str, table: str, grp: str, purpose: str, seed: int = 1) -> str:
    """rows (with qid, j and the group) plus the item that the table gives."""
    return f"""{name}_s AS (SELECT r.*, {u(f"'{seed}'", f"'{purpose}s'", 'r.qid', 'r.j')} % s.slots AS cell_at FROM {rows} r JOIN (SELECT DISTINCT grp, slots FROM {table}) s ON s.grp = r.{grp}),
{name} AS (SELECT r.* EXCLUDE (cell_at), CASE WHEN {u(f"'{seed}'", f"'{purpose}c'", 'r.qid', 'r.j')} % t.total < t.own THEN t.item ELSE t.alias END AS item FROM {name}_s r JOIN {table} t ON t.grp = r.{grp} AND t.slot = r.cell_at)"""


def stream(factor: int = 60, d: int = 2) -> str:
    return f"js AS (SELECT qid, k, unnest(range(0, k * {factor} + 200)) AS j, {', '.join(f'lo{i}, hi{i}' for i in range(d))} FROM boxes)"


ACCEPTED = """first_k AS (SELECT *, row_number() OVER (PARTITION BY qid ORDER BY j) - 1 AS draw, j - lag(j, 1, -1) OVER (PARTITION BY qid ORDER BY j) AS tries FROM accepted),
draws AS (SELECT qid, draw, pid, c0, c1, w, tries FROM first_k WHERE draw < k)"""


def uniform(merge: bool = False, d: int = 2) -> str:
    """CTEs up to draws(qid, draw, pid, c*, w, tries) of uniform draws over layout, nodes and boxes."""
    runs = merged() if merge else "runs AS (SELECT qid, lo, hi, interior FROM cover)"
    c = ", ".join(f"c{i}" for i in range(d))
    return ", ".join([cover(d), runs, alias("top", "(SELECT qid, lo, hi - lo AS m FROM runs)", "qid", "lo", "m"), stream(60, d), drawn("pick", "js", "top", "qid", "run"),
        f"spot AS (SELECT k.*, r.interior, r.lo + {u(_SEED, chr(39) + 'place' + chr(39), 'k.qid', 'k.j')} % (r.hi - r.lo) AS pos FROM pick k JOIN runs r ON r.qid = k.qid AND r.lo = k.item)",
        f"accepted AS (SELECT s.qid, s.j, s.k, l.pid, {', '.join(f'l.c{i}' for i in range(d))}, l.w FROM spot s JOIN layout l USING (pos) WHERE s.interior OR ({holds(d, 'l', 's')}))", ACCEPTED.replace("c0, c1", c)])


def cdf() -> str:
    return ", ".join([cover(), "runs AS (SELECT qid, lo, hi, interior, sum(hi - lo) OVER (PARTITION BY qid ORDER BY lo) - (hi - lo) AS before, sum(hi - lo) OVER (PARTITION BY qid) AS mass FROM cover)", stream(),
        f"target AS (SELECT js.*, {u(chr(39) + '1' + chr(39), chr(39) + 'run' + chr(39), 'js.qid', 'js.j')} % m.mass AS t FROM js JOIN (SELECT qid, CAST(any_value(mass) AS BIGINT) AS mass FROM runs GROUP BY qid) m USING (qid))",
        "spot AS (SELECT t.*, r.interior, CAST(r.lo + t.t - r.before AS BIGINT) AS pos FROM target t JOIN runs r ON r.qid = t.qid AND t.t >= r.before AND t.t < r.before + r.hi - r.lo)",
        "accepted AS (SELECT s.qid, s.j, s.k, l.pid, l.c0, l.c1, l.w FROM spot s JOIN layout l USING (pos) WHERE s.interior OR (l.c0 BETWEEN s.lo0 AND s.hi0 AND l.c1 BETWEEN s.lo1 AND s.hi1))", ACCEPTED])


def scan() -> str:
    return ", ".join([cover(), "singles AS (SELECT c.qid, l.pos AS item, l.pos + 1 AS upto FROM cover c JOIN layout l ON l.leaf = c.node JOIN boxes ON boxes.qid = c.qid WHERE NOT c.interior AND " + holds(2, "l") + ")",
        "mixed AS (SELECT qid, lo AS item, hi AS upto, hi - lo AS m FROM cover WHERE interior UNION ALL SELECT qid, item, upto, 1 FROM singles)", alias("top", "mixed", "qid", "item", "m"),
        "js AS (SELECT qid, k, unnest(range(0, k)) AS j FROM boxes)", drawn("pick", "js", "top", "qid", "run"),
        f"draws AS (SELECT k.qid, k.j AS draw, l.pid, l.c0, l.c1, l.w, 1 AS tries FROM pick k JOIN mixed r ON r.qid = k.qid AND r.item = k.item JOIN layout l ON l.pos = r.item + {u(chr(39) + '1' + chr(39), chr(39) + 'place' + chr(39), 'k.qid', 'k.j')} % (r.upto - r.item))"])


def combined(levels: int) -> str:
    out = [cover(), "runs AS (SELECT * FROM cover WHERE wsum > 0)", alias("top", "runs", "qid", "lo", "wsum"), alias("kid", "(SELECT parent, node, wsum FROM nodes WHERE level > 0)", "parent", "node", "wsum"), alias("pts", "layout", "leaf", "pos", "w"), stream(), drawn("pick", "js", "top", "qid", "run"),
           "d0 AS (SELECT k.* EXCLUDE (item), r.node, r.interior FROM pick k JOIN runs r ON r.qid = k.qid AND r.lo = k.item)"]
    for v in range(levels):
        out.append(f"e{v} AS (SELECT d.*, {u(chr(39) + '1' + chr(39), chr(39) + f'child{v}' + chr(39), 'd.qid', 'd.j')} % s.slots AS cell_at FROM d{v} d LEFT JOIN (SELECT DISTINCT grp, slots FROM kid) s ON s.grp = d.node)")
        out.append(f"d{v + 1} AS (SELECT d.* EXCLUDE (cell_at, node), CASE WHEN t.item IS NULL THEN d.node WHEN {u(chr(39) + '1' + chr(39), chr(39) + f'coin{v}' + chr(39), 'd.qid', 'd.j')} % t.total < t.own THEN t.item ELSE t.alias END AS node FROM e{v} d LEFT JOIN kid t ON t.grp = d.node AND t.slot = d.cell_at)")
    out.append(f"f AS (SELECT d.*, {u(chr(39) + '1' + chr(39), chr(39) + 'leaf' + chr(39), 'd.qid', 'd.j')} % s.slots AS cell_at FROM d{levels} d JOIN (SELECT DISTINCT grp, slots FROM pts) s ON s.grp = d.node)")
    out.append(f"spot AS (SELECT f.*, CASE WHEN {u(chr(39) + '1' + chr(39), chr(39) + 'leafcoin' + chr(39), 'f.qid', 'f.j')} % t.total < t.own THEN t.item ELSE t.alias END AS pos FROM f JOIN pts t ON t.grp = f.node AND t.slot = f.cell_at)")
    out.append("accepted AS (SELECT s.qid, s.j, s.k, l.pid, l.c0, l.c1, l.w FROM spot s JOIN layout l USING (pos) WHERE s.interior OR (l.c0 BETWEEN s.lo0 AND s.hi0 AND l.c1 BETWEEN s.lo1 AND s.hi1))")
    return ", ".join([*out, ACCEPTED])


def cumulative() -> str:
    return ", ".join([cover(), "runs AS (SELECT * FROM cover WHERE wsum > 0)", alias("top", "runs", "qid", "lo", "wsum"), stream(), drawn("pick", "js", "top", "qid", "run"),
        "run_w AS (SELECT *, sum(w) OVER (ORDER BY pos) AS upto FROM layout)",
        f"target AS (SELECT k.*, r.interior, CAST(b.upto - b.w + {u(chr(39) + '1' + chr(39), chr(39) + 'weight' + chr(39), 'k.qid', 'k.j')} % r.wsum AS BIGINT) AS t FROM pick k JOIN runs r ON r.qid = k.qid AND r.lo = k.item JOIN run_w b ON b.pos = r.lo)",
        "spot AS (SELECT t.*, l.pid, l.c0, l.c1, l.w FROM target t ASOF JOIN (SELECT *, upto - w AS start FROM run_w WHERE w > 0) l ON t.t >= l.start)",
        "accepted AS (SELECT * FROM spot s WHERE s.interior OR (s.c0 BETWEEN s.lo0 AND s.hi0 AND s.c1 BETWEEN s.lo1 AND s.hi1))", ACCEPTED])


def ranged(weighted: bool) -> str:
    held = "held AS (SELECT qid, pos, l.w FROM layout l JOIN boxes ON " + holds(2, "l") + ")"
    if weighted:
        return ", ".join([held, alias("top", "held", "qid", "pos", "w"), "js AS (SELECT qid, k, unnest(range(0, k)) AS j FROM boxes)", drawn("pick", "js", "top", "qid", "range"), "draws AS (SELECT qid, j AS draw, pid, c0, c1, l.w, 1 AS tries FROM pick JOIN layout l ON l.pos = item)"])
    return ", ".join([held, "num AS (SELECT *, row_number() OVER (PARTITION BY qid ORDER BY pos) - 1 AS n, count(*) OVER (PARTITION BY qid) AS m FROM held)", "js AS (SELECT qid, k, unnest(range(0, k)) AS j FROM boxes)",
        f"pick AS (SELECT js.*, {u(chr(39) + '1' + chr(39), chr(39) + 'range' + chr(39), 'js.qid', 'js.j')} % s.m AS n FROM js JOIN (SELECT DISTINCT qid, m FROM num) s USING (qid))",
        "draws AS (SELECT pick.qid, j AS draw, pid, c0, c1, l.w, 1 AS tries FROM pick JOIN num ON num.qid = pick.qid AND num.n = pick.n JOIN layout l ON l.pos = num.pos)"])


def q(*parts: str, tail: str) -> str:
    return "WITH " + ", ".join(parts).replace(" AS (SELECT", " AS MATERIALIZED (SELECT") + " " + tail


def steps_down(levels: int) -> list[str]:
    """CTEs d1 .. d<levels> and f, spot: from d0 (with node) by the child tables kid to a leaf, by pts to pos."""
    out = []
    for v in range(levels):
        out.append(f"e{v} AS (SELECT d.*, {u(_SEED, chr(39) + f'child{v}' + chr(39), 'd.qid', 'd.j')} % s.slots AS cell_at FROM d{v} d LEFT JOIN (SELECT DISTINCT grp, slots FROM kid) s ON s.grp = d.node)")
        out.append(f"d{v + 1} AS (SELECT d.* EXCLUDE (cell_at, node), CASE WHEN t.item IS NULL THEN d.node WHEN {u(_SEED, chr(39) + f'coin{v}' + chr(39), 'd.qid', 'd.j')} % t.total < t.own THEN t.item ELSE t.alias END AS node FROM e{v} d LEFT JOIN kid t ON t.grp = d.node AND t.slot = d.cell_at)")
    out.append(f"f AS (SELECT d.*, {u(_SEED, chr(39) + 'leaf' + chr(39), 'd.qid', 'd.j')} % s.slots AS cell_at FROM d{levels} d LEFT JOIN (SELECT DISTINCT grp, slots FROM pts) s ON s.grp = d.node)")
    out.append(f"spot AS (SELECT f.*, CASE WHEN t.item IS NULL THEN NULL WHEN {u(_SEED, chr(39) + 'leafcoin' + chr(39), 'f.qid', 'f.j')} % t.total < t.own THEN t.item ELSE t.alias END AS pos FROM f LEFT JOIN pts t ON t.grp = f.node AND t.slot = f.cell_at)")
    return out


def weighted_scan(levels: int) -> str:
    """Up to draws: whole runs and single boundary points by weight, runs walked down to a point."""
    return ", ".join([cover(), "mixed AS (SELECT qid, lo AS item, wsum AS m, node FROM cover WHERE interior AND wsum > 0 UNION ALL SELECT c.qid, l.pos, l.w, NULL FROM cover c JOIN layout l ON l.leaf = c.node JOIN boxes ON boxes.qid = c.qid WHERE NOT c.interior AND c.wsum > 0 AND " + holds(2, "l") + ")",
        alias("top", "mixed", "qid", "item", "m"), alias("kid", "(SELECT parent, node, wsum FROM nodes WHERE level > 0)", "parent", "node", "wsum"), alias("pts", "layout", "leaf", "pos", "w"),
        "js AS (SELECT qid, k, unnest(range(0, k)) AS j FROM boxes)", drawn("pick", "js", "top", "qid", "run"), "d0 AS (SELECT k.*, r.node FROM pick k JOIN mixed r ON r.qid = k.qid AND r.item = k.item)", *steps_down(levels),
        "draws AS (SELECT s.qid, s.j AS draw, l.pid, l.c0, l.c1, l.w, 1 AS tries FROM spot s JOIN layout l ON l.pos = coalesce(s.pos, s.item))"])


def merged() -> str:
    """Neighbouring runs of one kind of a cover as one run."""
    return "broken AS (SELECT *, CASE WHEN lag(hi) OVER w = lo AND lag(interior) OVER w = interior THEN 0 ELSE 1 END AS new FROM cover WINDOW w AS (PARTITION BY qid ORDER BY lo)), numbered AS (SELECT *, sum(new) OVER (PARTITION BY qid ORDER BY lo) AS run FROM broken), runs AS (SELECT qid, min(lo) AS lo, max(hi) AS hi, bool_and(interior) AS interior FROM numbered GROUP BY qid, run)"


def descent(levels: int, weighted: bool, start: str) -> str:
    """Up to draws: candidates walked from the start node by counts or weights, refused once they leave the box."""
    mass = "wsum" if weighted else "hi - lo"
    met = _rel(2, "n", "d")[0]
    out = [alias("kid", f"(SELECT parent, node, {mass} AS m FROM nodes WHERE level > 0)", "parent", "node", "m"), stream()]
    if weighted:
        out.append(alias("pts", "layout", "leaf", "pos", "w"))
    if start == "lca":
        out.append("met AS (SELECT qid, n.node, n.level FROM boxes JOIN nodes n ON " + _rel(2, "n")[0] + "), alone AS (SELECT qid, level, min(node) AS node, count(*) AS c FROM met GROUP BY 1, 2), begins AS (SELECT qid, node FROM (SELECT *, bool_and(c = 1) OVER (PARTITION BY qid ORDER BY level) AS ok FROM alone) WHERE ok QUALIFY row_number() OVER (PARTITION BY qid ORDER BY level DESC) = 1)")
    else:
        out.append("begins AS (SELECT qid, node FROM boxes, nodes WHERE level = 0)")
    out.append("d0 AS (SELECT js.*, b.node FROM js JOIN begins b USING (qid))")
    for v in range(levels):
        out.append(f"e{v} AS (SELECT d.*, {u(_SEED, chr(39) + f'child{v}' + chr(39), 'd.qid', 'd.j')} % s.slots AS cell_at FROM d{v} d LEFT JOIN (SELECT DISTINCT grp, slots FROM kid) s ON s.grp = d.node WHERE d.node IS NOT NULL)")
        out.append(f"g{v} AS (SELECT d.* EXCLUDE (cell_at, node), CASE WHEN t.item IS NULL THEN d.node WHEN {u(_SEED, chr(39) + f'coin{v}' + chr(39), 'd.qid', 'd.j')} % t.total < t.own THEN t.item ELSE t.alias END AS node FROM e{v} d LEFT JOIN kid t ON t.grp = d.node AND t.slot = d.cell_at)")
        out.append(f"d{v + 1} AS (SELECT d.* FROM g{v} d JOIN nodes n ON n.node = d.node AND {met})")
    if weighted:
        out.append(drawn("spot_p", f"(SELECT * FROM d{levels})", "pts", "node", "leaf"))
        out.append("spot AS (SELECT * EXCLUDE (item), item AS pos FROM spot_p)")
    else:
        out.append(f"spot AS (SELECT d.*, n.lo + {u(_SEED, chr(39) + 'leaf' + chr(39), 'd.qid', 'd.j')} % (n.hi - n.lo) AS pos FROM d{levels} d JOIN nodes n ON n.node = d.node)")
    out.append("accepted AS (SELECT s.qid, s.j, s.k, l.pid, l.c0, l.c1, l.w FROM spot s JOIN layout l USING (pos) WHERE l.c0 BETWEEN s.lo0 AND s.hi0 AND l.c1 BETWEEN s.lo1 AND s.hi1)")
    return ", ".join([*out, ACCEPTED])


def dyadic(table: str, spans: str, rows: str, levels: int = 20) -> str:
    """Up to spot(.., pos): rows (qid, j, run) drawn by weight from the positions [s, t) of their run in spans (run, s, t)."""
    out = [f"halves AS (SELECT CAST(v AS INTEGER) AS level, pos >> CAST(v AS BIGINT) AS block, CAST(sum(w) AS BIGINT) AS wsum FROM {table}, range(0, {levels + 1}) r(v) GROUP BY 1, 2)",
        f"cut AS (SELECT run, s, t, CAST(v AS INTEGER) AS level, CAST(1 AS BIGINT) << CAST(v AS BIGINT) AS size FROM {spans}, range(0, {levels + 1}) r(v))",
        "ab AS (SELECT run, level, (s + size - 1) // size AS a, t // size AS b FROM cut)",
        "piece AS (SELECT run, level, a AS block FROM ab WHERE a < b AND a % 2 = 1 UNION SELECT run, level, b - 1 FROM ab WHERE a < b AND b % 2 = 1)",
        "heavy AS (SELECT run, CAST(level AS BIGINT) * (CAST(1 AS BIGINT) << 48) + block AS id, wsum FROM piece JOIN halves USING (level, block))",
        alias("part", "heavy", "run", "id", "wsum"), drawn("chosen", rows, "part", "run", "piece"),
        f"w{levels} AS (SELECT * EXCLUDE (item), CAST(item >> 48 AS INTEGER) AS level, item & ((CAST(1 AS BIGINT) << 48) - 1) AS block FROM chosen)"]
    for v in range(levels, 0, -1):
        out.append(f"w{v - 1} AS (SELECT w.* EXCLUDE (level, block), CASE WHEN w.level = {v} THEN {v - 1} ELSE w.level END AS level, CASE WHEN w.level <> {v} THEN w.block WHEN {u(_SEED, chr(39) + f'half{v}' + chr(39), 'w.qid', 'w.j')} % h.wsum < coalesce(x.wsum, 0) THEN w.block * 2 ELSE w.block * 2 + 1 END AS block FROM w{v} w LEFT JOIN halves h ON w.level = {v} AND h.level = {v} AND h.block = w.block LEFT JOIN halves x ON w.level = {v} AND x.level = {v - 1} AND x.block = w.block * 2)")
    return ", ".join([*out, "spot AS (SELECT * EXCLUDE (level, block), block AS pos FROM w0)"])


def per_node(table: str) -> str:
    """Up to spot: as dyadic, with an alias table over all points of the chosen piece."""
    head = dyadic(table, "ends", "js").split(", w19 AS")[0]
    return ", ".join([head, f"named AS (SELECT qid, j, CAST(level AS BIGINT) * (CAST(1 AS BIGINT) << 48) + block AS g FROM w20), used AS (SELECT DISTINCT g FROM named), member AS (SELECT v * (CAST(1 AS BIGINT) << 48) + (pos >> v) AS g, pos, w FROM {table}, range(0, 21) r(v) WHERE v * (CAST(1 AS BIGINT) << 48) + (pos >> v) IN (SELECT g FROM used))",
        alias("inner_t", "member", "g", "pos", "w"), drawn("got", "named", "inner_t", "g", "point"), "spot AS (SELECT qid, j, item AS pos FROM got)"])


def dual_scan() -> str:
    """Up to draws: whole runs and single boundary points by weight, places in runs by the dyadic tree."""
    return ", ".join([cover(), "mixed AS (SELECT qid, lo AS item, hi AS upto, wsum AS m, node FROM cover WHERE interior AND wsum > 0 UNION ALL SELECT c.qid, l.pos, l.pos + 1, l.w, NULL FROM cover c JOIN layout l ON l.leaf = c.node JOIN boxes ON boxes.qid = c.qid WHERE NOT c.interior AND c.wsum > 0 AND " + holds(2, "l") + ")",
        alias("top", "mixed", "qid", "item", "m"), "js AS (SELECT qid, k, unnest(range(0, k)) AS j FROM boxes)", drawn("pick", "js", "top", "qid", "run"),
        "found AS (SELECT k.qid, k.j, k.item, r.upto, r.node FROM pick k JOIN mixed r ON r.qid = k.qid AND r.item = k.item)", "rows AS (SELECT qid, j, concat_ws(':', item, upto) AS run FROM found WHERE node IS NOT NULL)",
        "spans AS (SELECT DISTINCT concat_ws(':', item, upto) AS run, item AS s, upto AS t FROM mixed WHERE node IS NOT NULL)", dyadic("layout", "spans", "rows"),
        "places AS (SELECT qid, j, pos FROM spot UNION ALL SELECT qid, j, item FROM found WHERE node IS NULL)", "draws AS (SELECT s.qid, s.j AS draw, l.pid, l.c0, l.c1, l.w, 1 AS tries FROM places s JOIN layout l USING (pos))"])


def dual() -> str:
    """Up to draws: a run by weight, a place in it by the dyadic tree."""
    return ", ".join([cover(), "runs AS (SELECT * FROM cover WHERE wsum > 0)", alias("top", "runs", "qid", "lo", "wsum"), stream(20), drawn("pick", "js", "top", "qid", "run"),
        "rows AS (SELECT k.* EXCLUDE (item), r.interior, concat_ws(':', r.lo, r.hi) AS run FROM pick k JOIN runs r ON r.qid = k.qid AND r.lo = k.item)", "spans AS (SELECT DISTINCT concat_ws(':', lo, hi) AS run, lo AS s, hi AS t FROM runs)",
        dyadic("layout", "spans", "rows"),
        "accepted AS (SELECT s.qid, s.j, s.k, l.pid, l.c0, l.c1, l.w FROM spot s JOIN layout l USING (pos) WHERE s.interior OR (l.c0 BETWEEN s.lo0 AND s.hi0 AND l.c1 BETWEEN s.lo1 AND s.hi1))", ACCEPTED])


_SEED = "'1'"


DRAWS = "SELECT qid, draw, pid, c0, c1, w, CAST(tries AS BIGINT) AS tries FROM draws"
LINE = boxes(LINE_BOXES, 20)
GRID = boxes(grid_bounds())
