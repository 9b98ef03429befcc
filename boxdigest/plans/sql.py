"""SQL of the engine's methods for another engine (DuckDB), used to check results.

Every function returns CTEs (without WITH) or a query; the text is unrolled over levels and
bits, so that it depends on parameters alone.
"""

from __future__ import annotations

import re

from boxdigest.curve import sql_hilbert
from boxdigest.planes import PLANES

MEET = "{n}.xlo <= {q}.qxhi AND {n}.xhi >= {q}.qxlo AND {n}.ylo <= {q}.qyhi AND {n}.yhi >= {q}.qylo"
CLIP = "greatest(xlo, qxlo) AS xlo, greatest(ylo, qylo) AS ylo, least(xhi, qxhi) AS xhi, least(yhi, qyhi) AS yhi"
INSIDE = "(xlo >= qxlo AND xhi <= qxhi AND ylo >= qylo AND yhi <= qyhi)"
LEVELS = 8


def points(plane: str) -> str:
    return f"pts AS ({PLANES[plane].sql()})"


def windows(boxes: list[tuple[float, float, float, float]]) -> str:
    rows = ", ".join(f"({i}, {', '.join(f'CAST({v!r} AS DOUBLE)' for v in map(float, b))})" for i, b in enumerate(boxes))
    return f"wins AS (SELECT CAST(c0 AS BIGINT) AS query_id, c1 AS qxlo, c2 AS qylo, c3 AS qxhi, c4 AS qyhi FROM (VALUES {rows}) t(c0, c1, c2, c3, c4))"


def held(plane: str, boxes) -> str:
    return (
        f"{points(plane)},\n{windows(boxes)},\n"
        "held AS (SELECT * FROM pts JOIN wins ON x BETWEEN qxlo AND qxhi AND y BETWEEN qylo AND qyhi)"
    )


def grid(side: int, source: str = "held") -> str:
    cell = lambda v, lo, hi: f"least(floor(({v} - {lo}) / ({hi} - {lo}) * {side}), {side - 1})"
    return (
        f"grid AS (SELECT query_id, CAST({cell('x', 'qxlo', 'qxhi')} * {side} + {cell('y', 'qylo', 'qyhi')} AS INTEGER) AS box_no, "
        "min(x) AS xlo, min(y) AS ylo, max(x) AS xhi, max(y) AS yhi, CAST(count(*) AS DOUBLE) AS cnt, TRUE AS is_exact "
        f"FROM {source} GROUP BY ALL)"
    )


def line_program(line: str, k: int | str) -> str:
    """CTEs dp(grp, j, i, loss, start) and runs(grp, j, first, last) of a line (grp, i, p, w, n); w sums up to i.

    k is a number, or a column of the line that is the same for a whole group.
    """
    most = k if isinstance(k, int) else f"t.{k}"
    return f"""
dp AS (
  SELECT grp, 1 AS j, i, w * (p - p0) AS loss, CAST(1 AS BIGINT) AS start
  FROM (SELECT *, first_value(p) OVER (PARTITION BY grp ORDER BY i) AS p0 FROM {line})
  UNION ALL
  SELECT grp, j, i, b.loss, b.start FROM (
    SELECT d.grp AS grp, d.j + 1 AS j, e.i AS i,
      min(struct_pack(loss := d.loss + (e.w - t.w) * (e.p - s.p), start := d.i + 1)) AS b
    FROM dp d JOIN {line} t ON t.grp = d.grp AND t.i = d.i
      JOIN {line} s ON s.grp = d.grp AND s.i = d.i + 1
      JOIN {line} e ON e.grp = d.grp AND e.i > d.i
    WHERE d.j < {most} AND d.i >= d.j GROUP BY d.grp, d.j, e.i)),
{line_runs(line, k)}"""


def line_runs(line: str, k: int | str, name: str = "runs") -> str:
    """The CTE of the best k runs, read back from dp."""
    most = k if isinstance(k, int) else f"max({k})"
    return f"""{name} AS (
  SELECT d.grp, d.j, d.start AS first, d.i AS last FROM dp d JOIN (SELECT grp, max(i) AS n, {most} AS most FROM {line} GROUP BY grp) m
    ON m.grp = d.grp AND d.i = m.n AND d.j = least(m.most, m.n)
  UNION ALL
  SELECT d.grp, d.j, d.start, d.i FROM {name} r JOIN dp d ON d.grp = r.grp AND d.j = r.j - 1 AND d.i = r.first - 1)"""


def all_runs(line: str) -> str:
    """The CTE every_k(grp, k, j, first, last): the best runs for each number k of them (dp must hold all layers)."""
    return f"""every_k AS (
  SELECT d.grp, d.j AS k, d.j, d.start AS first, d.i AS last FROM dp d JOIN (SELECT grp, max(i) AS n FROM {line} GROUP BY grp) m ON m.grp = d.grp AND d.i = m.n
  UNION ALL
  SELECT d.grp, r.k, d.j, d.start, d.i FROM every_k r JOIN dp d ON d.grp = r.grp AND d.j = r.j - 1 AND d.i = r.first - 1)"""


def renamed(ctes: str) -> str:
    """The key CTEs under names of their own (a pyramid's CTEs have used the plain ones)."""
    return re.sub(r"\b(h\d+|b\d+|keyed)\b", r"c\1", ctes)


def curve_lines(items: str, keep: str = "") -> str:
    """CTEs heavy, ckeyed, cells and line(grp, i, p, w, box, m, e) of items (query_id, box, weight, is_exact), by their centres' keys."""
    kept = "".join(f", {c}" for c in keep.split())
    return (
        f"heavy AS (SELECT *, (xlo + xhi) / 2 AS x, (ylo + yhi) / 2 AS y FROM {items} WHERE weight > 0),\n{renamed(sql_hilbert('heavy', 16))},\n"
        f"cells AS (SELECT query_id AS grp, key{kept}, min(xlo) AS xlo, min(ylo) AS ylo, max(xhi) AS xhi, max(yhi) AS yhi, sum(weight) AS m, bool_and(is_exact) AS e FROM ckeyed GROUP BY ALL),\n"
        f"line AS (SELECT grp, row_number() OVER (PARTITION BY grp ORDER BY key) AS i, key AS p, sum(m) OVER (PARTITION BY grp ORDER BY key) AS w{kept}, xlo, ylo, xhi, yhi, m, e FROM cells)"
    )


def run_boxes(runs: str = "runs", extra: str = "") -> str:
    return (
        f"SELECT {extra} l.grp AS query_id, CAST(r.j - 1 AS INTEGER) AS box_no, min(xlo) AS xlo, min(ylo) AS ylo, max(xhi) AS xhi, max(yhi) AS yhi, round(sum(m), 6) AS cnt, bool_and(e) AS is_exact "
        f"FROM {runs} r JOIN line l ON l.grp = r.grp AND l.i BETWEEN r.first AND r.last GROUP BY l.grp, r.j"
    )


def few_boxes(k: int | str) -> str:
    """Items of queries that have at most k of them: a box each, in the order of corners and weight."""
    return (
        "SELECT query_id, CAST(row_number() OVER (PARTITION BY query_id ORDER BY xlo, ylo, xhi, yhi, weight) - 1 AS INTEGER) AS box_no, xlo, ylo, xhi, yhi, round(weight, 6) AS cnt, is_exact "
        f"FROM heavy QUALIFY count(*) OVER (PARTITION BY query_id) <= {k}"
    )


def digest_boxes(k: int | str) -> str:
    """The digest of heavy items by curve grouping: runs, or the items themselves where these are at most k."""
    return (
        f"SELECT query_id, box_no, xlo, ylo, xhi, yhi, cnt, is_exact FROM ({run_boxes()}) WHERE query_id IN (SELECT query_id FROM heavy GROUP BY query_id HAVING count(*) > {k if isinstance(k, int) else f'max({k})'})\n"
        f"UNION ALL {few_boxes(k)}"
    )


def minskew(cells: str, grid: int, k: int) -> str:
    """CTEs splits and buckets(query_id, no, a, b, c, d) of a min-skew histogram over grid cells (query_id, gx, gy, f)."""
    inside = "x.gx >= u.q.a AND x.gx < u.q.b AND x.gy >= u.q.c AND x.gy < u.q.d"
    return f"""
lines AS (SELECT axis, cut FROM (VALUES (0), (1)) t(axis), range(1, {grid}) r(cut)),
splits AS (
  SELECT DISTINCT query_id, 1 AS n, [struct_pack(a := CAST(0 AS BIGINT), b := CAST({grid} AS BIGINT), c := CAST(0 AS BIGINT), d := CAST({grid} AS BIGINT))] AS held FROM {cells}
  UNION ALL
  SELECT query_id, n + 1, list_concat(list_concat(held[1 : best.no - 1], CASE WHEN best.axis = 0
      THEN [struct_pack(a := held[best.no].a, b := best.cut, c := held[best.no].c, d := held[best.no].d), struct_pack(a := best.cut, b := held[best.no].b, c := held[best.no].c, d := held[best.no].d)]
      ELSE [struct_pack(a := held[best.no].a, b := held[best.no].b, c := held[best.no].c, d := best.cut), struct_pack(a := held[best.no].a, b := held[best.no].b, c := best.cut, d := held[best.no].d)] END),
    held[best.no + 1 :])
  FROM (
    SELECT query_id, n, held, min(struct_pack(worse := -round(fall, 5), no := no, axis := axis, cut := cut)) AS best FROM (
      SELECT query_id, n, held, no, axis, cut,
        low * low / (CASE WHEN axis = 0 THEN (cut - q.a) * (q.d - q.c) ELSE (q.b - q.a) * (cut - q.c) END)
        + (one - low) * (one - low) / (CASE WHEN axis = 0 THEN (q.b - cut) * (q.d - q.c) ELSE (q.b - q.a) * (q.d - cut) END)
        - one * one / ((q.b - q.a) * (q.d - q.c)) AS fall
      FROM (
        SELECT u.query_id AS query_id, u.n AS n, u.held AS held, u.no AS no, u.q AS q, t.axis AS axis, t.cut AS cut,
          coalesce(sum(f) FILTER (WHERE CASE WHEN t.axis = 0 THEN gx ELSE gy END < t.cut), 0) AS low, sum(f) AS one
        FROM (SELECT query_id, n, held, no, held[no] AS q FROM splits, range(1, {k} + 1) r(no) WHERE no <= len(held) AND n < {k}) u
          JOIN lines t ON CASE WHEN t.axis = 0 THEN t.cut > u.q.a AND t.cut < u.q.b ELSE t.cut > u.q.c AND t.cut < u.q.d END
          JOIN {cells} x ON x.query_id = u.query_id AND {inside}
        GROUP BY u.query_id, u.n, u.held, u.no, u.q, t.axis, t.cut)) GROUP BY query_id, n, held)
  WHERE best.worse < 0),
buckets AS (SELECT query_id, no, held[no].a AS a, held[no].b AS b, held[no].c AS c, held[no].d AS d
  FROM (SELECT query_id, arg_max(held, n) AS held FROM splits GROUP BY query_id), range(1, {k} + 1) r(no) WHERE no <= len(held))"""


def centred(n: int, settings: list[tuple[int, float, float]]) -> str:
    """CTEs picks and wins (query_id, j, k, alpha, side, window, want): windows around leaf pages at evenly spread ranks, for each setting."""
    rows = ", ".join(f"({k}, CAST({alpha!r} AS DOUBLE), CAST({side!r} AS DOUBLE))" for k, alpha, side in settings)
    return (
        f"picks AS (SELECT j, xlo + xhi AS sx, ylo + yhi AS sy FROM (SELECT *, row_number() OVER (ORDER BY node_id) - 1 AS r, count(*) OVER () AS m FROM nodes WHERE level = 0), range(0, {n}) t(j) "
        f"WHERE r = (2 * j + 1) * m // {2 * n}),\n"
        f"wins AS (SELECT CAST(row_number() OVER (ORDER BY s.side, s.k, s.alpha, j) - 1 AS BIGINT) AS query_id, j, s.k, s.alpha, s.side, (sx - s.side) / 2 AS qxlo, (sy - s.side) / 2 AS qylo, "
        f"(sx + s.side) / 2 AS qxhi, (sy + s.side) / 2 AS qyhi, s.alpha * s.k AS want FROM picks, (VALUES {rows}) s(k, alpha, side))"
    )


def greedy_pair(items: str) -> str:
    """CTEs grown and pair(query_id, members): one group grown from the first item (query_id, no, x, y, w), beside the rest."""
    around = "(greatest(g.xh, c.x) - least(g.xl, c.x) + greatest(g.yh, c.y) - least(g.yl, c.y)) * (g.gw + c.w)"
    rest = "coalesce(2 * sqrt((max(r.x) - min(r.x)) * (max(r.y) - min(r.y))) * sum(r.w), 0)"
    group = "g.query_id, g.estimate, g.members, g.gw, g.xl, g.yl, g.xh, g.yh, c.no, c.x, c.y, c.w"
    return f"""
grown AS (
  SELECT c.query_id, [c.no] AS members, c.w AS gw, c.x AS xl, c.y AS yl, c.x AS xh, c.y AS yh, {rest} AS estimate
  FROM {items} c LEFT JOIN {items} r ON r.query_id = c.query_id AND r.no <> c.no WHERE c.no = 1 GROUP BY c.query_id, c.no, c.w, c.x, c.y
  UNION ALL
  SELECT query_id, b.members, b.gw, b.xl, b.yl, b.xh, b.yh, b.score FROM (
    SELECT query_id, estimate, min(struct_pack(score := score, no := no, members := list_append(members, no), gw := gw + w,
      xl := least(xl, x), yl := least(yl, y), xh := greatest(xh, x), yh := greatest(yh, y))) AS b
    FROM (
      SELECT {group}, {around} + {rest} AS score
      FROM grown g JOIN {items} c ON c.query_id = g.query_id AND NOT list_contains(g.members, c.no)
        LEFT JOIN {items} r ON r.query_id = g.query_id AND r.no <> c.no AND NOT list_contains(g.members, r.no)
      GROUP BY {group}) t
    GROUP BY query_id, estimate) u
  WHERE b.score < estimate),
pair AS (SELECT query_id, arg_max(members, len(members)) AS members FROM grown GROUP BY query_id)"""


COLLAPSED = "items AS (SELECT x AS xlo, y AS ylo, x AS xhi, y AS yhi, x, y, CAST(count(*) AS DOUBLE) AS weight FROM pts GROUP BY x, y)"
_SUMS = "min(xlo) AS xlo, min(ylo) AS ylo, max(xhi) AS xhi, max(yhi) AS yhi"


def pyramid(plane: str, leaf_cap: int, fanout: int, packing: str = "curve", leaf_order: int = 8) -> str:
    """CTEs placed (leaf_id, box, weight) and nodes of a plane's pyramid."""
    parts = [points(plane), COLLAPSED]
    bits = None
    if packing == "curve":
        parts += [
            sql_hilbert("items", 16),
            f"placed AS (SELECT (row_number() OVER (ORDER BY key, x, y) - 1) // {leaf_cap} AS leaf_id, xlo, ylo, xhi, yhi, weight FROM keyed)",
        ]
        up = lambda level: f"n{level}.node_id // {fanout}"
    elif packing == "prefix":
        import math

        bits = max(1, round(math.log2(fanout) / 2))
        parts += [sql_hilbert("items", 16), f"placed AS (SELECT key >> {2 * (16 - leaf_order)} AS leaf_id, xlo, ylo, xhi, yhi, weight FROM keyed)"]
        up = lambda level: f"n{level}.node_id >> {2 * bits}"
    else:
        parts += [_tile("items", leaf_cap, "xlo, ylo, xhi, yhi", "tiled"), "placed AS (SELECT slot AS leaf_id, xlo, ylo, xhi, yhi, weight FROM tiled)"]
        up = None
    parts.append(f"n0 AS (SELECT leaf_id AS node_id, {_SUMS}, sum(weight) AS n, CAST(count(*) AS INTEGER) AS child_count FROM placed GROUP BY leaf_id)")
    unions = []
    for level in range(LEVELS):
        many = f"(SELECT count(*) FROM n{level}) > 1"
        if up:
            parts.append(f"a{level} AS (SELECT *, CASE WHEN {many} THEN {up(level)} END AS parent_id FROM n{level})")
        else:
            parts.append(f"c{level} AS (SELECT *, (xlo + xhi) / 2 AS x, (ylo + yhi) / 2 AS y FROM n{level})")
            parts.append(_tile(f"c{level}", fanout, "node_id", f"t{level}"))
            parts.append(f"a{level} AS (SELECT * EXCLUDE (x, y, slot), CASE WHEN {many} THEN slot END AS parent_id FROM t{level})")
        unions.append(f"SELECT {level} AS level, CAST(node_id AS BIGINT) AS node_id, CAST(parent_id AS BIGINT) AS parent_id, xlo, ylo, xhi, yhi, n, child_count FROM a{level}")
        parts.append(f"n{level + 1} AS (SELECT parent_id AS node_id, {_SUMS}, sum(n) AS n, CAST(count(*) AS INTEGER) AS child_count FROM a{level} WHERE parent_id IS NOT NULL GROUP BY parent_id)")
    parts.append("nodes AS (" + " UNION ALL ".join(unions) + ")")
    return ",\n".join(parts)


def _tile(source: str, cap: int, ties: str, name: str) -> str:
    slabs = f"(SELECT CAST(greatest(1, ceil(sqrt(ceil(count(*) / {cap}.0)))) AS BIGINT) FROM {source})"
    return (
        f"{name}_s AS (SELECT *, {slabs} AS slabs, (row_number() OVER (ORDER BY x, y, {ties}) - 1) // ({slabs} * {cap}) AS slab FROM {source}),\n"
        f"{name} AS (SELECT * EXCLUDE (slabs, slab), slab * slabs + (row_number() OVER (PARTITION BY slab ORDER BY y, x, {ties}) - 1) // {cap} AS slot FROM {name}_s)"
    )


def share(rule: str) -> str:
    width, height = "(least(xhi, qxhi) - greatest(xlo, qxlo))", "(least(yhi, qyhi) - greatest(ylo, qylo))"
    if rule == "node_area":
        part = f"(CASE WHEN xhi > xlo THEN {width} / (xhi - xlo) ELSE 1.0 END) * (CASE WHEN yhi > ylo THEN {height} / (yhi - ylo) ELSE 1.0 END)"
    else:
        part = f"{width} * {height} / ((qxhi - qxlo) * (qyhi - qylo))"
    return f"CASE WHEN {INSIDE} THEN 1.0 ELSE {part} END"


def _children(level: int, rule: str, extra: str = "") -> str:
    """The entries of opened nodes that meet the query (f{level}) and how many nodes were opened."""
    if level:
        source = f"(SELECT parent_id AS p, node_id AS child, xlo, ylo, xhi, yhi, n FROM nodes WHERE level = {level - 1})"
        weight, exact = f"n * ({share(rule)})", INSIDE
    else:
        source = "(SELECT leaf_id AS p, CAST(NULL AS BIGINT) AS child, xlo, ylo, xhi, yhi, weight AS n FROM placed)"
        weight, exact = "n", "TRUE"
    meet = MEET.format(n="s", q="o")
    return (
        f"f{level} AS (SELECT query_id, qxlo, qylo, qxhi, qyhi, {extra} node_id AS parent, child, {CLIP}, {weight} AS weight, {exact} AS is_exact "
        f"FROM {source} s JOIN o{level} o ON s.p = o.node_id AND {meet})"
    )


def _top(level: int, kappa: str = "") -> str:
    return (
        f"SELECT query_id, qxlo, qylo, qxhi, qyhi, {kappa} node_id FROM nodes n JOIN wins q ON level = {level} AND parent_id IS NULL AND "
        + MEET.format(n="n", q="q")
    )


def level_descent(k: int, alpha: float, rule: str = "node_area", want: str | None = None) -> str:
    """CTEs emitted and opened over nodes, placed and wins; ``want`` may name a column of wins instead of alpha * k."""
    parts, out, pages = [], [], []
    carry = f"{want}," if want else ""
    for level in range(LEVELS - 1, -1, -1):
        more = f" UNION ALL SELECT query_id, qxlo, qylo, qxhi, qyhi, {carry} child FROM m{level + 1} WHERE NOT stop" if level < LEVELS - 1 else ""
        parts.append(f"o{level} AS ({_top(level, carry)}{more})")
        parts.append(_children(level, rule, carry))
        stop = "TRUE" if level == 0 else f"count(*) OVER (PARTITION BY query_id) >= {want or alpha * k}"
        parts.append(f"m{level} AS (SELECT *, {stop} AS stop FROM f{level})")
        out.append(f"SELECT query_id, xlo, ylo, xhi, yhi, weight, is_exact, {level - 1} AS level, CAST(child AS BIGINT) AS node_id FROM m{level} WHERE stop")
        pages.append(f"SELECT query_id, {level} AS level, count(*) AS pages FROM o{level} GROUP BY query_id")
    return ",\n".join([*parts, "emitted AS (" + " UNION ALL ".join(out) + ")", "opened AS (" + " UNION ALL ".join(pages) + ")"])


def budget_descent(k: int, alpha: float, rule: str = "node_area", want: str | None = None) -> str:
    """CTEs emitted and opened over nodes, placed and wins; ``want`` may name a column of wins instead of alpha * k."""
    parts, out, pages = [], [], []
    for level in range(LEVELS - 1, -1, -1):
        more = f" UNION ALL SELECT query_id, qxlo, qylo, qxhi, qyhi, share, child FROM m{level + 1} WHERE NOT emits" if level < LEVELS - 1 else ""
        parts.append(f"o{level} AS ({_top(level, f'CAST(ceil({want or alpha * k} - 1e-9) AS INTEGER) AS kappa,')}{more})")
        parts.append(_children(level, rule, "kappa,"))
        if level:
            parts.append(f"g{level} AS (SELECT *, pow(weight, 2.0/3.0) * pow((xhi - xlo) * (yhi - ylo), 1.0/3.0) AS r, count(*) OVER w AS b FROM f{level} WINDOW w AS (PARTITION BY query_id, parent))")
            parts.append(
                f"k{level} AS (SELECT *, CAST(greatest(1, ceil(kappa * (CASE WHEN sum(r) OVER w > 0 THEN r / sum(r) OVER w WHEN sum(weight) OVER w > 0 THEN weight / sum(weight) OVER w ELSE 0 END) - 1e-9)) AS INTEGER) AS share "
                f"FROM g{level} WINDOW w AS (PARTITION BY query_id, parent))"
            )
            parts.append(f"m{level} AS (SELECT *, (b >= kappa OR share <= 1) AS emits FROM k{level})")
        else:
            parts.append("m0 AS (SELECT *, TRUE AS emits FROM f0)")
        out.append(f"SELECT query_id, xlo, ylo, xhi, yhi, weight, is_exact, {level - 1} AS level, CAST(child AS BIGINT) AS node_id FROM m{level} WHERE emits")
        pages.append(f"SELECT query_id, {level} AS level, count(*) AS pages FROM o{level} GROUP BY query_id")
    return ",\n".join([*parts, "emitted AS (" + " UNION ALL ".join(out) + ")", "opened AS (" + " UNION ALL ".join(pages) + ")"])
