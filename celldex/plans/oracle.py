"""Independent SQL for the queries: brute force over the raw rows, never the engine's own plan."""

from __future__ import annotations

from celldex.sources.points import EPOCH_1995, EPOCH_2024, POINT_SETS, SHIP_ORDER


def lit(v: float) -> str:
    return f"CAST({v!r} AS DOUBLE)"


def points(name: str) -> str:
    """SELECT obj_id, x, y of a point set, with the payload of its table."""
    day = f"(epoch_us({{}}) - {EPOCH_1995}) / {lit(86400000000.0)}"
    if name == "move":
        src = "SELECT event_id AS obj_id, value AS x, lead(value) OVER (PARTITION BY user_id ORDER BY event_id) AS y, user_id, ts FROM events"
    elif name == "time":
        src = f"SELECT event_id AS obj_id, (epoch_us(ts) - {EPOCH_2024}) / {lit(1000000.0)} AS x, value AS y, user_id, event_type, props, ts FROM events"
    elif name in ("ship", "lattice"):
        x, y = ("l_extendedprice", day.format("l_shipdate")) if name == "ship" else ("l_quantity", "l_discount")
        src = f"SELECT row_number() OVER (ORDER BY {', '.join(SHIP_ORDER)}) AS obj_id, {x} AS x, {y} AS y, l_partkey, l_suppkey, l_returnflag FROM lineitem"
    elif name == "order":
        src = f"SELECT o_orderkey AS obj_id, o_totalprice AS x, {day.format('o_orderdate')} AS y, o_custkey, o_orderpriority FROM orders"
    elif name == "vec":
        src = "SELECT vec_id AS obj_id, CAST(embedding[1] AS DOUBLE) AS x, CAST(embedding[2] AS DOUBLE) AS y, label FROM embeddings"
    elif name == "cust":
        src = "SELECT c_custkey AS obj_id, CAST(c_custkey AS DOUBLE) AS x, c_acctbal AS y, c_nationkey, c_mktsegment FROM customer"
    else:
        src = "SELECT doc_id AS obj_id, CAST(n_chars AS DOUBLE) AS x, CAST(doc_id AS DOUBLE) AS y, lang, source FROM documents"
    return f"SELECT * FROM ({src}) WHERE x IS NOT NULL AND y IS NOT NULL"


def steps(name: str, levels: int) -> tuple[float, float, float, float]:
    """min x, min y, cell width, cell height."""
    x0, y0, x1, y1 = POINT_SETS[name].extent
    return x0, y0, (x1 - x0) / (1 << levels), (y1 - y0) / (1 << levels)


def cell(v: str, low: float, step: float, levels: int) -> str:
    return f"CAST(least(greatest(floor(({v} - {lit(low)}) / {lit(step)}), 0), {(1 << levels) - 1}) AS BIGINT)"


def code(x: str, y: str, bits: int) -> str:
    """The interleaved code of two numbers of so many bits."""
    parts = [f"((({x}) >> {b}) & 1) * {1 << (2 * b)} + ((({y}) >> {b}) & 1) * {2 << (2 * b)}" for b in range(bits)]
    return f"({' + '.join(parts) or '0'})"


def node(d: str, x: str, y: str, bits: int) -> str:
    return f"(((CAST(1 AS BIGINT) << (2 * ({d}))) - 1) // 3 + {code(x, y, bits)})"


def cells(name: str, levels: int, src: str | None = None) -> str:
    """CTEs pts and cell (obj_id, x, y, ix, iy, …)."""
    x0, y0, w, h = steps(name, levels)
    return f"pts AS ({src or points(name)}), cell AS (SELECT *, {cell('x', x0, w, levels)} AS ix, {cell('y', y0, h, levels)} AS iy FROM pts)"


def tree(name: str, levels: int, capacity: int, rule: str = "over", src: str | None = None, cte: str = "", of: str = "cell") -> str:
    """CTEs up to split and leaf (leaf_id, depth, px, py, x0, y0, x1, y1, n) of the quadtree.

    cte: a suffix for the names, so that two trees fit in one query; of: the CTE with the cells.
    """
    cond = f"n > {capacity}" if rule == "over" else f"n >= {capacity}"
    s = cte
    head = cells(name, levels, src) + ", " if not cte else ""
    return head + f"""
lv{s} AS (SELECT CAST(d AS BIGINT) AS depth, ix >> ({levels} - d) AS px, iy >> ({levels} - d) AS py, count(*) AS n FROM {of} CROSS JOIN (SELECT unnest(range(0, {levels + 1})) AS d) GROUP BY ALL),
split{s} AS (SELECT * FROM lv{s} WHERE {cond} AND depth < {levels}),
bare{s} AS (
  SELECT i.depth + 1 AS depth, 2 * i.px + a AS px, 2 * i.py + b AS py FROM split{s} i CROSS JOIN (SELECT unnest([0, 1]) AS a) CROSS JOIN (SELECT unnest([0, 1]) AS b)
  UNION ALL SELECT CAST(0 AS BIGINT), CAST(0 AS BIGINT), CAST(0 AS BIGINT)),
leaf{s} AS (
  SELECT {node('b.depth', 'b.px', 'b.py', levels)} AS leaf_id, b.depth, b.px, b.py, b.px << ({levels} - b.depth) AS x0, b.py << ({levels} - b.depth) AS y0,
         ((b.px + 1) << ({levels} - b.depth)) - 1 AS x1, ((b.py + 1) << ({levels} - b.depth)) - 1 AS y1, coalesce(l.n, 0) AS n
  FROM bare{s} b LEFT JOIN lv{s} l USING (depth, px, py) ANTI JOIN split{s} i USING (depth, px, py))"""


def probes(name: str, levels: int, n: int) -> str:
    """CTE probe (q_id, src_id, qx, qy, ix, iy) over pts."""
    x0, y0, x1, y1 = POINT_SETS[name].extent
    _, _, w, h = steps(name, levels)

    def moved(v: str, mul: int, share: float, low: float, high: float) -> str:
        return f"least(greatest({v} + (((obj_id * {mul}) % 1000003) / {lit(1000003.0)} * {lit(2.0)} - {lit(1.0)}) * {lit(share * (high - low))}, {lit(low)}), {lit(high)})"

    return f"""probe0 AS (
  SELECT row_number() OVER (ORDER BY (obj_id * 48271) % 2147483647, obj_id) AS q_id, obj_id AS src_id, {moved('x', 69621, 0.25 / 360, x0, x1)} AS qx, {moved('y', 40692, 0.25 / 180, y0, y1)} AS qy FROM pts),
probe AS (SELECT *, {cell('qx', x0, w, levels)} AS ix, {cell('qy', y0, h, levels)} AS iy FROM probe0 WHERE q_id <= {n})"""


def ranges(name: str, levels: int, sizes: tuple[int, ...], anchor: str = "lower_left") -> str:
    """CTEs rng (q_id, d, qx, qy, qw, qh) and box (with its cells) over probe."""
    listed = ", ".join(f"({i}, {d})" for i, d in enumerate(sizes))
    _, _, w, h = steps(name, levels)
    shift = (" - s.d * {0} / 2" if anchor == "center" else "")
    return f"""rng AS (SELECT q_id * 100 + s.i AS q_id, s.d AS d, qx{shift.format(lit(w))} AS qx, qy{shift.format(lit(h))} AS qy, s.d * {lit(w)} AS qw, s.d * {lit(h)} AS qh
  FROM probe CROSS JOIN (VALUES {listed}) s(i, d)), {boxes(name, levels)}"""


def boxes(name: str, levels: int) -> str:
    x0, y0, w, h = steps(name, levels)
    _, _, x1, y1 = POINT_SETS[name].extent
    return f"""box AS (SELECT *, {cell('qx', x0, w, levels)} AS cx0, {cell('qx + qw', x0, w, levels)} AS cx1, {cell('qy', y0, h, levels)} AS cy0, {cell('qy + qh', y0, h, levels)} AS cy1 FROM rng
  WHERE qx <= {lit(x1)} AND qx + qw >= {lit(x0)} AND qy <= {lit(y1)} AND qy + qh >= {lit(y0)})"""


def covered(name: str, levels: int) -> str:
    """Is leaf l wholly inside range r?"""
    x0, y0, w, h = steps(name, levels)
    return f"({lit(x0)} + l.x0 * {lit(w)} >= r.qx AND {lit(y0)} + l.y0 * {lit(h)} >= r.qy AND {lit(x0)} + (l.x1 + 1) * {lit(w)} <= r.qx + r.qw AND {lit(y0)} + (l.y1 + 1) * {lit(h)} <= r.qy + r.qh)"


def gap(name: str, levels: int, t: str = "l", q: str = "p") -> str:
    """Least distance from probe q to the rectangle of t."""
    x0, y0, w, h = steps(name, levels)
    dx = f"greatest({lit(x0)} + {t}.x0 * {lit(w)} - {q}.qx, {q}.qx - ({lit(x0)} + ({t}.x1 + 1) * {lit(w)}), {lit(0.0)})"
    dy = f"greatest({lit(y0)} + {t}.y0 * {lit(h)} - {q}.qy, {q}.qy - ({lit(y0)} + ({t}.y1 + 1) * {lit(h)}), {lit(0.0)})"
    return f"sqrt({dx} * {dx} + {dy} * {dy})"


HIT = "p.x >= r.qx AND p.x <= r.qx + r.qw AND p.y >= r.qy AND p.y <= r.qy + r.qh"
OVERLAP = "l.x0 <= r.cx1 AND l.x1 >= r.cx0 AND l.y0 <= r.cy1 AND l.y1 >= r.cy0"
HOLDS = "p.ix BETWEEN l.x0 AND l.x1 AND p.iy BETWEEN l.y0 AND l.y1"


def knn(k: int, where: str = "TRUE", metric: str = "sqrt((p.qx - c.x) * (p.qx - c.x) + (p.qy - c.y) * (p.qy - c.y))") -> str:
    """CTE ans (q_id, rank, obj_id, dist) by a full sort over cell c and probe p."""
    return f"ans AS (SELECT * FROM (SELECT p.q_id, p.qx, p.qy, row_number() OVER (PARTITION BY p.q_id ORDER BY {metric}, c.obj_id) AS rank, c.obj_id, {metric} AS dist FROM probe p CROSS JOIN cell c WHERE {where}) WHERE rank <= {k})"
