"""The same queries in plain SQL, by definition: quadratic joins over the given tables."""

from __future__ import annotations

_LINE_ORDER = ", ".join(sorted("l_orderkey l_partkey l_suppkey l_linenumber l_quantity l_extendedprice l_discount l_tax l_returnflag l_linestatus l_shipdate".split()))

#: Point mappings as SQL with columns s, p, c0, c1, ...
POINTS = {
    "events": "SELECT user_id AS s, event_id AS p, ts, date_diff('microsecond', TIMESTAMP '2024-01-01', ts) / 3.6e9 AS c0, CAST(value AS DOUBLE) AS c1 FROM events",
    "events_by_day": "SELECT user_id * 1000 + date_diff('day', DATE '2024-01-01', CAST(ts AS DATE)) AS s, event_id AS p, date_diff('microsecond', date_trunc('day', ts), ts) / 3.6e9 AS c0, CAST(value AS DOUBLE) AS c1 FROM events",
    "lineitem": "SELECT l_suppkey // 4 AS s, row_number() OVER (PARTITION BY l_suppkey // 4 ORDER BY {order}) AS p, CAST(l_quantity AS DOUBLE) AS c0, CAST(l_extendedprice AS DOUBLE) / 1000 AS c1 FROM lineitem",
    "lineitem_by_supplier": "SELECT l_suppkey AS s, row_number() OVER (PARTITION BY l_suppkey ORDER BY {order}) AS p, CAST(l_quantity AS DOUBLE) AS c0, CAST(l_extendedprice AS DOUBLE) / 1000 AS c1, CAST(l_discount AS DOUBLE) * 100 AS c2 FROM lineitem",
    "lineitem_by_flag": "SELECT l_returnflag || l_linestatus AS s, row_number() OVER () AS p, CAST(l_quantity AS DOUBLE) AS c0, CAST(l_extendedprice AS DOUBLE) / 1000 AS c1 FROM lineitem",
    "embeddings": "SELECT label AS s, vec_id AS p, CAST(embedding AS DOUBLE[]) AS v FROM embeddings",
    "customers": "SELECT c_nationkey AS s, c_custkey AS p, CAST(c_nationkey AS DOUBLE) AS c0, CAST(c_acctbal AS DOUBLE) / 1000 AS c1 FROM customer",
    "suppliers": "SELECT s_nationkey AS s, s_suppkey AS p, CAST(s_nationkey AS DOUBLE) AS c0, CAST(s_acctbal AS DOUBLE) / 1000 AS c1 FROM supplier",
    "orders": "SELECT o_custkey AS s, o_orderkey AS p, date_diff('day', TIMESTAMP '1995-01-01', o_orderdate) / 10.0::DOUBLE AS c0, CAST(o_totalprice AS DOUBLE) / 1000 AS c1 FROM orders",
    "parts": "SELECT p_brand AS s, p_partkey AS p, CAST(p_size AS DOUBLE) AS c0, CAST(p_retailprice AS DOUBLE) - 900 AS c1 FROM part",
    "documents_by_lang": "SELECT lang AS s, doc_id AS p, length(text) / 1000.0::DOUBLE AS c0, (length(text) - length(replace(text, ' ', ''))) / 100.0::DOUBLE AS c1 FROM documents",
    "documents_by_toxic": "SELECT toxic AS s, d.doc_id AS p, length(text) / 1000.0::DOUBLE AS c0, (length(text) - length(replace(text, ' ', ''))) / 100.0::DOUBLE AS c1 FROM documents d JOIN labels l USING (doc_id)",
    "conversations": "SELECT conv_id AS s, turn AS p, CAST(turn AS DOUBLE) AS c0, length(text) / 100.0::DOUBLE AS c1 FROM conversations",
    "pages_and_items": "SELECT 0 AS s, page_id AS p, length(html) / 100.0::DOUBLE AS c0, (length(html) - length(replace(html, ' ', ''))) / 10.0::DOUBLE AS c1 FROM pages UNION ALL SELECT 1, item_id, length(text) / 100.0::DOUBLE, (length(text) - length(replace(text, ' ', ''))) / 10.0::DOUBLE FROM benchmark",
}
POINTS = {k: v.replace("{order}", _LINE_ORDER) for k, v in POINTS.items()}


def dist(d: int = 2, a: str = "x", b: str = "y") -> str:
    return "sqrt(" + " + ".join(f"({a}.c{i} - {b}.c{i}) * ({a}.c{i} - {b}.c{i})" for i in range(d)) + ")"


def listed(count: int) -> str:
    return f"SELECT a.s AS xs, b.s AS ys FROM (SELECT DISTINCT s FROM p) a, (SELECT DISTINCT s FROM p) b WHERE a.s <> b.s ORDER BY (a.s * 7919 + b.s * 104729) % 1009, a.s, b.s LIMIT {count}"


ALL = "SELECT a.s AS xs, b.s AS ys FROM (SELECT DISTINCT s FROM p) a, (SELECT DISTINCT s FROM p) b WHERE a.s <> b.s"


def nearest(points: str, pairs: str, d: int = 2, other: str | None = None, metric: str | None = None) -> str:
    """CTEs p (points), q (the other side), prs (xs, ys) and nn (xs, xp, ys, nn)."""
    return f"""WITH p AS ({points}), q AS ({other or 'SELECT * FROM p'}), prs AS ({pairs}),
nn AS (SELECT xs, x.p AS xp, ys, min({metric or dist(d)}) AS nn FROM prs JOIN p x ON x.s = xs JOIN q y ON y.s = ys GROUP BY 1, 2, 3)"""


def directed(points: str, pairs: str, d: int = 2, other: str | None = None, metric: str | None = None) -> str:
    return nearest(points, pairs, d, other, metric) + " SELECT xs AS x_set, ys AS y_set, round(max(nn), 6) AS h FROM nn GROUP BY 1, 2"


def symmetric(points: str, pairs: str) -> str:
    both = f"SELECT xs, ys FROM ({pairs}) UNION SELECT ys, xs FROM ({pairs})"
    return nearest(points, both) + f", h AS (SELECT xs, ys, max(nn) AS h FROM nn GROUP BY 1, 2) SELECT a.xs AS x_set, a.ys AS y_set, round(greatest(a.h, b.h), 6) AS h FROM ({pairs}) t JOIN h a ON a.xs = t.xs AND a.ys = t.ys JOIN h b ON b.xs = t.ys AND b.ys = t.xs"


def partial(points: str, pairs: str, rank: str) -> str:
    return nearest(points, pairs) + f", r AS (SELECT *, row_number() OVER (PARTITION BY xs, ys ORDER BY nn DESC, xp) AS r, count(*) OVER (PARTITION BY xs, ys) AS n FROM nn) SELECT xs AS x_set, ys AS y_set, round(max(CASE WHEN r = {rank} THEN nn END), 6) AS h FROM r GROUP BY 1, 2"


def resampled(points: str, size: int) -> str:
    ranked = f"SELECT *, row_number() OVER (PARTITION BY s ORDER BY p) AS r, count(*) OVER (PARTITION BY s) AS n FROM ({points})"
    return f"SELECT s, p, c0, c1 FROM ({ranked}) WHERE n <= {size} OR (r * {size}) // n > ((r - 1) * {size}) // n"


_GAP = "greatest(0, {al} - {bh}, {bl} - {ah})"


def _interval(kind: str, a: tuple, b: tuple) -> str:
    if kind == "min":
        return _GAP.format(al=a[0], ah=a[1], bl=b[0], bh=b[1])
    return f"greatest(abs({a[1]} - {b[0]}), abs({b[1]} - {a[0]}))"


def _boxes_apart(kind: str, a: list, b: list) -> str:
    return "sqrt(" + " + ".join(f"pow({_interval(kind, x, y)}, 2)" for x, y in zip(a, b, strict=True)) + ")"


def _faces(box: list) -> list[list]:
    return [[(v, v) if j == i else box[j] for j in range(len(box))] for i in range(len(box)) for v in box[i]]


def bounds(points: str, pairs: str, names: list[str]) -> str:
    a, b = [[(f"{s}.lo{i}", f"{s}.hi{i}") for i in (0, 1)] for s in "ab"]
    text = {
        "gap": _boxes_apart("min", a, b),
        "far": _boxes_apart("max", a, b),
        "lb": "greatest(" + ", ".join(_boxes_apart("min", f, b) for f in _faces(a)) + ")",
        "ub": "greatest(" + ", ".join("least(" + ", ".join(_boxes_apart("max", f, g) for g in _faces(b)) + ")" for f in _faces(a)) + ")",
        "ub_safe": "least(" + ", ".join(_boxes_apart("max", a, g) for g in _faces(b)) + ")",
    }
    shown = ", ".join(f"round({text[n]}, 6) AS {n}" for n in names)
    return f"WITH p AS ({points}), prs AS ({pairs}), bx AS ({BOXES}) SELECT xs AS x_set, ys AS y_set, {shown} FROM prs JOIN bx a ON a.s = xs JOIN bx b ON b.s = ys"


BOXES = "SELECT s, min(c0) AS lo0, min(c1) AS lo1, max(c0) AS hi0, max(c1) AS hi1, count(*) AS n FROM p GROUP BY s"


def modes(points: str, query: str, least: int = 0) -> str:
    """CTE m (s, f, t): both directed distances between the set `query` and every set."""
    return f"""WITH p0 AS ({points}), p AS (SELECT * FROM p0 WHERE s IN (SELECT s FROM p0 GROUP BY s HAVING count(*) >= {least}) OR s = {query}),
f AS (SELECT s, max(nn) AS f FROM (SELECT y.s, x.p, min({dist()}) AS nn FROM p x JOIN p y ON x.s = {query} AND y.s <> {query} GROUP BY 1, 2) GROUP BY 1),
t AS (SELECT s, max(nn) AS t FROM (SELECT y.s, y.p, min({dist()}) AS nn FROM p x JOIN p y ON x.s = {query} AND y.s <> {query} GROUP BY 1, 2) GROUP BY 1),
m AS (SELECT s, f, t, greatest(f, t) AS sym FROM f JOIN t USING (s))"""


def search(points: str, query: str, mode: str, k: int, least: int = 0) -> str:
    v = {"from": "f", "to": "t", "sym": "sym"}[mode]
    return modes(points, query, least) + f" SELECT row_number() OVER (ORDER BY {v}, s) AS rank, s AS set_id, round({v}, 6) AS dist FROM m ORDER BY {v}, s LIMIT {k}"


def grouped_nearest() -> str:
    """CTE nn (s, xp, yp, nn): customers to the suppliers of their nation."""
    return f"""WITH x AS ({POINTS['customers']}), y AS ({POINTS['suppliers']}),
all_ AS (SELECT x.s, x.p AS xp, y.p AS yp, {dist()} AS d FROM x JOIN y ON x.s = y.s),
r AS (SELECT *, row_number() OVER (PARTITION BY s, xp ORDER BY d, yp) AS r FROM all_),
nn AS (SELECT s, xp, yp, d AS nn FROM r WHERE r = 1)"""


def cells_to_set(points: str, cells: str, query) -> str:
    """Bounds of each cell's box to the box of one set; `cells` is what follows the points' CTE."""
    a, b = [[(f"a.lo{i}", f"a.hi{i}") for i in (0, 1)], [(f"b.lo{i}", f"b.hi{i}") for i in (0, 1)]]
    text = {
        "gap": _boxes_apart("min", a, b),
        "far": _boxes_apart("max", a, b),
        "lb": "greatest(" + ", ".join(_boxes_apart("min", f, b) for f in _faces(a)) + ")",
        "ub": "greatest(" + ", ".join("least(" + ", ".join(_boxes_apart("max", f, g) for g in _faces(b)) + ")" for f in _faces(a)) + ")",
    }
    shown = ", ".join(f"round({v}, 6) AS {k}" for k, v in text.items())
    return f"WITH p AS ({points}), a AS (SELECT {cells}), b AS (SELECT * FROM ({BOXES}) WHERE s = {query}) SELECT set_id, cell, {shown} FROM a, b"


def to_polyline(points: str, pairs: str) -> str:
    """From the points of X to the segments between neighbours of Y by c0 and id."""
    dot = "((x.c0 - g.c0) * (g.e0 - g.c0) + (x.c1 - g.c1) * (g.e1 - g.c1))"
    size = "((g.e0 - g.c0) * (g.e0 - g.c0) + (g.e1 - g.c1) * (g.e1 - g.c1))"
    t = f"CASE WHEN {size} > 0 THEN least(greatest({dot} / {size}, 0), 1) ELSE 0 END"
    off = [f"(x.c{i} - g.c{i} - ({t}) * (g.e{i} - g.c{i}))" for i in (0, 1)]
    return f"""WITH p AS ({points}), prs AS ({pairs}),
g AS (SELECT s, c0, c1, coalesce(lead(c0) OVER w, c0) AS e0, coalesce(lead(c1) OVER w, c1) AS e1 FROM p WINDOW w AS (PARTITION BY s ORDER BY c0, p)),
nn AS (SELECT xs, ys, x.p, min({off[0]} * {off[0]} + {off[1]} * {off[1]}) AS d FROM prs JOIN p x ON x.s = xs JOIN g ON g.s = ys GROUP BY 1, 2, 3)
SELECT xs AS x_set, ys AS y_set, round(sqrt(max(d)), 6) AS h FROM nn GROUP BY 1, 2"""
