"""DuckDB SQL of the oracles, put together from named parts.

A part is the text of one common table expression; ``with_`` strings them together.
"""

from __future__ import annotations

from hetgrid.sources.grids import EPOCH_DAYS, EPOCHS, SPOTS


def with_(final: str, **parts: str) -> str:
    """``final`` over the parts, each of which may use those before it."""
    return "WITH RECURSIVE " + ",\n".join(f"{name} AS ({text})" for name, text in parts.items()) + f"\n{final}"


def grid(n: int) -> str:
    return f"SELECT CAST(a.i AS INT) AS i, CAST(b.j AS INT) AS j FROM range({n}) a(i), range({n}) b(j)"


def curve(bits: int) -> str:
    """The Hilbert order grown by quadrant copies: one cell, then four transformed copies at each order."""
    return f"""SELECT 0 AS k, 0 AS x, 0 AS y, CAST(0 AS BIGINT) AS d UNION ALL
SELECT k + 1, CASE q WHEN 0 THEN y WHEN 1 THEN x WHEN 2 THEN x + s ELSE 2 * s - 1 - y END,
CASE q WHEN 0 THEN x WHEN 1 THEN y + s WHEN 2 THEN y + s ELSE s - 1 - x END, d + q * CAST(s AS BIGINT) * s
FROM (SELECT k, x, y, d, CAST(1 << k AS INT) AS s FROM hc WHERE k < {bits}), (SELECT CAST(q AS INT) AS q FROM range(4) t(q))"""


def with_ones(n: int, observed: str) -> dict[str, str]:
    """Parts ``cells``: every cell with 1 plus what was observed; ``observed`` gives ``(i, j, s)``."""
    return {"grid": grid(n), "seen": observed, "cells": "SELECT g.i, g.j, CAST(1 + coalesce(s.s, 0) AS BIGINT) AS w FROM grid g LEFT JOIN seen s ON g.i = s.i AND g.j = s.j"}


def raster(rows: str, n: int) -> str:
    """``rows`` gives ``(x, y, s)``; the bins reach to the largest values."""
    return f"""SELECT CAST(x * {n} // (mx + 1) AS INT) AS i, CAST(y * {n} // (my + 1) AS INT) AS j, CAST(sum(s) AS BIGINT) AS s
FROM (SELECT CAST(x AS BIGINT) x, CAST(y AS BIGINT) y, CAST(s AS BIGINT) s FROM ({rows})), (SELECT CAST(max(CAST(x AS BIGINT)) AS BIGINT) mx, CAST(max(CAST(y AS BIGINT)) AS BIGINT) my FROM ({rows}))
GROUP BY 1, 2"""


def layout(rows: str, n: int) -> str:
    """``rows`` gives ``(id, s)``."""
    return f"SELECT CAST(id % {n * n} // {n} AS INT) AS i, CAST(id % {n} AS INT) AS j, CAST(sum(s) AS BIGINT) AS s FROM ({rows}) GROUP BY 1, 2"


def embedded(n: int) -> str:
    axis = "least({m}, CAST(floor((e{c} - lo{c}) / (hi{c} - lo{c}) * {n}) AS INT))"
    return f"""SELECT label, {axis.format(m=n - 1, c=1, n=n)} AS i, {axis.format(m=n - 1, c=2, n=n)} AS j FROM
(SELECT label, CAST(embedding[2] AS DOUBLE) e1, CAST(embedding[3] AS DOUBLE) e2 FROM embeddings),
(SELECT min(CAST(embedding[2] AS DOUBLE)) lo1, max(CAST(embedding[2] AS DOUBLE)) hi1, min(CAST(embedding[3] AS DOUBLE)) lo2, max(CAST(embedding[3] AS DOUBLE)) hi2 FROM embeddings)"""


def observed(name: str, n: int) -> str:
    """``(i, j, s)`` of a named grid."""
    lines = "SELECT l_partkey x, l_suppkey y, 1 s FROM lineitem"
    sizes = {
        "g_line": lambda: raster(lines, n),
        "g_qty": lambda: raster("SELECT l_quantity x, round(l_extendedprice * 100) y, 1 s FROM lineitem", n),
        "g_val": lambda: raster("SELECT user_id x, round(value * 100) y, 1 s FROM events", n),
        "g_ord": lambda: raster(
            "SELECT o_custkey x, date_diff('day', DATE '1990-01-01', CAST(o_orderdate AS DATE)) y, coalesce(c, 0) s "
            "FROM orders LEFT JOIN (SELECT l_orderkey, count(*) c FROM lineitem GROUP BY 1) ON o_orderkey = l_orderkey", n),
        "g_emb": lambda: f"SELECT i, j, 100 * count(*) AS s FROM ({embedded(n)}) GROUP BY 1, 2",
        "g_doc": lambda: layout("SELECT doc_id id, n_chars s FROM documents", n),
        "g_page": lambda: layout("SELECT page_id id, length(html) s FROM pages", n),
        "g_conv": lambda: raster("SELECT conv_id x, turn y, length(text) s FROM conversations", n),
        "g_part": lambda: raster("SELECT p_size x, round(p_retailprice * 100) y, 1 s FROM part", n),
        "g_cust": lambda: raster(
            "SELECT c_nationkey x, CAST(round(c_acctbal * 100) AS BIGINT) + 1000000 y, coalesce(c, 0) s FROM customer "
            "LEFT JOIN (SELECT o_custkey, count(*) c FROM orders GROUP BY 1) ON c_custkey = o_custkey", n),
        "g_bench": lambda: layout("SELECT item_id id, length(text) s FROM benchmark", n),
        "g_lab": lambda: layout("SELECT doc_id id, toxic * 50 + quality s FROM labels", n),
    }
    return sizes[name]()


def cells(name: str, n: int) -> dict[str, str]:
    return with_ones(n, observed(name, n))


def events(n: int) -> str:
    """``(epoch, i, j, s)`` of users against time within epochs."""
    length = EPOCH_DAYS * 86_400_000_000
    return f"""SELECT CAST(us // {length} AS INT) AS epoch, CAST(user_id * {n} // (m + 1) AS INT) AS i, CAST(us % {length} * {n} // {length} AS INT) AS j,
CAST(sum(cents) AS BIGINT) AS s FROM (SELECT user_id, epoch_us(ts) - epoch_us(TIMESTAMP '2024-01-01') us, CAST(round(value * 100) AS BIGINT) cents FROM events),
(SELECT max(user_id) m FROM events WHERE epoch_us(ts) - epoch_us(TIMESTAMP '2024-01-01') < {EPOCHS * length}) WHERE us < {EPOCHS * length} GROUP BY 1, 2, 3"""


def epoch_cells(name: str, n: int, epochs: int = EPOCHS) -> dict[str, str]:
    """Parts ``cells`` with ``epoch``."""
    if name == "g_move":
        w = " + ".join(
            f"greatest(0, 200 - 125000 * ((i - ({ci * n // 8} + {di} * (epoch * {n} // 40))) ** 2 + (j - ({cj * n // 8} + {dj} * (epoch * {n} // 40))) ** 2)::BIGINT // {9 * n * n})"
            for ci, cj, di, dj in SPOTS
        )
        return {"grid": grid(n), "cells": f"SELECT CAST(epoch AS INT) AS epoch, i, j, CAST(1 + {w} AS BIGINT) AS w FROM range({epochs}) e(epoch), grid"}
    if name == "g_ship":
        near = f"greatest(0, 8 - abs(20 * g.j // {n} - 2 * e.epoch))"
        return {
            "grid": grid(n),
            "shipped": "SELECT l_partkey AS x, date_diff('day', DATE '1990-01-01', CAST(l_shipdate AS DATE)) AS y FROM lineitem",
            "seen": f"SELECT CAST(x * {n} // (m + 1) AS INT) AS i, CAST((y - lo) * {n} // (hi - lo + 1) AS INT) AS j, count(*) AS s FROM shipped, (SELECT max(x) AS m, min(y) AS lo, max(y) AS hi FROM shipped) GROUP BY 1, 2",
            "cells": f"SELECT CAST(e.epoch AS INT) AS epoch, g.i, g.j, CAST(1 + coalesce(s.s, 0) * {near} AS BIGINT) AS w FROM range({epochs}) e(epoch) CROSS JOIN grid g LEFT JOIN seen s ON s.i = g.i AND s.j = g.j",
        }
    seen = events(n) if name == "g_evt" else f"SELECT label AS epoch, i, j, 100 * count(*) AS s FROM ({embedded(n)}) WHERE label BETWEEN 0 AND {EPOCHS - 1} GROUP BY 1, 2, 3"
    return {
        "grid": grid(n),
        "seen": seen,
        "cells": f"SELECT CAST(e.epoch AS INT) AS epoch, g.i, g.j, CAST(1 + coalesce(s.s, 0) AS BIGINT) AS w FROM range({EPOCHS}) e(epoch) CROSS JOIN grid g LEFT JOIN seen s ON s.epoch = e.epoch AND s.i = g.i AND s.j = g.j",
    }


def keyed(parts: dict[str, str], bits: int) -> dict[str, str]:
    """Parts ``keyed``: ``cells`` with the index along the curve."""
    return {**parts, "hc": curve(bits), "keyed": f"SELECT c.*, h.d AS curve FROM cells c JOIN hc h ON h.k = {bits} AND h.x = c.i AND h.y = c.j"}


def grains(parts: dict[str, str], bits: int, depth: int, by: str = "") -> dict[str, str]:
    """Parts ``grains``: points and load of each grain."""
    return {**keyed(parts, bits), "grains": f"SELECT {by}curve >> {2 * depth} AS curve, count(*) AS n_pts, CAST(sum(w) AS BIGINT) AS load FROM keyed GROUP BY ALL"}


def middle(weight: str, p: str, over: str = "") -> str:
    """Owner of a grain by the middle of its load."""
    before = f"(sum({weight}) OVER ({over} ORDER BY curve) - {weight})"
    total = f"sum({weight}) OVER ({over})" if over else f"sum({weight}) OVER ()"
    return f"CAST(least({p} - 1, (2 * {before} + {weight}) * {p} // (2 * {total})) AS INT)"


def walk(rule: str, p: int, weight: str = "load", source: str = "grains") -> dict[str, str]:
    """Parts ``walked``: ``(curve, owner)`` of the sequential walk, one recursion step a grain."""
    reach = f"(2 * r.acc + g.w) * ({p} - r.p) <= 2 * r.rem" if rule == "half" else f"(r.acc + g.w) * ({p} - r.p) <= r.rem"
    fits = f"(r.acc = 0 OR {reach})"
    return {
        "listed": f"SELECT row_number() OVER (ORDER BY curve) AS pos, curve, CAST({weight} AS BIGINT) AS w FROM {source}",
        "r": f"""SELECT CAST(0 AS BIGINT) AS pos, CAST(-1 AS BIGINT) AS curve, 0 AS p, CAST(0 AS BIGINT) AS acc, (SELECT CAST(sum(w) AS BIGINT) FROM listed) AS rem UNION ALL
SELECT g.pos, g.curve, CASE WHEN {fits} THEN r.p ELSE r.p + 1 END, CASE WHEN {fits} THEN r.acc + g.w ELSE g.w END, CASE WHEN {fits} THEN r.rem ELSE r.rem - r.acc END
FROM r JOIN listed g ON g.pos = r.pos + 1""",
        "walked": "SELECT curve, p AS owner FROM r WHERE pos > 0",
    }


def summary(loads: str, by: str, p: str = "P") -> str:
    """Measures over all processors from ``loads`` with ``(by, owner, load)``; ``by`` lists columns."""
    mean = f"(CAST(sum(load) AS BIGINT) / {p})"
    squares = "CAST(sum(CAST(load AS HUGEINT) * load) AS DOUBLE)"
    low = f"CASE WHEN count(*) < {p} THEN 0 ELSE min(load) END"
    return f"""SELECT {by}, round({mean}, 6) AS mu_comp, round(sqrt(greatest(0.0, {squares} / {p} - {mean} * {mean})), 4) AS sigma_comp, CAST(max(load) AS BIGINT) AS max_load,
CAST({low} AS BIGINT) AS min_load, round(max(load) - {mean}, 6) AS mu_sync, round(100 * (max(load) / {mean} - 1), 6) AS imbalance_pct, round((max(load) - {low}) / {mean}, 6) AS spread
FROM {loads} GROUP BY {by}"""
