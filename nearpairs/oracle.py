"""DuckDB SQL of the views and joins, for comparison on the same tables."""

from __future__ import annotations

DAY = 4200


def days(column: str) -> str:
    return f"CAST(date_diff('day', DATE '1995-01-01', CAST({column} AS DATE)) * {DAY} AS BIGINT)"


def cents(column: str) -> str:
    return f"CAST(round({column} * 100) AS BIGINT)"


MINUTE = "CAST(epoch_ms(ts) // 60000 - 28401120 AS BIGINT)"
_ORDER = "l_orderkey, l_linenumber, l_partkey, l_suppkey, l_shipdate, l_extendedprice, l_quantity, l_discount, l_tax, l_returnflag, l_linestatus"
LINEITEM = f"(SELECT *, row_number() OVER (ORDER BY {_ORDER}) AS id FROM lineitem)"


def point(source: str, id: str, x: str, y: str, where: str = "true") -> str:
    inner = f"SELECT CAST({id} AS BIGINT) AS id, CAST({x} AS BIGINT) AS x, CAST({y} AS BIGINT) AS y FROM {source} WHERE {where}"
    return f"SELECT id, x AS xlo, y AS ylo, x AS xhi, y AS yhi FROM ({inner}) WHERE id IS NOT NULL AND x IS NOT NULL AND y IS NOT NULL"


def _item(where: str) -> str:
    return point(LINEITEM, "id", days("l_shipdate"), cents("l_extendedprice"), where)


def _event(kind: str) -> str:
    return point("events", "event_id", MINUTE, cents("value"), f"event_type = '{kind}'")


def _box(kind: str) -> str:
    side = "CAST(json_extract_string(props, '$.k') AS INTEGER) // 10"
    return f"SELECT event_id AS id, {MINUTE} AS xlo, {cents('value')} AS ylo, {MINUTE} + {side} AS xhi, {cents('value')} + {side} AS yhi FROM events WHERE event_type = '{kind}'"


_BLANKS = "length(text) - length(replace(text, ' ', ''))"
_COPIES = "CAST(round((SELECT count(*) FROM lineitem) / 120.0) AS BIGINT)"


def _planted(own: str, other: str) -> str:
    few = f"SELECT * FROM (SELECT *, row_number() OVER (ORDER BY id) AS n FROM ({_item(other)})) WHERE n <= {_COPIES}"
    return f"{_item(own)} UNION ALL SELECT id + 1000000000, xlo, ylo, xhi, yhi FROM ({few})"


def _conversation(odd: int) -> str:
    whole = "(SELECT conv_id, count(turn) * 100 AS turns, sum(length(text)) AS chars FROM conversations GROUP BY conv_id)"
    return point(whole, "conv_id", "turns", "chars", f"conv_id % 2 = {odd}")


_LINKS = "(length(html) - length(replace(html, 'href', ''))) // 4"

SIDES: dict[str, tuple[str, str]] = {
    "w1": (point("orders", "o_orderkey", days("o_orderdate"), cents("o_totalprice")), _item("true")),
    "w2": (_item("l_returnflag = 'R'"), _item("l_returnflag = 'A'")),
    "w2z": (_planted("l_returnflag = 'R'", "l_returnflag = 'A'"), _planted("l_returnflag = 'A'", "l_returnflag = 'R'")),
    "w3": (_event("error"), _event("purchase")),
    "w4": (point("customer", "c_custkey", cents("c_acctbal"), "c_nationkey * 40000"), point("supplier", "s_suppkey", cents("s_acctbal"), "s_nationkey * 40000")),
    "w5": (point("documents", "doc_id", "n_chars", _BLANKS, "lang = 'en'"), point("documents", "doc_id", "n_chars", _BLANKS, "lang <> 'en'")),
    "w6": (_box("error"), _box("purchase")),
    "h1": (point("pages", "page_id", "length(html)", _LINKS, "page_id % 2 = 0"), point("pages", "page_id", "length(html)", _LINKS, "page_id % 2 = 1")),
    "h2": (point("benchmark", "item_id", "length(text)", _BLANKS), point("documents", "doc_id", "length(text)", _BLANKS, "lang = 'en'")),
    "h3": (_conversation(0), _conversation(1)),
}

DX = "greatest(0, s.xlo - r.xhi, r.xlo - s.xhi)"
DY = "greatest(0, s.ylo - r.yhi, r.ylo - s.yhi)"
D2 = {"l2": f"({DX}) * ({DX}) + ({DY}) * ({DY})", "l1": f"({DX} + {DY}) * ({DX} + {DY})", "linf": f"greatest({DX}, {DY}) * greatest({DX}, {DY})"}


def with_sides(name: str) -> str:
    r, s = SIDES[name]
    return f"WITH r AS ({r}), s AS ({s})"


def near(band: int) -> str:
    """A band on y that DuckDB joins by."""
    return f"s.ylo <= r.yhi + {band} AND s.yhi >= r.ylo - {band}"


def topk(name: str, k: int, guess: int | None = None, metric: str = "l2", extra: str = "", columns: str = "") -> str:
    """The k closest pairs. The k-th distance in a band of guessed width, whatever the guess, is that
    of real pairs and so bounds the answer; all pairs in a band of that width are then ranked. With
    fewer than k pairs in the guessed band, or without a guess, it is the whole product."""
    d2 = f"CAST({D2[metric]} AS BIGINT) AS d2"
    pair = f"SELECT r.id AS r_id, s.id AS s_id, {d2}"
    if guess is None:
        steps, inner = "", f"{pair} FROM r JOIN s ON true {extra}"
    else:
        steps = f""", few AS (SELECT {d2} FROM r JOIN s ON {near(guess)} {extra} ORDER BY d2 LIMIT {k}),
            reach AS (SELECT CASE WHEN count(*) = {k} THEN CAST(ceil(sqrt(max(d2))) AS BIGINT) + 1 ELSE 1000000000000 END AS w FROM few),
            grown AS (SELECT r.*, ylo - w AS y0, yhi + w AS y1 FROM r CROSS JOIN reach)"""
        inner = f"{pair} FROM grown AS r JOIN s ON s.ylo <= r.y1 AND s.yhi >= r.y0 {extra}"
    inner = f"{inner} ORDER BY d2, r_id, s_id LIMIT {k}"
    return f"{with_sides(name)}{steps} SELECT row_number() OVER (ORDER BY d2, r_id, s_id) AS rank, r_id, s_id, d2, sqrt(CAST(d2 AS DOUBLE)) AS dist{columns} FROM ({inner})"


def within(name: str, radius: int, columns: str = "r.id AS r_id, s.id AS s_id, CAST({d2} AS BIGINT) AS d2") -> str:
    return f"{with_sides(name)} SELECT {columns.format(d2=D2['l2'])} FROM r JOIN s ON {near(radius)} WHERE {D2['l2']} <= {radius * radius}"


def met(rlo: str, rhi: str, slo: str, shi: str, q: str) -> str:
    """The share of s that windows of length q from the points of r meet, as SQL."""
    g = lambda u: f"pow(greatest({u}, 0.0), 2) / 2"
    covered = lambda t: f"({g(f'{t} - {slo}')} - {g(f'{t} - {shi}')})"
    spread = f"({covered(f'({rhi} + {q})')} - {covered(f'({rlo} + {q})')} - {covered(rhi)} + {covered(rlo)}) / nullif({shi} - {slo}, 0)"
    return f"coalesce({spread}, greatest(least({rhi}, {slo}) - greatest({rlo}, {slo} - {q}), 0.0))"
