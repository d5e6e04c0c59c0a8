"""DuckDB texts in a form of their own: theta joins, NOT EXISTS of an extending object, GROUP BY."""

from __future__ import annotations

P, M1, M2 = 2147483647, 48271, 16807


def mix(key: str, seed: int) -> str:
    u = f"((({key}) % {P} * {M1} + {seed}) % {P})"
    return f"((({u} * {u}) % {P} * {M2} + {seed}) % {P})"


_KEY = "l_orderkey*1000003 + l_partkey*1009 + l_suppkey*13 + l_linenumber"
_LINE_ID = "row_number() OVER (ORDER BY l_orderkey, l_linenumber, l_partkey, l_suppkey, l_quantity)"


def city(labels: str | int = "l_returnflag") -> str:
    cat = f"({mix(_KEY, 5)} % {labels})" if isinstance(labels, int) else labels
    return f"SELECT {_LINE_ID} AS id, {mix(_KEY, 11)} % 84000 AS x, {mix(_KEY, 77)} % 152000 AS y, {cat}::VARCHAR AS cat FROM lineitem"


def clustered(labels: str | int = "l_linenumber") -> str:
    cat = f"({mix(_KEY, 5)} % {labels})" if isinstance(labels, int) else labels
    x = f"{mix('l_suppkey', 11)} % 84000 + {mix(_KEY, 3)} % 2000"
    y = f"{mix('l_suppkey', 77)} % 152000 + {mix(_KEY, 9)} % 2000"
    return f"SELECT {_LINE_ID} AS id, {x} AS x, {y} AS y, {cat}::VARCHAR AS cat FROM lineitem"


ORDERS = "SELECT o_orderkey AS id, date_diff('day', DATE '1995-01-01', o_orderdate::DATE) AS x, floor(o_totalprice/125)::BIGINT AS y, o_orderpriority AS cat FROM orders"
EVENTS = "SELECT event_id AS id, floor((epoch(ts) - epoch(TIMESTAMP '2024-01-01')) / 60)::BIGINT AS x, round(value*100)::BIGINT AS y, event_type AS cat FROM events"
EMBED = "SELECT vec_id AS id, embedding[1]::DOUBLE AS x, embedding[2]::DOUBLE AS y, label::VARCHAR AS cat FROM embeddings"
CUSTOMER = "SELECT c_custkey AS id, round(c_acctbal)::BIGINT AS x, c_nationkey::BIGINT*1000 + c_custkey % 1000 AS y, c_mktsegment AS cat FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey"
CUSTOMER_REGION = CUSTOMER.replace("c_mktsegment", "r_name")
DOCS = "SELECT doc_id AS id, n_chars AS x, len(string_split(text, chr(10)))::BIGINT AS y, lang AS cat FROM documents WHERE doc_id IN (SELECT doc_id FROM labels) AND n_chars IS NOT NULL AND text IS NOT NULL AND lang IS NOT NULL"


def points(view: str) -> str:
    return f"poi AS MATERIALIZED ({view})"


def neighbours(a: float, b: float) -> str:
    """All ordered pairs within (a, b), by cells."""
    return f"""cells AS (SELECT *, floor(x / {a})::BIGINT AS cx, floor(y / {b})::BIGINT AS cy FROM poi),
    nb AS MATERIALIZED (SELECT p.id AS i, p.x AS xi, p.y AS yi, q.id AS j, q.x AS xj, q.y AS yj, q.cat AS catj
        FROM cells p JOIN (SELECT c.*, c.cx + u AS kx, c.cy + v AS ky FROM cells c, (VALUES (-1),(0),(1)) a1(u), (VALUES (-1),(0),(1)) a2(v)) q ON p.cx = q.kx AND p.cy = q.ky
        WHERE abs(p.x - q.x) <= {a} AND abs(p.y - q.y) <= {b})"""


def groups(view: str, a: float, b: float) -> str:
    """CTEs up to grp: maximal groups with their box and counts, and mem: their members."""
    return f"""WITH {points(view)}, {neighbours(a, b)},
    anchor AS (SELECT DISTINCT xi AS x_lo, yj AS y_lo FROM nb WHERE xj >= xi AND yj <= yi),
    acell AS (SELECT *, floor(x_lo / {a})::BIGINT AS cx, floor(y_lo / {b})::BIGINT AS cy FROM anchor),
    reach AS (SELECT c.*, c.cx + u AS kx, c.cy + v AS ky FROM acell c, (VALUES (0),(1)) a1(u), (VALUES (0),(1)) a2(v)),
    amem AS MATERIALIZED (SELECT r.x_lo, r.y_lo, p.id, p.x, p.y, p.cat FROM reach r JOIN cells p ON p.cx = r.kx AND p.cy = r.ky
        WHERE p.x BETWEEN r.x_lo AND r.x_lo + {a} AND p.y BETWEEN r.y_lo AND r.y_lo + {b}),
    boxed AS (SELECT x_lo, y_lo, max(x) AS x_hi, max(y) AS y_hi, count(*) AS n_objects, count(DISTINCT cat) AS n_categories FROM amem GROUP BY ALL),
    bcell AS (SELECT c.*, c.cx + u AS kx, c.cy + v AS ky FROM (SELECT *, floor(x_lo / {a})::BIGINT AS cx, floor(y_lo / {b})::BIGINT AS cy FROM boxed) c, (VALUES (-1),(0),(1)) a1(u), (VALUES (-1),(0),(1)) a2(v)),
    extended AS (SELECT DISTINCT g.x_lo, g.y_lo FROM bcell g JOIN cells p ON p.cx = g.kx AND p.cy = g.ky
        WHERE p.x BETWEEN g.x_hi - {a} AND g.x_lo + {a} AND p.y BETWEEN g.y_hi - {b} AND g.y_lo + {b}
        AND NOT (p.x BETWEEN g.x_lo AND g.x_hi AND p.y BETWEEN g.y_lo AND g.y_hi)),
    grp AS MATERIALIZED (SELECT x_lo, x_hi, y_lo, y_hi, n_objects, n_categories FROM boxed g WHERE NOT EXISTS (SELECT 1 FROM extended e WHERE e.x_lo = g.x_lo AND e.y_lo = g.y_lo)),
    mem AS MATERIALIZED (SELECT m.* FROM amem m JOIN grp USING (x_lo, y_lo))"""


_SAME = "mem p JOIN mem q ON p.x_lo = q.x_lo AND p.y_lo = q.y_lo AND p.id < q.id AND p.cat = q.cat"
_CROSS = "mem p JOIN mem q ON p.x_lo = q.x_lo AND p.y_lo = q.y_lo AND p.cat < q.cat"
_D2 = "((p.x - q.x)*(p.x - q.x) + (p.y - q.y)*(p.y - q.y))"


def passing(delta: float | None, scope: str = "any", lone: str = "fail", n_labels: str = "(SELECT count(DISTINCT cat) FROM poi)", side: str = "within") -> str:
    """A further CTE ok (x_lo, y_lo) of groups that meet the rule."""
    if delta is None:
        return "ok AS (SELECT x_lo, y_lo FROM grp)"
    d2 = delta * delta
    if side == "across":
        return f"ok AS (SELECT DISTINCT p.x_lo, p.y_lo FROM {_CROSS} WHERE {_D2} <= {d2})"
    if scope == "any":
        return f"ok AS (SELECT DISTINCT p.x_lo, p.y_lo FROM {_SAME} WHERE {_D2} <= {d2})"
    if scope == "all_pairs":
        return f"bad AS (SELECT DISTINCT p.x_lo, p.y_lo FROM {_SAME} WHERE {_D2} > {d2}), ok AS (SELECT x_lo, y_lo FROM grp WHERE (x_lo, y_lo) NOT IN (SELECT (x_lo, y_lo) FROM bad))"
    per = f"per AS (SELECT x_lo, y_lo, cat, count(*) AS c FROM mem GROUP BY ALL), pairs AS (SELECT p.x_lo, p.y_lo, p.cat, min({_D2}) AS d FROM {_SAME} GROUP BY ALL)"
    alone = "c = 1" if lone == "pass" else "false"
    more = f" AND count(*) = {n_labels}" if scope == "each_required" else ""
    return f"{per}, ok AS (SELECT x_lo, y_lo FROM per LEFT JOIN pairs USING (x_lo, y_lo, cat) GROUP BY x_lo, y_lo HAVING bool_and(coalesce(d <= {d2}, {alone})){more})"


def scored(norm: str = "global", objective: str = "across") -> str:
    """Further CTEs up to scored (x_lo, y_lo, spread)."""
    pairs = _CROSS if objective == "across" else _SAME
    per = f"SELECT p.x_lo, p.y_lo, p.cat AS m, q.cat AS n, min(sqrt({_D2}::DOUBLE)) AS d FROM {pairs} GROUP BY ALL"
    div = {"global": "(SELECT count(DISTINCT cat) FROM poi)", "present": "n_categories", "pairs": "greatest(n_categories*(n_categories-1)/2, 1)" if objective == "across" else "n_categories"}[norm]
    return f"dist AS ({per}), summed AS (SELECT x_lo, y_lo, sum(d ORDER BY d) AS s FROM dist GROUP BY ALL), scored AS (SELECT g.*, coalesce(s, 0) / {div} AS spread FROM grp g JOIN ok USING (x_lo, y_lo) LEFT JOIN summed USING (x_lo, y_lo))"


def regions(view: str, a: float, b: float, delta: float | None, k: int | None, norm: str = "global", scope: str = "any", objective: str = "across", side: str = "within") -> str:
    """The common text of all methods: the k best regions."""
    limit = "" if k is None else f" LIMIT {k}"
    return f"""{groups(view, a, b)}, {passing(delta, scope, side=side)}, {scored(norm, objective)}
    SELECT x_lo, x_hi, y_lo, y_hi, n_objects::INTEGER AS n_objects, n_categories::INTEGER AS n_categories, round(spread, 6) AS spread,
        round(n_categories*(n_categories-1)/2 + exp(-spread), 6) AS exponent,
        (row_number() OVER (ORDER BY n_categories DESC, spread, x_lo, y_lo))::INTEGER AS rank
    FROM scored ORDER BY rank{limit}"""
