"""SQL of the checks: plain cross joins without any pruning, for DuckDB over the same tables."""

from __future__ import annotations

import itertools

from nearest_groups.functions.measures import DEFAULT, Measure


def _hash(key: str, n: int) -> str:
    return f"('0x' || substr(md5({key}::varchar), {1 + 8 * n}, 8))::bigint / 4294967296.0::double"


def _hashed(table: str, source: str, key: str) -> str:
    return f"SELECT ({source})::varchar AS source, {key}::bigint AS object_id, {_hash(key, 0)} AS x, {_hash(key, 1)} AS y FROM {table}"


ORDERS = "SELECT o_orderpriority AS source, o_orderkey AS object_id, date_diff('day', timestamp '1995-01-01', o_orderdate) / 2405.0::double AS x, o_totalprice / 500000.0::double AS y FROM orders"
EVENTS = "SELECT event_type AS source, event_id AS object_id, date_diff('microsecond', timestamp '2024-01-01', ts) / 2592000000000.0::double AS x, value / 600.0::double AS y FROM events"
LINES = """SELECT l_returnflag || '-' || l_linestatus AS source, ((l_orderkey * 8 + l_linenumber) * 20000 + l_partkey) * 1000 + l_suppkey AS object_id,
  min(date_diff('day', timestamp '1995-01-01', l_shipdate) / 2500.0::double) AS x, min(l_extendedprice / 105000.0::double) AS y FROM lineitem GROUP BY 1, 2"""
PARTS = "SELECT p_brand AS source, p_partkey AS object_id, p_size / 51.0::double AS x, (p_retailprice - 900.0::double) / 100.0::double AS y FROM part"
CUSTOMERS = _hashed("customer", "c_mktsegment", "c_custkey")
VENUES, LANGUAGES = _hashed("documents", "source", "doc_id"), _hashed("documents", "lang", "doc_id")
SUPPLIERS = f"SELECT s_suppkey AS query_id, {_hash('s_suppkey', 0)} AS x, {_hash('s_suppkey', 1)} AS y FROM supplier"
PAGES = _hashed("pages", r"regexp_extract(url, '^https?://(?:[^/]*\.)?([a-z]+\.(?:com|org|net))', 1)", "page_id")
POSTINGS = f"""SELECT doc_id, word, {_hash('doc_id', 0)} AS x, {_hash('doc_id', 1)} AS y FROM (
  SELECT DISTINCT doc_id, unnest(regexp_split_to_array(lower(text), '[^a-z]+')) AS word FROM documents) WHERE length(word) >= 4"""
WORDS = f"SELECT word, count(*) AS df FROM ({POSTINGS}) GROUP BY 1"
RANKED_WORDS = f"SELECT word, df, row_number() OVER (ORDER BY df DESC, word) AS r FROM ({WORDS})"

NORMS = {
    "l2": "sqrt({dx} * {dx} + {dy} * {dy})",
    "l1": "abs({dx}) + abs({dy})",
    "linf": "greatest(abs({dx}), abs({dy}))",
    "l3": "pow(pow(abs({dx}), 3.0::double) + pow(abs({dy}), 3.0::double), (1.0 / 3.0)::double)",
}


def norm(name: str, ax: str, ay: str, bx: str, by: str) -> str:
    return NORMS[name].format(dx=f"({ax} - {bx})", dy=f"({ay} - {by})")


def fold(how: str, parts: list[str]) -> str:
    if how in ("max", "min"):
        return f"{'greatest' if how == 'max' else 'least'}({', '.join(parts)})"
    total = " + ".join(f"({p})" for p in parts)
    return f"({total}) / {float(len(parts))}::double" if how == "avg" else f"({total})"


def combined(measure: Measure, spread: str, reach: str) -> str:
    if measure.combine == "sum":
        return f"{spread} + {reach}"
    if measure.combine == "max":
        return f"greatest({spread}, {reach})"
    return f"{float(measure.combine[1])}::double * {spread} + {float(measure.combine[2])}::double * {reach}"


def groups(points: str, sources: list[str], k: int, queries: str | None = None, q: tuple[float, float] | None = None, measure: Measure = DEFAULT, metric: str = "l2", names: list[str] | None = None) -> str:
    """All combinations, ranked. Either one point q or a table of queries. names: SQL for the sources instead of literals."""
    m = len(sources)
    asked = queries or f"SELECT 0::bigint AS query_id, {float(q[0])}::double AS x, {float(q[1])}::double AS y"
    literal = names or ["'" + s.replace("'", "''") + "'" for s in sources]
    members = ", ".join(f"(SELECT * FROM p WHERE source = {s}) AS s{i}" for i, s in enumerate(literal, 1))
    near = [f"d{i}" for i in range(1, m + 1)]
    pairs = [norm(metric, f"s{a}.x", f"s{a}.y", f"s{b}.x", f"s{b}.y") for a, b in itertools.combinations(range(1, m + 1), 2)]
    ids = ", ".join(f"id_{i}" for i in range(1, m + 1))
    inner = ", ".join([f"s{i}.object_id AS id_{i}" for i in range(1, m + 1)] + [f"{norm(metric, 'q.x', 'q.y', f's{i}.x', f's{i}.y')} AS d{i}" for i in range(1, m + 1)] + [f"{fold(measure.spread, pairs) if pairs else '0.0::double'} AS spread"])
    return f"""WITH p AS ({points}), q AS ({asked}),
g AS (SELECT q.query_id, {inner} FROM q, {members}),
h AS (SELECT query_id, {ids}, spread, {fold(measure.reach, near)} AS reach FROM g),
d AS (SELECT *, {combined(measure, 'spread', 'reach')} AS dist FROM h),
r AS (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY round(dist, 9), {ids}) AS rank FROM d)
SELECT {'query_id, ' if queries else ''}rank, {ids}, round(spread, 9) AS spread, round(reach, 9) AS reach, round(dist, 9) AS dist FROM r WHERE rank <= {k}"""


def curve_keys(points: str, order: int = 16, hilbert: bool = True) -> str:
    """source, object_id, x, y, curve_key by a recursive descent, one bit of both axes a step."""
    n = 1 << order
    cell = lambda c: f"least({n - 1}, greatest(0, floor({c} * {float(n)}::double)))::bigint"
    if hilbert:
        step = """CASE WHEN ry = 0 THEN (CASE WHEN rx = 1 THEN s - 1 - ly ELSE ly END) ELSE lx END,
  CASE WHEN ry = 0 THEN (CASE WHEN rx = 1 THEN s - 1 - lx ELSE lx END) ELSE ly END, key * 4 + xor(3 * rx, ry)"""
    else:
        step = "lx, ly, key * 4 + ry * 2 + rx"
    return f"""WITH RECURSIVE p AS ({points}),
w(source, object_id, x, y, s, cx, cy, key) AS (
  SELECT source, object_id, x, y, {n // 2}::bigint, {cell('x')}, {cell('y')}, 0::bigint FROM p
  UNION ALL
  SELECT source, object_id, x, y, s // 2, {step}
  FROM (SELECT *, (cx // s) % 2 AS rx, (cy // s) % 2 AS ry, cx % s AS lx, cy % s AS ly FROM w WHERE s >= 1))
SELECT source, object_id, x, y, key AS curve_key FROM w WHERE s = 0"""


def cell_boxes(source: str, key: str) -> str:
    """Boxes of the customers of each (segment, nation)."""
    return f"SELECT {source} AS source, {key} AS part, min(x) AS x_lo, min(y) AS y_lo, max(x) AS x_hi, max(y) AS y_hi FROM (SELECT c.*, {_hash('c_custkey', 0)} AS x, {_hash('c_custkey', 1)} AS y FROM customer c) GROUP BY 1, 2"


def gap(a: str, b: str) -> str:
    """Distance of box a to box b; each a prefix like 'u.'."""
    dx = f"greatest(0.0::double, {a}x_lo - {b}x_hi, {b}x_lo - {a}x_hi)"
    dy = f"greatest(0.0::double, {a}y_lo - {b}y_hi, {b}y_lo - {a}y_hi)"
    return f"sqrt({dx} * {dx} + {dy} * {dy})"


def point_gap(x: str, y: str, b: str) -> str:
    dx, dy = f"greatest(0.0::double, {b}x_lo - {x}, {x} - {b}x_hi)", f"greatest(0.0::double, {b}y_lo - {y}, {y} - {b}y_hi)"
    return f"sqrt({dx} * {dx} + {dy} * {dy})"
