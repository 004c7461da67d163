"""DuckDB SQL that answers cube queries by brute force; it shares no code with the engine but the templates."""

from __future__ import annotations

from .query import CubeQuery, Range


def literal(v) -> str:
    if v is None:
        return "NULL"
    if isinstance(v, bool):
        return str(v).lower()
    return str(v) if isinstance(v, (int, float)) else "'" + str(v).replace("'", "''") + "'"


def condition(dim: str, v) -> str:
    if isinstance(v, Range):
        return f"{dim} BETWEEN {literal(v.low)} AND {literal(v.high)}"
    if isinstance(v, (list, tuple, set, frozenset)):
        return f"{dim} IN ({', '.join(map(literal, v))})"
    return f"{dim} IS NOT DISTINCT FROM {literal(v)}"


def where(q: CubeQuery) -> str:
    return " AND ".join(condition(d, v) for d, v in q.pins.items()) or "true"


def mask(dims) -> str:
    return "CAST(" + (" + ".join(f"(1 - GROUPING({d})) * {1 << i}" for i, d in enumerate(dims)) or "0") + " AS INTEGER) AS mask"


def measure(text: str) -> str:
    """SQL of a measure as the engine names it."""
    kind, _, rest = text.partition("(")
    args = [a.strip() for a in rest.rstrip(")").split(",") if a.strip()]
    x = args[0] if args else None
    long = f"CAST(SUM({x}) AS BIGINT)"
    exact = f"CAST(COUNT({x}) * CAST(SUM(CAST({x} AS HUGEINT) * {x}) AS HUGEINT) - CAST(SUM({x}) AS HUGEINT) * CAST(SUM({x}) AS HUGEINT) AS DOUBLE)"
    table = {
        "count": "COUNT(*) AS n",
        "sum": f"{long} AS sum_{x}",
        "avg": f"CAST(SUM({x}) AS DOUBLE) / COUNT({x}) AS avg_{x}",
        "min": f"CAST(MIN({x}) AS BIGINT) AS min_{x}",
        "max": f"CAST(MAX({x}) AS BIGINT) AS max_{x}",
        "var_pop": f"{exact} / (CAST(COUNT({x}) AS DOUBLE) * COUNT({x})) AS var_pop_{x}",
        "stddev_pop": f"sqrt({exact} / (CAST(COUNT({x}) AS DOUBLE) * COUNT({x}))) AS stddev_pop_{x}",
        "count_distinct": f"COUNT(DISTINCT {x}) AS count_distinct_{x}",
        "median": f"CAST(MEDIAN({x}) AS DOUBLE) AS median_{x}",
        "percentile": f"CAST(QUANTILE_CONT({x}, {args[1] if len(args) > 1 else 0.5}) AS DOUBLE) AS percentile_{x}_{(args[1] if len(args) > 1 else '').replace('.', '_')}",
    }
    return table[kind]


def answer_sql(base: str, q: CubeQuery, keep: str = "true") -> str:
    """keep: a condition on the base's rows besides the pins."""
    cols = ", ".join(measure(m) for m in q.measures)
    if not q.explore:
        return f"WITH base AS ({base}) SELECT {cols} FROM base WHERE {where(q)} AND {keep} HAVING count(*) > 0"
    dims = ", ".join(q.explore)
    return f"WITH base AS ({base}) SELECT {mask(q.explore)}, {dims}, {cols} FROM base WHERE {where(q)} AND {keep} GROUP BY CUBE ({dims}) HAVING count(*) > 0"


def batch_sql(base: str, queries: dict[int, CubeQuery], width: int) -> str:
    """qid, mask, v0..: the explored values of every query, as numbers."""
    parts = []
    for qid, q in queries.items():
        vals = "".join(f", CAST({q.explore[i]} AS INTEGER) AS v{i}" for i in range(width))
        group = f" GROUP BY CUBE ({', '.join(q.explore)})" if q.explore else ""
        parts.append(f"SELECT {qid} AS qid, {mask(q.explore)}{vals}, count(*) AS n FROM base WHERE {where(q)}{group} HAVING count(*) > 0")
    return f"WITH base AS MATERIALIZED ({base}) " + " UNION ALL ".join(parts)


def many_sql(base: str, dims, queries: dict[int, CubeQuery], width: int) -> str:
    """As batch_sql, for any number of queries that pin single numbers: they are rows of a table."""
    at = {d: i + 1 for i, d in enumerate(dims)}
    pins = len(next(iter(queries.values())).pins)
    rows = ", ".join(f"({qid}, {[at[d] for d in q.pins]}, {list(q.pins.values())}, {[at[d] for d in q.explore]}::INTEGER[])" for qid, q in queries.items())
    met = " AND ".join(f"c[p[{i}]] = v[{i}]" for i in range(1, pins + 1))
    vals = [f"v{i}" for i in range(width)]
    hits = "".join(f", c[e[{i + 1}]] AS v{i}" for i in range(width))
    group = f", CUBE ({', '.join(vals)})" if vals else ""
    cols = "".join(f", {v}" for v in vals)
    return f"WITH base AS MATERIALIZED (SELECT [{', '.join(dims)}] AS c FROM ({base})), q(qid, p, v, e) AS (VALUES {rows}), hits AS (SELECT qid{hits} FROM base, q WHERE {met}) SELECT qid, {mask(vals)}{cols}, count(*) AS n FROM hits GROUP BY qid{group}"


def many_pages_sql(base: str, queries: dict[int, CubeQuery], groups) -> str:
    """qid, pin_pages, explore_pages, pages, packed_pages of any number of queries: every cuboid's cells once, then lookups."""
    cells, pins, asks = [], [], []
    for f, g in enumerate(groups):
        for m in range(1, 1 << len(g)):
            dims = [d for i, d in enumerate(g) if m >> i & 1]
            cells.append(f"SELECT {f} AS frag, {m} AS mask, concat_ws('|', {', '.join(dims)}) AS cell, count(*) AS n FROM base GROUP BY {', '.join(dims)}")
    for qid, q in queries.items():
        for f, g in enumerate(groups):
            bits = lambda named: sum(1 << i for i, d in enumerate(g) if d in named)  # noqa: B023, E731
            if bits(q.pins):
                pins.append(f"({qid}, {f}, {bits(q.pins)}, '{'|'.join(str(q.pins[d]) for d in g if d in q.pins)}')")
            if bits(q.explore):
                asks.append(f"({qid}, {f}, {bits(q.explore)})")
    asked = f"VALUES {', '.join(asks)}" if asks else "SELECT 0, 0, 0 WHERE false"
    return f"""WITH base AS MATERIALIZED ({base}), cells AS MATERIALIZED ({' UNION ALL '.join(cells)}), pins(qid, frag, mask, cell) AS (VALUES {', '.join(pins)}), asks(qid, frag, mask) AS ({asked}),
cuboids AS (SELECT frag, mask, sum(ceil(n / 1024.0)) AS pages, ceil(sum(n) / 1024.0) AS packed FROM cells GROUP BY 1, 2),
a AS (SELECT qid, sum(ceil(n / 1024.0)) AS x FROM pins JOIN cells USING (frag, mask, cell) GROUP BY 1), b AS (SELECT qid, sum(pages) AS y, sum(packed) AS z FROM asks JOIN cuboids USING (frag, mask) GROUP BY 1)
SELECT qid, CAST(coalesce(x, 0) AS BIGINT) AS pin_pages, CAST(coalesce(y, 0) AS BIGINT) AS explore_pages, CAST(coalesce(x, 0) + coalesce(y, 0) AS BIGINT) AS pages, CAST(coalesce(x, 0) + coalesce(z, 0) AS BIGINT) AS packed_pages
FROM (SELECT DISTINCT qid FROM pins) LEFT JOIN a USING (qid) LEFT JOIN b USING (qid)"""


def fragments_sql(base: str, groups) -> str:
    """frag, mask, value (joined by |), n of every cell."""
    parts = []
    for f, g in enumerate(groups):
        for m in range(1, 1 << len(g)):
            dims = [d for i, d in enumerate(g) if m >> i & 1]
            parts.append(f"SELECT {f} AS frag, {m} AS mask, concat_ws('|', {', '.join(dims)}) AS cell, count(*) AS n FROM base GROUP BY {', '.join(dims)}")
    return f"WITH base AS MATERIALIZED ({base}) " + " UNION ALL ".join(parts)


def cube_sql(base: str, dims, having: str = "true") -> str:
    return f"WITH base AS ({base}) SELECT {mask(dims)}, {', '.join(dims)}, count(*) AS n FROM base GROUP BY CUBE ({', '.join(dims)}) HAVING count(*) > 0 AND {having}"
