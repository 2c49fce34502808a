"""DuckDB SQL of the transforms by their definitions, for any cube and form."""

from __future__ import annotations

from dyadic.plans.spec import CubeSpec


def _sg(x: str, lev: str) -> str:
    return f"(1 - 2 * (({x} >> ({lev} - 1)) & 1))"


def _levels(n: int, totals: list[int] | None = None) -> str:
    ends = " UNION ALL ".join(f"SELECT {-t}" for t in ([n] if totals is None else totals))
    return f"(SELECT unnest(range(1, {n + 1})) AS lev UNION ALL {ends})"


def standard(cells: str, spec: CubeSpec, totals: list[list[int]] | None = None) -> str:
    """lev0, pos0, ..., val."""
    joins, columns, signs = [], [], []
    for i, n in enumerate(spec.bits):
        joins.append(f"CROSS JOIN {_levels(n, totals[i] if totals else None)} AS l{i}(lev)")
        columns.append(f"l{i}.lev AS lev{i}, c.x{i} >> abs(l{i}.lev) AS pos{i}")
        signs.append(f"CASE WHEN l{i}.lev < 0 THEN 1 ELSE {_sg(f'c.x{i}', f'abs(l{i}.lev)')} END")
    return f"SELECT {', '.join(columns)}, CAST(sum(c.v * {' * '.join(signs)}) AS BIGINT) AS val FROM ({cells}) c {' '.join(joins)} GROUP BY ALL HAVING sum(c.v * {' * '.join(signs)}) <> 0"


def cubic(cells: str, spec: CubeSpec) -> str:
    """lev, pos0.., orient, val."""
    d, n = spec.d, spec.bits[0]
    positions = ", ".join(f"c.x{i} >> l.lev AS pos{i}" for i in range(d))
    signs = " * ".join(f"CASE WHEN (o.orient >> {i}) & 1 = 1 THEN {_sg(f'c.x{i}', 'l.lev')} ELSE 1 END" for i in range(d))
    zeros = ", ".join("0" for _ in range(d))
    return (
        f"SELECT l.lev AS lev, {positions}, o.orient AS orient, CAST(sum(c.v * {signs}) AS BIGINT) AS val FROM ({cells}) c CROSS JOIN (SELECT unnest(range(1, {n + 1})) AS lev) l CROSS JOIN (SELECT unnest(range(1, {1 << d})) AS orient) o GROUP BY ALL HAVING sum(c.v * {signs}) <> 0"
        f" UNION ALL SELECT {-n}, {zeros}, 0, CAST(sum(v) AS BIGINT) FROM ({cells}) c HAVING sum(v) <> 0"
    )


def hybrid(cells: str, spec: CubeSpec) -> str:
    """tree, cube, lev, pos0.., orient, val."""
    d, n, t = spec.d, spec.bits[0], spec.bits[-1]
    last = d - 1
    local = ", ".join(f"x{i}" if i < last else f"x{i} & {(1 << n) - 1} AS x{i}" for i in range(d))
    inner = f"SELECT x{last} >> {n} AS cube, {local}, v FROM ({cells}) q"
    positions = ", ".join(f"c.x{i} >> l.lev AS pos{i}" for i in range(d))
    signs = " * ".join(f"CASE WHEN (o.orient >> {i}) & 1 = 1 THEN {_sg(f'c.x{i}', 'l.lev')} ELSE 1 END" for i in range(d))
    time = standard(f"SELECT x{last} >> {n} AS x0, sum(v) AS v FROM ({cells}) q GROUP BY ALL", CubeSpec.of(t - n))
    zeros = "".join(f", 0 AS pos{i}" for i in range(1, d))
    return (
        f"SELECT 'cube' AS tree, c.cube AS cube, l.lev AS lev, {positions}, o.orient AS orient, CAST(sum(c.v * {signs}) AS BIGINT) AS val FROM ({inner}) c CROSS JOIN (SELECT unnest(range(1, {n + 1})) AS lev) l CROSS JOIN (SELECT unnest(range(1, {1 << d})) AS orient) o GROUP BY ALL HAVING sum(c.v * {signs}) <> 0"
        f" UNION ALL SELECT 'time', -1, lev0, pos0{zeros}, 0, val FROM ({time}) z"
    )


def transform(cells: str, spec: CubeSpec) -> str:
    return {"standard": standard, "cubic": cubic, "hybrid": hybrid}[spec.form](cells, spec)


def band_sql(lev: str, pos: str, b: int, n: int) -> tuple[str, str, str]:
    """(band, tile position, slot) of a standard index, leaf-anchored."""
    top = max(1, -(-n // b))
    band = f"CASE WHEN {lev} = {-n} THEN {top - 1} WHEN {lev} < 0 THEN (-{lev}) // {b} - 1 ELSE ({lev} - 1) // {b} END"
    height = f"((({lev} - 1) // {b} + 1) * {b} - {lev})"
    tpos = f"CASE WHEN {lev} = {-n} THEN 0 WHEN {lev} < 0 THEN {pos} ELSE {pos} >> CAST({height} AS INTEGER) END"
    slot = f"CASE WHEN {lev} < 0 THEN 0 ELSE (1 << CAST({height} AS INTEGER)) + {pos} % (1 << CAST({height} AS INTEGER)) END"
    return band, tpos, slot


def select_cells(cells: str, ranges: list[tuple[int, int]]) -> str:
    where = " AND ".join(f"x{i} >= {a} AND x{i} < {b}" for i, (a, b) in enumerate(ranges))
    return f"SELECT * FROM ({cells}) q WHERE {where} AND v <> 0"
