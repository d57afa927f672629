"""DuckDB text of the grid methods on whole micro-units, for checking the DataFrame plans against another engine."""

from __future__ import annotations

THIRD = "0.3333333333333333e0"


def _list(d: int, text: str, sep: str = ", ") -> str:
    return sep.join(text.format(i=i) for i in range(d))


def index(d: int, side: int, grid: int = 0, prefix: str = "") -> str:
    shift = side // 2 if grid else 0
    return _list(d, f"CAST(floor(({prefix}x{{i}} + {shift}) / {float(side)}e0) AS BIGINT) AS g{{i}}")


def cells(source: str, d: int, side: int, grid: int = 0) -> str:
    sums = _list(d, "CAST(sum(w * x{i}) AS BIGINT) AS s{i}")
    gs = _list(d, "g{i}")
    return f"SELECT {gs}, CAST(sum(w) AS BIGINT) AS n, {sums} FROM (SELECT *, {index(d, side, grid)} FROM {source}) GROUP BY {gs}"


def dense(source: str, rule: str = "mean") -> str:
    if rule == "mean":
        return f"SELECT * FROM {source} WHERE n >= (SELECT CAST(sum(n) AS DOUBLE) / count(*) FROM {source}) * {THIRD}"
    return f"SELECT * FROM {source} WHERE {rule}"


def near(d: int, a: str = "a", b: str = "b", lo: int = -1, hi: int = 1) -> str:
    return " AND ".join(f"{b}.g{i} - {a}.g{i} BETWEEN {lo} AND {hi}" for i in range(d))


def same(d: int, a: str = "a", b: str = "b") -> str:
    return " AND ".join(f"{a}.g{i} = {b}.g{i}" for i in range(d))


def surround(source: str, d: int) -> str:
    sums = _list(d, "CAST(sum(b.s{i}) AS BIGINT) AS t{i}")
    gs = _list(d, "a.g{i}")
    return f"SELECT {gs}, CAST(sum(b.n) AS BIGINT) AS mass, {sums} FROM {source} a JOIN {source} b ON {near(d)} AND NOT ({same(d)}) GROUP BY {gs}"


def movement(dense_name: str, around: str, d: int, side: int) -> str:
    limit = d * side * side // 4
    ways = ", ".join(f"CAST(round(t{i} / CAST(mass AS DOUBLE) - s{i} / CAST(n AS DOUBLE)) AS BIGINT) AS v{i}" for i in range(d))
    goes = f"coalesce(mass, 0) > n AND {' + '.join(f'v{i} * v{i}' for i in range(d))} >= {limit}"
    gs = _list(d, "g{i}")
    return f"SELECT {gs}, n, {_list(d, 's{i}')}, coalesce(mass, 0) AS mass, {_list(d, f'CASE WHEN {goes} THEN v{{i}} ELSE 0 END AS m{{i}}')} FROM (SELECT {_list(d, 'a.g{i}')}, a.n, {_list(d, 'a.s{i}')}, b.mass, {ways} FROM {dense_name} a LEFT JOIN {around} b ON {same(d)})"


def applied(source: str, moves: str, d: int, side: int, grid: int) -> str:
    xs = _list(d, "p.x{i} + coalesce(m.m{i}, 0) AS x{i}")
    return f"SELECT p.pid, {xs}, p.w, p.truth, {_list(d, 'p.o{i}')} FROM (SELECT *, {index(d, side, grid)} FROM {source}) p LEFT JOIN {moves} m ON {same(d, 'p', 'm')}"


def shrunk(fixture: str, d: int, side: int, iterations: int, grids: int = 2, rule: str = "mean") -> str:
    """CTEs p0 (points with originals) to p{iterations}, with c, e, a and m of each step; no leading WITH."""
    parts = [f"f AS ({fixture})", f"p0 AS (SELECT pid, {_list(d, 'x{i}')}, w, truth, {_list(d, 'x{i} AS o{i}')} FROM f)"]
    for k in range(iterations):
        g = k % grids
        parts += [
            f"c{k} AS ({cells(f'p{k}', d, side, g)})",
            f"e{k} AS ({dense(f'c{k}', rule)})",
            f"a{k} AS ({surround(f'e{k}', d)})",
            f"m{k} AS ({movement(f'e{k}', f'a{k}', d, side)})",
            f"p{k + 1} AS ({applied(f'p{k}', f'm{k}', d, side, g)})",
        ]
    return ", ".join(parts)


def packed(d: int, base: int, grid: str = "grid") -> str:
    out = f"CAST({grid} AS BIGINT)"
    for i in range(d):
        out = f"({out} * {base} + (g{i} + 4))"
    return out


def union_cells(source: str, d: int, side: int) -> str:
    return f"SELECT 0 AS grid, * FROM ({cells(source, d, side, 0)}) UNION ALL SELECT 1 AS grid, * FROM ({cells(source, d, side, 1)})"


def dense_union(source: str, d: int, side: int, base: int) -> str:
    """CTEs uc (cells of both grids) and u (dense ones with cell_key)."""
    return (
        f"uc AS ({union_cells(source, d, side)}), "
        f"um AS (SELECT grid, CAST(sum(n) AS DOUBLE) / count(*) AS mean FROM uc GROUP BY grid), "
        f"u AS (SELECT uc.*, {packed(d, base, 'uc.grid')} AS cell_key FROM uc JOIN um USING (grid) WHERE n >= mean * {THIRD})"
    )


def edges(d: int, kind: str) -> str:
    """CTE ed (src, dst) over u."""
    cross = f"SELECT a.cell_key AS src, b.cell_key AS dst FROM u a JOIN u b ON a.grid = 0 AND b.grid = 1 AND {near(d, lo=0)}"
    same_grid = f"SELECT a.cell_key AS src, b.cell_key AS dst FROM u a JOIN u b ON a.grid = b.grid AND a.cell_key < b.cell_key AND {near(d)}"
    return "ed AS (" + {"cross": cross, "same": same_grid, "both": f"{cross} UNION ALL {same_grid}"}[kind] + ")"


def components() -> str:
    """CTE comp (cell_key, component) by spreading reachability over ed; needs WITH RECURSIVE."""
    return (
        "bi AS (SELECT src, dst FROM ed UNION SELECT dst, src FROM ed), "
        "reach(cell_key, other) AS (SELECT cell_key, cell_key FROM u UNION SELECT reach.cell_key, bi.dst FROM reach JOIN bi ON bi.src = reach.other), "
        "comp AS (SELECT cell_key, min(other) AS component FROM reach GROUP BY cell_key)"
    )


def labels(source: str, d: int, side: int) -> str:
    """pid, cluster over u and comp."""
    at = ", ".join(f"CAST(floor((x{i}) / {float(side)}e0) AS BIGINT) AS a{i}, CAST(floor((x{i} + {side // 2}) / {float(side)}e0) AS BIGINT) AS b{i}" for i in range(d))
    ka = " AND ".join(f"p.a{i} = q.g{i}" for i in range(d))
    kb = " AND ".join(f"p.b{i} = r.g{i}" for i in range(d))
    return (
        f"SELECT p.pid, coalesce(q.component, r.component) AS cluster FROM (SELECT *, {at} FROM {source}) p "
        f"LEFT JOIN (SELECT * FROM u JOIN comp USING (cell_key) WHERE grid = 0) q ON {ka} "
        f"LEFT JOIN (SELECT * FROM u JOIN comp USING (cell_key) WHERE grid = 1) r ON {kb}"
    )
