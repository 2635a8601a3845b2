"""DuckDB statements that say the same as the queries, by definition and without the engine's methods."""

from __future__ import annotations

import math

from ..sources.features import View


def distance(dim: int, p: float) -> str:
    gaps = [f"abs(x.v{i} - y.v{i})" for i in range(dim)]
    if math.isinf(p):
        return gaps[0] if dim == 1 else f"greatest({', '.join(gaps)})"
    if p == 1:
        return "(" + " + ".join(gaps) + ")"
    if p == 2:
        return "sqrt(" + " + ".join(f"{g} * {g}" for g in gaps) + ")"
    return f"pow({' + '.join(f'pow({g}, {float(p)})' for g in gaps)}, {1 / p!r})"


def pairs(r: View, s: View | None, eps: float | tuple[float, ...], p: float = math.inf, digits: int = 6) -> str:
    """Every pair, tested."""
    dim = r.dim
    each = eps if isinstance(eps, tuple) else (eps,) * dim
    near = " AND ".join(f"abs(x.v{i} - y.v{i}) <= {e!r}" for i, e in enumerate(each))
    dist = distance(dim, p)
    if not math.isinf(p):
        near += f" AND {dist} <= {max(each)!r}"
    if s is None:
        near += " AND x.id < y.id"
    return (
        f"WITH x AS ({r.duck()}), y AS ({(s or r).duck()}) "
        f"SELECT x.id AS r_id, y.id AS s_id, round({dist}, {digits}) AS dist FROM x JOIN y ON {near}"
    )


def counted(inner: str) -> str:
    return f"SELECT count(*) AS pairs FROM ({inner})"


def grid_corners(view: View, eps: float, bits: int) -> str:
    """id, a0.., b0..: grid corners in the unit mode, by the arithmetic of the engine."""
    half, scale, offset = eps / 2 * (1 + 1e-9) + 1e-15, 1 - eps, eps / 2
    half *= scale
    top, steps = (1 << bits) - 1, float(1 << bits)
    cols = []
    for i in range(view.dim):
        for name, sign in (("a", -1), ("b", 1)):
            at = f"floor((({offset!r} + v{i} * {scale!r}) + ({sign * half!r})) * {steps!r})"
            cols.append(f"greatest(0, least({top}, cast({at} as bigint))) AS {name}{i}")
    return f"SELECT id, {', '.join(cols)} FROM ({view.duck()})"


def _digits(dim: int, level: int, bits: int, prefix: str = "a") -> str:
    width = (dim + 3) // 4
    value = " + ".join(f"((({prefix}{i} >> {bits - level - 1}) & 1) << {dim - 1 - i})" for i in range(dim))
    return f"lpad(printf('%X', cast({value} as bigint)), {width}, '0')"


def min_cover_codes(view: View, eps: float, bits: int) -> str:
    """id, code, level of the smallest cells."""
    differ = " | ".join(f"xor(a{i}, b{i})" for i in range(view.dim))
    width = (view.dim + 3) // 4
    code = " || ".join(_digits(view.dim, level, bits) for level in range(bits))
    # the number of binary digits of ``differ``
    length = f"CASE WHEN ({differ}) = 0 THEN 0 ELSE length(bin({differ})) END"
    return (
        f"SELECT id, substring({code}, 1, {width} * ({bits} - ({length}))) AS code, cast({bits} - ({length}) as bigint) AS level "
        f"FROM ({grid_corners(view, eps, bits)})"
    )


def fragments(view: View, eps: float, bits: int, k: int, msl: int | None) -> str:
    """id, code, level of every fragment, by recursion over levels and part numbers."""
    d = view.dim
    a, b = [f"a{i}" for i in range(d)], [f"b{i}" for i in range(d)]
    shift = f"({bits} - l - 1)"
    hit = [f"xor((a{i} >> {shift}) & 1, (b{i} >> {shift}) & 1)" for i in range(d)]
    hits = " + ".join(hit)
    limit = f"{msl}" if msl is not None else f"{bits}"
    rank = lambda i: " + ".join(hit[:i]) or "0"
    middle = [f"(((a{i} >> {shift}) | 1) << {shift})" for i in range(d)]
    low = [f"CASE WHEN {hit[i]} = 1 AND ((m >> ({rank(i)})) & 1) = 1 THEN {middle[i]} ELSE a{i} END AS a{i}" for i in range(d)]
    high = [f"CASE WHEN {hit[i]} = 1 AND ((m >> ({rank(i)})) & 1) = 0 THEN {middle[i]} - 1 ELSE b{i} END AS b{i}" for i in range(d)]
    go = f"l < {bits} AND (({hits}) = 0 OR (({hits}) <= {k} AND l <= {limit}))"
    width = (d + 3) // 4
    code = " || ".join(_digits(d, level, bits) for level in range(bits))
    return (
        f"WITH RECURSIVE parts AS (SELECT id, cast(0 as bigint) AS l, {', '.join(a + b)} FROM ({grid_corners(view, eps, bits)}) "
        f"UNION ALL SELECT id, l + 1 AS l, {', '.join(low + high)} FROM parts, range({1 << min(k, d)}) AS g(m) "
        f"WHERE {go} AND m < (1 << ({hits}))) "
        f"SELECT id, substring({code}, 1, cast({width} * l as bigint)) AS code, l AS level FROM parts WHERE NOT ({go})"
    )
