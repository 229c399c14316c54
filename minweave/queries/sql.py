"""SQL twins: common table expressions that recompute the very same portable sketches in DuckDB."""

from __future__ import annotations

from minweave.sources.fixtures import SQL

U = "(CAST(CAST(concat('0x', substr({fn}(concat_ws(':', {parts})), 1, 13)) AS BIGINT) AS DOUBLE) + 1) / 4503599627370497::DOUBLE"


def uniform(*parts: str, fn: str = "md5") -> str:
    return U.format(parts=", ".join(parts), fn=fn)


def registers(source: str, m: int, features: dict[str, str] | None = None, coupled: bool = True, salt: str | None = None, by: str = "set") -> str:
    """CTEs fx and regs(by, k, r0, r1, ...) over a source of (by..., id, w); features name SQL weights in terms of w."""
    features = features or {"r0": "w"}
    minima = []
    for n, (name, weight) in enumerate(features.items()):
        parts = ["id", *([salt] if salt else []), *([] if coupled else [f"{n + 1}"]), "k"]
        minima.append(f"min(CASE WHEN ({weight}) > 0 THEN -ln({uniform(*parts)}) / ({weight}) ELSE 'infinity'::DOUBLE END) AS {name}")
    fx = SQL.get(source, source)
    return f"fx AS ({fx}), regs AS (SELECT {by}, k, {', '.join(minima)} FROM fx, (SELECT unnest(range(1, {m + 1})) AS k) GROUP BY {by}, k)"


PAIR = """p AS (SELECT a.set AS a, b.set AS b, count(*)::DOUBLE AS m, sum(least(a.r0, b.r0)) AS g, sum(a.r0) AS ga, sum(b.r0) AS gb,
 sum(CASE WHEN a.r0 = b.r0 THEN 1 ELSE 0 END)::DOUBLE AS e, sum(CASE WHEN a.r0 < b.r0 THEN 1 ELSE 0 END)::DOUBLE AS lt, sum(CASE WHEN a.r0 <> b.r0 THEN 1 ELSE 0 END)::DOUBLE AS nd,
 sum(CASE WHEN a.r0 = b.r0 THEN a.r0 END) AS ge, sum(CASE WHEN a.r0 <> b.r0 THEN least(a.r0, b.r0) END) AS gd
 FROM regs a JOIN regs b ON a.k = b.k AND {on} GROUP BY 1, 2)"""

# estimates in terms of the columns of p
METRICS = {
    "union": "(m - 1) / g",
    "jaccard": "e / m",
    "intersection": "e / m * (m - 1) / g",
    "intersection_incl_excl": "(m - 1) / ga + (m - 1) / gb - (m - 1) / g",
    "partial_intersection": "CASE WHEN e >= 1 THEN e / m * (e - 1) / ge END",
    "difference_share": "lt / m",
    "difference": "lt / m * (m - 1) / g",
    "difference_naive": "(m - 1) / ga - e / m * (m - 1) / g",
    "difference_planned": "CASE WHEN lt / m * (m - 1) / g < (m - 1) / ga * 0.55 THEN lt / m * (m - 1) / g ELSE (m - 1) / ga - e / m * (m - 1) / g END",
    "partial_difference": "CASE WHEN e >= 1 THEN lt / m * (e - 1) / ge END",
    "symmetric_difference": "nd / m * (m - 1) / g",
    "containment": "CASE WHEN e + lt > 0 THEN e / (e + lt) END",
}


def pair(source: str, metric: str, m: int, digits: int, on: str = "a.set < b.set") -> str:
    return f"WITH {registers(source, m)}, {PAIR.format(on=on)} SELECT a, b, round({METRICS[metric]}, {digits}) AS est FROM p"
