"""The contrast as plain SQL over grouping sets: baseline, oracle and documentation of what the operator means."""

from __future__ import annotations

from itertools import combinations
from math import isfinite

from ..spec import ContrastSpec
from .rules import bound_fds


def to_plain_sql(spec: ContrastSpec, base: str, side: str = "is_test", digits: int | None = None) -> str:
    """SQL (Spark and DuckDB) with the result of the contrast of a sub-select that has the ON columns, metric inputs and a Boolean side."""
    m = len(spec.on)
    fixed = bound_fds(spec)
    subsets = [s for n in range(1, min(spec.max_order, m) + 1) for s in combinations(range(m), n) if fixed.allowed(s)]
    sums = []
    for j, agg in enumerate(spec.aggs):
        x = "1" if agg.expr is None else agg.expr
        sums += [f"sum(CASE WHEN {side} THEN {x} ELSE 0 END) AS t{j}", f"sum(CASE WHEN {side} THEN 0 ELSE {x} END) AS c{j}"]
    name = {a.name: j for j, a in enumerate(spec.aggs)}

    def column(agg: str, part: str) -> str:
        return f"{'g' if part[0] == 'g' else 'x'}.{'c' if part in ('gc', 'b') else 't'}{name[agg]}"

    dims = ", ".join(spec.on)
    kept = [i for i in range(m) if i not in fixed.dropped]
    grouped = ", ".join(spec.on[i] for i in kept)
    # Dropped columns stay in the result as typed nulls.
    shown = ", ".join(c if i in kept else f"max(CASE WHEN FALSE THEN {c} END) AS {c}" for i, c in enumerate(spec.on))
    # grouping_id sets a bit for each absent column, the first column highest.
    place = {i: 1 << (len(kept) - 1 - p) for p, i in enumerate(kept)}
    gid = lambda s: sum(b for i, b in place.items() if i not in s)
    mask = "CASE x.gid " + " ".join(f"WHEN {gid(s)} THEN {sum(1 << i for i in s)}" for s in subsets) + " END"
    order = "CASE x.gid " + " ".join(f"WHEN {gid(s)} THEN {len(s)}" for s in subsets) + " END"
    known = ""
    if spec.null_policy == "skip":
        known = " AND " + " AND ".join(f"({c} IS NOT NULL OR (gid // {place[i]}) % 2 = 1)" for i, c in enumerate(spec.on) if i in place)
    checks, scores = [], []
    for clause in spec.compare_by:
        if clause.metric.sql is None:
            raise ValueError(f"{clause.metric.name} has no SQL form")
        score = clause.metric.sql(column)
        scores.append(f"CAST({score} AS DOUBLE) AS m_{clause.metric.name}")
        checks.append(f"m_{clause.metric.name} {clause.op} {clause.threshold!r}" if isfinite(clause.threshold) else f"m_{clause.metric.name} {clause.op} CAST('{clause.threshold}' AS DOUBLE)")
        if clause.metric.prune_sql is not None and spec.support > 0:
            scores.append(f"({clause.metric.prune_sql(column, spec.support)}) AS held_{clause.metric.name}")
            checks.append(f"held_{clause.metric.name}")
    out = ", ".join(f"{f'round(m_{c.metric.name}, {digits})' if digits is not None else f'm_{c.metric.name}'} AS {c.metric.name}" for c in spec.compare_by)
    text = f"""WITH base AS ({base}),
rows_in AS (SELECT * FROM base WHERE {side} IS NOT NULL),
g AS (SELECT {', '.join(sums)} FROM rows_in),
cells AS (SELECT {shown}, grouping_id({grouped}) AS gid, {', '.join(sums)} FROM rows_in GROUP BY GROUPING SETS ({', '.join('(' + ', '.join(spec.on[i] for i in s) + ')' for s in subsets)})),
x AS (SELECT * FROM cells WHERE TRUE{known}),
scored AS (SELECT {', '.join('x.' + c for c in spec.on)}, {order} AS ord, CAST({mask} AS BIGINT) AS mask, x.t0 AS test_count, x.c0 AS control_count, {', '.join(scores)} FROM x CROSS JOIN g),
passing AS (SELECT * FROM scored WHERE {' AND '.join(checks)})
SELECT {dims}, ord, mask, CAST(test_count AS BIGINT) AS test_count, CAST(control_count AS BIGINT) AS control_count, {out} FROM passing p"""
    if spec.minimal:
        inside = " AND ".join(f"((q.mask // {1 << i}) % 2 = 0 OR ((p.mask // {1 << i}) % 2 = 1 AND q.{c} IS NOT DISTINCT FROM p.{c}))" for i, c in enumerate(spec.on))
        text += f"\nWHERE NOT EXISTS (SELECT 1 FROM passing q WHERE q.ord < p.ord AND {inside})"
    return text


def to_spark_sql(spec: ContrastSpec, base: str, side: str = "is_test") -> str:
    """The same for Spark, which writes integer division as DIV."""
    return to_plain_sql(spec, base, side).replace(" // ", " DIV ")
