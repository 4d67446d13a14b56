"""Difference metrics, all as guarded expressions that whole-stage code generation can take.

A zero denominator with a positive numerator is infinity, 0/0 is undefined (null) and fails a clause.
Each metric also writes itself as plain SQL over columns named by a callback (aggregate, gt|a|gc|b).
"""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

from ..spec import ROWS, Agg, AggView, Metric
from .removable import Removable, count_, removable

Views = dict[str, AggView]


def divided(x: Column, y: Column) -> Column:
    x, y = x.cast("double"), y.cast("double")
    return F.when(y != 0, x / F.when(y != 0, y)).when((y == 0) & (x > 0), F.lit(float("inf")))


def divided_sql(x: str, y: str) -> str:
    return f"(CASE WHEN ({y}) <> 0 THEN CAST(({x}) AS DOUBLE) / ({y}) WHEN ({y}) = 0 AND ({x}) > 0 THEN CAST('Infinity' AS DOUBLE) END)"


def support() -> Metric:
    """Share of test rows that match."""
    return Metric("support", (ROWS,), lambda v: divided(v["rows"].a, v["rows"].gt), lambda c: divided_sql(c("rows", "a"), c("rows", "gt")), antimonotone=True)


def risk_ratio() -> Metric:
    """Test share among rows that match, over that among the others."""

    def h(v: Views) -> Column:
        r = v["rows"]
        return divided(divided(r.a, r.a + r.b), divided(r.gt - r.a, (r.gt - r.a) + (r.gc - r.b)))

    def sql(c) -> str:
        gt, a, gc, b = (c("rows", x) for x in ("gt", "a", "gc", "b"))
        return divided_sql(divided_sql(a, f"{a} + {b}"), divided_sql(f"{gt} - {a}", f"({gt} - {a}) + ({gc} - {b})"))

    return Metric("risk_ratio", (ROWS,), h, sql)


def odds_ratio() -> Metric:
    """Cross ratio of matching and other rows in test and control."""
    return Metric(
        "odds_ratio", (ROWS,),
        lambda v: divided(v["rows"].a * (v["rows"].gc - v["rows"].b), v["rows"].b * (v["rows"].gt - v["rows"].a)),
        lambda c: divided_sql(f"{c('rows', 'a')} * ({c('rows', 'gc')} - {c('rows', 'b')})", f"{c('rows', 'b')} * ({c('rows', 'gt')} - {c('rows', 'a')})"),
    )


def mean_shift(column: str, form: str = "ratio") -> Metric:
    """Mean of a column over matching test rows against matching control rows: their ratio, or the change in percent.

    With a support clause both sides must reach its threshold, which prunes candidates.
    """
    if form not in ("ratio", "percent"):
        raise ValueError("form is ratio or percent")
    total, known = Agg(f"sum_{column}", f"coalesce(cast({column} as double), 0)"), Agg(f"known_{column}", f"case when {column} is not null then 1 else 0 end")

    def h(v: Views) -> Column:
        t, k = v[total.name], v[known.name]
        ratio = divided(divided(t.a, k.a), divided(t.b, k.b))
        return ratio if form == "ratio" else (ratio - 1) * 100

    def sql(c) -> str:
        ratio = divided_sql(divided_sql(c(total.name, "a"), c(known.name, "a")), divided_sql(c(total.name, "b"), c(known.name, "b")))
        return ratio if form == "ratio" else f"(({ratio}) - 1) * 100"

    return Metric(
        "mean_shift", (ROWS, total, known), h, sql, bitmap_ok=False,
        prune=lambda v, s: (v["rows"].a >= v["rows"].gt * s) & (v["rows"].b >= v["rows"].gc * s),
        prune_sql=lambda c, s: f"{c('rows', 'a')} >= {c('rows', 'gt')} * {s!r} AND {c('rows', 'b')} >= {c('rows', 'gc')} * {s!r}",
    )


def diagnosis_cost(alpha: float = 0.01) -> Metric:
    """Cost of an explanation in a diagnosis: a fixed part and the surprise of its errors and non-errors; lower is better."""

    def h(v: Views) -> Column:
        a, b = v["rows"].a.cast("double"), v["rows"].b.cast("double")
        n = a + b
        left = F.when(a > 0, a * F.log(n / F.when(a > 0, a))).otherwise(F.lit(0.0))
        right = F.when(b > 0, b * F.log(n / F.when(b > 0, b))).otherwise(F.lit(0.0))
        return F.when(n > 0, F.log(F.lit(1 / alpha)) + left + right)

    def sql(c) -> str:
        a, b = c("rows", "a"), c("rows", "b")
        return f"ln({1 / alpha!r}) + (CASE WHEN {a} > 0 THEN {a} * ln(CAST({a} + {b} AS DOUBLE) / {a}) ELSE 0 END) + (CASE WHEN {b} > 0 THEN {b} * ln(CAST({a} + {b} AS DOUBLE) / {b}) ELSE 0 END)"

    return Metric("diagnosis_cost", (ROWS,), h, sql)


def _parts(column: str | None, kind: str) -> tuple[Removable, tuple[Agg, ...]]:
    """A removable aggregate of a column (None: the number of rows) and the sums that make it up."""
    if column is None:
        return count_(), (ROWS,)
    r = removable(kind)
    return r, tuple(Agg(name, expr) for name, expr in r.summands(column).items())


def _states(v: Views, aggs: tuple[Agg, ...], whole: str, taken: str) -> tuple[list[Column], list[Column]]:
    return [getattr(v[a.name], whole) for a in aggs], [getattr(v[a.name], taken) for a in aggs]


def _left_sql(r: Removable, aggs: tuple[Agg, ...], c, whole: str, taken: str) -> str:
    return r.value_sql([f"({c(a.name, whole)} - {c(a.name, taken)})" for a in aggs])


def influence(column: str | None = None, weight: float = 0.5, form: str = "as_defined", agg: str = "sum") -> Metric:
    """Effect on a removable aggregate (sum, count, avg or var of a column, or the row count) of taking the rows away, per row, less that on the control.

    form "as_defined" uses the value that is left, "delta" by how much the value falls.
    """
    r, aggs = _parts(column, agg)

    def effect(v: Views, whole: str, taken: str) -> Column:
        w, t = _states(v, aggs, whole, taken)
        return r.left(w, t) if form == "as_defined" else r.of(w) - r.left(w, t)

    def effect_sql(c, whole: str, taken: str) -> str:
        left = _left_sql(r, aggs, c, whole, taken)
        return left if form == "as_defined" else f"({r.value_sql([c(a.name, whole) for a in aggs])} - {left})"

    def h(v: Views) -> Column:
        return weight * divided(effect(v, "gt", "a"), v["rows"].a) - (1 - weight) * divided(effect(v, "gc", "b"), v["rows"].b)

    def sql(c) -> str:
        return f"{weight!r} * {divided_sql(effect_sql(c, 'gt', 'a'), c('rows', 'a'))} - {1 - weight!r} * {divided_sql(effect_sql(c, 'gc', 'b'), c('rows', 'b'))}"

    return Metric("influence", tuple(dict.fromkeys((ROWS, *aggs))), h, sql, bitmap_ok=column is None)


def intervention(column: str | None = None, agg: str = "sum", control_agg: str | None = None) -> Metric:
    """Ratio of a removable aggregate over test and control after the matching rows are taken away; control_agg: another one for the control."""
    (r, aggs), (q, others) = _parts(column, agg), _parts(column, control_agg or agg)
    return Metric(
        "intervention", tuple(dict.fromkeys((ROWS, *aggs, *others))),
        lambda v: divided(r.left(*_states(v, aggs, "gt", "a")), q.left(*_states(v, others, "gc", "b"))),
        lambda c: divided_sql(_left_sql(r, aggs, c, "gt", "a"), _left_sql(q, others, c, "gc", "b")), bitmap_ok=column is None,
    )


def background_lift() -> Metric:
    """Share of test rows that match over the share of all rows that match."""
    return Metric(
        "background_lift", (ROWS,),
        lambda v: divided(divided(v["rows"].a, v["rows"].gt), divided(v["rows"].a + v["rows"].b, v["rows"].gt + v["rows"].gc)),
        lambda c: divided_sql(divided_sql(c("rows", "a"), c("rows", "gt")), divided_sql(f"{c('rows', 'a')} + {c('rows', 'b')}", f"{c('rows', 'gt')} + {c('rows', 'gc')}")),
    )


def background_z() -> Metric:
    """Two-proportion z score of the matching share in test against control."""

    def h(v: Views) -> Column:
        r = v["rows"]
        p = divided(r.a + r.b, r.gt + r.gc)
        spread = F.sqrt(p * (1 - p) * (divided(F.lit(1), r.gt) + divided(F.lit(1), r.gc)))
        return F.when(spread > 0, (divided(r.a, r.gt) - divided(r.b, r.gc)) / F.when(spread > 0, spread))

    def sql(c) -> str:
        gt, a, gc, b = (c("rows", x) for x in ("gt", "a", "gc", "b"))
        p = divided_sql(f"{a} + {b}", f"{gt} + {gc}")
        spread = f"sqrt({p} * (1 - {p}) * ({divided_sql('1', gt)} + {divided_sql('1', gc)}))"
        return f"(CASE WHEN {spread} > 0 THEN ({divided_sql(a, gt)} - {divided_sql(b, gc)}) / {spread} END)"

    return Metric("background_z", (ROWS,), h, sql)


def define_metric(name: str, aggs: tuple[Agg, ...], h, antimonotone: bool = False, sql=None) -> Metric:
    """A metric of the user's: any summable aggregates and any expression over their views."""
    return Metric(name, tuple(dict.fromkeys((ROWS, *aggs))), h, sql, antimonotone=antimonotone, bitmap_ok=all(a.is_count for a in aggs))
