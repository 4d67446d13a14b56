"""Aggregates that can be computed for what is left when rows are taken away, from those of all and of the taken rows."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Removable:
    """state: summed parts of a column; summands: the same as SQL text for one row; value, value_sql: the aggregate of a state."""

    name: str
    state: Callable[[Column], list[Column]]
    value: Callable[[list[Column]], Column]
    summands: Callable[[str], dict[str, str | None]]
    value_sql: Callable[[list[str]], str]

    def of(self, states: list[Column]) -> Column:
        return self.value(states)

    def left(self, whole: list[Column], taken: list[Column]) -> Column:
        """The aggregate over whole minus taken."""
        return self.value([w - t for w, t in zip(whole, taken)])


def _sum(c: str) -> tuple[str, str]:
    return f"sum_{c}", f"coalesce(cast({c} as double), 0)"


def _squares(c: str) -> tuple[str, str]:
    return f"squares_{c}", f"coalesce(cast({c} as double) * cast({c} as double), 0)"


def _known(c: str) -> tuple[str, str]:
    return f"known_{c}", f"case when {c} is not null then 1 else 0 end"


def _ratio_sql(x: str, y: str) -> str:
    return f"(CASE WHEN ({y}) <> 0 THEN CAST(({x}) AS DOUBLE) / ({y}) END)"


def sum_() -> Removable:
    return Removable("sum", lambda x: [F.sum(x)], lambda s: s[0], lambda c: dict([_sum(c)]), lambda s: s[0])


def count_() -> Removable:
    return Removable("count", lambda x: [F.count(x)], lambda s: s[0], lambda c: dict([_known(c)]), lambda s: s[0])


def avg_() -> Removable:
    return Removable("avg", lambda x: [F.sum(x), F.count(x)], lambda s: F.try_divide(s[0], s[1]), lambda c: dict([_sum(c), _known(c)]), lambda s: _ratio_sql(s[0], s[1]))


def var_() -> Removable:
    """Population variance, from three moments."""
    return Removable(
        "var", lambda x: [F.sum(x), F.sum(x * x), F.count(x)], lambda s: F.try_divide(s[1], s[2]) - F.pow(F.try_divide(s[0], s[2]), 2),
        lambda c: dict([_sum(c), _squares(c), _known(c)]), lambda s: f"({_ratio_sql(s[1], s[2])} - power({_ratio_sql(s[0], s[2])}, 2))",
    )


def removable(name: str) -> Removable:
    found = {"sum": sum_, "count": count_, "avg": avg_, "var": var_}
    if name not in found:
        raise ValueError(f"{name} is not removable: what is left cannot be told from the parts")
    return found[name]()
