"""What a contrast query asks for: metrics, clauses, functional dependencies and physical options."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field

from pyspark.sql import Column
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Agg:
    """A summable aggregate: a name and the expression summed over rows (None: the number of rows)."""

    name: str
    expr: str | None = None

    def summand(self) -> Column:
        """What a row adds; SQL text, so that it can also be written into plain SQL."""
        return F.lit(1) if self.expr is None else F.expr(self.expr)

    @property
    def is_count(self) -> bool:
        return self.expr is None


ROWS = Agg("rows")


@dataclass(frozen=True)
class AggView:
    """One aggregate as a metric sees it: global test and control, and over the rows that match."""

    gt: Column
    a: Column
    gc: Column
    b: Column


@dataclass(frozen=True)
class Metric:
    """aggs are summed, h turns their views into a score; antimonotone: no superset of a failing set passes."""

    name: str
    aggs: tuple[Agg, ...]
    h: Callable[[dict[str, AggView]], Column]
    sql: Callable[[Callable[[str, str], str]], str] | None = None
    antimonotone: bool = False
    #: A necessary, anti-monotone condition on the views besides the metric itself, given the support threshold.
    prune: Callable[[dict[str, AggView], float], Column] | None = None
    prune_sql: Callable[[Callable[[str, str], str], float], str] | None = None
    bitmap_ok: bool = True

    def __ge__(self, threshold: float) -> "Clause":
        return Clause(self, ">=", float(threshold))

    def __le__(self, threshold: float) -> "Clause":
        return Clause(self, "<=", float(threshold))


@dataclass(frozen=True)
class Clause:
    """metric op threshold; an undefined metric fails."""

    metric: Metric
    op: str
    threshold: float

    def test(self, score: Column) -> Column:
        passes = score >= self.threshold if self.op == ">=" else score <= self.threshold
        return F.coalesce(passes, F.lit(False))


@dataclass(frozen=True)
class FD:
    """Functional dependency: equal values of left imply equal values of right."""

    left: tuple[str, ...] | str
    right: str

    @property
    def lefts(self) -> tuple[str, ...]:
        return (self.left,) if isinstance(self.left, str) else tuple(self.left)


@dataclass(frozen=True)
class PhysicalOptions:
    """How counting is done; every choice gives the same answer.

    key: "packed" (three 21-bit codes in a long), "array" or "auto"; layout: "columnar" or "row";
    collapse: equal encoded rows become one weighted row; bitmap: "off", "all" or "cost" (when the
    product of cardinalities is below bitmap_ratio; None: below the ratio measured on this machine); local_prune: two-pass prune before the merge;
    prune_items: leave infrequent values without a code; broadcast_items: a column's dictionary is
    broadcast up to so many values; sets_per_pass: column subsets exploded at once; driver_rows: level
    results up to so many rows are held on the driver, larger ones written.
    """

    key: str = "auto"
    layout: str = "columnar"
    collapse: bool = True
    bitmap: str = "off"
    bitmap_ratio: float | None = None
    local_prune: bool = False
    prune_items: bool = True
    broadcast_items: int = 200_000
    sets_per_pass: int = 2_000
    driver_rows: int = 20_000

    @classmethod
    def plain(cls) -> "PhysicalOptions":
        """No optimisation: array keys in rows, no pruning of items, no collapsing."""
        return cls(key="array", layout="row", collapse=False, prune_items=False)


@dataclass(frozen=True)
class ContrastSpec:
    """A bound query without its inputs."""

    on: tuple[str, ...]
    compare_by: tuple[Clause, ...]
    max_order: int = 3
    minimal: bool = True
    fds: tuple[FD, ...] = ()
    null_policy: str = "skip"
    options: PhysicalOptions = field(default_factory=PhysicalOptions)

    def __post_init__(self) -> None:
        if not self.on or len(set(map(str.lower, self.on))) != len(self.on):
            raise ValueError("the ON list is empty or names a column twice")
        if not self.compare_by:
            raise ValueError("at least one metric clause is needed")
        if self.max_order < 1:
            raise ValueError("max_order must be 1 or more")
        if self.null_policy not in ("skip", "value"):
            raise ValueError("null_policy is skip or value")
        names = [c.metric.name for c in self.compare_by]
        if len(set(names)) != len(names):
            raise ValueError("a metric is compared twice")

    @property
    def aggs(self) -> tuple[Agg, ...]:
        """Distinct aggregates of all metrics; the row count is always the first."""
        found = [ROWS]
        for c in self.compare_by:
            for a in c.metric.aggs:
                same = [x for x in found if x.name == a.name]
                if not same:
                    found.append(a)
                elif same[0] != a:
                    raise ValueError(f"two aggregates are named {a.name}")
        return tuple(found)

    @property
    def support(self) -> float:
        """Threshold of the support clause, 0 without one."""
        return max([c.threshold for c in self.compare_by if c.metric.name == "support" and c.op == ">="], default=0.0)
