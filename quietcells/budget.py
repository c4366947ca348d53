"""Privacy budgets: exact decimal accounting of sequential and parallel composition."""

from __future__ import annotations

from contextlib import contextmanager
from decimal import Decimal

from pyspark.sql import DataFrame, SparkSession


class BudgetExceeded(ValueError):
    pass


def _exact(alpha: float | str | Decimal) -> Decimal:
    value = Decimal(str(alpha))
    if value <= 0:
        raise ValueError("a budget must be positive")
    return value


def split_budget(alpha: float, alpha1: float) -> tuple[float, float]:
    """The total as (cell budget, region budget)."""
    a, b = _exact(alpha), _exact(alpha1)
    if b >= a:
        raise BudgetExceeded(f"the cell budget {b} leaves nothing of {a}")
    return float(b), float(a - b)


class BudgetLedger:
    """Charges add up; charges inside one ``parallel`` block, on disjoint subsets, cost their maximum."""

    def __init__(self, total: float | str | Decimal) -> None:
        self.limit = _exact(total)
        self.entries: list[tuple[str, Decimal, int | None]] = []
        self._group: int | None = None
        self._groups = 0

    def total(self) -> Decimal:
        groups: dict[int, Decimal] = {}
        spent = Decimal(0)
        for _, alpha, group in self.entries:
            if group is None:
                spent += alpha
            else:
                groups[group] = max(groups.get(group, Decimal(0)), alpha)
        return spent + sum(groups.values(), Decimal(0))

    def remaining(self) -> Decimal:
        return self.limit - self.total()

    def charge(self, alpha: float | str | Decimal, scope: str) -> int:
        """Books a charge, or raises without booking it when the budget does not allow it; how many charges of that scope came before."""
        earlier = sum(s == scope for s, _, _ in self.entries)
        self.entries.append((scope, _exact(alpha), self._group))
        if self.total() > self.limit:
            self.entries.pop()
            raise BudgetExceeded(f"{scope}: {alpha} asked for, {self.remaining()} left of {self.limit}")
        return earlier

    @contextmanager
    def parallel(self):
        """Charges inside are on disjoint subsets of the records."""
        if self._group is not None:
            raise ValueError("parallel blocks do not nest")
        self._groups += 1
        self._group = self._groups
        try:
            yield self
        finally:
            self._group = None

    def frame(self, spark: SparkSession) -> DataFrame:
        rows = [(n, scope, alpha, group) for n, (scope, alpha, group) in enumerate(self.entries)]
        return spark.createDataFrame(rows, "seq int, scope string, alpha decimal(18,12), parallel_group int")

    def append_to(self, spark: SparkSession, path: str) -> None:
        self.frame(spark).write.mode("append").parquet(path)
