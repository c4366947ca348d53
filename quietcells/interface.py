"""The interactive interface: the only way from records to numbers, each charged to a ledger.

Noise comes from the operating system's secure source and is drawn when a count is asked
for, once: the frame that comes back holds the number, however often it is read.
``replay_seed`` makes the noise a digest of seed, label and id instead, for tests and
comparisons with other engines only: whoever knows the seed can subtract it.  Even then,
every further charge of a label draws anew.  ``grid`` snaps secure noise to multiples of a
public number, against leaks through the last bits of doubles.

The frame behind a ``ProtectedTable`` is not reachable through its public surface.  That
guards against mistakes; it is no security boundary against code in the same session.
"""

from __future__ import annotations

import os
from math import copysign, log

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ._store import settle
from .budget import BudgetLedger
from .domain import Domain
from .functions.noise import DIGITS, gumbel, laplace, secure_laplace, sensitivity
from .operators.cells import exact_cells


def drawn(scale: float, grid: float | None = None) -> float:
    """One noise from the secure source, optionally snapped to a public grid."""
    u = ((int.from_bytes(os.urandom(8), "big") >> 12) + 0.5) / (1 << 52)
    z = -scale * copysign(1.0, u - 0.5) * log(1 - 2 * abs(u - 0.5))
    return round(z / grid) * grid if grid else round(z, DIGITS)


def labelled(label: str, earlier: int) -> str:
    """The cube name of a charge in replayed noise."""
    return f"{label}#{earlier}" if earlier else label


class ProtectedTable:
    def __init__(self, df: DataFrame, ledger: BudgetLedger, replay_seed: int | None = None, grid: float | None = None) -> None:
        self.__df, self.ledger, self.replay_seed, self.grid = df, ledger, replay_seed, grid

    def where(self, predicate: str | Column) -> ProtectedTable:
        """A row-wise filter; neighbouring tables stay neighbours."""
        return ProtectedTable(self.__df.where(predicate), self.ledger, self.replay_seed, self.grid)

    def _released(self, exact: Column, alpha: float, scale: float, label: str, name: str) -> DataFrame:
        earlier = self.ledger.charge(alpha, label)
        found = self.__df.agg(exact.alias("n"))
        if self.replay_seed is not None:
            return found.select((F.col("n") + laplace(self.replay_seed, labelled(label, earlier), F.lit(0), scale)).alias(name))
        return found.sparkSession.createDataFrame([(float(found.first()["n"]) + drawn(scale, self.grid),)], f"{name} double")

    def noisy_count(self, alpha: float, label: str = "count") -> DataFrame:
        return self._released(F.count("*"), alpha, sensitivity("count") / alpha, label, "noisy_count")

    def noisy_sum(self, column: str, lo: float, hi: float, alpha: float, label: str = "sum") -> DataFrame:
        """Sum of values clamped to public bounds."""
        clamped = F.greatest(F.lit(lo), F.least(F.lit(hi), F.col(column)))
        return self._released(F.coalesce(F.sum(clamped), F.lit(0.0)), alpha, sensitivity("sum", lo, hi) / alpha, label, "noisy_sum")

    def partition(self, domain: Domain) -> PartitionedTable:
        """Disjoint subsets by the cells of a public domain."""
        return PartitionedTable(self.__df, domain, self.ledger, self.replay_seed, self.grid)


class PartitionedTable:
    def __init__(self, df: DataFrame, domain: Domain, ledger: BudgetLedger, replay_seed: int | None, grid: float | None = None) -> None:
        self.__df, self.domain, self.ledger, self.replay_seed, self.grid = df, domain, ledger, replay_seed, grid

    def noisy_count(self, alpha: float, label: str = "cells") -> DataFrame:
        """cell_id, coordinates and y of every cell; one charge, since the subsets are disjoint."""
        return self._released(self._curator_counts(), alpha, label, "cell_id")

    def _released(self, exact: DataFrame, alpha: float, label: str, ident: str) -> DataFrame:
        """``exact`` with y instead of n: charged, drawn and written before it is handed out."""
        earlier = self.ledger.charge(alpha, label)
        return settle(noisy(exact, alpha, self.replay_seed, labelled(label, earlier), ident, self.grid).drop("n"), label)

    def _curator_counts(self) -> DataFrame:
        """Exact counts, for the release plan's own re-aggregation; never published."""
        return exact_cells(self.__df, self.domain)


def noisy(cells: DataFrame, alpha: float, seed: int | Column | None, cube: str, ident: str = "cell_id", grid: float | None = None) -> DataFrame:
    """``cells`` with y = n + Laplace noise, replayed from a seed or, without one, drawn from the secure source."""
    scale = sensitivity("count") / alpha
    z = secure_laplace(F.col(ident), scale, grid) if seed is None else laplace(seed, cube, F.col(ident), scale)
    return cells.withColumn("y", F.col("n") + z)


def exponential_choice(candidates: DataFrame, item: str, utility: str, gs: float, alpha: float, replay_seed: int | None = None) -> DataFrame:
    """One item by the exponential mechanism: the largest of utility * alpha / (2 gs) plus Gumbel noise."""
    if replay_seed is not None:
        score = F.col(utility) * (alpha / (2 * gs)) + gumbel(replay_seed, "choice", F.col(item))
        return candidates.agg(F.max_by(F.col(item), score).alias(item))
    from .functions.noise import secure_uniform

    score = F.col(utility) * (alpha / (2 * gs)) - F.log(-F.log(secure_uniform(F.col(item))))
    return settle(candidates.agg(F.max_by(F.col(item), score).alias(item)), "choice")
