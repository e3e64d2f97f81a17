"""Rules that end a recursion, decided from what one step has produced."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


@dataclass(frozen=True)
class MaxIter:
    """Stop after a fixed number of steps (the plan is never asked)."""

    steps: int

    def done(self, before: DataFrame, after: DataFrame, step: int) -> bool:
        return step >= self.steps


@dataclass(frozen=True)
class EmptyDelta:
    """Stop when a step gives no rows."""

    def done(self, before: DataFrame, after: DataFrame, step: int) -> bool:
        return after.isEmpty()


@dataclass(frozen=True)
class Converged:
    """Stop when no key is new or gone and no value has moved by more than ``tol``.

    ``norm`` "max" bounds each value, "sum" bounds the sum of all moves.
    """

    keys: tuple[str, ...]
    values: tuple[str, ...]
    tol: float = 0.0
    norm: str = "max"

    def done(self, before: DataFrame, after: DataFrame, step: int) -> bool:
        old = before.select(*[F.col(k).alias(f"_k{i}") for i, k in enumerate(self.keys)], *[F.col(v).alias(f"_v{i}") for i, v in enumerate(self.values)])
        on = [F.col(k).eqNullSafe(F.col(f"_k{i}")) for i, k in enumerate(self.keys)]
        moves = [F.coalesce(F.abs(F.col(v).cast("double") - F.col(f"_v{i}").cast("double")), F.lit(float("inf"))) for i, v in enumerate(self.values)]
        total = sum(moves[1:], moves[0])
        moved = F.max(F.greatest(*moves) if len(moves) > 1 else moves[0]) if self.norm == "max" else F.sum(total)
        worst = after.join(old, on, "full").agg(moved.alias("m")).first()["m"]
        return worst is None or worst <= self.tol


@dataclass(frozen=True)
class Steady:
    """:class:`Converged` for states of a few rows that the driver holds: no job is run."""

    key: str
    tol: float = 0.0

    def done(self, before: DataFrame, after: DataFrame, step: int) -> bool:
        old, new = ({r[self.key]: tuple(r) for r in df.collect()} for df in (before, after))
        return old.keys() == new.keys() and all(abs(a - b) <= self.tol for k in old for a, b in zip(old[k], new[k], strict=True))
