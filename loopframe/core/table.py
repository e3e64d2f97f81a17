"""The recursive table: an anchor and a step of any relational kind.

Spark's own recursive CTE refuses aggregates, windows and outer joins over the
recursive reference.  Here a step is a function from the rows of the preceding
step to the next rows, so the whole DataFrame API is legal in it.  The driver
holds plans and counters only; rows stay in the cluster, in a table written every
``unroll`` steps, which cuts lineage and survives lost executors.
"""

from __future__ import annotations

import time
from collections.abc import Callable
from dataclasses import dataclass, field
from functools import reduce

from pyspark.sql import DataFrame, Observation
from pyspark.sql import functions as F
from pyspark.sql.types import DataType, DoubleType, FloatType, IntegerType, LongType, ShortType

from loopframe.core.state import Appended, Table, materialise_table, shared_dir
from loopframe.core.stop import EmptyDelta

_WIDER: dict[type, tuple[type, ...]] = {
    LongType: (ShortType, IntegerType),
    DoubleType: (FloatType, ShortType, IntegerType, LongType),
    IntegerType: (ShortType,),
}


@dataclass
class RecursionResult:
    df: DataFrame
    trace: list[dict] = field(default_factory=list)

    def trace_frame(self) -> DataFrame:
        return self.df.sparkSession.createDataFrame(self.trace or [{"step": 0, "seconds": 0.0, "rows": 0, "bytes": 0}])


class SchemaMismatch(ValueError):
    """A step's columns do not fit the anchor's."""


def _fits(want: DataType, got: DataType) -> bool:
    return want == got or type(got) in _WIDER.get(type(want), ())


def aligned(rows: DataFrame, like: DataFrame) -> DataFrame:
    """``rows`` with the anchor's column order and types; only widening casts are made."""
    if sorted(rows.columns) != sorted(like.columns):
        raise SchemaMismatch(f"the step gives {rows.columns}, the anchor has {like.columns}")
    for f in like.schema.fields:
        got = rows.schema[f.name].dataType
        if not _fits(f.dataType, got) and f.dataType.simpleString() != got.simpleString():
            raise SchemaMismatch(f"column {f.name}: the step gives {got.simpleString()}, the anchor has {f.dataType.simpleString()}")
    return rows.select(*[F.col(f.name).cast(f.dataType) for f in like.schema.fields])


def _stored(df: DataFrame, state: str, name: str) -> tuple[Table | DataFrame, int, int]:
    """The rows as they are kept, their number (counted while they are written) and the bytes they take."""
    if state == "driver":  # for states with a bounded number of rows, such as centres or weights
        rows = df.toArrow()  # a table so small becomes a relation inside the plan
        return df.sparkSession.createDataFrame(rows, df.schema), rows.num_rows, 0
    seen = Observation()
    counted = df.observe(seen, F.count(F.lit(1)).alias("rows"))
    if state == "checkpoint":
        shared_dir(df.sparkSession)
        kept, size = counted.checkpoint(eager=True), 0
    else:
        kept = materialise_table(counted, name)
        size = kept.size()
    return kept, int(seen.get["rows"]), size


def _frame(kept) -> DataFrame:
    return kept.df if isinstance(kept, Table) else kept


def recursive_table(
    anchor: DataFrame,
    step: Callable[[DataFrame, int], DataFrame],
    *,
    max_iter: int,
    until=None,
    keep: str = "all",
    dedup: list[str] | None = None,
    unroll: int = 1,
    state: str = "table",
    name: str = "recursive",
    iter_col: str | None = None,
) -> RecursionResult:
    """Rows of the anchor and of each step (``keep="all"``), or of the last step only.

    ``step(previous, number)`` sees the rows of the preceding step.  ``until`` is
    asked after each written step; ``dedup`` names key columns of rows that were
    produced before and are dropped (set semantics: the recursion ends when
    nothing is new), whatever is kept: their keys are in a table of their own that
    grows by each step's.  Where a recursion ends with an empty step, the last
    step is the last one that gave rows.  ``iter_col`` adds the number of the step.
    ``unroll`` steps are planned into one job; stop rules then see every
    ``unroll``-th step.  The trace has seconds, rows and written bytes of each job.
    """
    if keep not in ("all", "last") or state not in ("table", "checkpoint", "driver"):
        raise ValueError("keep is 'all' or 'last'; state is 'table', 'checkpoint' or 'driver'")
    rule = until or (EmptyDelta() if dedup else None)
    unroll = 1 if dedup or keep == "all" else max(1, unroll)
    now, rows, _ = _stored(anchor.dropDuplicates(dedup) if dedup else anchor, state, name)
    known = Appended(_frame(now).select(*dedup), f"{name}-seen") if dedup else None
    history, trace, number = [(0, now)], [], 0
    while number < max_iter:
        began, before = time.time(), _frame(now)
        after = before
        for _ in range(min(unroll, max_iter - number)):
            number += 1
            after = aligned(step(after, number), anchor)
        if known:
            after = after.dropDuplicates(dedup).join(known.df, dedup, "left_anti").select(*anchor.columns)
        stored, rows, size = _stored(after, state, name)
        stop = rows == 0 if isinstance(rule, EmptyDelta) else rule is not None and rule.done(before, _frame(stored), number)
        trace.append({"step": number, "seconds": time.time() - began, "rows": rows, "bytes": size})
        if stop and isinstance(rule, EmptyDelta):
            break
        if known:
            known.add(_frame(stored).select(*dedup))
        if keep == "last":
            if isinstance(now, Table):
                now.drop()
            history = []
        now = stored
        history.append((number, stored))
        if stop:
            break
    if known:
        known.drop()
    parts = [_frame(h) if iter_col is None else _frame(h).withColumn(iter_col, F.lit(n)) for n, h in (history if keep == "all" else history[-1:])]
    return RecursionResult(reduce(DataFrame.unionByName, parts), trace)
