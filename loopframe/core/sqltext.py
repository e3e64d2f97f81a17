"""Recursive tables from SQL text: by our own loop, by Spark's CTE, or packed into one row."""

from __future__ import annotations

import uuid
from collections.abc import Iterator
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession

from loopframe.core.table import RecursionResult, recursive_table


@contextmanager
def _views(spark: SparkSession, tables: dict[str, DataFrame] | None) -> Iterator[None]:
    """Temporary views under the given names, gone afterwards; a name that the session already uses is refused."""
    taken = {t.name for t in spark.catalog.listTables() if t.isTemporary}
    if clash := taken & {name.lower() for name in tables or {}}:
        raise ValueError(f"the session already has views {sorted(clash)}")
    for view, df in (tables or {}).items():
        df.createTempView(view)
    try:
        yield
    finally:
        for view in tables or {}:
            spark.catalog.dropTempView(view)


def recursive_sql(
    spark: SparkSession, name: str, columns: list[str], anchor_sql: str, step_sql: str, *, tables: dict[str, DataFrame] | None = None,
    max_iter: int = 100, keep: str = "all", until=None, dedup: list[str] | None = None, state: str = "table", unroll: int = 1, iter_col: str | None = None,
) -> RecursionResult:
    """A recursive table from two queries; the step names the table ``name`` and may aggregate, rank or outer-join it."""
    def step(previous: DataFrame, number: int) -> DataFrame:
        view = f"{name}_{uuid.uuid4().hex[:8]}"
        previous.createOrReplaceTempView(view)
        try:
            return spark.sql(f"WITH {name} AS (SELECT * FROM {view}) {step_sql}").toDF(*columns)
        finally:
            spark.catalog.dropTempView(view)

    with _views(spark, tables):
        anchor = spark.sql(anchor_sql).toDF(*columns)
        return recursive_table(anchor, step, max_iter=max_iter, keep=keep, until=until, dedup=dedup, state=state, unroll=unroll, name=name, iter_col=iter_col)


def native_recursive_sql(
    spark: SparkSession, name: str, columns: list[str], anchor_sql: str, step_sql: str, *, tables: dict[str, DataFrame] | None = None,
    level_limit: int = 100, final_sql: str | None = None,
) -> DataFrame:
    """The same by ``WITH RECURSIVE``: one query, for steps that neither aggregate, rank nor outer-join the table."""
    with _views(spark, tables):  # a frame's plan is resolved when it is made
        return spark.sql(
            f"WITH RECURSIVE {name}({', '.join(columns)}) MAX RECURSION LEVEL {int(level_limit)} AS ({anchor_sql} UNION ALL {step_sql}) "
            + (final_sql or f"SELECT * FROM {name}")
        )


def packed_recursive_sql(
    spark: SparkSession, name: str, column: str, anchor_sql: str, step_sql: str, *, tables: dict[str, DataFrame] | None = None, level_limit: int = 100,
    final_sql: str | None = None,
) -> DataFrame:
    """A state that fits one row (an array or map), so that a scalar subquery may aggregate over it inside Spark's CTE.

    The step selects ``level + 1`` and the next state from ``name(level, column)``.
    """
    return native_recursive_sql(
        spark, name, ["level", column], anchor_sql, step_sql, tables=tables, level_limit=level_limit, final_sql=final_sql
    )



_REFUSED = ("Aggregate", "Window", "Distinct")


def is_native_eligible(step: DataFrame, previous: DataFrame) -> tuple[bool, str]:
    """Whether Spark's CTE would take a step, by walking its analysed plan: no aggregate, window or outer join above the reference."""
    plan = step._jdf.queryExecution().analyzed()
    mark = {str(x) for x in _ids(previous._jdf.queryExecution().analyzed())}

    def walk(node) -> tuple[bool, str | None]:
        kids = node.children()
        found, reason = bool(mark & {str(x) for x in _ids(node)}) and kids.isEmpty(), None
        for k in range(kids.size()):
            below, why = walk(kids.apply(k))
            found, reason = found or below, reason or why
        if found and node.nodeName() in _REFUSED:
            reason = reason or f"{node.nodeName()} over the recursive reference"
        if found and node.nodeName() == "Join":
            kind = str(node.joinType())
            if kind not in ("Inner", "Cross"):
                reason = reason or f"{kind} join of the recursive reference"
        return found, reason

    _, why = walk(plan)
    return why is None, why or "eligible"


def _ids(node) -> list:
    out = node.output()
    return [out.apply(k).exprId() for k in range(out.size())] if node.children().isEmpty() else []
