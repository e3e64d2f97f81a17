"""Mixing sources to target weights by Pareto order sampling.

Sources, in code-point order with null last, get weights in a repeating cycle
and share a budget of words by weight.  No source may ask for more than
``max_repeat`` times what it has; what it gives up is shared again by weight,
until no source is above.  That fixed point is ``least(cap, level * weight)``
for the one level that spends the budget, found from running sums over the
sources sorted by ``cap / weight`` (one row per source).

A source that wants ``r`` times its words takes each document ``floor(r)``
times for certain.  The rest, a fraction ``f``, is a sample in Pareto order: a
document with inclusion probability ``p`` gets the rank key
``u / (1 - u) * (1 - p) / p`` for its own fixed uniform ``u``, and documents are
taken by ascending key while their words fit.  ``p`` is ``f`` scaled by the
document's share of ``weight_col`` (equal shares without one).  One closing
draw, the document outside whose size is nearest to the words still missing,
brings the source's total as near as whole documents allow.

A source may hold any share of all rows.  Running totals are taken in two
levels: within small slices of the rank key (each source is cut into as many
slices as its rows need), and over the slices of a source.  A slice is a
function of the key, so slices of one source are of like size.

Defined cases: null or wordless text has size 0 and is never taken; a source
without words has target 0; null sources form one source, the last; repeated
rows are documents of their own (equal ids draw equal keys and are ordered by
size); an empty table gives no rows.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from loopframe.core.state import materialise

WEIGHTS = (5, 2, 1)
MAX_REPEAT = 3
WORD = r"[^\x20\x09-\x0D]+"
ROWS_PER_SLICE = 2000


def word_count(text_col: str = "text"):
    return F.coalesce(F.regexp_count(F.col(text_col), F.lit(WORD)), F.lit(0)).cast("long")


def targets(sizes: DataFrame, *, weights=WEIGHTS, max_repeat: float = MAX_REPEAT, share: float = 1.0) -> DataFrame:
    """(source, docs, w_docs, source_size, target): a target for each row of (source, docs, w_docs, source_size).

    The windows here are over sources, not documents: their input is one row
    per source.
    """
    everything = Window.orderBy(F.col("source").asc_nulls_last())
    weighted = sizes.withColumn(
        "weight",
        F.element_at(F.array(*[F.lit(float(w)) for w in weights]), (F.row_number().over(everything) - 1) % len(weights) + 1),
    ).withColumn("cap", F.col("source_size") * F.lit(float(max_repeat)))
    by_ratio = Window.orderBy(F.col("cap") / F.col("weight"), F.col("source").asc_nulls_last())
    until, whole = by_ratio.rowsBetween(Window.unboundedPreceding, -1), by_ratio.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    # Were exactly the sources before this one at their caps, the level would be the rest of the budget over the rest of the weight.
    leveled = weighted.withColumn(
        "level",
        (F.sum("source_size").over(whole) * F.lit(share) - F.coalesce(F.sum("cap").over(until), F.lit(0.0)))
        / (F.sum("weight").over(whole) - F.coalesce(F.sum("weight").over(until), F.lit(0.0))),
    ).withColumn("place", F.row_number().over(by_ratio)).withColumn("free", F.col("level") * F.col("weight") <= F.col("cap"))
    # The level is that of the first source which stays below its cap there; the levels after it take free sources for capped ones.
    first = F.min(F.when(F.col("free"), F.struct("place", "level"))).over(whole)
    return leveled.withColumn("level", first["level"]).select(
        "source",
        "docs",
        "w_docs",
        "source_size",
        F.coalesce(F.least("cap", F.col("level") * F.col("weight")), "cap").alias("target"),
    )


def uniform(id_col: str):
    """A fixed number strictly between 0 and 1 for an id: 52 bits of its MD5."""
    digits = F.substring(F.md5(F.coalesce(F.col(id_col).cast("string"), F.lit("null"))), 1, 13)
    return (F.conv(digits, 16, 10).cast("double") + F.lit(0.5)) / F.lit(4503599627370496.0)


def _clamped(p):
    return F.least(F.greatest(p, F.lit(1e-9)), F.lit(1 - 1e-9))


def _key():
    """Random odds over inclusion odds."""
    p = _clamped(F.col("f") * F.col("w") * F.col("docs") / F.col("w_docs"))
    return F.col("u") / (1 - F.col("u")) * (1 - p) / p


def _slice(rows_per_slice: int):
    """A slice of the key's range that grows with the key; with equal weights the slices are equally likely."""
    f = _clamped(F.col("f"))
    odds = F.col("key") * f / (1 - f)
    return F.floor(odds / (1 + odds) * F.ceil(F.col("docs") / F.lit(rows_per_slice)))


def _on_source(left: DataFrame, right: DataFrame) -> DataFrame:
    """Join per-source rows to ``left``.

    ``right`` is a written table of one row per source, so Spark knows its size:
    it broadcasts it under the session's threshold, without moving a document, and
    splits a hot source's rows where it must join by sorting.
    """
    renamed = right.withColumnRenamed("source", "_source")
    return left.join(renamed, F.col("source").eqNullSafe(F.col("_source"))).drop("_source")


def draw_plan(sized: DataFrame, *, weights, max_repeat: int, share: float, rows_per_slice: int) -> DataFrame:
    """One row per source: what it has, its target, its certain copies and the keys that one more copy goes to.

    ``sized`` has (source, size, u, w) per document.
    """
    of_source = sized.groupBy("source").agg(
        F.count(F.lit(1)).alias("docs"), F.sum("size").alias("source_size"), F.sum("w").alias("w_docs")
    )
    ratio = F.when(F.col("source_size") > 0, F.col("target") / F.col("source_size")).otherwise(F.lit(0.0))
    plan = materialise(
        targets(of_source, weights=weights, max_repeat=max_repeat, share=share)
        .withColumn("certain", F.least(F.floor(ratio), F.lit(max_repeat)).cast("long"))
        .withColumn("missing", F.col("target") - F.col("certain") * F.col("source_size"))
        .withColumn("f", F.when(F.col("source_size") > 0, F.col("missing") / F.col("source_size")).otherwise(F.lit(0.0))),
        "mix-plan",
    )
    keyed = (
        _on_source(sized.filter("size > 0"), plan.select("source", "docs", "w_docs", "f", "missing"))
        .withColumn("key", _key())
        .withColumn("slice", _slice(rows_per_slice))
    )
    slices = keyed.groupBy("source", "slice").agg(F.sum("size").alias("slice_size"), F.max("missing").alias("missing"))
    upto = Window.partitionBy("source").orderBy("slice").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    crossed = materialise(  # the one slice of a source in which its missing words run out
        slices.withColumn("run", F.sum("slice_size").over(upto))
        .withColumn("before", F.col("run") - F.col("slice_size"))
        .filter((F.col("before") <= F.col("missing")) & (F.col("run") > F.col("missing")))
        .select(F.col("source").alias("c_source"), F.col("slice").alias("c_slice"), "before"),
        "mix-slices",
    )
    in_slice = Window.partitionBy("source").orderBy("key").rangeBetween(Window.unboundedPreceding, Window.currentRow)
    cut = materialise(
        keyed.join(crossed, F.col("source").eqNullSafe(F.col("c_source")) & (F.col("slice") == F.col("c_slice")))
        .withColumn("run", F.col("before") + F.sum("size").over(in_slice))  # a range: equal keys go together
        .groupBy("source")
        .agg(
            F.max(F.when(F.col("run") <= F.col("missing"), F.col("key"))).alias("in_key"),
            F.min(F.when(F.col("run") > F.col("missing"), F.col("key"))).alias("out_key"),
            F.coalesce(F.max(F.when(F.col("run") <= F.col("missing"), F.col("run"))), F.max("before")).alias("got"),
        ),
        "mix-cuts",
    )
    gap = F.col("missing") - F.col("got")
    closing = (  # of the documents outside, the one whose size is nearest to what is still missing
        _on_source(keyed, cut)
        .filter(F.col("key") >= F.col("out_key"))
        .groupBy("source")
        .agg(F.min(F.struct(F.abs(F.col("size") - gap).alias("off"), F.col("key").alias("key"))).alias("best"), F.max(gap).alias("gap"))
        .select(F.col("source").alias("c_source"), F.when(F.col("best.off") < F.col("gap"), F.col("best.key")).alias("close_key"))
    )
    cuts = cut.join(closing, F.col("source").eqNullSafe(F.col("c_source"))).select(
        F.col("source").alias("x_source"), "out_key", "close_key"
    )
    return materialise(
        plan.join(cuts, F.col("source").eqNullSafe(F.col("x_source")), "left").select(
            "source", "docs", "w_docs", "source_size", "target", "certain", "f", "out_key", "close_key"
        ),
        "mix-plan",
    )


def _copies():
    """Certain copies, and one more below the source's first key outside or at its closing key."""
    more = (F.col("f") > 0) & ((F.col("key") < F.coalesce("out_key", F.lit(float("inf")))) | (F.col("key") == F.coalesce("close_key", F.lit(-1.0))))
    return F.when(F.col("size") > 0, F.col("certain") + more.cast("long")).otherwise(F.lit(0))


def mix(
    docs: DataFrame,
    *,
    id_col: str = "doc_id",
    text_col: str = "text",
    source_col: str = "source",
    weight_col: str | None = None,
    weights=WEIGHTS,
    max_repeat: int = MAX_REPEAT,
    share: float = 1.0,
    rows_per_slice: int = ROWS_PER_SLICE,
) -> DataFrame:
    """(id, source, size, source_size, target, copies, taken) per document; ``taken`` is ``copies * size``."""
    sized = materialise(
        docs.select(
            F.col(id_col),
            F.col(source_col).alias("source"),
            word_count(text_col).alias("size"),
            uniform(id_col).alias("u"),
            (F.col(weight_col).cast("double") if weight_col else F.lit(1.0)).alias("w"),
        ),
        "mix-sizes",
    )
    plan = draw_plan(sized, weights=weights, max_repeat=max_repeat, share=share, rows_per_slice=rows_per_slice)
    return (
        _on_source(sized, plan)
        .withColumn("key", _key())
        .withColumn("copies", _copies())
        .select(id_col, "source", "size", "source_size", "target", "copies", (F.col("copies") * F.col("size")).alias("taken"))
    )


def mixed_documents(
    docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source", weights=WEIGHTS, max_repeat: int = MAX_REPEAT
) -> DataFrame:
    """The mix itself: each document as often as it is taken, with the columns of ``docs``."""
    inner = docs.select(F.struct("*").alias("_doc"), F.col(source_col).alias("source"), F.col(id_col).alias("_id"), word_count(text_col).alias("size"))
    sized = materialise(inner.select("source", "size", uniform("_id").alias("u"), F.lit(1.0).alias("w")), "mix-sizes")
    plan = draw_plan(sized, weights=weights, max_repeat=max_repeat, share=1.0, rows_per_slice=ROWS_PER_SLICE)
    return (
        _on_source(inner.withColumn("u", uniform("_id")).withColumn("w", F.lit(1.0)), plan)
        .withColumn("key", _key())
        .withColumn("_copies", _copies().cast("int"))
        .filter("_copies > 0")
        .select("_doc", F.explode(F.array_repeat(F.lit(True), F.col("_copies"))))
        .select("_doc.*")
    )


def op7_pareto_mixing(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text", "source")
    return mix(docs).select("doc_id", "size", "source_size", "target", "taken")


#: The same mix in one level of running totals.
ORACLE_SQL = r"""
WITH sized AS (
  SELECT doc_id, source, coalesce(len(regexp_extract_all(text, '[^\x20\x09-\x0D]+')), 0)::BIGINT AS size,
         (('0x' || substr(md5(coalesce(doc_id::VARCHAR, 'null')), 1, 13))::BIGINT::DOUBLE + 0.5) / 4503599627370496.0 AS u
  FROM documents),
src AS (SELECT source, sum(size)::BIGINT AS source_size FROM sized GROUP BY source),
w AS (SELECT *, 3.0::DOUBLE * source_size AS cap,
             ([5.0, 2.0, 1.0][(row_number() OVER (ORDER BY encode(source) NULLS LAST) - 1) % 3 + 1])::DOUBLE AS weight FROM src),
lv AS (SELECT *, row_number() OVER (ORDER BY cap / weight, encode(source) NULLS LAST) AS place, (sum(source_size) OVER ()::DOUBLE - coalesce(sum(cap) OVER before, 0.0)) / (sum(weight) OVER () - coalesce(sum(weight) OVER before, 0.0)) AS lev
       FROM w WINDOW before AS (ORDER BY cap / weight, encode(source) NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)),
best AS (SELECT lv.*, (SELECT arg_min(lev, place) FROM lv WHERE lev * weight <= cap) AS level FROM lv),
tg AS (SELECT source, source_size, coalesce(least(cap, level * weight), cap) AS target FROM best),
pl AS (SELECT *, CASE WHEN source_size > 0 THEN least(floor(target / source_size), 3) ELSE 0 END::BIGINT AS certain FROM tg),
ms AS (SELECT *, target - certain * source_size AS missing FROM pl),
fr AS (SELECT *, CASE WHEN source_size > 0 THEN missing / source_size ELSE 0.0 END AS f,
              least(greatest(CASE WHEN source_size > 0 THEN missing / source_size ELSE 0.0 END, 1e-9), 1 - 1e-9) AS p FROM ms),
k AS (SELECT s.doc_id, s.size, fr.*, s.u / (1 - s.u) * (1 - p) / p AS key FROM sized s JOIN fr ON s.source IS NOT DISTINCT FROM fr.source),
r AS (SELECT *, sum(size) OVER (PARTITION BY source ORDER BY key RANGE BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS run FROM k),
g AS (SELECT source, coalesce(max(CASE WHEN run <= missing THEN run END), 0) AS got FROM r WHERE size > 0 GROUP BY source),
c AS (SELECT r.source, min({'off': abs(size - (missing - got)), 'key': key}) AS best, max(missing - got) AS gap
      FROM r JOIN g ON r.source IS NOT DISTINCT FROM g.source WHERE size > 0 AND run > missing GROUP BY r.source)
SELECT r.doc_id, r.size, r.source_size, r.target,
       CASE WHEN r.size = 0 THEN 0
            ELSE r.size * (r.certain + CASE WHEN r.f > 0 AND (r.run <= r.missing OR (c.best.off < c.gap AND r.key = c.best.key)) THEN 1 ELSE 0 END) END::BIGINT AS taken
FROM r LEFT JOIN c ON r.source IS NOT DISTINCT FROM c.source
"""
