"""Document fingerprints by winnowing, in SQL functions only.

Every run of ``gram`` bytes of the UTF-8 text is hashed; of every ``window``
consecutive hashes the least is kept, the rightmost where several are least,
with its position.  Any passage of at least ``gram + window - 1`` bytes that two
texts share gives them a kept hash in common; nothing shorter than ``gram`` bytes
can.  A text with fewer than ``window`` hashes is one window, one with fewer than
``gram`` bytes is one run; an empty text has an empty fingerprint.

A hash and its position travel as one integer, hash above, position counted down
below, so that the least integer of a window is its least hash at its rightmost
place.  Window minima come from minima of four, each window from
``window / 4`` of them.  ``cast(text AS binary)`` makes every run a constant-time
slice; texts are never cut into characters.  Long texts are walked in slices of
``SLICE`` windows, of which only the kept hashes stay, so that arrays of a number per
byte never span a whole text; fingerprints are those of the text as one.

Defined cases: null text is empty; two empty fingerprints are alike (1), an empty
and a non-empty one are not (0); texts of any length that fits a row are whole.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

GRAM = 16
WINDOW = 32
ROWS_PER_RANGE = 500
MOST_RANGES = 1 << 16
SLICE = 1 << 18
_PLACES = 2147483647


def window_minima(data: Column, *, gram: int = GRAM, window: int = WINDOW) -> Column:
    """The least hash of every window of binary ``data``, each with its place, packed into integers."""
    if window % 4:
        raise ValueError("window must be a multiple of 4")

    def of_runs(b: Column) -> Column:
        runs = F.greatest(F.octet_length(b) - (gram - 1), F.lit(1))
        hashes = F.transform(
            F.sequence(F.lit(1), runs),
            lambda i: F.shiftleft(F.xxhash64(b.substr(i, F.lit(gram))).bitwiseAND(F.lit(4294967295)), 31).bitwiseOR(F.lit(_PLACES) - i),
        )
        return _bind(hashes, of_fours)

    def of_fours(h: Column) -> Column:
        fours = F.transform(F.sequence(F.lit(0), F.size(h) - 1), lambda i: F.least(*[F.get(h, i + d) for d in range(4)]))
        return _bind(fours, of_windows)

    def of_windows(m: Column) -> Column:
        starts = F.sequence(F.lit(0), F.greatest(F.size(m) - window, F.lit(0)))
        return F.transform(starts, lambda i: F.least(*[F.get(m, i + d) for d in range(0, window, 4)]))

    return F.when(F.octet_length(data) > 0, _bind(data, of_runs)).otherwise(F.expr("cast(array() as array<bigint>)"))


def kept_by_slice(data: Column, early: Column, *, gram: int = GRAM, window: int = WINDOW) -> Column:
    """Per slice of binary ``data``: ``kept``, its kept hashes, and ``early``, those of the first ``early`` windows of the whole."""
    reach = gram + window - 1

    def of_slice(b: Column, n: Column) -> Column:
        before = n * SLICE
        minima = window_minima(b.substr(before + 1, F.lit(SLICE + reach - 1)), gram=gram, window=window)

        def both(m: Column) -> Column:
            first = F.slice(m, F.lit(1), F.least(F.greatest(early - before, F.lit(0)), F.size(m)))
            here = [F.transform(F.array_distinct(x), lambda v: v - before) for x in (m, first)]  # places are counted down
            return F.struct(here[0].alias("kept"), here[1].alias("early"))

        return _bind(minima, both)

    def of_all(b: Column) -> Column:
        last = F.floor((F.greatest(F.octet_length(b) - (reach - 1), F.lit(1)) - 1) / SLICE).cast("int")
        return F.transform(F.sequence(F.lit(0), last), lambda n: of_slice(b, n))

    return _bind(data, of_all)


def winnow(text: Column, *, gram: int = GRAM, window: int = WINDOW) -> Column:
    """The kept hashes of a text, in order of place, each with its place."""
    return F.array_distinct(F.flatten(kept_by_slice(text.cast("binary"), F.lit(0), gram=gram, window=window)["kept"]))


def _bind(value: Column, body) -> Column:
    """``body(value)`` with ``value`` computed once per row, however often the body names it."""
    return F.get(F.transform(F.array(value), body), F.lit(0))


def as_text(kept: Column) -> Column:
    """``hash:position`` of each kept hash; positions count bytes from 0."""
    return F.concat_ws(
        " ",
        F.transform(
            kept,
            lambda v: F.concat(
                F.lpad(F.lower(F.hex(F.shiftright(v, 31))), 8, "0"), F.lit(":"), (F.lit(_PLACES - 1) - v.bitwiseAND(F.lit(_PLACES))).cast("string")
            ),
        ),
    )


def hashes(kept: Column) -> Column:
    return F.array_distinct(F.transform(kept, lambda v: F.shiftright(v, 31)))


def likeness(one: Column, other: Column) -> Column:
    """Shared over all distinct hashes of two hash sets."""
    shared = F.size(F.array_intersect(one, other))
    return F.when((F.size(one) == 0) & (F.size(other) == 0), F.lit(1.0)).otherwise(
        shared / (F.size(one) + F.size(other) - shared).cast("double")
    )


def fingerprints(docs: DataFrame, *, text_col: str = "text", gram: int = GRAM, window: int = WINDOW, out: str = "fingerprint") -> DataFrame:
    """``docs`` with the packed fingerprint of every text in column ``out``."""
    return docs.withColumn(out, winnow(F.coalesce(F.col(text_col), F.lit("")), gram=gram, window=window))


def shared_passages(fingerprinted: DataFrame, *, id_col: str = "doc_id", column: str = "fingerprint") -> DataFrame:
    """(hash, docs, first): every kept hash that more than one document has; the index a search starts from."""
    return (
        fingerprinted.select(id_col, F.explode(hashes(F.col(column))).alias("hash"))
        .groupBy("hash")
        .agg(F.count(F.lit(1)).alias("docs"), F.min(id_col).alias("first"))
        .filter("docs > 1")
    )


def _ranges(docs: DataFrame, id_col: str, rows_per_range: int) -> list[int]:
    """Lower ends of id ranges with about ``rows_per_range`` rows; each is an id that occurs, the first is the least."""
    count = docs.select(F.count(id_col)).first()[0]
    many = max(1, min(MOST_RANGES, count // rows_per_range))
    if not count:
        return []
    shares = [k / many for k in range(many)]
    return sorted(set(docs.agg(F.percentile_approx(id_col, shares, max(10_000, 4 * many)).alias("at")).first()["at"]))


def _longs(values: list[int]) -> Column:
    return F.split(F.lit(",".join(map(str, values))), ",").cast("array<bigint>")


def next_documents(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", rows_per_range: int = ROWS_PER_RANGE):
    """``(frame, window)``: under ``window``, ``lead`` sees the next document by ascending id, the first one after the last.

    Rows are dealt by ranges of the id, not sorted as a whole; the first row of
    each range is also a guest at the end of the range before it (``_guest``),
    so every other row finds its successor in its own range.  Null ids come
    last, equal ids in order of their texts.  There are at most ``MOST_RANGES``
    ranges: with more rows than these hold, each has more rows, and the sort and the
    rows of a window beyond Spark's buffer go to disk; results are the same.
    """
    ends = _ranges(docs, id_col, rows_per_range)
    frame = docs.select(F.col(id_col).alias("_id"), F.coalesce(F.col(text_col), F.lit("")).alias("_text"))
    if ends:
        step = 256
        chunks = F.array(*[_longs(ends[k : k + step]) for k in range(0, len(ends), step)])
        chunk = F.size(F.filter(_longs(ends[::step]), lambda x: x <= F.col("_id")))
        frame = frame.withColumn("_chunk", F.when(F.col("_id").isNull(), F.lit(-(-len(ends) // step))).otherwise(chunk))
        below = F.filter(F.element_at(chunks, F.col("_chunk")), lambda x: F.col("_id").isNull() | (x <= F.col("_id")))
        frame = frame.withColumn("_below", below).withColumn("_range", (F.col("_chunk") - 1) * step + F.size("_below"))
        opens = F.element_at("_below", -1) == F.col("_id")
        before = F.when(F.col("_range") == 1, F.lit(len(ends))).otherwise(F.col("_range") - 1)
        here = F.struct(F.col("_range").alias("range"), F.lit(False).alias("guest"))
        there = F.struct(before.alias("range"), F.lit(True).alias("guest"))
        frame = frame.select("_id", "_text", F.inline(F.when(opens, F.array(here, there)).otherwise(F.array(here))).alias("_range", "_guest"))
    else:  # only null ids, or no rows
        frame = frame.select("_id", "_text", F.inline(F.array(F.struct(F.lit(0), F.lit(False)), F.struct(F.lit(0), F.lit(True)))).alias("_range", "_guest"))
    return frame, Window.partitionBy("_range").orderBy("_guest", F.col("_id").asc_nulls_last(), "_text")


def edited_likeness(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", gram: int = GRAM, window: int = WINDOW) -> DataFrame:
    """Fingerprints of every text and of the text with its last quarter overwritten by the start of the next."""
    frame, order = next_documents(docs, id_col=id_col, text_col=text_col)
    length = F.char_length("_text")
    quarter = F.floor(F.col("n_chars") / 4).cast("int")
    start = F.substring(F.col("_text"), F.lit(1), (F.col("n_chars") - quarter).cast("int"))
    edited = F.concat(F.col("_start"), F.substring(F.col("_next"), F.lit(1), quarter))
    # Windows that lie in the part both texts share have the same minima; only the others are hashed again.
    reach = gram + window - 1
    shared = F.greatest(F.octet_length("_start") - (reach - 1), F.lit(0))
    rest = F.when(
        F.col("_shared") < F.greatest(F.octet_length("_edited") - (reach - 1), F.lit(1)),
        F.transform(
            winnow(F.col("_edited").cast("binary").substr(F.col("_shared") + 1, F.octet_length("_edited")), gram=gram, window=window),
            lambda v: v - F.col("_shared"),  # places are counted down
        ),
    ).otherwise(F.expr("cast(array() as array<bigint>)"))
    both = (
        frame.withColumn("_next", F.lead("_text").over(order))
        .withColumn("n_chars", length.cast("long"))
        .withColumn("_start", start)
        .withColumn("_edited", F.when(~F.col("_guest"), edited).otherwise(F.lit("")))
        .withColumn("_shared", F.when(~F.col("_guest"), shared).otherwise(F.lit(0)))
        .drop("_next", "_start")
        .withColumn("_slices", kept_by_slice(F.col("_text").cast("binary"), F.col("_shared"), gram=gram, window=window))
        .withColumn("_edited_kept", F.array_distinct(F.concat(F.flatten(F.col("_slices.early")), rest)))
        .withColumn("_kept", F.array_distinct(F.flatten(F.col("_slices.kept"))))
        .drop("_slices", "_shared")
        .withColumn("_hashes", hashes(F.col("_kept")))
        .withColumn("_next_hashes", F.lead("_hashes").over(order))
    )
    return both.filter(~F.col("_guest")).select(
        F.col("_id").alias(id_col),
        "n_chars",
        F.sha2(F.col("_edited").cast("binary"), 256).alias("edited_sha256"),
        as_text(F.col("_kept")).alias("fingerprint"),
        as_text(F.col("_edited_kept")).alias("edited_fingerprint"),
        likeness(F.col("_hashes"), hashes(F.col("_edited_kept"))).alias("near_edited"),
        likeness(F.col("_hashes"), F.col("_next_hashes")).alias("near_next"),
    )


def op5_winnowing_fingerprints(spark, sf_dir: str) -> DataFrame:
    return edited_likeness(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text"))
