"""Packing documents into fixed-length sequences by length patterns.

Every document is its ids and an end id.  Only documents longer than a sequence
are cut, into full pieces after a first piece that takes the remainder.  Which
pieces share a sequence depends on nothing but their lengths, so the plan is
made from the histogram of lengths (at most ``max_tokens`` numbers, the only
thing the driver sees):

1. enumerate patterns of two or three lengths that fill a sequence exactly;
2. fit their repeat counts to the histogram by non-negative least squares
   (cyclic coordinate descent; a pattern touches three numbers at most);
3. round the counts down, never above what is left of a length;
4. pack what remains by best fit in falling length, whole bunches of equal
   lengths at a time, so the work does not grow with the number of documents.

Step 4 knows the free space of every pattern, so a piece that fits nowhere else
opens a sequence.  The plan is a table of runs: of the pieces with one length,
those ranked ``lo`` to ``hi`` lie in sequences from ``base`` on at ``offset``,
``times`` to a sequence.  Pieces get their ranks without any global sort: rank
in a hash bucket of their length plus the size of the earlier buckets, so a
length that half of all pieces have is spread like any other.

Null text is an empty document (one end id).  Null ids, ties and repeated rows
are pieces like any other.  An empty table gives no rows.
"""

from __future__ import annotations

import zlib
from bisect import bisect_left, insort

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from loopframe.core.state import materialise
from loopframe.llm.memory import give_back
from loopframe.llm.tokens import encoder, vocabulary

END_ID = 2
ROWS_PER_BUCKET = 20_000


def cut_lengths(total: int, most: int) -> list[int]:
    """Lengths of a document's pieces: the remainder first, then full ones."""
    full, rest = divmod(total, most)
    return ([rest] if rest else []) + [most] * full


def token_pieces(
    docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", tokenizer: str | None = None, max_tokens: int = 1024, end_id: int = END_ID, with_ids: bool = False
) -> DataFrame:
    """(id, piece, start, length, ids_crc32[, ids]) of every piece of every document."""
    path = tokenizer or vocabulary()
    id_type = docs.schema[id_col].dataType.simpleString()
    end = np.array([end_id], dtype="<u4").tobytes()

    def run(batches):
        encode = encoder(path)
        for batch in batches:
            rows = []
            texts = pc.fill_null(batch.column(1), "")
            for doc, ids in zip(batch.column(0).to_pylist(), encode.batches(texts), strict=True):
                ids, start = ids + end, 0
                for piece, length in enumerate(cut_lengths(len(ids) // 4, max_tokens)):
                    part = ids[4 * start : 4 * (start + length)]
                    rows.append((doc, piece, start, length, zlib.crc32(part), part if with_ids else b""))
                    start += length
                if len(rows) >= 2000:
                    yield record(rows, batch.schema.field(0).type)
                    rows = []
            if rows:
                yield record(rows, batch.schema.field(0).type)
            del texts, rows
        encode.cuts.clear()  # the worker may serve other stages next
        give_back()

    def record(rows, id_arrow):
        columns = list(zip(*rows, strict=True))
        arrays = [pa.array(columns[0], type=id_arrow), pa.array(columns[1], type=pa.int32()), *(pa.array(columns[k], type=pa.int64()) for k in (2, 3, 4))]
        names = [id_col, "piece", "start", "length", "ids_crc32"]
        if with_ids:
            arrays.append(pa.array([np.frombuffer(x, dtype="<u4").astype(np.int32) for x in columns[5]], type=pa.list_(pa.int32())))
            names.append("ids")
        return pa.RecordBatch.from_arrays(arrays, names=names)

    schema = f"`{id_col}` {id_type}, piece int, start long, length long, ids_crc32 long" + (", ids array<int>" if with_ids else "")
    return docs.select(id_col, text_col).mapInArrow(run, schema)


def patterns(lengths: list[int], most: int) -> list[tuple[int, ...]]:
    """Ascending pairs, then triples, of the given lengths that add up to ``most``."""
    have = set(lengths)
    pairs = [(a, most - a) for a in lengths if 2 * a <= most and most - a in have]
    triples = [(a, b, most - a - b) for a in lengths if 3 * a <= most for b in lengths if b >= a and b <= most - a - b and most - a - b in have]
    return pairs + triples


def fit_counts(histogram: np.ndarray, chosen: list[tuple[int, ...]], sweeps: int = 3) -> np.ndarray:
    """Non-negative repeat counts whose lengths come nearest to the histogram in squares."""
    left, fitted = histogram.astype(float).tolist(), [0.0] * len(chosen)
    for _ in range(sweeps):
        for k, pattern in enumerate(chosen):
            if len(pattern) == 2:
                a, b = pattern
                step = (left[a] + left[b]) / 2 if a != b else left[a] / 2
            else:
                a, b, c = pattern
                weight = 3 if a != b != c else 9 if a == c else 5
                step = (left[a] + left[b] + left[c]) / weight
            now = fitted[k]
            after = now + step
            if after < 0:
                after = 0.0
            if after != now:
                fitted[k] = after
                for length in pattern:
                    left[length] -= after - now
    return np.array(fitted)


def plan_sequences(histogram: dict[int, int], most: int) -> list[tuple[tuple[tuple[int, int], ...], int]]:
    """The plan with the fewest sequences of a few roundings: all of the fitted counts, parts of them."""
    plans = [_plan(histogram, most, part) for part in (1.0, 0.9, 0.7, 0.4)]
    return min(plans, key=lambda plan: sum(count for _, count in plan))


def _plan(histogram: dict[int, int], most: int, part: float) -> list[tuple[tuple[tuple[int, int], ...], int]]:
    """[(pattern, sequences)]: each pattern lists (length, times) in order of their place."""
    left = np.zeros(most + 1, dtype=np.int64)
    for length, count in histogram.items():
        left[length] = count
    done: list[tuple[tuple[tuple[int, int], ...], int]] = []
    if left[most]:
        done.append((((most, 1),), int(left[most])))
        left[most] = 0
    chosen = patterns([int(x) for x in np.flatnonzero(left)], most)
    if chosen:
        counts = fit_counts(left, chosen)
        for k in np.argsort(-counts, kind="stable"):
            if counts[k] < 1:
                break
            runs = tuple((length, chosen[k].count(length)) for length in sorted(set(chosen[k]), reverse=True))
            times = min(int(counts[k] * part), *(int(left[length]) // n for length, n in runs))
            if times > 0:
                done.append((runs, times))
                for length, n in runs:
                    left[length] -= times * n
    # What remains: best fit, in falling length, for bunches of sequences with equal content.
    spaces: list[int] = []
    open_at: dict[int, list[tuple[tuple[tuple[int, int], ...], int]]] = {}

    def put(space: int, runs, count: int) -> None:
        if space == 0:
            done.append((runs, count))
            return
        if space not in open_at:
            open_at[space] = []
            insort(spaces, space)
        open_at[space].append((runs, count))

    for length in range(most, 0, -1):
        items = int(left[length])
        while items:
            at = bisect_left(spaces, length)
            if at < len(spaces):
                space = spaces[at]
                runs, count = open_at[space].pop()
                if not open_at[space]:
                    del open_at[space], spaces[at]
            else:
                space, runs, count = most, (), -(-items // (most // length))
            each = space // length
            whole = min(count, items // each)
            if whole:
                put(space - each * length, (*runs, (length, each)), whole)
            items -= whole * each
            count -= whole
            if count and items:  # the last one takes fewer
                put(space - items * length, (*runs, (length, items)), 1)
                items, count = 0, count - 1
            if count and runs:
                put(space, runs, count)
    for space in spaces:
        done.extend(open_at[space])
    return done


def runs_table(plan) -> list[tuple[int, int, int, int, int, int]]:
    """(length, lo, hi, base, offset, times) rows of a plan."""
    rows, base, ranked = [], 0, {}
    for runs, count in plan:
        offset = 0
        for length, times in runs:
            lo = ranked.get(length, 0)
            ranked[length] = hi = lo + count * times
            rows.append((length, lo, hi, base, offset, times))
            offset += length * times
        base += count
    return rows


def pack(pieces: DataFrame, *, id_col: str = "doc_id", max_tokens: int = 1024, rows_per_bucket: int = ROWS_PER_BUCKET) -> DataFrame:
    """``pieces`` (read more than once: pass a written table) with ``sequence_id`` and ``offset``."""
    spark = pieces.sparkSession
    histogram = {r["length"]: r["count"] for r in pieces.groupBy("length").count().collect()}  # at most max_tokens rows
    rows = runs_table(plan_sequences(histogram, max_tokens))
    runs = spark.createDataFrame(rows, "r_length long, lo long, hi long, base long, at long, times long")
    buckets = max(1, -(-sum(histogram.values()) // rows_per_bucket))
    bucketed = pieces.withColumn("_bucket", F.pmod(F.xxhash64(id_col, "piece", "ids_crc32"), F.lit(buckets)))
    place = Window.partitionBy("length", "_bucket").orderBy(id_col, "piece", "ids_crc32")
    earlier = Window.partitionBy("length").orderBy("_bucket").rowsBetween(Window.unboundedPreceding, -1)
    starts = (
        bucketed.groupBy("length", "_bucket")
        .count()
        .select(F.col("length").alias("s_length"), F.col("_bucket").alias("s_bucket"), F.coalesce(F.sum("count").over(earlier), F.lit(0)).alias("_start"))
    )
    ranked = (
        bucketed.withColumn("_rank", F.row_number().over(place) - 1)
        .join(starts, (F.col("length") == F.col("s_length")) & (F.col("_bucket") == F.col("s_bucket")))
        .withColumn("_rank", F.col("_rank") + F.col("_start"))
    )
    # The runs are bounded by the number of lengths, not by the input: broadcasting them is safe at any size.
    placed = ranked.join(
        F.broadcast(runs), (F.col("length") == F.col("r_length")) & (F.col("_rank") >= F.col("lo")) & (F.col("_rank") < F.col("hi"))
    )
    nth = F.col("_rank") - F.col("lo")
    return placed.select(
        *pieces.columns,
        (F.col("base") + F.floor(nth / F.col("times"))).cast("long").alias("sequence_id"),
        (F.col("at") + nth % F.col("times") * F.col("length")).cast("long").alias("offset"),
    )


def pack_documents(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", tokenizer: str | None = None, max_tokens: int = 1024, end_id: int = END_ID, with_ids: bool = False) -> DataFrame:
    """Every piece of every document with its place in a sequence."""
    pieces = token_pieces(docs, id_col=id_col, text_col=text_col, tokenizer=tokenizer, max_tokens=max_tokens, end_id=end_id, with_ids=with_ids)
    return pack(materialise(pieces, "pieces"), id_col=id_col, max_tokens=max_tokens)


def sequences(packed: DataFrame) -> DataFrame:
    """(sequence_id, ids) from pieces packed ``with_ids``; a sequence is at most ``max_tokens`` ids."""
    return packed.groupBy("sequence_id").agg(
        F.flatten(F.transform(F.array_sort(F.collect_list(F.struct("offset", "ids"))), lambda x: x["ids"])).alias("ids")
    )


def op3_pattern_packing(spark, sf_dir: str) -> DataFrame:
    return pack_documents(spark.read.parquet(f"{sf_dir}/documents.parquet"))
