"""Nearest neighbours by multi-index hashing of learned binary codes.

Codes: vectors of length one are centred, turned onto their principal axes and
rotated; each rotation is learned so that the signs of the rotated vectors lie
close to the vectors (alternating between signs and the best rotation for them).
Several rotations from different starts are put side by side until a code has
``BITS`` bits.  Mean, axes and rotations are learned from at most ``FIT_ROWS`` rows;
every row is indexed.

Search: a code is cut into substrings of eight bits, each with an index from its
value to rows.  Two codes within ``radius`` bits agree up to ``radius // substrings``
bits in at least one substring, so looking up all values that near in every
index gives every code within the radius; the full distance then removes the
others, and what is left is ranked by cosine on the original vectors in double
precision.  ``radius`` is set on the fit sample so that ``TARGET`` of its true
neighbours lie within it.  Where neighbours differ in a large part of all bits,
probing returns most rows and the full distance does the work.  Where a query has fewer than ``k`` codes within the radius
in a shard, the radius grows for that query until it has ``k`` or all rows.

The index lives in shards of about ``ROWS_PER_SHARD`` rows, fewer where vectors are
so long that these pass ``SHARD_BYTES``.  Every vector moves once, to its shard; in a
task the rows of a shard come first and are held, its queries follow in batches and
are never held together, so memory is bounded by one shard and one batch.  A shard
gives at most ``k`` rows per query, and those are merged by rank.

Defined cases: rows with a null id, and vectors that are null, empty, zero, of
another length than most of the fit sample, or with null or non-finite parts, take
no part; a query never finds rows with its own id; equal scores go to the smaller
id; queries with the same id are one query (its least vector); with fewer than
``k`` candidates all of them are given; components of any finite size, down to
subnormal ones, are scaled before they are squared; an empty table gives no rows.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from loopframe.core.state import materialise

BITS = 256
FIT_ROWS = 4096
TARGET = 0.97
ROWS_PER_SHARD = 8192
SHARD_BYTES = 64 << 20
MOST_PARTITIONS = 50_000


def scaled(vectors: np.ndarray) -> np.ndarray:
    """Rows over a power of two near their largest component: exact, and squares neither over- nor underflow."""
    most = np.abs(vectors).max(axis=-1, keepdims=True)
    return np.ldexp(vectors, -np.frexp(most)[1])


def unit(vectors: np.ndarray) -> np.ndarray:
    vectors = scaled(vectors)
    return vectors / np.sqrt((vectors * vectors).sum(axis=1, keepdims=True))


def learn(sample: np.ndarray, *, bits: int = BITS, turns: int = 30, seed: int = 3) -> tuple[np.ndarray, np.ndarray]:
    """(mean, projection): a code is the signs of ``(unit vector - mean) @ projection``."""
    x = unit(sample)
    mean = x.mean(axis=0)
    _, _, axes = np.linalg.svd(x - mean, full_matrices=True)
    axes = axes[: min(bits, x.shape[1])].T
    z, rng, parts = (x - mean) @ axes, np.random.default_rng(seed), []
    while sum(p.shape[1] for p in parts) < bits:
        rotation, _ = np.linalg.qr(rng.normal(size=(z.shape[1], z.shape[1])))
        for _ in range(turns):
            u, _, v = np.linalg.svd(np.where(z @ rotation >= 0, 1.0, -1.0).T @ z)
            rotation = (u @ v).T
        parts.append(axes @ rotation)
    return mean, np.hstack(parts)[:, :bits]


def encode(vectors: np.ndarray, model) -> np.ndarray:
    """Codes as rows of bytes."""
    mean, projection = model
    return np.packbits((unit(vectors) - mean) @ projection >= 0, axis=1)


def cosines(vectors: np.ndarray, query: np.ndarray) -> np.ndarray:
    """Cosine of each row to the query; equal rows get equal numbers."""
    vectors, query = scaled(vectors), scaled(query)
    return (vectors * query).sum(axis=1) / (np.sqrt((vectors * vectors).sum(axis=1)) * np.sqrt((query * query).sum()))


def distances(codes: np.ndarray, code: np.ndarray) -> np.ndarray:
    return np.bitwise_count(codes ^ code).sum(axis=1, dtype=np.int64)


def calibrate(sample: np.ndarray, model, *, k: int = 5, target: float = TARGET, queries: int = 400) -> int:
    """The radius within which ``target`` of the sample's true ``k`` nearest rows lie."""
    x, codes, seen = unit(sample), encode(sample, model), []
    for q in range(0, len(x), max(1, len(x) // queries)):
        near = x @ x[q]
        near[q] = -2
        top = np.argpartition(-near, min(k, len(x) - 1) - 1)[:k] if len(x) > 1 else []
        seen.extend(distances(codes[top], codes[q]).tolist() if len(top) else [])
    return int(np.quantile(seen, target)) if seen else 0


class MultiIndex:
    """One shard: rows by the value of each substring of eight bits."""

    _apart = np.bitwise_count(np.arange(256, dtype=np.uint8)[:, None] ^ np.arange(256, dtype=np.uint8)[None])

    def __init__(self, codes: np.ndarray):
        self.codes = codes
        order = np.argsort(codes, axis=0, kind="stable")
        self.starts = np.stack([np.searchsorted(codes[order[:, t], t], np.arange(257)) for t in range(codes.shape[1])])
        self.flat = order.T.ravel()

    def probe(self, code: np.ndarray, radius: int) -> np.ndarray:
        """Rows that are near enough in at least one substring."""
        found = np.zeros(len(self.codes), dtype=bool)
        at, values = np.nonzero(self._apart[code] <= radius // self.codes.shape[1])
        starts = self.starts[at, values]
        sizes = self.starts[at, values + 1] - starts
        ends = np.cumsum(sizes)
        if len(ends) and ends[-1]:  # the places of all buckets, one after the other
            places = np.repeat(starts + at * len(self.codes) - (ends - sizes), sizes) + np.arange(ends[-1])
            found[self.flat[places]] = True
        return np.flatnonzero(found)

    def within(self, code: np.ndarray, radius: int) -> np.ndarray:
        """Every row whose code is within the radius."""
        rows = self.probe(code, radius)
        return rows[distances(self.codes[rows], code) <= radius]


def search_shard(index: MultiIndex, ids, vectors, query_ids, query_vectors, query_codes, radius: int, k: int):
    """[(query id, id, score)]: the ``k`` best of the shard for each query."""
    out, most = [], index.codes.shape[1] * 8
    for q, vector, code in zip(query_ids, query_vectors, query_codes, strict=True):
        own, reach = int((ids == q).sum()), radius
        rows = index.within(code, reach)
        while len(rows) < min(k + own, len(ids)) and reach < most:
            reach = min(most, reach + max(1, index.codes.shape[1] // 2))
            rows = index.within(code, reach)
        rows = rows[ids[rows] != q]
        if len(rows):
            score = cosines(vectors[rows], vector)
            best = np.lexsort((ids[rows], -score))[:k]
            out.extend((q, int(ids[rows[b]]), float(score[b])) for b in best)
    return out


def usable(df: DataFrame, id_col: str, vector_col: str) -> DataFrame:
    """(id, vector of doubles) of the rows that take part."""
    vector = F.col(vector_col).cast("array<double>")
    good = F.col(id_col).isNotNull() & (F.size("vector") > 0) & F.forall(
        "vector", lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) != F.lit(float("inf")))
    )
    return df.select(F.col(id_col).cast("long").alias("vec_id"), vector.alias("vector")).filter(good & F.exists("vector", lambda x: x != 0))


def nearest(df: DataFrame, queries, *, id_col: str = "vec_id", vector_col: str = "embedding", k: int = 5, bits: int = BITS, fit_rows: int = FIT_ROWS) -> DataFrame:
    """(query_id, rank, vec_id, score): the nearest found of every row that ``queries(id column)`` selects."""
    spark, schema = df.sparkSession, "query_id long, vec_id long, score double"
    rows = usable(df, id_col, vector_col)
    chosen = [r["vector"] for r in rows.orderBy(F.xxhash64("vec_id"), "vec_id").limit(fit_rows).collect()]  # at most fit_rows
    if not chosen:
        return spark.createDataFrame([], "query_id long, rank int, vec_id long, score double")
    sizes = pd.Series([len(v) for v in chosen])
    width = int(sizes.mode().iloc[0])
    sample = np.array([v for v in chosen if len(v) == width])
    model = learn(sample, bits=bits)
    radius = calibrate(sample, model, k=k)

    @F.pandas_udf("binary")
    def coded(vectors: pd.Series) -> pd.Series:
        return pd.Series([c.tobytes() for c in encode(np.stack(vectors), model)] if len(vectors) else [], dtype=object)

    index = materialise(rows.filter(F.size("vector") == width).withColumn("code", coded("vector")), "codes")
    shards = max(1, -(-index.count() // max(1, min(ROWS_PER_SHARD, SHARD_BYTES // (8 * width)))))
    parts = min(shards, MOST_PARTITIONS)
    asked = index.filter(queries(F.col("vec_id"))).groupBy("vec_id").agg(F.min(F.struct("vector", "code")).alias("q")).select("vec_id", "q.*")
    held = index.withColumn("shard", F.pmod(F.xxhash64("vec_id"), F.lit(shards))).withColumn("asks", F.lit(False))
    asking = asked.withColumn("shard", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(shards - 1).cast("long")))).withColumn("asks", F.lit(True))
    dealt = held.unionByName(asking).repartitionById(parts, F.pmod("shard", F.lit(parts)).cast("int")).sortWithinPartitions("shard", "asks")

    def run(frames):
        shard, rows, index = None, [], None
        for frame in frames:
            for (number, asks), part in frame.groupby(["shard", "asks"], sort=True):
                if number != shard:
                    shard, rows, index = number, [], None
                codes = np.frombuffer(b"".join(part["code"]), dtype=np.uint8).reshape(len(part), -1)
                vectors = np.stack(part["vector"])
                if not asks:
                    rows.append((part["vec_id"].to_numpy(), vectors, codes))
                elif rows:
                    if index is None:
                        ids, floats, all_codes = (np.concatenate(x) for x in zip(*rows, strict=True))
                        rows, index = [()], MultiIndex(all_codes)
                    found = search_shard(index, ids, floats, part["vec_id"].tolist(), vectors, codes, radius, k)
                    yield pd.DataFrame(found, columns=["query_id", "vec_id", "score"])

    best = dealt.select("shard", "asks", "vec_id", "vector", "code").mapInPandas(run, schema)
    order = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    return best.withColumn("rank", F.row_number().over(order)).filter(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


def op6_multi_index_hashing(spark, sf_dir: str) -> DataFrame:
    return nearest(spark.read.parquet(f"{sf_dir}/embeddings.parquet"), lambda i: i % 50 == 0)
