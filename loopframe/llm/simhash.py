"""Near-duplicate classes by 64-bit SimHash and a byte-position inverted index.

A fingerprint is eight bytes at eight positions.  Two fingerprints that differ
in at most ``max_bits`` (4) bits differ in at most four bytes, so at least four
positional bytes are equal: that is the guaranteed minimum of the count filter.
A posting list per single positional byte would hold 1/256 of the corpus, so
postings are kept for every choice of four positions (70 of them): a list then
holds only fingerprints that share these four bytes, and lists stay short however
large the corpus is.  The tally of a compared pair counts the equal bytes at
sixteen positions, the eight aligned ones and the eight that begin four bits
later (the last one wraps): a differing bit touches one of each kind, so links
share at least four of each, eight in all.  Pairs under these minima are left,
and the rest are verified by their differing bits.

Only distinct fingerprints are indexed: a thousand equal texts are one entry.
A list is walked by breadth-first search, which compares each entry only with
those not yet reached and gives at most one edge per entry, so a list of near
copies gives a tree and never its pairs.  A list holds distinct values of 32 free
bits only; one of more than ``LIST_ROWS`` entries is cut into lists that also share a piece of
the other bits, again so that no link is lost.  Classes are the connected components
of those trees.

Null text counts as a text without words (fingerprint zero, linked like any
other).  Null ids keep their row; a class's id is its least id that is not null.
Repeated rows stay as they are.  Columns of the input with clashing names are
refused, other columns are kept.
"""

from __future__ import annotations

from itertools import combinations

import numpy as np
import pandas as pd
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from loopframe.cluster.components import connected_components
from loopframe.core.state import materialise
from loopframe.llm.memory import give_back

SEED = 42
_LOWER = bytes(c + 32 if 65 <= c <= 90 else c for c in range(256))
_CHUNK = 1 << 15
LIST_ROWS = 1 << 16


def simhash64(text: bytes | None, shingle: int = 4) -> int:
    """The unsigned fingerprint of one UTF-8 text."""
    words = (text or b"").translate(_LOWER).split()  # bytes.split() cuts at 20 and 09-0D, no others
    if not words:
        return 0
    total = max(1, len(words) - shingle + 1)
    digest, ones = xxhash.xxh64_intdigest, np.zeros(64, dtype=np.int64)
    for lo in range(0, total, _CHUNK):
        hi = min(total, lo + _CHUNK)
        hashes = np.array([digest(b" ".join(words[i : i + shingle]), SEED) for i in range(lo, hi)], dtype="<u8")
        bits = np.unpackbits(hashes.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little")
        ones += bits.sum(axis=0, dtype=np.int32)
    return int.from_bytes(np.packbits(2 * ones > total, bitorder="little").tobytes(), "little")


def fingerprint_column(text_col, shingle: int = 4):
    """A Column of fingerprints as signed 64-bit integers."""

    @F.pandas_udf("long")
    def fingerprints(texts: pd.Series) -> pd.Series:
        made = pd.Series(np.array([simhash64(t, shingle) for t in texts], dtype=np.uint64).view(np.int64))
        give_back()
        return made

    return fingerprints(F.col(text_col).cast("binary"))


def _masks(shared: int, finer: bool) -> list[tuple[int, int]]:
    """(choice, mask): a mask for every choice of ``shared`` byte positions.

    ``finer``: several for each choice, which also keep one of ``9 - shared`` pieces of
    the other bits.  Links differ in at most ``8 - shared`` bits, so one piece is equal.
    """
    out = []
    for chosen in combinations(range(8), shared):
        mask = sum(0xFF << (8 * p) for p in chosen)
        free = [8 * p + b for p in range(8) if p not in chosen for b in range(8)]
        pieces = np.array_split(np.array(free, dtype=int), 9 - shared) if finer else [[]]
        out += [(mask, mask | sum(1 << int(b) for b in piece)) for piece in pieces]
    return [tuple(m - (1 << 64) if m >> 63 else m for m in pair) for pair in out]


def postings(fingerprints: DataFrame, column: str = "fp", shared: int = 4, among: DataFrame | None = None) -> DataFrame:
    """(list, fp): one row per fingerprint and choice of ``shared`` byte positions.

    ``list`` is a hash of the choice and its bytes; lists that collide only
    add comparisons, since every pair is tallied and verified again.  ``among``
    (column ``list``): only those lists, each cut into finer ones.
    """

    def key(mask):
        return F.xxhash64(mask, F.col(column).bitwiseAND(mask))

    masks = F.array(*[F.struct(F.lit(c).alias("choice"), F.lit(m).alias("mask")) for c, m in _masks(shared, among is not None)])
    rows = fingerprints.select(column, F.inline(masks))
    if among is not None:
        rows = rows.withColumn("list", key(F.col("choice"))).join(among, "list", "left_semi")
    return rows.select(key(F.col("mask")).alias("list"), F.col(column).alias("fp"))


def tree_of(entries: np.ndarray, max_bits: int, shared: int) -> list[tuple[int, int]]:
    """Edges of a spanning forest of the links among ``entries`` (distinct unsigned fingerprints)."""
    edges: list[tuple[int, int]] = []
    left = entries
    while len(left) > 1:
        queue, left = [left[0]], left[1:]
        while queue and len(left):
            at = queue.pop()
            apart = left ^ at
            shifted = (apart >> np.uint64(4)) | (apart << np.uint64(60))
            linked = np.ones(len(left), dtype=bool)
            for view in (apart, shifted):
                linked[linked] = (view[linked].view(np.uint8).reshape(-1, 8) == 0).sum(axis=1) >= shared
            linked[linked] = np.bitwise_count(apart[linked]) <= max_bits
            if linked.any():
                found = left[linked]
                edges.extend((int(at), int(x)) for x in found)
                queue.extend(found)
                left = left[~linked]
    return edges


def _walk(max_bits: int, shared: int, list_rows: int | None):
    """Edges (list, src, dst) of sorted postings; of a list of more than ``list_rows`` entries only (list, null, null)."""
    names = ["list", "src", "dst"]

    def emit(key: int, edges):
        a = np.array(edges, dtype=np.uint64).reshape(-1, 2).view(np.int64)
        return pa.RecordBatch.from_arrays([pa.array(np.full(len(a), key, dtype=np.int64)), pa.array(a[:, 0]), pa.array(a[:, 1])], names=names)

    def run(batches):
        key, kept, rows = None, [], 0

        def close():
            if list_rows and rows > list_rows:
                yield pa.RecordBatch.from_arrays([pa.array([int(key)], pa.int64()), pa.array([None], pa.int64()), pa.array([None], pa.int64())], names=names)
            elif rows > 1:
                edges = tree_of(np.concatenate(kept), max_bits, shared)
                if edges:
                    yield emit(key, edges)

        for batch in batches:
            lists = batch.column(0).to_numpy()
            fps = batch.column(1).to_numpy().view(np.uint64)
            if not len(lists):
                continue
            bounds = np.concatenate(([0], np.flatnonzero(np.diff(lists)) + 1, [len(lists)]))
            if lists[0] != key:
                yield from close()
                key, kept, rows = lists[0], [], 0
            edges: list[tuple[int, int]] = []
            for k in np.flatnonzero((np.diff(bounds) > 1) | (np.arange(len(bounds) - 1) == 0) | (np.arange(len(bounds) - 1) == len(bounds) - 2)):
                part = fps[bounds[k] : bounds[k + 1]]
                if k == 0:  # goes on with what came before
                    rows += len(part)
                    kept = [] if list_rows and rows > list_rows else [*kept, part]
                    if len(bounds) > 2:
                        yield from close()
                elif k == len(bounds) - 2:  # may go on in the next batch
                    key, kept, rows = lists[-1], [part], len(part)
                elif list_rows and len(part) > list_rows:
                    key, kept, rows = lists[bounds[k]], [], len(part)
                    yield from close()
                else:
                    edges += tree_of(part, max_bits, shared)
            if edges:
                yield emit(0, edges)  # of short lists; their keys are not needed again
        if key is not None:
            yield from close()

    return run


def links(fingerprints: DataFrame, column: str = "fp", *, max_bits: int = 4, list_rows: int = LIST_ROWS) -> DataFrame:
    """(src, dst): edges that connect whatever distinct fingerprints are within ``max_bits`` of one another."""
    shared = 8 - max_bits
    if not 1 <= shared <= 8:
        raise ValueError("max_bits must be from 0 to 7")

    def walked(lists: DataFrame, most: int | None) -> DataFrame:
        rows = lists.repartition("list").sortWithinPartitions("list").mapInArrow(_walk(max_bits, shared, most), "list long, src long, dst long")
        return materialise(rows, "simhash-links")

    found = walked(postings(fingerprints, column, shared), list_rows if max_bits else None)
    large = found.filter("src is null").select("list").distinct()
    if not large.isEmpty():
        finer = postings(fingerprints, column, shared, materialise(large, "simhash-large")).distinct()
        found = found.unionByName(walked(finer, None))
    return found.filter("src is not null").select("src", "dst")


def _classes(tagged: DataFrame, id_col: str, max_bits: int) -> DataFrame:
    """(_fp, _label, component_id): the class of each distinct fingerprint of a written table."""
    distinct = tagged.groupBy("_fp").agg(F.min(id_col).alias("_first"))
    labels = connected_components(links(distinct, "_fp", max_bits=max_bits))
    classed = distinct.join(labels, F.col("_fp") == F.col("id"), "left").select(
        "_fp", "_first", F.coalesce("label", "_fp").alias("_label")
    )
    # Written on its own, so that the join knows its size and can split the rows of a large class.
    named = materialise(classed.groupBy("_label").agg(F.min("_first").alias("component_id")), "simhash-classes")
    return classed.join(named, "_label").select("_fp", "_label", "component_id")


def near_duplicates(
    docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", shingle: int = 4, max_bits: int = 4
) -> DataFrame:
    """``docs`` with ``fingerprint`` (16 hex digits) and ``component_id`` (least id of its class)."""
    for name in ("fingerprint", "component_id", "_fp", "_label"):
        if name in docs.columns:
            raise ValueError(f"the input already has a column {name}")
    tagged = materialise(docs.withColumn("_fp", fingerprint_column(text_col, shingle)), "simhash")
    return tagged.join(_classes(tagged, id_col, max_bits).drop("_label"), "_fp").select(
        *docs.columns, F.lpad(F.lower(F.hex("_fp")), 16, "0").alias("fingerprint"), "component_id"
    )


def keep_one(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", shingle: int = 4, max_bits: int = 4) -> DataFrame:
    """One document of each class, the one with its least id; the columns of ``docs``.

    Rows get numbers when they are written, and which of them stay is decided on
    ids and fingerprints alone: texts are moved at most once, by the last join.
    """
    rows = docs.withColumn("_fp", fingerprint_column(text_col, shingle)).withColumn("_row", F.monotonically_increasing_id())
    tagged = materialise(rows, "simhash")
    place = F.struct(F.col(id_col).isNull().alias("n"), F.col(id_col).alias("id"), F.col("_row").alias("row"))
    first = tagged.select(id_col, "_fp", "_row").join(_classes(tagged, id_col, max_bits), "_fp").groupBy("_label").agg(F.min(place).alias("p"))
    stay = materialise(first.select(F.col("p.row").alias("_row")), "simhash-kept")
    return tagged.join(stay, "_row", "left_semi").select(*docs.columns)


def op10_simhash_near_duplicates(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    return near_duplicates(docs).select("doc_id", "fingerprint", "component_id")
