"""Language identification by fusing evidence in one posterior.

For each language, log odds are added up from

* the text: a naive-Bayes likelihood of its character trigrams, scaled down
  (``TEMPER``) because neighbouring trigrams are not independent;
* the declared markup language, by how often a declaration agrees with the text;
* the address suffix and the host, as priors that are smoothed from the whole
  corpus to the suffix, from the suffix to the registered domain and from that to the
  host: ``(count + strength * parent) / (total + strength)``.

The priors and the agreement of declarations are grouped aggregates of the text
posteriors of all rows: rows give soft counts, so no label is needed there, and
each group is summed before it is shuffled.  A row's own soft count is taken out
of its host's before the host speaks for the row.  The text model is fitted on
at most ``TRAIN_ROWS`` labelled texts.

A row is rejected (``language`` is null) when its text has fewer than
``LEAST_LETTERS`` letters or when no posterior reaches ``SURE``.

Defined cases: null and empty texts are rejected, with the posterior of their other
evidence; null or odd addresses have the host "" and the suffix ""; declarations
outside the known languages count as none; repeated rows are rows; without
labelled rows every text is rejected.
"""

from __future__ import annotations

import re
from functools import reduce
from zlib import crc32

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from loopframe.core.state import materialise
from loopframe.llm.features import slices
from loopframe.llm.memory import give_back, small_batches
from loopframe.llm.sampling import bounded_sample

TRAIN_ROWS = 4000
SIZE = 1 << 15
TEMPER = 0.2
STRENGTH = 8.0
SURE = 0.6
LEAST_LETTERS = 3
_LETTERS = re.compile(r"[^\W\d_]")


def trigram_counts(texts: pa.Array) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(bounds, columns, counts, letters): hashed trigrams of each text's lower-case words, each word counted as often as it occurs."""
    split = pc.utf8_split_whitespace(texts)
    bounds = split.offsets.to_numpy().astype(np.int64) - split.offsets[0].as_py()
    coded = split.flatten().dictionary_encode()
    which, words = coded.indices.to_numpy(), coded.dictionary.to_pylist()
    made, letters = [], np.zeros(len(words), dtype=np.int64)
    for k, word in enumerate(words):
        low = "".join(_LETTERS.findall(word)).lower()
        letters[k] = len(low)
        raw = f" {low} " if low else ""
        made.append([crc32(raw[i : i + 3].encode()) % SIZE for i in range(len(raw) - 2)])
    lengths = np.fromiter(map(len, made), dtype=np.int64, count=len(made))
    pool = np.fromiter((c for m in made for c in m), dtype=np.int64)
    first, taken = np.cumsum(lengths) - lengths, lengths[which]
    ends = np.concatenate(([0], np.cumsum(taken)))
    columns = pool[np.repeat(first[which] - ends[:-1], taken) + np.arange(ends[-1])] if len(pool) else np.zeros(0, dtype=np.int64)
    seen = np.concatenate(([0], np.cumsum(letters[which])))
    return ends[bounds], columns, np.ones(len(columns)), np.diff(seen[bounds])


def text_scores(texts: pa.Array, table: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(scores, letters): the mean-free log likelihood of each text under each language, one row per text."""
    split = pc.utf8_split_whitespace(texts)
    bounds = split.offsets.to_numpy().astype(np.int64) - split.offsets[0].as_py()
    coded = split.flatten().dictionary_encode()
    which, words = coded.indices.to_numpy(), coded.dictionary.to_pylist()
    per_word, letters = np.zeros((len(words), table.shape[1])), np.zeros(len(words), dtype=np.int64)
    found = []
    for k, word in enumerate(words):
        low = word.lower() if word.isalpha() else "".join(_LETTERS.findall(word)).lower()
        letters[k] = len(low)
        raw = f" {low} " if low else ""
        found.append([crc32(raw[i : i + 3].encode()) % SIZE for i in range(len(raw) - 2)])
    lengths = np.fromiter(map(len, found), dtype=np.int64, count=len(found))
    pool = np.fromiter((c for m in found for c in m), dtype=np.int64)
    if len(pool):
        total = np.concatenate((np.zeros((1, table.shape[1])), np.cumsum(table[pool], axis=0)))
        ends = np.cumsum(lengths)
        per_word = total[ends] - total[ends - lengths]
    total = np.concatenate((np.zeros((1, table.shape[1])), np.cumsum(per_word[which], axis=0)))
    seen = np.concatenate(([0], np.cumsum(letters[which])))
    return total[bounds[1:]] - total[bounds[:-1]], np.diff(seen[bounds])


def fit_table(texts: pa.Array, labels: list[str]) -> tuple[list[str], np.ndarray]:
    """(languages, log probabilities per trigram column and language)."""
    languages = sorted(set(labels))
    at = {x: k for k, x in enumerate(languages)}
    counts = np.full((SIZE, max(1, len(languages))), 0.05)
    for lo, hi in slices(texts):
        bounds, columns, _, _ = trigram_counts(texts.slice(lo, hi - lo))
        of = np.repeat(np.array([at[x] for x in labels[lo:hi]], dtype=np.int64), np.diff(bounds))
        np.add.at(counts, (columns, of), 1.0)
    logs = np.log(counts / counts.sum(axis=0))
    return languages, logs - logs.mean(axis=1, keepdims=True)


def train(labelled: DataFrame, *, text_col: str = "text", label_col: str = "label"):
    """Fit on all of ``labelled`` (a bounded sample) in one task; (languages, table) comes back as one row."""

    def run(frames):
        rows = pd.concat(list(frames), ignore_index=True)
        rows = rows.sort_values(list(rows.columns), kind="stable")
        languages, table = fit_table(pa.array(rows[text_col].fillna(""), type=pa.string()), list(rows[label_col]))
        del rows
        give_back()
        yield pd.DataFrame({"languages": [languages], "table": [table.astype(np.float32).tobytes()]})

    model = labelled.select(text_col, label_col).repartition(1).mapInPandas(run, "languages array<string>, table binary").collect()
    if not model:
        return [], np.zeros((SIZE, 0), dtype=np.float32)
    languages = list(model[0]["languages"])
    return languages, np.frombuffer(bytes(model[0]["table"]), dtype=np.float32).reshape(SIZE, len(languages))


def sample(docs: DataFrame, *, text_col: str = "text", label_col: str = "lang", id_col: str | None = None, rows: int = TRAIN_ROWS) -> DataFrame:
    """(text, label) of at most ``rows`` labelled texts, chosen by a hash of their id (or of the text)."""
    labelled = docs.filter(F.col(label_col).isNotNull())
    chosen = bounded_sample(labelled, rows, id_col or text_col)
    return chosen.filter(F.length(text_col) > 0).select(F.col(text_col).alias("text"), F.col(label_col).alias("label"))


def host_of(url: Column) -> Column:
    return F.coalesce(F.lower(F.regexp_extract(url, r"^(?:[A-Za-z][A-Za-z0-9+.\-]*:)?//(?:[^/@?#]*@)?([^/:?#]+)", 1)), F.lit(""))


def domain_of(host: Column) -> Column:
    """The last two labels of a host."""
    return F.substring_index(host, ".", -2)


def suffix_of(host: Column) -> Column:
    return F.substring_index(host, ".", -1)


def declared_of(html: Column) -> Column:
    return F.lower(F.regexp_extract(html, r"(?i)<html[^>]*?\slang\s*=\s*[\"']?([A-Za-z]{2,3})", 1))


def visible_text(html: Column) -> Column:
    """Text of a page without scripts, styles, comments, navigation, advertisements and tags."""
    bare = F.regexp_replace(html, r"(?is)<(script|style|nav|footer|head)\b.*?</\1>|<!--.*?-->|<div class=\"ad\">.*?</div>", " ")
    plain = F.regexp_replace(F.regexp_replace(bare, r"<[^>]*>", " "), r"&[a-zA-Z#0-9]+;", " ")
    return F.coalesce(plain, F.lit(""))


def evidence(rows: DataFrame, model, *, text_col: str) -> DataFrame:
    """``rows`` with ``_scores`` (tempered log likelihoods) and ``_letters``; the text column goes."""
    languages, table = model
    shared = rows.sparkSession.sparkContext.broadcast(table)  # SIZE x languages numbers
    schema = "scores array<double>, letters long"

    @F.pandas_udf(schema)
    def scored(texts: pd.Series) -> pd.DataFrame:
        array, out, seen = pa.array(texts.fillna(""), type=pa.string()), [], []
        for lo, hi in slices(array):
            scores, letters = text_scores(array.slice(lo, hi - lo), shared.value)
            out.extend((TEMPER * scores).tolist())
            seen.extend(letters.tolist())
        del array
        give_back()
        return pd.DataFrame({"scores": out, "letters": seen})

    kept = [c for c in rows.columns if c != text_col]
    return rows.withColumn("_text", scored(text_col)).select(*kept, F.col("_text.scores").alias("_scores"), F.col("_text.letters").alias("_letters"))


def _softmax(scores: Column) -> Column:
    top = F.array_max(scores)
    powers = F.transform(scores, lambda x: F.exp(x - top))
    total = F.aggregate(powers, F.lit(0.0), lambda a, x: a + x)
    return F.transform(powers, lambda x: x / total)


def _soft_counts(rows: DataFrame, by: list[str], languages: list[str]) -> DataFrame:
    """Sums of text posteriors per group; partial sums are made before the shuffle."""
    return rows.groupBy(*by).agg(*[F.sum(F.get("_soft", F.lit(k))).alias(f"n{k}") for k in range(len(languages))])


def _shrunk(count: list[Column], parent: list[Column], strength: float) -> list[Column]:
    total = reduce(lambda a, b: a + b, count)
    return [(c + strength * p) / (total + strength) for c, p in zip(count, parent, strict=True)]


def identify(
    rows: DataFrame, model, *, text_col: str, host_col: str, suffix_col: str, domain_col: str, declared_col: str | None = None, strength: float = STRENGTH, sure: float = SURE
) -> DataFrame:
    """``rows`` without the text, with ``language``, ``posterior`` and ``text_language``.

    Groups are written, one row per host, before they are joined back: Spark then
    knows their size, broadcasts them under the session's threshold without
    moving a row, and splits the rows of a hot host where it must join by sorting.
    """
    languages = model[0]
    if not languages:
        return rows.drop(text_col).withColumns(
            {"language": F.lit(None).cast("string"), "posterior": F.lit(0.0), "text_language": F.lit(None).cast("string")}
        )
    span = range(len(languages))
    named = F.array(*[F.lit(x) for x in languages])
    soft = F.when(F.col("_letters") >= LEAST_LETTERS, _softmax(F.col("_scores"))).otherwise(F.array(*[F.lit(0.0)] * len(languages)))
    with small_batches(rows.sparkSession):
        scored = materialise(evidence(rows, model, text_col=text_col).withColumn("_soft", soft), "language")
    host = _soft_counts(scored, [suffix_col, domain_col, host_col], languages)
    host = materialise(host, "language-hosts")
    everything = host.agg(*[F.sum(f"n{k}").alias(f"n{k}") for k in span]).first()
    total = sum(everything[k] or 0.0 for k in span)
    base = [((everything[k] or 0.0) + 1.0) / (total + len(languages)) for k in span]
    suffix = host.groupBy(suffix_col).agg(*[F.sum(f"n{k}").alias(f"s{k}") for k in span])
    domain = host.groupBy(suffix_col, domain_col).agg(*[F.sum(f"n{k}").alias(f"d{k}") for k in span])
    groups = materialise(
        host.join(suffix, suffix_col)
        .join(domain, [suffix_col, domain_col])
        .select(
            F.col(host_col).alias("_host"),
            *[F.col(f"n{k}").alias(f"_n{k}") for k in span],
            F.array(
                *_shrunk(
                    [F.col(f"d{k}") for k in span],
                    _shrunk([F.col(f"s{k}") for k in span], [F.lit(b) for b in base], strength),
                    strength,
                )
            ).alias("_parent"),
        ),
        "language-groups",
    )
    joined = scored.join(groups, F.col(host_col) == F.col("_host"), "left")
    without = [F.greatest(F.coalesce(F.col(f"_n{k}"), F.lit(0.0)) - F.get("_soft", F.lit(k)), F.lit(0.0)) for k in span]
    parents = [F.coalesce(F.get("_parent", F.lit(k)), F.lit(base[k])) for k in span]
    prior = F.array(*_shrunk(without, parents, strength))
    fused = F.zip_with("_scores", prior, lambda s, p: s + F.log(p))
    if declared_col:
        agree = {
            (r["_declared"], k): r[f"n{k}"]
            for r in _soft_counts(
                scored.filter(F.col(declared_col).isin(languages)).withColumn("_declared", F.col(declared_col)), ["_declared"], languages
            ).collect()  # one row per language
            for k in span
        }
        per = [sum(agree.get((x, k), 0.0) for x in languages) for k in span]  # P(declared | language), smoothed
        said = F.lit(0.0)
        speaks = [
            F.map_from_arrays(named, F.array(*[F.lit(float(np.log((agree.get((x, k), 0.0) + 1.0) / (per[k] + len(languages))))) for x in languages]))
            for k in span
        ]
        said = F.array(*[F.coalesce(F.try_element_at(s, F.col(declared_col)), F.lit(0.0)) for s in speaks])
        fused = F.zip_with(fused, said, lambda a, b: a + b)
    final = joined.withColumn("_posterior", _softmax(fused)).withColumn("posterior", F.array_max("_posterior"))
    best = F.get(named, (F.array_position("_posterior", F.col("posterior")) - 1).cast("int"))
    by_text = F.get(named, (F.array_position("_scores", F.array_max("_scores")) - 1).cast("int"))
    enough = F.col("_letters") >= LEAST_LETTERS
    kept = [c for c in rows.columns if c != text_col]
    return final.select(
        *kept,
        F.when(enough & (F.col("posterior") >= sure), best).alias("language"),
        "posterior",
        F.when(enough, by_text).alias("text_language"),
    )


def identify_pages(pages: DataFrame, model) -> DataFrame:
    """(page_id, host, declared, language, posterior, text_language) of web pages."""
    host = host_of(F.col("url"))
    rows = pages.select(
        "page_id",
        host.alias("host"),
        domain_of(host).alias("_domain"),
        suffix_of(host).alias("_suffix"),
        F.coalesce(declared_of(F.col("html")), F.lit("")).alias("declared"),
        visible_text(F.col("html")).alias("_visible"),
    )
    found = identify(rows, model, text_col="_visible", host_col="host", suffix_col="_suffix", domain_col="_domain", declared_col="declared")
    return found.select("page_id", "host", "declared", "language", "posterior", "text_language")


def keep_identified(docs: DataFrame, *, text_col: str = "text", source_col: str = "source", label_col: str = "lang", id_col: str = "doc_id") -> DataFrame:
    """The documents whose language is found, with the columns of ``docs``; ``source`` is their host, their label the declaration."""
    model = train(sample(docs, text_col=text_col, label_col=label_col, id_col=id_col))
    inner = docs.select(
        F.struct("*").alias("_doc"),
        F.col(text_col).alias("_words"),
        F.coalesce(F.col(source_col).cast("string"), F.lit("")).alias("_host"),
        F.lit("").alias("_suffix"),
        F.lit("").alias("_domain"),
        F.coalesce(F.lower(F.col(label_col)), F.lit("")).alias("_said"),
    ).withColumnRenamed("_host", "_source")
    found = identify(inner, model, text_col="_words", host_col="_source", suffix_col="_suffix", domain_col="_domain", declared_col="_said")
    return found.filter(F.col("language").isNotNull()).select("_doc.*")


def op8_bayesian_language(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text", "lang")
    pages = spark.read.parquet(f"{sf_dir}/pages.parquet")
    return identify_pages(pages, train(sample(docs, id_col="doc_id")))
