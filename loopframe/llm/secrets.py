"""Secret scans: candidates by pattern, false positives removed by a random forest.

A candidate is a run of at least 16 key characters with a digit or with mixed case,
or whatever value of ``LEAST_VALUE`` characters or more is assigned to a name such
as "password".  It becomes a row of numbers: length, entropy, character-transition
likelihood under the corpus's words and under random keys, share of it that
dictionary words cover, what kinds of characters it has, what stands before and
after it (assignment signs, quotes, words such as "token" or "commit"), and what its
path says.  A forest of trees, trained here on labelled findings, tells secrets from
the checksums, addresses, numbers and words that look like them.

Dictionary and transitions are learnt from all texts (``vocabulary``): the
``WORDS`` most frequent words between white space and sentence marks, with
their counts, added to a short fixed list.  Labelled findings may be given as a table
(``candidate, before, after, path, label``); without one, a seeded generator
(``labelled_findings``) writes ``TRAIN_FINDINGS`` cases in the ways secrets and their
look-alikes are written.  What a detector holds does not grow with the corpus, and
it is sent to executors with the task.

Defined cases: null and empty texts have no findings; a finding that occurs twice
is two rows; null paths are empty; repeated documents have the same findings; very
long texts are scanned whole, one at a time, and a long candidate is described in
pieces of bounded memory; an empty table gives no rows.
"""

from __future__ import annotations

import hashlib
import math
import re
from dataclasses import dataclass
from functools import lru_cache

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from loopframe.core.state import materialise
from loopframe.llm.features import slices
from loopframe.llm.memory import give_back

TRAIN_FINDINGS = 4000
WORDS = 20_000
LEAST_COUNT = 5
LEAST_VALUE = 8
CANDIDATE = re.compile(rb"[A-Za-z0-9+/_\-]{16,}={0,2}")
_NEAR = 32
_PIECE = 1 << 20

# Words near secrets, words near their look-alikes, and common words and syllables.
SECRET_WORDS = ("token", "password", "passwd", "pwd", "secret", "api_key", "apikey", "api-key", "access_key", "auth", "bearer", "credential", "private")
OTHER_WORDS = ("commit", "sha", "sha1", "sha256", "md5", "checksum", "hash", "digest", "uuid", "guid", "revision", "etag", "build", "version", "id")
DICTIONARY = (
    "the and for that with this from have not are was you all can has but one our out use key test example sample user name value data file path "
    "http www com org net html index page image photo video main home about contact static assets blog post news item list form view edit make "
    "tion ing ment ness able ance ence ster ther ation over under inter micro super class function return import export default string number "
    "abc def xyz lorem ipsum dolor change placeholder dummy secret password token access your here"
).split()
PREFIXES = (b"AKIA", b"ASIA", b"ghp_", b"gho_", b"xoxb-", b"xoxp-", b"sk_live_", b"AIza", b"glpat-")
TEST_PATHS = ("test", "spec", "example", "sample", "fixture", "mock", "doc")

ASSIGNED = re.compile(
    rb"(?i)(?:" + b"|".join(re.escape(w.encode()) for w in SECRET_WORDS) + rb")[\w\-]{0,24}[\"'`]?[ \t]{0,3}(?::=|=|:)[ \t]{0,3}(?:\"([^\"\r\n]{%d,})\"|'([^'\r\n]{%d,})'|([^\s\"'`,;]{%d,}))"
    % (LEAST_VALUE, LEAST_VALUE, LEAST_VALUE)
)


@dataclass(frozen=True)
class Detector:
    """A forest with the words and the character transitions (log odds over uniform keys) that its features use."""

    words: tuple[str, ...]
    transitions: np.ndarray
    forest: tuple[np.ndarray, ...] = ()


def transitions_of(counted: dict[str, int]) -> np.ndarray:
    """Log odds of one character after another inside words over uniform keys; a word weighs by the logarithm of its count."""
    counts = np.ones((128, 128)) * 0.05
    for word, n in counted.items():
        for a, b in zip(word, word[1:], strict=False):
            counts[ord(a), ord(b)] += math.log1p(n)
    return np.log(counts / counts.sum(axis=1, keepdims=True)) - math.log(1 / 36)


def vocabulary(docs: DataFrame, *, text_col: str = "text", words: int = WORDS) -> dict[str, int]:
    """The ``words`` most frequent words of all texts with their counts: ASCII letters between white space and sentence marks, summed before they are moved."""
    token = F.explode(F.split(F.lower(F.col(text_col)), r"[\s.,;:!?()\"']+"))
    counted = docs.select(token.alias("word")).filter(F.col("word").rlike("^[a-z]{3,24}$")).groupBy("word").agg(F.count(F.lit(1)).alias("n")).filter(F.col("n") >= LEAST_COUNT)
    # Written first: each task's candidates for the list meet in an executor, and the driver sees ``words`` rows.
    top = materialise(counted.orderBy(F.desc("n"), "word").limit(words), "vocabulary")
    return {r["word"]: r["n"] for r in top.collect()}


@lru_cache(maxsize=2)
def _automaton(words: tuple[str, ...]):
    import ahocorasick

    made = ahocorasick.Automaton()
    for word in words:
        if len(word) > 2:
            made.add_word(word, len(word))
    made.make_automaton()
    return made


FEATURES = (
    "length", "entropy", "transitions", "coverage", "digits", "upper", "lower", "marks", "hex", "switches", "prefix",
    "distinct", "assigned", "quoted", "secret_word", "other_word", "path_test", "dashes", "longest_run",
)


def describe(candidate: bytes, before: bytes, after: bytes, path: str, known: Detector) -> list[float]:
    """The numbers of one candidate, in the order of ``FEATURES``; arrays of ``_PIECE`` bytes at most are made."""
    n = len(candidate)
    counts, moves, switches, best, run, last = np.zeros(256, dtype=np.int64), 0.0, 0, 1, 1, None
    for at in range(0, n, _PIECE):
        raw = np.frombuffer(candidate[max(0, at - 1) : at + _PIECE], dtype=np.uint8)  # begins with the last byte of the piece before
        low = np.where((raw >= 65) & (raw <= 90), raw + 32, raw) & 127
        kinds = np.select([(raw >= 48) & (raw <= 57), (raw >= 65) & (raw <= 90), (raw >= 97) & (raw <= 122)], [0, 1, 2], 3)
        counts += np.bincount(raw[1 if at else 0 :], minlength=256)
        moves += float(known.transitions[low[:-1], low[1:]].sum())
        switches += int((np.diff(kinds) != 0).sum())
        cuts = np.flatnonzero(np.diff(raw))
        ends = np.concatenate(([0], cuts + 1, [len(raw)]))
        runs = np.diff(ends)
        if last is not None:  # the first run goes on from the piece before; its first byte was counted there
            runs[0] += run - 1
        best, run, last = max(best, int(runs.max())), int(runs[-1]), raw[-1]
    share = counts[counts > 0] / n
    digits, upper, lower = int(counts[48:58].sum()), int(counts[65:91].sum()), int(counts[97:123].sum())
    covered = sum(size for _, size in _automaton(known.words).iter_long(candidate.lower().decode("latin-1"))) / n
    near = before.lower().decode("utf-8", "ignore")
    tail = near.rstrip(" \"'`")
    words = re.findall(r"[a-z0-9_\-]+", near)[-3:]
    return [
        n, -float((share * np.log2(share)).sum()), moves / max(1, n - 1), covered, digits / n, upper / n, lower / n, (n - digits - upper - lower) / n,
        float(re.fullmatch(rb"[0-9a-f]+|[0-9A-F]+", candidate) is not None), switches / n, float(candidate.startswith(PREFIXES)), len(share) / n,
        float(tail.endswith(("=", ":", ":="))), float(near[-1:] in ("\"", "'", "`") and after[:1] in (b"\"", b"'", b"`")),
        float(any(s in w for w in words for s in SECRET_WORDS)), float(any(w in OTHER_WORDS for w in words)),
        float(any(t in path.lower() for t in TEST_PATHS)), float(candidate.count(b"-")), best / n,
    ]


def labelled_findings(count: int = TRAIN_FINDINGS, seed: int = 11, words: tuple[str, ...] = tuple(DICTIONARY)) -> list[tuple[bytes, bytes, bytes, str, int]]:
    """(candidate, before, after, path, label) cases: how secrets and their look-alikes are written."""
    rng = np.random.default_rng(seed)

    def key(letters: str, n: int) -> str:
        return "".join(letters[k] for k in rng.integers(0, len(letters), n))

    hexa, lower, alnum = "0123456789abcdef", "abcdefghijklmnopqrstuvwxyz", "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789"
    upper = "ABCDEFGHIJKLMNOPQRSTUVWXYZ0123456789"
    pick = lambda xs: xs[rng.integers(0, len(xs))]
    after_letter = np.exp(transitions_of(dict.fromkeys(words, 1))[97:123, 97:123])
    after_letter /= after_letter.sum(axis=1, keepdims=True)

    def unknown() -> str:
        """A word that is in no list but runs like one."""
        at = [int(rng.integers(0, 26))]
        for _ in range(int(rng.integers(LEAST_VALUE - 1, 14))):
            at.append(int(rng.choice(26, p=after_letter[at[-1]])))
        return "".join(chr(97 + k) for k in at)

    out = []
    for _ in range(count):
        path = pick(["src0", "app/config.py", "deploy/prod.env", "lib/main.js", "notes.txt", "tests/test_auth.py", "docs/example.md", ""])
        word = pick(["the ", "with ", "", "und ", "de la ", "value ", "see "])
        if rng.random() < 0.5:
            name, sign = pick(SECRET_WORDS), pick([" = ", "=", ": ", ":", " := "])
            short = key(alnum + "!#$%&*?@^~.", int(rng.integers(LEAST_VALUE, 20)))
            phrase = pick(words).capitalize() + key("0123456789", int(rng.integers(2, 5))) + key("!#$%&*?@", 1) + pick(["", pick(words), key(lower, 3)])
            value = pick([
                key(hexa, int(rng.integers(16, 65))), key(alnum, int(rng.integers(16, 49))), key(alnum + "+/", 40), key(lower, int(rng.integers(16, 33))), "AKIA" + key(upper, 16), "ghp_" + key(alnum, 36),
                "sk_live_" + key(alnum, 24), short, short, unknown() + key("0123456789", int(rng.integers(1, 5))) + key(lower, int(rng.integers(0, 3))), phrase if len(phrase) >= LEAST_VALUE else short,
            ])
            quote = pick(["\"", "'", "", ""])
            before = word + name + sign + quote
            if value.startswith(("AKIA", "ghp_", "sk_live_")) and rng.random() < 0.6:
                before, quote = word, ""
            out.append((value.encode(), before.encode(), (quote or " ").encode(), path, 1))
        else:
            kind = rng.integers(0, 12)
            before, after = word, " "
            if kind == 0:
                value, before = key(hexa, int(pick([32, 40, 64]))), word + pick(["commit ", "sha1 ", "sha256:", "md5 ", "checksum ", "etag ", "revision "])
            elif kind == 1:
                value = "-".join(key(hexa, n) for n in (8, 4, 4, 4, 12))
                before = word + pick(["uuid ", "id=", "guid: ", ""])
            elif kind == 2:
                value = key("0123456789", int(rng.integers(16, 20)))
            elif kind == 3:
                value = "".join(pick(words) for _ in range(rng.integers(3, 7)))
            elif kind == 4:
                value = "/".join(pick(words) for _ in range(rng.integers(3, 7))) + pick(["", "1", "2024"])
                before = pick(["https:/", word, "path "])
            elif kind == 5:
                value = pick(["x", "0", "A", "*", "-", "_"]) * int(rng.integers(16, 40))
                before = word + pick(["", "token = ", "password="])
            elif kind == 6:
                value = pick(["your", "my", "example", "changeme"]) + pick(["_", "-"]) + pick(SECRET_WORDS).replace(" ", "") + pick(["_here", "-placeholder", "_value_goes_here"])
                before = word + pick(["token = \"", "password=", "api_key: "])
            elif kind == 7:
                value = "".join(pick([key(lower, 3), pick(words)]) for _ in range(6)) + pick(["", "s", "42"])
            elif kind in (8, 9, 10):  # prose and code after such a word
                known, mark = pick(words), pick(["[%s]", "<%s>", "${%s}", "{{%s}}", "%%%s%%", "(%s)"])
                value = pick([unknown(), unknown(), unknown().capitalize(), unknown() + pick([".", ")", ","]), mark % known.upper(), mark % known, pick("*xX.#-") * int(rng.integers(8, 15)), known + pick(words), known + "_" + pick(words), "get_" + pick(words) + "()", "${" + pick(words) + "}", "<" + pick(words) + ">", pick(words) + "." + pick(words)])
                before = word + pick(SECRET_WORDS) + pick([": ", " = ", "=", ": \""])
                after = "\"" if before.endswith("\"") else pick([" ", " ", "\n", ""])
            else:
                value = pick(words) + " " + pick(words) + " " + pick(words)
                before, after = word + pick(SECRET_WORDS) + pick([": \"", " = '", "=\""]), "\""
            out.append((value.encode(), before.encode(), after.encode(), path, 0))
    return [x for x in out if len(x[0]) >= LEAST_VALUE]


def grow_forest(rows: np.ndarray, labels: np.ndarray, *, trees: int = 25, depth: int = 8, least: int = 3, seed: int = 5) -> list[np.ndarray]:
    """Trees as arrays of (feature, cut, left, right, share of label 1), by Gini gain on bootstrap samples."""
    rng, forest = np.random.default_rng(seed), []
    tried = max(1, round(rows.shape[1] ** 0.5))
    for _ in range(trees):
        nodes: list[list[float]] = []
        sample = rng.integers(0, len(labels), len(labels))

        def grow(at: np.ndarray, left_depth: int, nodes=nodes) -> int:
            place, share = len(nodes), float(labels[at].mean())
            nodes.append([-1, 0.0, -1, -1, share])
            if not left_depth or len(at) < 2 * least or share in (0.0, 1.0):
                return place
            best = (1e-12, -1, 0.0)
            for f in rng.permutation(rows.shape[1])[: 2 * tried]:
                order = np.argsort(rows[at, f], kind="stable")
                x, y = rows[at[order], f], labels[at[order]].astype(float)
                n, ones = np.arange(1, len(y)), np.cumsum(y)[:-1]
                free = (x[1:] > x[:-1]) & (n >= least) & (len(y) - n >= least)
                if not free.any():
                    continue
                a, b = ones / n, (y.sum() - ones) / (len(y) - n)
                gain = share * (1 - share) - (n * a * (1 - a) + (len(y) - n) * b * (1 - b)) / len(y)
                gain[~free] = -1
                k = int(gain.argmax())
                if gain[k] > best[0]:
                    best = (float(gain[k]), int(f), float((x[k] + x[k + 1]) / 2))
            if best[1] >= 0:
                below = rows[at, best[1]] <= best[2]
                nodes[place][:2] = [best[1], best[2]]
                nodes[place][2] = grow(at[below], left_depth - 1)
                nodes[place][3] = grow(at[~below], left_depth - 1)
            return place

        grow(sample, depth)
        forest.append(np.array(nodes))
    return forest


def forest_share(forest: list[np.ndarray], rows: np.ndarray) -> np.ndarray:
    """Mean share of label 1 in the leaves that each row reaches."""
    total = np.zeros(len(rows))
    for tree in forest:
        at = np.zeros(len(rows), dtype=np.int64)
        while True:
            f = tree[at, 0].astype(np.int64)
            inner = f >= 0
            if not inner.any():
                break
            k = np.flatnonzero(inner)
            below = rows[k, f[k]] <= tree[at[k], 1]
            at[k] = np.where(below, tree[at[k], 2], tree[at[k], 3]).astype(np.int64)
        total += tree[at, 4]
    return total / max(len(forest), 1)


@lru_cache(maxsize=1)
def default_detector() -> Detector:
    """A detector with the fixed words only, for a text or two."""
    return train(dict.fromkeys(DICTIONARY, LEAST_COUNT))


def train(counted: dict[str, int], cases: list[tuple[bytes, bytes, bytes, str, int]] | None = None) -> Detector:
    """A detector for a vocabulary, from the given labelled findings or from those of the generator."""
    counted = dict.fromkeys(DICTIONARY, LEAST_COUNT) | counted
    plain = Detector(tuple(sorted(counted)), transitions_of(counted))
    cases = cases or labelled_findings(words=plain.words)
    forest = grow_forest(np.array([describe(*c[:4], plain) for c in cases]), np.array([c[4] for c in cases]))
    return Detector(plain.words, plain.transitions, tuple(forest))


def fit(docs: DataFrame, *, text_col: str = "text", findings: DataFrame | None = None, words: int = WORDS) -> Detector:
    """A detector whose words come from all of ``docs``; ``findings`` is a labelled table small enough for the driver."""
    cases = None
    if findings is not None:
        rows = findings.select("candidate", "before", "after", "path", "label").collect()
        cases = [(bytes(r[0] or "", "utf-8"), bytes(r[1] or "", "utf-8"), bytes(r[2] or "", "utf-8"), r[3] or "", int(r[4])) for r in rows if r[0]]
    return train(vocabulary(docs, text_col=text_col, words=words), cases)


def candidates(text: bytes) -> list[tuple[int, int]]:
    """Byte spans of the candidates of a text, apart from one another: assigned values, and long runs with a digit or with both cases inside."""
    spans = [m.span(m.lastindex) for m in ASSIGNED.finditer(text)]
    taken = 0
    for m in CANDIDATE.finditer(text):
        run, (a, b) = m.group(), m.span()
        while taken < len(spans) and spans[taken][1] <= a:
            taken += 1
        if taken < len(spans) and spans[taken][0] < b:
            continue
        if re.search(rb"[0-9]", run) or (run != run.lower() and run != run.upper() and run[1:] != run[1:].lower()):
            spans.insert(taken, (a, b))
            taken += 1
    return spans


def _sources(spans, text: bytes, path: str, known: Detector) -> list[list[float]]:
    return [describe(text[a:b], text[max(0, a - _NEAR) : a], text[b : b + 8], path, known) for a, b in spans]


def findings_of(text: bytes | None, path: str | None, known: Detector, cut: float) -> list[tuple[int, int, float, bool]]:
    """(from, to, probability, secret) of every candidate of a text."""
    spans = candidates(text) if text else []
    if not spans:
        return []
    shares = forest_share(known.forest, np.array(_sources(spans, text, path or "", known)))
    return [(a, b, float(p), bool(p >= cut)) for (a, b), p in zip(spans, shares, strict=True)]


def scan(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", path_col: str = "source", detector: Detector | None = None, cut: float = 0.5) -> DataFrame:
    """(id, start, end, length, sha256, probability, secret) per candidate; start and end count bytes of UTF-8."""
    known = docs.sparkSession.sparkContext.broadcast(detector or default_detector())  # bounded by WORDS and the forest
    names = [id_col, "start", "end", "length", "sha256", "probability", "secret"]

    def run(batches):
        for batch in batches:
            kinds = [batch.schema.field(0).type, pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.float64(), pa.bool_()]
            rows = []
            for doc, text, path in zip(*(batch.column(k) for k in range(3)), strict=True):
                raw = text.as_py()
                for a, b, share, secret in findings_of(raw, path.as_py(), known.value, cut):
                    rows.append((doc.as_py(), a, b, b - a, hashlib.sha256(raw[a:b]).hexdigest(), share, secret))
            columns = list(zip(*rows, strict=True)) or [[] for _ in names]
            yield pa.RecordBatch.from_arrays([pa.array(c, type=k) for c, k in zip(columns, kinds, strict=True)], names=names)

    id_type = docs.schema[id_col].dataType.simpleString()
    return docs.select(id_col, F.col(text_col).cast("binary"), F.col(path_col).cast("string")).mapInArrow(
        run, f"`{id_col}` {id_type}, start long, end long, length long, sha256 string, probability double, secret boolean"
    )


def redact(docs: DataFrame, *, text_col: str = "text", path_col: str = "source", count_col: str | None = "n_chars", detector: Detector | None = None, cut: float = 0.5, mark: str = "[SECRET]") -> DataFrame:
    """``docs`` with every secret replaced by ``mark`` (and the length column set anew); all rows and columns stay."""
    known = docs.sparkSession.sparkContext.broadcast(detector or default_detector())
    put = mark.encode()

    def clean(raw: bytes | None, path: str | None) -> str | None:
        if raw is None:
            return None
        parts, at = [], 0
        for a, b, _, secret in findings_of(raw, path, known.value, cut):
            if secret:
                parts += [raw[at:a], put]
                at = b
        return b"".join([*parts, raw[at:]]).decode("utf-8", "replace")

    @F.arrow_udf("string")
    def cleaned(texts: pa.Array, paths: pa.Array) -> pa.Array:
        parts = [
            pa.array([clean(t.as_py(), p.as_py()) for t, p in zip(texts.slice(lo, hi - lo), paths.slice(lo, hi - lo), strict=True)], pa.string())
            for lo, hi in slices(pc.fill_null(texts, b""))
        ]
        out = pa.concat_arrays(parts) if parts else pa.array([], pa.string())
        del parts
        give_back()
        return out

    done = docs.withColumn(text_col, cleaned(F.col(text_col).cast("binary"), F.col(path_col).cast("string")))
    if count_col and count_col in docs.columns:
        kind = docs.schema[count_col].dataType
        done = done.withColumn(count_col, F.char_length(text_col).cast(kind))
    return done.select(*docs.columns)


def op4_secret_findings(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text", "source")
    return scan(docs, detector=fit(docs))
