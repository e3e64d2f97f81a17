"""Secret scans against a plain version, and what the vocabulary adds."""

import math
import re
from collections import Counter

import numpy as np
import pytest
from loopframe.llm import secrets


def plain_numbers(c: bytes, known) -> dict:
    """Features of a candidate, a character at a time."""
    low = c.lower()
    covered, k = 0, 0
    while k < len(low):
        size = next((n for n in range(len(low) - k, 2, -1) if low[k : k + n].decode("latin-1") in known.words), 0)
        covered, k = covered + size, k + max(size, 1)
    run = best = 1
    for a, b in zip(c, c[1:]):
        run = run + 1 if a == b else 1
        best = max(best, run)
    kind = ["d" if 48 <= x <= 57 else "u" if 65 <= x <= 90 else "l" if 97 <= x <= 122 else "m" for x in c]
    return {
        "length": len(c), "entropy": -sum(v / len(c) * math.log2(v / len(c)) for v in Counter(c).values()), "coverage": covered / len(c),
        "transitions": sum(known.transitions[a & 127, b & 127] for a, b in zip(low, low[1:])) / max(1, len(c) - 1), "longest_run": best / len(c),
        "switches": sum(a != b for a, b in zip(kind, kind[1:])) / len(c), "digits": kind.count("d") / len(c), "distinct": len(set(c)) / len(c),
    }


@pytest.mark.parametrize("piece", [1 << 20, 7, 1])
def test_numbers_equal_a_plain_count_in_pieces_of_any_size(piece, monkeypatch):
    monkeypatch.setattr(secrets, "_PIECE", piece)
    known = secrets.default_detector()
    rng = np.random.default_rng(3)
    for value in [b"aaaaBBBB1111____", b"passwordtokenthe12", bytes(rng.integers(33, 127, 90, dtype=np.uint8)), b"x" * 31, b"\xc3\xa9t\xc3\xa9!!", b"S3cret!pass99"]:
        got = dict(zip(secrets.FEATURES, secrets.describe(value, b"", b"", "", known), strict=True))
        for name, number in plain_numbers(value, known).items():
            assert got[name] == pytest.approx(number), (value, name)


def test_assigned_values_of_any_letters_are_candidates_and_spans_stay_apart():
    text = b'password = "S3cret!pass99", pwd: hunter2x; token="04dbebab91ab85687d33eeaaf9ac699e1188f962" id 9f8e7d6c5b4a39281706f5e4'
    assert [text[a:b] for a, b in secrets.candidates(text)] == [b"S3cret!pass99", b"hunter2x", b"04dbebab91ab85687d33eeaaf9ac699e1188f962", b"9f8e7d6c5b4a39281706f5e4"]
    marked = [b for _, b, _, yes in secrets.findings_of(text, "", secrets.default_detector(), 0.5) if yes]
    assert len(marked) == 3


def test_vocabulary_counts_all_texts(spark):
    rows = [(1, "alpha beta, alpha; gamma" * 1), (2, "alpha " * 6 + "Beta x1y2 tok_en delta=4 beta. beta beta beta"), (3, None), (4, "")]
    frame = spark.createDataFrame(rows, "doc_id long, text string")
    plain = Counter(w for _, t in rows if t for w in re.split(r"[\s.,;:!?()\"']+", t.lower()) if re.fullmatch("[a-z]{3,24}", w))
    assert secrets.vocabulary(frame) == {w: n for w, n in plain.items() if n >= secrets.LEAST_COUNT}
    assert secrets.vocabulary(frame.limit(0)) == {}


def test_redaction_of_long_empty_and_odd_texts_and_a_table_of_findings(spark):
    key = "4c8f8006a3af39d897aa11bb22cc33dd44ee55ff"
    long = ("plain words go on and on " * 40_000) + f'token = "{key}" end'
    rows = [(1, long, None, 0, "x"), (2, None, "s", None, "y"), (3, "", "s", 0, "z"), (None, f"token = {key}", "s", 1, None), (None, f"token = {key}", "s", 1, None)]
    frame = spark.createDataFrame(rows, "doc_id long, text string, source string, n_chars long, extra string")
    known = secrets.fit(frame)
    out = secrets.redact(frame, detector=known).collect()
    assert len(out) == 5 and out[0].asDict().keys() == set(frame.columns) and not any(key in (r["text"] or "") for r in out)
    assert [r["n_chars"] for r in out if r["doc_id"] == 1] == [len(long) - len(key) + len("[SECRET]")]
    again = secrets.redact(spark.createDataFrame(out, frame.schema), detector=known)
    assert sorted(map(str, again.collect())) == sorted(map(str, out))
    cases = [(c.decode("latin-1"), b.decode("latin-1"), a.decode("latin-1"), p, y) for c, b, a, p, y in secrets.labelled_findings(400)]
    table = spark.createDataFrame(cases, "candidate string, before string, after string, path string, label int")
    assert len(secrets.fit(frame, findings=table).forest) == 25
