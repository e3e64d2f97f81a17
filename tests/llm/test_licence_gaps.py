"""Gaps between the sentences of a rule, and names that clash."""

import pytest
from loopframe.llm import licences

GRANT, NOTICE = licences.SENTENCES["mit-grant"][0], licences.SENTENCES["mit-notice"][0]


def said(spark, *texts, **how):
    frame = spark.createDataFrame([(k, t, "kept") for k, t in enumerate(texts)], "doc_id long, text string, other string")
    return [r["licences"] for r in licences.licence_rows(frame, **how).orderBy("doc_id").collect()]


def test_a_match_holds_few_unknown_sentences_only(spark):
    def between(n):
        return f"{GRANT} " + "Another sentence here. " * n + NOTICE

    assert said(spark, between(0), between(licences.GAP), between(licences.GAP + 1), between(500)) == [["MIT"], ["MIT"], [], []]
    lines = GRANT + "\n" + "\n".join(["an unknown line"] * 3) + "\n" + NOTICE
    assert said(spark, lines, lines, gap=3) == [["MIT"], ["MIT"]] and said(spark, lines, gap=2) == [[]]


def test_odd_inputs(spark):
    long = "word after word. " * 200_000 + GRANT + "\n" + NOTICE
    assert said(spark, None, "", long) == [[], [], ["MIT"]]
    frame = spark.createDataFrame([(1, "x", "y")], "doc_id long, text string, licences string")
    with pytest.raises(ValueError):
        licences.licence_rows(frame)
    assert licences.licence_rows(frame.drop("licences").limit(0)).count() == 0
