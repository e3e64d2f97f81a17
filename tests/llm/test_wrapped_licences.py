"""Licence texts as they are usually laid out."""

import textwrap

import pytest
from loopframe.llm import licences


def wrapped(*names: str, width: int = 72, mark: str = "", between: str = "\n\n") -> str:
    """Known sentences, each wrapped on its own lines."""
    return between.join("\n".join(mark + line for line in textwrap.wrap(licences.SENTENCES[n][0], width - len(mark), break_on_hyphens=False)) for n in names)


MIT, BSD = ("mit-grant", "mit-notice", "as-is-warranty"), ("bsd-redistribution", "bsd-source", "bsd-binary", "bsd-endorse")


@pytest.mark.parametrize("width", [30, 72, 80])
@pytest.mark.parametrize(("mark", "between"), [("", "\n\n"), (" * ", "\n *\n"), ("# ", "\n"), ("", "\r\n\r\n")])
def test_wrapped_texts(spark, width, mark, between):
    how = {"width": width, "mark": mark, "between": between}
    texts = {
        "MIT": f"{mark}MIT License{between}{mark}Copyright (c) 2020 A. Body{between}{wrapped(*MIT, **how)} IN NO EVENT SHALL",
        "BSD-3-Clause": f"{mark}All rights reserved{between}{wrapped(*BSD, **how)}",
        "GPL-3.0-or-later": wrapped("gpl-redistribute", "gpl-no-warranty", **how),
        "ISC": f"{mark}Copyright A. Body\n{wrapped('isc-grant', **how)}",
        "MPL-2.0": wrapped("mpl2-ref", **how),
        "": f"{mark}see the MIT License\n{mark}for this copyright and\n{mark}no warranty",
    }
    frame = spark.createDataFrame(list(texts.items()), "doc_id string, text string")
    assert {r["doc_id"]: ",".join(r["licences"]) for r in licences.licence_rows(frame).collect()} == {k: k for k in texts}


def test_a_callers_sentence_needs_no_keyword(spark):
    frame = spark.createDataFrame([(1, "Do what\nyou like."), (2, None), (3, "")], "doc_id long, text string")
    rows = licences.licence_rows(frame, known={"do what you like": "any"}, rules=[("Any", ["any"])]).orderBy("doc_id").collect()
    assert [list(r["licences"]) for r in rows] == [["Any"], [], []]
