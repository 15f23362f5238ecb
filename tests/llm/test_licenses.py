"""Licence notices as they stand in files: wrapped, commented, common, cut, side by side."""

import textwrap

import pytest

from linechart_spark.llm import licenses

COMMON = set("a about an and any any are by file following for free from if in is it may not of on or other public state that the this to under use used version via with without word work you".split())
PLAIN = ["plain words of an ordinary paragraph about nothing", "the use of the word license is fine here"]


@pytest.fixture(scope="module")
def model():
    return licenses.fit(PLAIN, COMMON)


@pytest.mark.parametrize("mark", ["", "# ", " * ", "// "])
def test_every_template_is_found_when_wrapped(model, mark):
    for name, ts in licenses.TEMPLATES.items():
        for t in ts:
            text = "one line before\n\n" + "\n".join(mark + x for x in textwrap.wrap(t, 72)) + "\n\nand one after"
            found = licenses.find(model, text)
            assert [x[2] for x in found] == [name], (t, found)
            assert text[found[0][0] : found[0][1]].split("\n")[0].endswith(textwrap.wrap(t, 72)[0])


@pytest.mark.parametrize("wrapped", [False, True])
def test_a_notice_in_a_third_of_all_rows_is_still_found(spark, wrapped):
    """The commonest notice of a source does not take its own words out of the anchors."""
    prose = [f"line {i} of row number {i} tells of river {i} and stone" for i in range(9)]
    for notice in (
        "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the \"Software\"), to deal in the Software without restriction",
        "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met",
        "SPDX-License-Identifier: MIT",
        "This is free and unencumbered software released into the public domain.",
    ):
        text = "\n".join(textwrap.wrap(notice, 72)) if wrapped else notice
        rows = [(i, "\n".join(prose[:5] + ["", text, ""] * (i % 3 == 0) + prose[5:])) for i in range(90)]
        docs = spark.createDataFrame(rows, "doc_id long, text string")
        fitted = licenses.learnt(docs)
        assert [i for i, t in rows if licenses.find(fitted, t)] == list(range(0, 90, 3)), notice


def test_the_short_rights_notice_has_a_span(spark, model):
    rows = [(1, "first line\nAll rights reserved.\nlast line"), (2, "Copyright 2020 A. Body. All rights reserved.\n"), (3, "all of it")]
    got = {r.doc_id: r for r in licenses.licenses(spark.createDataFrame(rows, "doc_id long, text string"), model).collect()}
    assert got[1].spans == "rights-reserved:11:31" and got[1].n_paragraphs == 1 and got[1].families == ""
    assert got[2].spans == "rights-reserved:0:44" and got[3].spans == ""


def test_every_planted_rights_line_has_a_span(spark, sf):
    from linechart_spark.llm import queries

    texts = {r.doc_id: r.text or "" for r in spark.read.parquet(f"{sf}/documents.parquet").collect()}
    want = {i for i, t in texts.items() if "All rights reserved." in t.split("\n")}
    got = {r.doc_id for r in queries.op1_license_scan(spark, sf).collect() if "rights-reserved" in r.spans}
    assert got == want and want


def test_background_reads_whole_texts_of_all_sources(spark, monkeypatch):
    """Neither the end of a long text nor the source with the larger identifiers is left out."""
    rows = [(i, ("early " * 900 + "\n\n" + "late words here\n\n" * 3) if i < 300 else "other source\n" * 9) for i in range(600)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    found = licenses.background(docs)
    assert sum(p.startswith("late") for p in found) == 900
    few = licenses.background(docs, kept=100)
    assert len(few) == 100 and {p.split()[0] for p in few} == {"early", "late", "other"}


def test_numbered_lines_hold_the_same_paragraphs():
    text = "# One two\n# three\n\n  \n * É four\n//\nfive\n***\nsix seven\n" * 3
    plain = [(w, [text.count("\n", 0, a) for a, _ in lines]) for w, _, lines in licenses.paragraphs(text)]
    assert list(licenses.numbered(text)) == plain and len(plain) > 3


def test_words_are_counted_over_the_whole_corpus(spark):
    """A word of the templates that is common past any prefix, sample or source is no anchor; one in notices alone is."""
    rows = [(i, "plain words\n" * 40 + "the software works on any basis\n" * 3 * (i >= 300) + "\n" + licenses.TEMPLATES["mit"][0]) for i in range(600)]
    often = licenses.ordinary_words(spark.createDataFrame(rows, "doc_id long, text string"))
    assert {"software", "any", "basis"} <= often and not {"mit", "released", "license"} & often
    assert licenses.ordinary_words(spark.createDataFrame([], "doc_id long, text string")) == set()


def test_a_notice_inside_a_paragraph_with_changed_first_words(model):
    """First words cut or changed, more than 64 false starts before it, two families in one line."""
    bsd = licenses.TEMPLATES["bsd"][0].replace("Redistribution and use", "Copying or use")
    mit = licenses.TEMPLATES["mit"][2].replace("Permission is", "Rights are")
    for name, t in (("bsd", bsd), ("mit", mit)):
        assert name in {x[2] for x in licenses.find(model, "some words that come before it " * 3 + t + " and more after it")}, t
    far = "permission is " * 70 + licenses.TEMPLATES["mit"][2]
    assert {x[2] for x in licenses.find(model, far)} == {"mit"}
    for line in ("SPDX-License-Identifier: MIT OR Apache-2.0", "Licensed under the MIT license or the Apache License, Version 2.0."):
        assert {x[2] for x in licenses.find(model, line)} == {"mit", "apache-2.0"}, line
