"""Whole licence files as they usually come: a title and a copyright line above the text, and long licences."""

from __future__ import annotations

import os

import pytest

from orbits.llm import licences

LONG = {"Apache-2.0": "Apache-2.0", "GPL-2": "GPL-2.0", "GPL-3": "GPL-3.0", "LGPL-3": "LGPL-3.0", "MPL-2.0": "MPL-2.0"}
FOLDER = "/usr/share/common-licenses"


def found(spark, texts):
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    return [r["licence"] for r in licences.scan(docs).orderBy("doc_id").collect()]


def test_titles(spark):
    title = {"MIT": "MIT License", "ISC": "ISC License", "BSD-2-Clause": "BSD 2-Clause License", "BSD-3-Clause": "BSD 3-Clause License"}
    bare = [licences.FULL_TEXTS[n] for n in title]
    files = [f"{t}\n\nCopyright (c) 2020 Someone\n\n{licences.FULL_TEXTS[n]}\n" for n, t in title.items()]
    assert found(spark, [*bare, *files, "MIT License"]) == [*title, *title, None]


@pytest.mark.skipif(not os.path.isdir(FOLDER), reason="no licence files on this machine")
def test_long_texts(spark):
    texts = []
    for name in LONG:
        with open(f"{FOLDER}/{name}") as f:
            texts.append(f.read())
    assert found(spark, texts) == list(LONG.values())
