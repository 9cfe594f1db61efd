"""Training-data operators over whole texts: cases that a narrower rule would lose."""

from versiondelta.llm import decontamination, html_extract, jaccard_join, license_scan


def test_main_text_keeps_every_part_of_an_article():
    a, b, c, d = "a" * 400, "b" * 400, "c" * 300, "d" * 30
    parts = {
        f"<body><div><p>{a}<p>{b}</div><div><p>{c}</div></body>": [a, b, c],
        f"<body><section><p>{a}<p>{d}</section><section><p>{c}</section><nav><p>{b}</nav></body>": [a, d, c],
        f"<body><article><p>{a}<p>{b}</article><article><p>{c}</article><article><p>{d}</article></body>": [a, b, c, d],
        f"<body><main><p>{d}<article><p>{a}<p>{b}</article><p>{c}</main></body>": [d, a, b, c],
    }
    for page, want in parts.items():
        assert html_extract.main_text(page) == "\n".join(want)


def test_licence_notices_wrapped_over_lines(spark):
    import textwrap

    apache = (
        "# Copyright 2020 Someone\n#\n# Licensed under the Apache License, Version 2.0 (the \"License\");\n# you may not use this file except in compliance with the License.\n"
        "# You may obtain a copy of the License at\n#\n#     http://www.apache.org/licenses/LICENSE-2.0\n#\n# Unless required by applicable law or agreed to in writing, software\n"
        "# distributed under the License is distributed on an \"AS IS\" BASIS,\n# WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied.\n"
        "# See the License for the specific language governing permissions and\n# limitations under the License.\n"
    )
    names = ("mit-1", "mit-2", "mit-3")
    mit = "\n\n".join(textwrap.fill(license_scan.SENTENCES[n] + ".", 70) for n in names)
    gpl = textwrap.fill(". ".join(license_scan.SENTENCES[n] for n in ("gpl-1", "gpl-2", "gpl-3")) + ".", 72)
    lines = "Some words\nReleased under the MIT License\nmore words"
    border = "This is free and unencumbered software\n\nreleased into the public domain."
    part = "It was released under the MIT license."
    docs = spark.createDataFrame(list(enumerate([apache, mit, gpl, lines, border, part])), "doc_id long, text string")
    got = {r.doc_id: (r.sentence_ids, r.licences) for r in license_scan.recognised(docs).collect()}
    assert got == {
        0: ("apache-1,apache-2,apache-3,apache-4,apache-5", "Apache-2.0"), 1: ("mit-1,mit-2,mit-3", "MIT"), 2: ("gpl-1,gpl-2,gpl-3", "GPL-3.0-or-later"),
        3: ("mit-short", "MIT"), 4: ("", ""), 5: ("", ""),
    }


def test_leaks_of_one_gram_and_of_passages_without_id(spark):
    docs = spark.createDataFrame([(1, "so abcdefgh it is"), (2, "nothing here at all"), (3, "the nameless passage of the benchmark")], "doc_id long, text string")
    items = spark.createDataFrame([(7, "abcdefgh"), (None, "nameless passage of the")], "item_id long, text string")
    assert [(r.doc_id, r.item_id, r.edits) for r in decontamination.leaks(docs, items).collect()] == [(1, 7, 0)]
    assert [r.doc_id for r in decontamination.without_leaks(docs, items).collect()] == [2]


def test_a_membership_meets_the_pivots_of_its_region_in_one_row(spark, monkeypatch):
    words = [f"w{k}" for k in range(120)]
    texts = [" ".join([*words[: 110 + i % 7], f"end{i}"]) for i in range(60)]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    rows = {}

    def counted(df, label, put=jaccard_join.written):
        out = put(df, label)
        rows[label] = rows.get(label, 0) + out.count() if label in ("jaccard-met", "jaccard-regions") else 0
        return out

    monkeypatch.setattr(jaccard_join, "written", counted)
    got = jaccard_join.labelled(docs, spec=jaccard_join.JoinSpec(leaf=8, levels=1, frequent=1000)).collect()
    assert {r.component_id for r in got} == {0} and len(got) == 60
    assert rows["jaccard-met"] == rows["jaccard-regions"] > 60
