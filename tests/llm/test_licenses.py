import re

from durable_rank.llm.licenses import BASE, SENTENCES, numbered, op7_licenses, rules, scan

RULES = [r | {"compiled": re.compile(r["re"])} for r in rules()]
WORD = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")


def brute(text):
    words = WORD.findall(re.sub("[A-Z]+", lambda m: m[0].lower(), text or ""))
    places, base = [], set()
    for phrase, label in BASE.items():
        p = phrase.split()
        found = [i for i in range(len(words) - len(p) + 1) if words[i : i + len(p)] == p]
        places += found
        base |= {label} if found else set()
    spans = []
    norm = f" {' '.join(words)} "
    for r in RULES:  # all of them, without gate and keyword
        spans += [(m.start(), -m.end(), m.end(), r["prio"], r["n"], r["label"]) for m in r["compiled"].finditer(norm)]
    kept, labels = [], set()
    for s in sorted(spans):
        if not any(k[0] <= s[0] and k[2] >= s[2] and k[3] <= s[3] for k in kept):
            kept.append(s)
            labels.add(s[5])
    return len(words), len(places), min(places, default=None), max(places, default=None), ",".join(sorted(base)), ",".join(sorted(base | labels))


CASES = [
    None, "", "   ...", "MIT License", "mit  LICENSE mit license; the mit-license", "Released under the MIT license. Apache License, Version 2.0.",
    "SPDX-License-Identifier: GPL-2.0-or-later", "Licensed under CC BY-NC 4.0.", "CC BY\nCC, BY ccby", "see http://www.apache.org/licenses/LICENSE-2.0 for it",
    "This work is licensed under the GNU General Public License, version 3.", "Copyright 2020 Some One. All rights reserved", "é gnu General Public licenseé gnu general public license é",
    "Permission is hereby granted, free of charge, to any person obtaining a copy", "word " * 3000 + "mit license " * 30, "modified bsd license or later; three-clause BSD licence", "GNU Lesser General Public License version 2.1 only", "the mit\x00license", "apache \u212a license, \u212a", "LİCENSE mit lİcense MIT LICENSE É",
]


def test_rules_are_many_and_compile():
    made = rules()
    assert len(made) > 300 and len({r["n"] for r in made}) == len(made)
    assert all(re.compile(r["re"]) for r in made)


def test_against_brute_force(spark):
    rows = [(i, x, "clash") for i, x in enumerate(CASES)] + [(3, "MIT License", "again"), (None, "cc by", "")]
    df = spark.createDataFrame(rows, "doc_id long, text string, norm string")
    got = sorted((tuple(r)[:7] for r in scan(df).collect()), key=str)
    assert got == sorted(((d, *brute(t)) for d, t, _ in rows), key=str)
    assert all(0 <= r.score <= 1 and (r.score > 0) == (r.labels != "") for r in scan(df).collect())
    assert scan(df.limit(0)).count() == 0


def test_gate_and_keywords_lose_nothing(spark):
    """All rules are tried on all texts here, without gate and keyword."""
    texts = [
        "Released under the FreeBSD License", "the simplified licence", "Creative\nCommons Attribution 4.0", "Creative -- \n -- Commons Attribution Share Alike 3.0", "see _GPL2 there", "_gpl_3", "mozilla -- org / MPL 2.0",
        "SPDX-Licence-Identifier: MIT", "CC0", "creative\t\t\t\tcommons zero", "GPL version 2 or later", "published under a GPL 3", "mit permission", "all rights\nreserved", "Copyright 1999 A B\n\nAll - rights - reserved", *CASES,
    ]
    made = rules()
    for t, got in zip(texts, scan(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").coalesce(1)).orderBy("doc_id").collect(), strict=True):
        norm = f" {' '.join(WORD.findall(re.sub('[A-Z]+', lambda m: m[0].lower(), t or '')))} "
        spans = [(m.start(), -m.end(), m.end(), r["prio"], r["n"], r["label"]) for r in made for m in re.finditer(r["re"], norm)]
        kept, labels = [], {label for phrase, label in BASE.items() if f" {phrase} " in norm}
        for s in sorted(spans):
            if not any(k[0] <= s[0] and k[2] >= s[2] and k[3] <= s[3] for k in kept):
                kept.append(s)
                labels.add(s[5])
        assert got.labels == ",".join(sorted(labels)), t
        assert all(not r["words"] or set(r["words"]) & set(m[0].split()) for r in made for m in re.finditer(r["re"], norm))
        assert all(r["kw"] in m[0] + " " for r in made for m in re.finditer(r["re"], norm))


def test_sentences_are_found(spark):
    """Each sentence as a license prints it, with capitals, commas and line ends."""
    plain = [(label, re.sub(r"\(\?:([^()|]*)(?:\|[^()]*)?\)(?:\{[^}]*\}|[?*])?", lambda m: m[1].replace("\\S+", "Some").replace("[0-9]+", "1999"), x)) for label, x in SENTENCES]
    texts = [f"## {x.replace(' of ', ',\n OF ').replace(' is ', ' -- is ')}." for _, x in plain]
    got = scan(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").coalesce(1)).orderBy("doc_id").collect()
    for (label, x), r in zip(plain, got, strict=True):
        assert r.labels == brute(texts[r.doc_id])[5], x
    assert sum(label in r.labels.split(",") for (label, _), r in zip(plain, got, strict=True)) > 0.9 * len(plain)


def test_long_text_takes_linear_time(spark):
    import time

    notice = "This file is under the MIT License, see the Apache License 2.0 and the GNU General Public License version 3; Copyright 2020 A B, All rights reserved.\n"
    took = []
    for n in (1_000, 8_000):
        df = spark.createDataFrame([(1, notice * n)], "doc_id long, text string").coalesce(1)
        began = time.time()
        row = scan(df).collect()[0]
        took.append(time.time() - began)
        assert row.n_base == 3 * n and "gpl-3.0" in row.labels
    assert took[1] < 10, took  # 1.2 MB


def test_documents(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet").collect()
    got = sorted(tuple(r)[:7] for r in op7_licenses(spark, sf).collect())
    assert got == sorted((r.doc_id, *brute(r.text)) for r in docs)
    assert any("apache-2.0" in g[6] for g in got)


def test_no_python_in_the_plan(spark, sf):
    plan = op7_licenses(spark, sf)._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in plan and "Arrow" not in plan and "Exchange" not in plan
