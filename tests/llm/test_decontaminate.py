import hashlib
import random
import re

import pytest

from durable_rank.llm.decontaminate import decontaminate, op3_decontamination

WORD = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")


def lower(text):
    return re.sub("[A-Z]+", lambda m: m[0].lower(), text or "")


def brute(docs, items, span=10):
    out = []
    its = [(str(i) if i is not None else "null", WORD.findall(lower(t))) for i, t in items]
    for d, t in docs:
        words = WORD.findall(lower(t))
        hit, own = set(), set()
        for i, w in its:
            for a in range(max(1, len(w) - span + 1)) if w else ():
                win = w[a : a + span]
                for at in range(len(words) - len(win) + 1):
                    if words[at : at + len(win)] == win:
                        hit.update(range(at, at + len(win)))
                        own.add(i)
        out.append((d, len(words), len(hit), len(own), hashlib.sha256(",".join(sorted(own)).encode()).hexdigest(), bool(hit)))
    return sorted(out, key=str)


@pytest.mark.parametrize("block", [1_000_000, 7])
def test_against_brute_force(spark, block):
    rng = random.Random(3)
    vocab = ["aa", "Bb", "cc", "é", "42", "z9", "É", "K"]
    items = [(i, " ".join(rng.choice(vocab) for _ in range(rng.randint(0, 16)))) for i in range(25)] + [(3, "again Aa,bb;cc"), (None, "no id"), (9, None), (10, "")]
    docs = []
    for d in range(60):
        text = " ".join(rng.choice(vocab) for _ in range(rng.randint(0, 30)))
        if d % 3 == 0:
            text += "\n" + (rng.choice(items)[1] or "").upper()
        docs.append((d, text))
    docs += [(5, "repeated row"), (5, "repeated row"), (None, "No-ID"), (70, None), (71, ""), (72, "x " * 20000 + "again aa BB cc")]
    df = spark.createDataFrame([(d, t, 1) for d, t in docs], "doc_id long, text string, n_words int").repartition(3)
    its = spark.createDataFrame(items, "item_id long, text string")
    got = [tuple(r) for r in decontaminate(df, its, block_windows=block).collect()]
    assert sorted(got, key=str) == brute(docs, items)


def test_documents(spark, sf):
    got = sorted((tuple(r) for r in op3_decontamination(spark, sf).collect()), key=str)
    docs = [tuple(r) for r in spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text").collect()]
    items = [tuple(r) for r in spark.read.parquet(f"{sf}/benchmark.parquet").select("item_id", "text").collect()]
    assert got == brute(docs, items)
    assert any(r[-1] for r in got) and not all(r[-1] for r in got)
