import hashlib
import random

import numpy as np
import pytest

from durable_rank.llm.suffix_dedup import equal_windows, op9_suffix_dedup, prefix_order, remove_repeats


def brute(docs, length=50):
    least = {}
    for i, t in docs:
        raw = (t or "").encode()
        for a in range(len(raw) - length + 1) if i is not None else ():
            w = raw[a : a + length]
            least[w] = min(i, least.get(w, i))
    out = []
    for i, t in docs:
        raw = (t or "").encode()
        gone = bytearray(len(raw))
        for a in range(len(raw) - length + 1) if i is not None else ():
            if least[raw[a : a + length]] < i:
                gone[a : a + length] = b"\1" * length
        spans = sum(1 for k, g in enumerate(gone) if g and (k == 0 or not gone[k - 1]))
        out.append((i, len(raw), sum(gone), spans, hashlib.sha256(bytes(b for b, g in zip(raw, gone, strict=True) if not g)).hexdigest()))
    return sorted(out, key=str)


@pytest.mark.parametrize("seed", range(6))
def test_prefix_order(seed):
    rng = np.random.default_rng(seed)
    text = rng.integers(1, 3 + seed * 20, [5, 60, 500, 3000, 1, 9][seed]).astype(np.uint8)
    if seed == 2:
        text[100:300] = text[200:400]
    raw = text.tobytes()
    order = prefix_order(text, 50)
    assert sorted(order) == list(range(len(text)))
    cut = [raw[i : i + 50] for i in order]
    assert cut == sorted(cut)


@pytest.mark.parametrize("seed", range(30))
def test_prefix_order_with_long_repeats(seed):
    rng = random.Random(seed)
    part = bytes(rng.choice(b"ab") for _ in range(rng.randint(60, 400)))
    raw = b"".join(part[rng.randint(0, 50) : rng.randint(50, len(part))] + bytes(rng.randint(0, 1)) for _ in range(rng.randint(3, 60))) + b"a" * rng.randint(0, 300)
    order = prefix_order(np.frombuffer(raw, np.uint8), 50)
    assert sorted(order) == list(range(len(raw)))
    cut = [raw[i : i + 50].ljust(50, b"\0") for i in order]
    assert cut == sorted(cut)


def test_equal_windows():
    rng = np.random.default_rng(1)
    part = rng.integers(1, 5, 200).astype(np.uint8)
    text = np.concatenate([part, [0], rng.integers(1, 5, 90).astype(np.uint8), part[30:150], [0], part[:60], [0]]).astype(np.uint8)
    starts = np.array([i for i in range(len(text) - 49) if 0 not in text[i : i + 50]])
    order, group = equal_windows(text, starts, 50)
    by = {}
    for i, g in zip(order.tolist(), group.tolist(), strict=True):
        by.setdefault(g, set()).add(text[i : i + 50].tobytes())
    assert sorted(order) == starts.tolist() and all(len(s) == 1 for s in by.values()) and len(set.union(*by.values())) == len(by)


@pytest.mark.parametrize("block", [300, 1 << 20])
def test_against_brute_force(spark, block):
    rng = random.Random(8)
    words = ["alpha", "be", "Gamma", "d", "épsilon", "日本", "zz9", "eta"]
    say = lambda n: " ".join(rng.choice(words) for _ in range(n))
    base = [say(40) for _ in range(6)]
    docs = [(i, say(rng.randint(0, 20)) + rng.choice(base)[rng.randint(0, 60) :][: rng.randint(0, 150)] + say(rng.randint(0, 9))) for i in range(80)]
    docs += [(90, base[0]), (91, base[0] + base[0]), (91, base[0]), (92, None), (93, ""), (94, "a" * 300), (95, "a" * 120), (96, "ab" * 200), (97, "ba" * 60), (None, base[1]), (98, base[1]), (99, "x" * 49), (100, "x" * 49), (-5, base[2])]
    df = spark.createDataFrame([(i, t, 3) for i, t in docs], "doc_id long, text string, n_bytes int").repartition(3)
    got = [tuple(r) for r in remove_repeats(df, block_bytes=block, bucket_bytes=1000).collect()]
    assert sorted(got, key=str) == brute(docs)
    assert remove_repeats(df.limit(0)).count() == 0
    spans = {r.doc_id: r.spans for r in remove_repeats(df, with_spans=True).collect()}
    assert [(s.start, s.end) for s in spans[95]] == [(0, 120)]


def test_documents(spark, sf):
    docs = [tuple(r) for r in spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text").collect()]
    got = sorted((tuple(r) for r in op9_suffix_dedup(spark, sf).collect()), key=str)
    assert got == brute(docs) and sum(r[2] for r in got) > 1000
