import math
import re
import zlib
from collections import Counter

import numpy as np
import pyarrow as pa
import pytest

from durable_rank.llm.language_model import Lexicon, Network, Shape, document_logs, fit, mean_of_copies, op2_language_model, read_words, score_documents, start_weights, train_on, windows


def tiny(**more):
    shape = Shape(classes=2, per_class=3, tails=2, embed=4, hidden=5, window=6, lanes=3, train_lanes=2, **more)
    lex = Lexicon({}, np.zeros(0, int), np.zeros(0), 10, 5, np.zeros(2), np.array([3, 2, 1, 1, 1, 1.0]), np.array([2.0, 1.0]))
    return shape, Network({k: v.astype(np.float64) + np.random.default_rng(1).normal(0, 0.1, v.shape) for k, v in start_weights(lex, shape).items()}, shape)


def test_gradient():
    shape, net = tiny()
    rng = np.random.default_rng(2)
    inputs, target = rng.integers(0, 8, (6, 3)), rng.integers(0, 8, (6, 3))
    fresh, live, h0 = (rng.random((6, 3)) > 0.3).astype(float), rng.random((6, 3)) > 0.2, rng.normal(size=(3, 5))

    def loss():
        hs = net.states(inputs, fresh, h0).astype(float)
        return -(net.log_probs(hs.reshape(-1, 5), target.reshape(-1)) * live.reshape(-1)).sum() / live.sum()

    grad, _ = net.gradient(inputs, target, fresh, live, h0)
    for k, w in net.w.items():
        for _ in range(4):
            at = tuple(rng.integers(0, n) for n in w.shape)
            old, eps = w[at], 1e-2
            w[at] = old + eps
            up = loss()
            w[at] = old - eps
            down = loss()
            w[at] = old
            assert grad[k][at] == pytest.approx((up - down) / (2 * eps), abs=2e-4)


def test_state_is_carried_and_reset():
    shape, net = tiny()
    rng = np.random.default_rng(3)
    docs = [rng.integers(0, 8, n).astype(np.int32) for n in (1, 40, 7, 13, 2, 25)]
    got = document_logs(docs, net)
    for d, g in zip(docs, got, strict=True):
        h, want = np.zeros((1, 5), np.float32), 0.0
        for before, t in zip([0, *d[:-1]], d, strict=True):
            h = net.states(np.array([[before]]), np.ones((1, 1), np.float32), h)[-1]
            want += net.log_probs(h, np.array([t]))[0]
        assert g == pytest.approx(want, rel=1e-4)
    assert sum(int((o >= 0).sum()) for _, _, _, o in windows(docs, shape, 3)) == sum(map(len, docs))


def test_probabilities_sum_to_one_and_training_helps():
    shape, net = tiny()
    h = np.random.default_rng(4).normal(size=(1, 5))
    assert np.exp([net.log_probs(h, np.array([t]))[0] for t in range(8)]).sum() == pytest.approx(1)
    docs = [np.array([1, 2, 3, 4, 1, 2, 3, 4, 1, 2, 3, 4, 0], np.int32)] * 60
    before = document_logs(docs, net).sum()
    for _ in range(3):
        train_on(docs, net)
    assert document_logs(docs, net).sum() > 0.7 * before


def test_every_training_document_is_learnt_from(spark):
    shape = Shape(classes=2, per_class=3, tails=2, embed=4, hidden=5, window=6, lanes=3, train_lanes=2, rounds=1, start_tokens=0)
    lex = Lexicon({}, np.zeros(0, int), np.zeros(0), 10, 5, np.zeros(2), np.array([3, 2, 1, 1, 1, 1.0]), np.array([2.0, 1.0]))
    texts = [f"some words {i} of text {i * 7}" for i in range(40)]
    net = Network(start_weights(lex, shape), shape)
    train_on(read_words(pa.array(texts), lex, shape).documents(), net)
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").coalesce(1)
    got = fit(df, spark.sparkContext.broadcast(lex), start_weights(lex, shape), shape)
    assert all(np.allclose(got[k], net.w[k], atol=1e-5) for k in net.w)


def brute(docs):
    lower = lambda t: re.sub("[A-Z]+", lambda m: m[0].lower(), t or "")
    words = [[*re.findall(r"[^\x20\x09-\x0D]+", lower(t)), "\n"] for _, t in docs]
    held = [zlib.crc32(b"" if d is None else str(d).encode()) % 5 == 1 for d, _ in docs]
    c = Counter(w for ws, h in zip(words, held, strict=True) if not h for w in ws)
    n, v = sum(c.values()), len(c)
    return sorted(((d, h, len(ws), sum(c[w] > 0 for w in ws), n, round(sum(math.log10((c[w] + 0.5) / (n + 0.5 * (v + 1))) for w in ws), 5)) for (d, _), ws, h in zip(docs, words, held, strict=True)), key=str)


@pytest.mark.parametrize("table", [20, 1 << 17])
def test_odd_rows(spark, table):
    docs = [(1, None), (2, ""), (3, "One two\x0bthree one"), (3, "One two\x0bthree one"), (None, "no id É é"), (4, "w " * 30000), (5, "é\x1cx É y one")] + [(10 + i, f"common words here number {i} one") for i in range(30)]
    df = spark.createDataFrame([(d, t, "clash") for d, t in docs], "doc_id long, text string, score string").repartition(2)
    shape = Shape(table_words=table, buffer_tokens=5000)
    got = score_documents(df, shape).collect()
    assert sorted(((r.doc_id, r.held_out, r.n_tokens, r.n_known, r.train_tokens, round(r.base_score, 5)) for r in got), key=str) == brute(docs)
    assert all(math.isfinite(r.score) and r.score < 0 for r in got)
    assert score_documents(df.limit(0), shape).count() == 0


def test_documents(spark):
    sf = "/root/testdata/sf0.01"
    docs = [tuple(r) for r in spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text").collect()]
    rows = op2_language_model(spark, sf).collect()
    assert sorted(((r.doc_id, r.held_out, r.n_tokens, r.n_known, r.train_tokens, round(r.base_score, 5)) for r in rows), key=str) == brute(docs)
    held = [r for r in rows if r.held_out]
    assert sum(r.score for r in held) > sum(r.base_score for r in held)


def test_very_long_texts_take_no_more_memory():
    """A text of two million tokens beside a thousand short ones: windows hold a few numbers a token."""
    import tracemalloc

    from durable_rank.llm.language_model import windows

    shape, rng = Shape(), np.random.default_rng(2)
    symbols = [rng.integers(0, shape.heads, n).astype(np.int32) for n in (2_000_000, *[40] * 1000)]
    for even, lanes in ((True, shape.lanes), (False, shape.train_lanes)):
        tracemalloc.start()
        seen = 0
        for inputs, target, fresh, owner in windows(symbols, shape, lanes, even):
            assert inputs.shape == target.shape == fresh.shape == owner.shape and inputs.size <= 2 * shape.window * lanes
            seen += int((owner >= 0).sum())
        peak = tracemalloc.get_traced_memory()[1]
        tracemalloc.stop()
        assert seen == 2_040_000 and peak < 200 << 20


def test_windows_cover_documents_in_order():
    shape, rng = Shape(window=5), np.random.default_rng(3)
    from durable_rank.llm.language_model import windows

    symbols = [rng.integers(1, 9, n).astype(np.int32) for n in (17, 3, 1, 9, 30, 2)]
    for even in (False, True):
        got = {i: [] for i in range(6)}
        for inputs, target, fresh, owner in windows(symbols, shape, 3, even):
            for lane in range(inputs.shape[1]):
                for x, t, f, o in zip(inputs[:, lane], target[:, lane], fresh[:, lane], owner[:, lane], strict=True):
                    if o >= 0:
                        assert (f == 0) == (not got[o]) and x == (got[o][-1] if got[o] else 0)
                        got[o].append(t)
        assert all(got[i] == x.tolist() for i, x in enumerate(symbols))


def test_mean_of_copies_in_steps(spark):
    shape = Shape(classes=2, per_class=3, tails=2, embed=4, hidden=5, window=6, train_lanes=2)
    lex = Lexicon({}, np.zeros(0, int), np.zeros(0), 10, 5, np.zeros(2), np.array([3, 2, 1, 1, 1, 1.0]), np.array([2.0, 1.0]))
    df = spark.createDataFrame([(f"some words {i} of text {i * 7}",) for i in range(90)], "text string").repartition(30)
    words, start = spark.sparkContext.broadcast(lex), start_weights(lex, shape)
    a, b = mean_of_copies(df, words, start, shape, fan=4), mean_of_copies(df, words, start, shape, fan=64)
    assert all(np.allclose(a[k], b[k], atol=1e-6) for k in a) and any(not np.allclose(a[k], start[k]) for k in a)
    assert all(np.array_equal(start[k], x) for k, x in mean_of_copies(df.limit(0), words, start, shape).items())
