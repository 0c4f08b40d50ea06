import collections
import random
import zlib

import numpy as np
from durable_rank import _tokenizer_assets as P
import pyarrow as pa
import pytest
from tokenizers import Tokenizer

from durable_rank.llm.packing import DotPacker, Limits, WordIds, pack_conversations, pack_documents
from durable_rank.llm.token_counts import ByteMerges, Counter, token_counts

ODD = [None, "", " ", "  ", "a  b", " a", "a ", "a\n b", "a \nb", "x\t y", "it's we'll 've", "A" * 3000, "é" * 500, "a<|endoftext|>b <|endoftext|>", "  x y", "a\x1cb \x1f c", "日本 語 12 3!?", "👍🏽 ok", "<|startoftext|>", "K İ ß", "é ́x", "foo" + " bar" * 2000]
ROWS = [(i, x, "extra") for i, x in enumerate(ODD)] + [(3, "a  b", "again"), (None, "no id", "z")]


def noise(n):
    rng = random.Random(5)
    return ["".join(rng.choice("ab c'sdll  \n\t12é!?<|>ñ  the and") for _ in range(rng.randint(0, 60))) for _ in range(n)]


def test_counts_match_library(spark):
    lib = Tokenizer.from_file(P.path("byte_bpe_50k.json"))
    df = spark.createDataFrame(ROWS + [(100 + i, x, "") for i, x in enumerate(noise(400))], "doc_id long, text string, n_tokens string")
    rows = token_counts(df, P.path("byte_bpe_50k.json")).collect()
    assert len(rows) == df.count()
    want = collections.Counter((d, len((t or "").encode()), len(lib.encode(t or "", add_special_tokens=False).ids)) for d, t, _ in df.collect())
    assert collections.Counter((r.doc_id, r.n_bytes, r.n_tokens) for r in rows) == want
    assert all(r.over_limit == (r.n_tokens > 1024) for r in rows)


def test_whole_set_is_proved():
    path = P.path("byte_bpe_50k.json")
    whole, lib = ByteMerges(path).prove_whole(), Tokenizer.from_file(path)
    assert len(whole) > 45_000
    some = random.Random(1).sample(sorted(whole), 3000)
    assert all(len(e.ids) == 1 for e in lib.encode_batch(some, add_special_tokens=False))
    text = "zq" * 40
    m = Counter(path, whole).merges
    assert m._merged_long(m.symbols(text)) == len(lib.encode(text).ids)


def check_pieces(rows, docs, path, limit=4096):
    lib, by, seqs = Tokenizer.from_file(path), collections.defaultdict(list), collections.defaultdict(list)
    for r in rows:
        by[r.doc_id].append(r)
        seqs[r.sequence_id].append(r)
    for d, t in docs:
        ids = np.array([*lib.encode(t or "", add_special_tokens=False).ids, 2], "<u4")
        at = 0
        for r in sorted(by[d], key=lambda r: r.start):
            assert r.start == at and r.length > 0 and r.doc_tokens == len(ids)
            assert r.ids_crc32 == zlib.crc32(ids[at : at + r.length].tobytes())
            at += r.length
        assert at == len(ids)
    for pieces in seqs.values():
        at = 0
        for r in sorted(pieces, key=lambda r: r.offset):
            assert r.offset == at
            at += r.length
        assert at == limit or at & (at - 1) == 0 and at < limit


def test_packing_round_trip(spark):
    path = P.path("word_bpe_49k.json")
    docs = [(i, x) for i, x in enumerate(ODD + noise(300))]
    df = spark.createDataFrame([(d, t, 1) for d, t in docs], "doc_id long, text string, start int")
    check_pieces(pack_documents(df, path).collect(), docs, path)
    assert pack_documents(df.limit(0), path).count() == 0


def test_packing_documents(spark, sf):
    path = P.path("word_bpe_49k.json")
    df = spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text")
    check_pieces(pack_documents(df, path).collect(), [tuple(r) for r in df.collect()], path)


@pytest.mark.parametrize("seed", range(4))
def test_all_limits_hold(seed):
    rng = random.Random(seed)
    placed, lim = [], Limits(tokens=64, segments=5, loss=20, pool=16)
    packer = DotPacker(lim, lambda *x: placed.append(x))
    marks = {}
    for key in range(300):
        n = rng.randint(0, 150)
        marks[key] = np.concatenate([[0], np.cumsum([rng.random() < 0.4 for _ in range(n)])]).astype(int)
        packer.add(key, n, marks[key])
    packer.finish()
    got, seq = collections.defaultdict(int), collections.defaultdict(lambda: [0, 0, 0])
    for key, start, n, s, _ in placed:
        got[key] += n
        seq[s][0] += n
        seq[s][1] += 1
        seq[s][2] += marks[key][start + n] - marks[key][start]
    assert all(got[k] == len(m) - 1 for k, m in marks.items())
    assert all(t <= 64 and c <= 5 and loss <= 20 for t, c, loss in seq.values())


def test_word_ids_control_characters():
    path = P.path("word_bpe_49k.json")
    lib = Tokenizer.from_file(path)
    texts = [x or "" for x in ODD] + noise(500)
    texts += ["a\xa0b\x85c x\u2028y", "\u3000 a\u2003b", "", "  lead", "trail  "]
    got = WordIds(path).ids(pa.array([None, *texts])[1:], 2)
    assert [np.frombuffer(g, "<u4").tolist() for g in got] == [[*lib.encode(x, add_special_tokens=False).ids, 2] for x in texts]


@pytest.mark.parametrize("seed", range(3))
def test_choice_has_the_largest_dot_product(seed):
    rng = np.random.default_rng(seed)
    packer, choices = DotPacker(Limits(tokens=256, segments=9, loss=90, pool=64), lambda *x: None), []
    choose = packer.choose

    def watched(size, loss, alive, rest):
        got = choose(size, loss, alive, rest)
        fit = [i for i in range(len(size)) if alive[i] and size[i] <= rest[0] and rest[1] >= 1 and loss[i] <= rest[2]]
        value = lambda i: sum(x / c * r / c for x, c, r in zip((size[i], 1, loss[i]), (256, 9, 90), rest, strict=True))
        assert (got is None) == (not fit)
        if fit:
            assert got in fit and value(got) >= max(map(value, fit)) - 1e-12
            choices.append(got)
        return got

    packer.choose = watched
    for key in range(400):
        n = int(rng.integers(1, 120))
        packer.add(key, n, np.append(0, np.cumsum(rng.random(n) < rng.choice([0, 0.3, 1]))))
    packer.finish()
    assert len(choices) > 200


@pytest.mark.parametrize("most", [(128, 64, 100), (512, 3, 512), (512, 64, 40)])
def test_conversations_bind_all_limits(spark, sf, most):
    path, lim = P.path("word_bpe_49k.json"), Limits(*most, pool=256)
    turns = spark.read.parquet(f"{sf}/conversations.parquet")
    rows = pack_conversations(turns, path, lim).collect()
    lib, want = Tokenizer.from_file(path), collections.defaultdict(list)
    for r in sorted(turns.collect(), key=lambda r: (r.conv_id, r.turn, r.role == "assistant", r.text or "")):
        ids = [*lib.encode(r.text or "", add_special_tokens=False).ids, 2]
        want[r.conv_id] += [(i, r.role == "assistant") for i in ids]
    seqs, by = collections.defaultdict(list), collections.defaultdict(list)
    for r in rows:
        own = want[r.conv_id][r.start : r.start + r.length]
        assert r.ids_crc32 == zlib.crc32(np.array([i for i, _ in own], "<u4").tobytes()) and r.loss_tokens == sum(b for _, b in own)
        seqs[r.sequence_id].append(r)
        by[r.conv_id].append(r)
    for c, pieces in by.items():
        assert sum(r.length for r in pieces) == len(want[c])
    used = [(sum(r.length for r in s), len(s), sum(r.loss_tokens for r in s)) for s in seqs.values()]
    assert all(x <= y for u in used for x, y in zip(u, most, strict=True))
    binds = {(128, 64, 100): 0, (512, 3, 512): 1, (512, 64, 40): 2}[most]
    assert any(u[binds] == most[binds] for u in used)
    assert all(t & (t - 1) == 0 for t, _, _ in used)  # full or a power of two: no padding


def test_odd_conversations(spark):
    path = P.path("word_bpe_49k.json")
    kind = "conv_id long, turn int, role string, text string, start long"
    rows = [(1, 0, "user", "hello there", 5), (1, 1, "assistant", None, 5), (1, None, None, "no turn", 5), (None, 0, "assistant", "no id", 5), (1, 0, "user", "hello there", 5), (2, 3, "assistant", "word " * 9000, 5)]
    got = pack_conversations(spark.createDataFrame(rows, kind), path).collect()
    lib = Tokenizer.from_file(path)
    assert sum(r.length for r in got) == sum(len(lib.encode(x[3] or "").ids) + 1 for x in rows)
    assert pack_conversations(spark.createDataFrame([], kind), path).count() == 0
