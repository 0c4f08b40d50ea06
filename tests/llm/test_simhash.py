import random
import re

import numpy as np
import pytest
import xxhash

from durable_rank.llm import simhash
from durable_rank.llm.components import components
from durable_rank.llm.simhash import close_pairs, deal, fingerprint, link_fingerprints, near_duplicates, op8_simhash, top_tree


def slow_fingerprint(text, size=3):
    words = re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]+", lambda m: m[0].lower(), text or ""))
    sh = [" ".join(words[i : i + size]) for i in range(len(words) - size + 1)] or ([" ".join(words)] if words else [])
    h = [xxhash.xxh64_intdigest(s.encode(), 42) for s in sh]
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))


def slow_components(fps, radius=2):
    """fps: (doc_id, fp); smallest doc_id reachable of each row."""
    comp = list(range(len(fps)))

    def root(i):
        while comp[i] != i:
            i = comp[i]
        return i

    a = np.array([f for _, f in fps], np.uint64)
    for i in range(len(fps)):
        for j in np.flatnonzero(np.bitwise_count(a[i + 1 :] ^ a[i]) <= radius):
            comp[root(i)] = root(i + 1 + int(j))
    least = {}
    for i, (d, _) in enumerate(fps):
        if d is not None:
            least[root(i)] = min(d, least.get(root(i), d))
    return [least.get(root(i)) for i in range(len(fps))]


def test_fingerprint():
    rng = random.Random(2)
    texts = ["", " \n", "One", "one TWO", "É a\x1cb c d", "a b c", "a b c a b c", "x " * 70_000]
    texts += [" ".join(rng.choice("a b cc É ß 12".split()) for _ in range(rng.randint(0, 40))) for _ in range(100)]
    for t in texts:
        assert fingerprint(t.encode()) == slow_fingerprint(t)


@pytest.mark.parametrize("shards", [1, 3, 9])
def test_dealt_pairs_meet_once(shards):
    rng = np.random.default_rng(4)
    base = rng.integers(0, 1 << 63, 40, dtype=np.uint64)
    fps = np.unique(np.concatenate([base, *[base ^ np.uint64(1 << int(a)) ^ np.uint64(1 << int(b)) for a, b in rng.integers(0, 63, (12, 2))]]))
    tree, n = top_tree(fps[::3], shards)
    home, reach = {}, {}
    for shard, at, own in deal(tree, fps, 2):
        for i, o in zip(at.tolist(), own.tolist(), strict=True):
            reach.setdefault(i, set()).add(shard)
            if o:
                assert i not in home
                home[i] = shard
    assert len(home) == len(fps)
    got = set()
    close_pairs(fps, fps, 2, lambda q, p: got.update(zip(q.tolist(), p.tolist(), strict=True)))
    want = {(i, j) for i in range(len(fps)) for j in range(len(fps)) if int(np.bitwise_count(fps[i] ^ fps[j])) <= 2}
    assert got == want
    for i, j in want:
        assert home[j] in reach[i]


@pytest.mark.parametrize("largest", [None, 90])
def test_links_give_all_components(spark, largest):
    rng = np.random.default_rng(6)
    base = rng.integers(0, 1 << 63, 300, dtype=np.uint64)
    walk = [base[0]]
    for k in range(400):
        walk.append(walk[-1] ^ np.uint64(1 << int(rng.integers(0, 64))))
    fps = np.unique(np.concatenate([base, np.array(walk, np.uint64), base[:100] ^ np.uint64(5)]))
    df = spark.createDataFrame([(int(x),) for x in fps.view(np.int64)], "fp long")
    names = {r.v: r.root for r in components(link_fingerprints(df, 2, per_shard=60, largest=largest)).collect()}
    got = [names.get(int(x), int(x)) for x in fps.view(np.int64)]
    want = slow_components([(i, x) for i, x in enumerate(fps.tolist())])
    pairs = set(zip(got, want, strict=True))
    assert len(pairs) == len({a for a, _ in pairs}) == len({b for _, b in pairs})


def test_large_shards_are_split(spark):
    """Of one shard, parts that are none too large, with every fingerprint at home once and every close pair met once."""
    rng = np.random.default_rng(8)
    base = rng.integers(0, 1 << 63, 500, dtype=np.uint64)
    fps = np.unique(np.concatenate([base, base ^ np.uint64(3), base ^ np.uint64(1 << 40)]))
    guests = rng.random(len(fps)) < 0.1
    df = spark.createDataFrame([(0, int(x), bool(not g)) for x, g in zip(fps.view(np.int64), guests, strict=True)], "shard long, fp long, own boolean")
    rows = simhash.split_further(df, 2, 500, sample=200).collect()
    parts = {}
    for r in rows:
        parts.setdefault(r.shard, []).append((r.fp, r.own))
    assert len(parts) > 2 and max(map(len, parts.values())) <= 500
    assert sorted(r.fp for r in rows if r.own) == sorted(fps[~guests].view(np.int64).tolist())
    where = {}
    for s, own in parts.items():
        for f, o in own:
            where.setdefault(f, []).append((s, o))
    signed = fps.view(np.int64).tolist()
    for i in range(len(fps)):
        for j in np.flatnonzero(np.bitwise_count(fps ^ fps[i]) <= 2).tolist():
            if i < j and not (guests[i] and guests[j]):
                both = [(a, b) for s, a in where[signed[i]] for t, b in where[signed[j]] if s == t and (a or b)]
                assert len(both) == 1


def test_components_of_paths_and_stars(spark):
    links = [(i, i + 1) for i in range(50)] + [(100, i) for i in range(101, 160)] + [(7, 7), (300, 200), (200, 250), (200, 300)]
    got = {r.v: r.root for r in components(spark.createDataFrame(links, "a long, b long")).collect()}
    assert got == {i: 0 for i in range(51)} | {i: 100 for i in range(100, 160)} | {200: 200, 250: 200, 300: 200}
    assert components(spark.createDataFrame([], "a long, b long")).count() == 0


def test_rows(spark, sf):
    docs = [(r.doc_id, r.text) for r in spark.read.parquet(f"{sf}/documents.parquet").collect()]
    got = sorted((r.doc_id, r.fingerprint, r.component_id) for r in op8_simhash(spark, sf).collect())
    fps = [(d, slow_fingerprint(t)) for d, t in docs]
    assert got == sorted((d, f"{f:016x}", c) for (d, f), c in zip(fps, slow_components(fps), strict=True))


def test_odd_rows(spark):
    docs = [(4, None), (9, ""), (2, "one two three four"), (7, "One two\nthree four"), (7, "One two\nthree four"), (None, "one two three four"), (None, "alone here now"), (1, "e " * 9000)]
    df = spark.createDataFrame([(d, t, 5) for d, t in docs], "doc_id long, text string, fp int")
    got = sorted(((r.doc_id, np.uint64(np.int64(r.fp)), r.component_id) for r in near_duplicates(df).collect()), key=str)
    fps = [(d, slow_fingerprint(t)) for d, t in docs]
    assert got == sorted(((d, np.uint64(f), c) for (d, f), c in zip(fps, slow_components(fps), strict=True)), key=str)
    assert near_duplicates(df.limit(0)).count() == 0
    assert simhash.fingerprints(df.limit(0)).count() == 0
