import math
import zlib
from collections import Counter

import pytest
from pyspark.sql import functions as F

from durable_rank.llm import toxicity
from durable_rank.llm.toxicity import choose, fit, labelled_sample, op1_toxicity, score


def test_held_out_accuracy(spark):
    sf = "/root/testdata/sf0.01"
    rows = {r.doc_id: r for r in op1_toxicity(spark, sf).collect()}
    assert len(rows) == spark.read.parquet(f"{sf}/documents.parquet").count()
    labels = spark.read.parquet(f"{sf}/labels.parquet").collect()
    held = [(rows[r.doc_id], r.toxic) for r in labels if zlib.crc32(str(r.doc_id).encode()) % 5 == 0]
    assert all(rows[r.doc_id].held_out == (zlib.crc32(str(r.doc_id).encode()) % 5 == 0) for r in labels)
    assert sum(r.predicted == t for r, t in held) / len(held) > 0.93
    pos, neg = [r.score for r, t in held if t], [r.score for r, t in held if not t]
    assert sum(a > b for a in pos for b in neg) / (len(pos) * len(neg)) > 0.9


def test_labels_of_other_fold_dont_matter(spark, sf):
    docs, labels = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet")
    flipped = labels.withColumn("toxic", F.when(F.crc32(F.col("doc_id").cast("string")) % 5 == 0, 1 - F.col("toxic")).otherwise(F.col("toxic")))
    a, b = fit(docs, labels), fit(docs, flipped)
    assert a.number == b.number and a.weight == pytest.approx(b.weight) and a.bias == pytest.approx(b.bias)


def test_odd_rows(spark):
    docs = spark.createDataFrame([(1, None, 5.0), (2, "", 1.0), (3, "ok fine " * 5000, 0.0), (3, "ok fine", 0.0), (None, "idiot", 2.0)], "doc_id long, text string, score double")
    none = spark.createDataFrame([], "doc_id long, toxic int")
    rows = score(docs, fit(docs, none)).collect()
    assert len(rows) == 5 and all(0 < r["__score"] < 0.5 and r["__predicted"] == 0 for r in rows)
    labels = spark.createDataFrame([(i, i % 2) for i in range(60)] + [(4, None)], "doc_id long, toxic int")
    many = spark.createDataFrame([(i, "you vile person" if i % 2 else "a kind person") for i in range(60)], "doc_id long, text string")
    model = fit(many, labels)
    assert all(r["__predicted"] == r.doc_id % 2 for r in score(many, model).collect())
    assert len(score(docs, model).collect()) == 5
    assert score(docs.limit(0), model).count() == 0
    assert "".join(toxicity.word_grams("ab")[:3]) == "<aabb>"


def grams(text):
    words = (text or "").lower().replace(".", " ").replace(",", " ").split()
    return {f"<{w}>"[i : i + n] for w in words for n in (2, 3, 4, 5) for i in range(len(w) + 2 - n + 1)}


def test_against_brute_force(spark, sf):
    """Kept n-grams and their ratios, the stationary point of the penalised loss, and every score, in plain Python."""
    docs, labels = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet")
    model = fit(docs, labels, max_features=300, steps=4000)
    texts = {r.doc_id: r.text for r in docs.collect()}
    rows = [(grams(texts[r.doc_id]), r.toxic) for r in labels.collect() if zlib.crc32(str(r.doc_id).encode()) % 5 and r.doc_id in texts]
    seen, n = (Counter(), Counter()), [0, 0]
    for g, t in rows:
        seen[t].update(g)
        n[t] += 1
    ratio = {g: math.log((seen[1][g] + 1) / (n[1] + 2) / ((seen[0][g] + 1) / (n[0] + 2))) for g in seen[0].keys() | seen[1].keys()}
    strength = {g: round(abs(r) / math.sqrt(1 / (seen[1][g] + 1) + 1 / (seen[0][g] + 1)), 9) for g, r in ratio.items() if seen[0][g] + seen[1][g] >= 3}
    kept = sorted(strength, key=lambda g: (-strength[g], g))[:300]
    assert list(model.number) == kept
    margin = lambda g: model.bias + sum(model.weight[model.number[x]] for x in g if x in model.number)
    gaps = [(g, 1 / (1 + math.exp(-margin(g))) - t) for g, t in rows]
    assert abs(sum(e for _, e in gaps)) / len(rows) < 1e-3
    for x in kept[:40]:
        slope = sum(e for g, e in gaps if x in g) / len(rows) * ratio[x] + 1e-3 * model.weight[model.number[x]] / ratio[x]
        assert abs(slope) < 1e-3
    for r in score(docs, model).collect():
        p = 1 / (1 + math.exp(-margin(grams(texts[r.doc_id]))))
        assert r["__score"] == pytest.approx(p, abs=1e-9) and r["__predicted"] == (p >= 0.5)


@pytest.mark.parametrize("most", [1, 3, 50, 700, 5000])
def test_sample_is_never_empty_nor_too_large(spark, most):
    ids = spark.range(6000)
    docs, labels = ids.selectExpr("id doc_id", "'x' text"), ids.selectExpr("id doc_id", "cast(id % 2 as int) toxic")
    n = labelled_sample(docs, labels, most).count()
    assert min(most, 4700) * 0.88 <= n <= most


def test_choice_looks_at_training_rows_only(spark):
    docs = spark.createDataFrame([(i, f"you vile person {i}" if i % 2 else f"a kind person {i}") for i in range(120)], "doc_id long, text string")
    labels = docs.selectExpr("doc_id", "cast(doc_id % 2 as int) toxic")
    flipped = labels.withColumn("toxic", F.when(F.crc32(F.col("doc_id").cast("string")) % 5 == 0, 1 - F.col("toxic")).otherwise(F.col("toxic")))
    found = choose(docs, labels, (50, 100), (1e-3,), steps=60)
    assert len(found) == 2 and found == sorted(found) and found[0][0] < 0.5
    assert [x[1:] for x in choose(docs, flipped, (50, 100), (1e-3,), steps=60)] == [x[1:] for x in found]
