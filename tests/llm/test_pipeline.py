import corpus_pipeline
from tests.llm.test_decontaminate import brute as contaminated
from tests.llm.test_simhash import slow_components, slow_fingerprint


def test_stages(spark, sf):
    names = [n for n, _ in corpus_pipeline.STAGES]
    assert len(names) == 5
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    columns, kept = docs.columns, [docs]
    for _, stage in corpus_pipeline.STAGES[:-1]:
        out = stage(spark, kept[-1], sf)
        assert out.columns == columns
        kept.append(spark.createDataFrame(out.collect(), docs.schema))
    rows = [{r.doc_id: r.text for r in k.collect()} for k in kept]
    assert len(rows[1]) < len(rows[0])
    ids = sorted(rows[1])
    comp = slow_components([(d, slow_fingerprint(rows[1][d])) for d in ids])
    assert set(rows[2]) == {d for d, c in zip(ids, comp, strict=True) if d == c}
    items = [tuple(r) for r in spark.read.parquet(f"{sf}/benchmark.parquet").select("item_id", "text").collect()]
    assert set(rows[3]) == {r[0] for r in contaminated(list(rows[2].items()), items) if not r[-1]}
    assert set(rows[4]) == set(rows[3]) and sum(rows[4][d] != rows[3][d] for d in rows[3]) < len(rows[3]) / 5
    packed = corpus_pipeline.run(spark, sf)
    assert {r.doc_id for r in packed.collect()} == set(rows[4])


def test_odd_rows(spark, sf):
    docs = spark.createDataFrame([(1, None, "en", "s", 0), (2, "", "en", "s", 0), (3, "fine words here today", "en", "s", 4), (3, "fine words here today", "en", "s", 4), (None, "fine words here today", None, None, None), (None, "alone and apart", None, None, None)], spark.read.parquet(f"{sf}/documents.parquet").schema)
    for frame in (docs, docs.limit(0)):
        for _, stage in corpus_pipeline.STAGES[:-1]:
            frame = spark.createDataFrame(stage(spark, frame, sf).collect(), docs.schema)
        assert frame.count() in (0, 3, 4)
