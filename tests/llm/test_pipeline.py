import corpus_pipeline
from pathviews.llm import langid, line_dedup, packing, simhash


def test_stages_keep_columns_and_take_effect(spark, small):
    docs = spark.read.parquet(f"{small}/documents.parquet")
    columns = docs.columns
    assert [n for n, _ in corpus_pipeline.STAGES] == ["language", "lines", "near_copies", "mixing", "packing"]
    before = docs.count()
    for name, stage in corpus_pipeline.STAGES[:-1]:
        docs = spark.createDataFrame(stage(spark, docs, small).toPandas()[columns], docs.schema)
        assert docs.columns == columns
        now = docs.count()
        assert (now <= before) if name != "mixing" else now >= before
        before = now
    # after the stages no line of five words occurs twice within what near copies kept
    kept = {r.doc_id: r.text for r in docs.collect()}
    again = line_dedup.brute_force(kept)
    assert sum(map(len, again.values())) == 0
    fps = [simhash.wide_fingerprint(t) for t in set(kept.values())]
    mask = (1 << 48) - 1
    for i, a in enumerate(fps):
        for b in fps[:i]:
            bits = [x ^ y for x, y in zip(a, b, strict=True)]
            assert all(x & mask for x in bits)
            assert min((x & mask).bit_count() for x in bits) > simhash.COPY_DISTANCE or sum(x.bit_count() for x in bits) > simhash.COPY_APART


def test_run_packs_what_the_stages_keep(spark, small):
    rows = corpus_pipeline.run(spark, small).toPandas()
    assert {"doc_id", "start", "length", "sequence_id", "offset"} <= set(rows.columns)
    assert rows.groupby("sequence_id").length.sum().max() <= packing.WINDOW
    assert langid.UNKNOWN == "und" and corpus_pipeline.ORACLE_SQL is None


def test_clean_documents_survive_language(spark, small):
    docs = spark.read.parquet(f"{small}/documents.parquet")
    kept = corpus_pipeline.language(spark, docs, small).count()
    assert kept >= 0.99 * docs.count()
