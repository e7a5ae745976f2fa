import corpus_pipeline
from relmend.llm import packing

NAMES = ["language_id", "exact_dedup", "near_dedup", "mixing", "packing"]


def test_stages_take_effect_one_after_the_other(spark, sf, tmp_path):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    odd = spark.createDataFrame([(10**6, None, None, None, 0), (10**6 + 1, "123 !!", "en", "src1", 6)], docs.schema)
    docs = docs.unionByName(odd)
    assert [n for n, _ in corpus_pipeline.STAGES] == NAMES
    sizes = [docs.count()]
    for i, (name, stage) in enumerate(corpus_pipeline.STAGES):
        out = stage(spark, docs, sf)
        if i < 4:
            assert out.columns == ["doc_id", "text", "lang", "source", "n_chars"]
        out.write.parquet(str(tmp_path / name))
        docs = spark.read.parquet(str(tmp_path / name))
        sizes.append(docs.count())
    kept = [{r.doc_id for r in spark.read.parquet(str(tmp_path / n)).select("doc_id").distinct().collect()} for n in NAMES]
    assert 10**6 not in kept[0] and 10**6 + 1 not in kept[0] and len(kept[0]) == sizes[0] - 2
    assert kept[1] < kept[0] and kept[2] <= kept[1] and kept[3] <= kept[2] and kept[4] == kept[3]
    texts = [r.text for r in spark.read.parquet(str(tmp_path / "exact_dedup")).collect()]
    assert len(set(" ".join(t.split()) for t in texts)) == len(texts)
    mixed = spark.read.parquet(str(tmp_path / "mixing")).select("doc_id", "text").collect()
    ids = packing.encoder(*packing.default_tokenizer())
    assert sum(p.length for p in spark.read.parquet(str(tmp_path / "packing")).select("length").collect()) == sum(len(ids.encode_ordinary(r.text)) + 1 for r in mixed)
    empty = spark.read.parquet(f"{sf}/documents.parquet").limit(0)
    for _, stage in corpus_pipeline.STAGES:
        assert stage(spark, empty, sf).count() == 0
