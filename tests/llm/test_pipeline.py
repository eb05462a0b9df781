import corpus_pipeline
from metrictree.llm import mixing, quality_rules, suffix_dedup, weighted_minhash


def test_stages_follow_their_operators(spark, tmp_path, small):
    docs = spark.read.parquet(f"{small}/documents.parquet")
    columns = docs.columns
    seen = []
    for i, (_, stage) in enumerate(corpus_pipeline.STAGES):
        out = stage(spark, docs, small)
        out.write.parquet(f"{tmp_path}/{i}")
        seen.append((docs, spark.read.parquet(f"{tmp_path}/{i}")))
        docs = seen[-1][1]
        if i < len(corpus_pipeline.STAGES) - 1:
            assert docs.columns == columns
    ids = lambda d: sorted(r[0] for r in d.select("doc_id").collect())
    first, near, cut, mix, coded = seen
    assert ids(first[1]) == ids(quality_rules.judge_documents(first[0]).where("kept"))
    assert ids(near[1]) == ids(weighted_minhash.near_duplicates(near[0]).where("kept"))
    digests = {r["doc_id"]: r for r in suffix_dedup.remove_repeats(cut[0]).collect()}
    assert len(digests) == cut[1].count()
    for r in cut[1].select("doc_id", "text").collect():
        whole = digests[r["doc_id"]]
        assert len(r["text"].encode()) <= whole["n_bytes"] - whole["n_removed"]
    plan = mixing.mix_documents(mix[0])[1]
    assert mix[1].count() == plan.count()
    assert coded[1].count() == coded[0].count() and coded[1].where("not round_trip").count() == 0


def test_run_is_the_stages_in_a_row(spark, small):
    assert corpus_pipeline.run(spark, small).count() > 0
    assert corpus_pipeline.ORACLE_SQL is None
