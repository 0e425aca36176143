import corpus_pipeline
from focal.llm import decontaminate, mixing, ngram_join, quality_rules
from focal.llm import line_dedup as lines

SF = "/root/testdata/sf0.001"


def test_stages_equal_operators_one_by_one(spark, tmp_path):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    assert [k for k, _ in corpus_pipeline.STAGES] == ["quality_rules", "line_dedup", "ngram_join", "decontamination", "mixing"]
    now = docs
    for number, (name, stage) in enumerate(corpus_pipeline.STAGES):
        out = stage(spark, now, SF)
        out.write.parquet(str(tmp_path / str(number)))
        out = spark.read.parquet(str(tmp_path / str(number)))
        before = {r["doc_id"]: r for r in now.collect()}
        after = out.collect()
        if name != "mixing":
            assert out.columns == docs.columns
            ids = {r["doc_id"] for r in after}
            assert len(ids) == len(after) and ids <= set(before)
        if name == "quality_rules":
            limits = quality_rules.fences(quality_rules.text_counts(now).drop("text"), "lang", "source").persist()
            kept = quality_rules.verdict(quality_rules.text_counts(now), limits, "lang", "source", "doc_id").where("kept")
            assert ids == {r["doc_id"] for r in kept.select("doc_id").collect()}
            limits.unpersist()
        elif name == "line_dedup":
            whole = {r["doc_id"]: r["text"] for r in lines.dedup_lines(now).collect()}
            assert all(r["text"] == whole[r["doc_id"]] and r["n_chars"] == len(r["text"]) for r in after)
            assert all(not whole[i].strip() for i in set(before) - ids)
        elif name == "ngram_join":
            groups = {r["doc_id"]: r["component_id"] for r in ngram_join.similar_groups(now, 5, 80).collect()}
            assert ids == {i for i, c in groups.items() if i == c}
        elif name == "decontamination":
            marks = decontaminate.mark(now, spark.read.parquet(f"{SF}/benchmark.parquet"))
            assert ids == {r["doc_id"] for r in marks.where("not contaminated").collect()}
        else:
            assert {r["doc_id"] for r in after} <= set(before) and len(after) == mixing.replicate(now).count()
        now = out


def test_pipeline_of_an_empty_table(spark, tmp_path):
    docs = spark.read.parquet(f"{SF}/documents.parquet").limit(0)
    spark.read.parquet(f"{SF}/benchmark.parquet").write.parquet(str(tmp_path / "benchmark.parquet"))
    for _, stage in corpus_pipeline.STAGES:
        docs = stage(spark, docs, str(tmp_path))
    assert docs.count() == 0
