"""The pipeline stage by stage against plain Python on its own inputs."""

import brute
import corpus_pipeline
from arbora.llm import quality

SF = "/root/testdata/sf0.001"


def test_stages(spark, tmp_path):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    columns, text = docs.columns, lambda df: [(r["doc_id"], r["text"]) for r in df.collect()]
    kept = {}
    for i, (name, stage) in enumerate(corpus_pipeline.STAGES):
        stage(spark, docs, SF).write.parquet(f"{tmp_path}/{i}")
        out = spark.read.parquet(f"{tmp_path}/{i}")
        if i < 4:
            assert out.columns == columns
        before = text(docs)
        if name == "quality classifier":
            bad = {r["doc_id"] for r in spark.read.parquet(f"{SF}/labels.parquet").where("quality = 0").collect()}
            good = {r["doc_id"] for r in spark.read.parquet(f"{SF}/labels.parquet").where("quality = 1").collect()}
            kept = {d for d, _ in text(out)}
            assert len(good - kept) <= 0.03 * len(good) and len(bad & kept) <= 0.2 * len(bad)
        elif name == "line dedup":
            assert sorted(text(out)) == brute.lines(before, keep_text=True)
        elif name == "n-gram Jaccard join":
            assert sorted(d for d, _ in text(out)) == sorted({c for _, _, c in brute.jaccard(before)})
        elif name == "benchmark decontamination":
            items = [(r["item_id"], r["text"]) for r in spark.read.parquet(f"{SF}/benchmark.parquet").collect()]
            assert sorted(d for d, _ in text(out)) == [x[0] for x in brute.contaminated(before, items) if not x[5]]
        else:
            assert {r["doc_id"] for r in out.select("doc_id").collect()} == {d for d, _ in before}
        docs = out
    assert corpus_pipeline.run(spark, SF).count() == docs.count()
    assert quality.THRESHOLD == 0.3
