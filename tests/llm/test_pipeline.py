"""The pipeline's stages on the smallest tables."""

import corpus_pipeline
from multimine.llm import decontaminate, lines, linededup, minhash

FOLDER = "/root/testdata/sf0.001"


def test_stages(spark, tmp_path):
    docs = spark.read.parquet(f"{FOLDER}/documents.parquet")
    labels, bench = (spark.read.parquet(f"{FOLDER}/{t}.parquet") for t in ("labels", "benchmark"))
    assert [n for n, _ in corpus_pipeline.STAGES] == ["quality_rules", "line_dedup", "near_dedup", "decontamination", "packing"]
    ids = lambda df: sorted(r.doc_id for r in df.select("doc_id").collect())
    for i, (name, stage) in enumerate(corpus_pipeline.STAGES):
        out = stage(spark, docs, FOLDER)
        out.write.parquet(str(tmp_path / name))
        out = spark.read.parquet(str(tmp_path / name))
        if i < 4:
            assert out.columns == docs.columns
        if name == "quality_rules":
            assert ids(out) == ids(lines.judge_lines(docs, lines.fit_lines(docs, labels)).where("kept"))
        elif name == "line_dedup":
            assert ids(out) == ids(docs)
            want = {r.doc_id: r.text for r in linededup.dedupe_lines(docs).collect()}
            assert all(r.text == want[r.doc_id] and r.n_chars == len(r.text) for r in out.collect())
        elif name == "near_dedup":
            assert ids(out) == ids(minhash.near_duplicates(docs).where("kept"))
        elif name == "decontamination":
            assert ids(out) == ids(decontaminate.contamination(docs, bench).where("not contaminated"))
        else:
            assert set(ids(out.select("doc_id").distinct())) == set(ids(docs))
        docs = out
    assert corpus_pipeline.run(spark, FOLDER).count() == docs.count()
