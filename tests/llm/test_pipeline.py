"""The five stages: what each removes or changes, on a small table with planted cases."""

import corpus_pipeline as pipeline
from pyspark.sql import functions as F

from quorate.llm import decontamination, minmax, pii, toxicity
from quorate.runtime import load

SF = "/root/testdata/sf0.01"


def test_stages_take_effect(spark, tmp_path):
    assert [n for n, _ in pipeline.STAGES] == ["toxicity", "near_duplicates", "decontamination", "personal_data", "packing"]
    docs = load(spark, SF, "documents")
    model = toxicity.train(docs, load(spark, SF, "labels"))
    for number, (name, stage) in enumerate(pipeline.STAGES):
        stage(spark, docs, SF).write.parquet(str(tmp_path / str(number)))
        out = spark.read.parquet(str(tmp_path / str(number)))
        if name == "toxicity":
            want = toxicity.scores(docs, model).where("predicted = 0")
            assert sorted(r.doc_id for r in out.select("doc_id").collect()) == sorted(r.doc_id for r in want.select("doc_id").collect())
        elif name == "near_duplicates":
            want = minmax.groups(docs, 5, 80).where("kept")
            assert sorted(r.doc_id for r in out.select("doc_id").collect()) == sorted(r.doc_id for r in want.select("doc_id").collect())
        elif name == "decontamination":
            assert decontamination.matches(out, load(spark, SF, "benchmark")).count() == 0
            hit = decontamination.matches(docs, load(spark, SF, "benchmark")).select("doc_id").distinct().count()
            assert out.count() == docs.count() - hit
        elif name == "personal_data":
            assert out.count() == docs.count()
            assert pii.find(out).agg(F.sum(F.expr("n_email + n_ip + n_card + n_phone"))).first()[0] == 0
        else:
            assert out.select("doc_id").distinct().count() == docs.count()
        if name != "packing":
            assert out.columns == docs.columns
        docs = out


def test_empty_documents(spark, tmp_path):
    for t in ("documents", "labels", "benchmark"):
        load(spark, "/root/testdata/sf0.001", t).limit(0).write.parquet(str(tmp_path / f"{t}.parquet"))
    assert pipeline.run(spark, str(tmp_path)).count() == 0
