"""The pipeline's threshold follows the number of learned languages."""

import corpus_pipeline
from roomflow.llm.operators import language_id


def test_least_score(spark, monkeypatch):
    names = [f"l{i}" for i in range(10)]
    model = language_id.train({n: [b"the cat and the dog in the sun"] for n in names}, order=2)
    monkeypatch.setattr(language_id, "fit", lambda docs: model)
    monkeypatch.setattr(language_id, "predict", lambda docs, model, id_col, text_col, keep: docs.selectExpr("*", "'l0' AS lang_pred", "cast(c2 AS double) AS score"))
    docs = spark.createDataFrame([(1, "a", 0.2), (2, "b", 0.11)], "doc_id long, text string, n double")
    assert [r.doc_id for r in corpus_pipeline.identify_language(spark, docs, "").collect()] == [1]
    assert corpus_pipeline.least_score(4) == 0.3 and corpus_pipeline.least_score(2) == 0.6 and corpus_pipeline.least_score(1) == 0.0
