"""The pipeline's language stage: profiles decide, and letters do where nothing was learned."""

from corpus_pipeline import keep_known_languages


def test_language_stage(spark):
    rows = [(i, "the old house and the garden of the man", "en") for i in range(12)] + [(20, "ϙϛϡ ϟϙϙ", None), (21, "12 !", "en"), (22, None, "en")]
    schema = "doc_id long, text string, lang string"
    df = spark.createDataFrame(rows, schema).coalesce(1)
    assert {r.doc_id for r in keep_known_languages(spark, df, "").collect()} == set(range(12))
    none = spark.createDataFrame([(i, t, None) for i, t, _ in rows], schema).coalesce(1)
    assert {r.doc_id for r in keep_known_languages(spark, none, "").collect()} == {*range(12), 20}
