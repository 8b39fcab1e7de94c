"""The stages' decisions, each against brute force on its own input."""

import corpus_pipeline


def test_stages(spark, tmp_path):
    body = [" ".join(f"w{i}x{j}" for j in range(80)) for i in range(4)]
    rows = [(0, body[0], "en", "s", 0), (1, body[0], None, "s", 0), (2, "123 456 !!", "en", "s", 0), (3, None, "en", None, 0), (4, body[1] + " " + body[0][:300], "en", "s", 0), (5, body[2] + ' token = "abcdef123"', "fr", "t", 0), (6, body[3], "fr", "t", 0)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars int")
    columns, kept = docs.columns, {}
    for name, stage in corpus_pipeline.STAGES:
        docs = corpus_pipeline.materialize(stage(spark, docs, str(tmp_path)))
        kept[name] = {r.doc_id: r for r in docs.collect()}
        assert name == "sequences" or docs.columns == columns
    assert set(kept["language_id"]) == {0, 1, 4, 5, 6}
    assert set(kept["near_duplicates"]) == {0, 4, 5, 6}
    assert kept["near_duplicates"][0].text == body[0]
    assert kept["repeated_passages"][0].text == body[0] and kept["repeated_passages"][6].text == body[3]
    assert kept["repeated_passages"][4].text == body[1] + " " and kept["repeated_passages"][4].n_chars == len(body[1]) + 1
    assert kept["secrets"][5].text == body[2] + " [ASSIGN]\""
    assert set(kept["sequences"]) == {0, 4, 5, 6} and len({r.sequence_id for r in kept["sequences"].values()}) == 1
