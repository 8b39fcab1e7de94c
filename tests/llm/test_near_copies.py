"""The pipeline's least similarity is 0.80, op3's is 0.85."""

import corpus_pipeline
from shelljoin.llm import neardup


def _shingles(text):
    w = text.split(" ")
    return {tuple(w[k : k + 5]) for k in range(len(w) - 4)}


def test_copies_between_the_two_similarities(spark, tmp_path):
    rows, pairs = [], 40
    for i in range(pairs):
        words = [f"w{i}x{j}" for j in range(200)]
        copy = [f"new{j}" if j % 50 == 20 else w for j, w in enumerate(words)]
        far = [f"far{j}" if j % 30 == 20 else w for j, w in enumerate(words)]
        rows += [(3 * i, " ".join(words)), (3 * i + 1, " ".join(copy)), (3 * i + 2, " ".join(far[::-1]))]
        a, b = _shingles(rows[-3][1]), _shingles(rows[-2][1])
        assert 0.80 <= len(a & b) / len(a | b) < 0.85
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    kept = {r.doc_id for r in corpus_pipeline.near_duplicates(spark, docs, str(tmp_path)).collect()}
    assert kept == {d for d, _ in rows if d % 3 != 1}
    assert all(r.kept for r in neardup.groups(docs).collect())


def test_bands_follow_from_the_similarity():
    assert neardup.band_count(neardup.LEAST) == 10
    assert neardup.band_count(corpus_pipeline.LEAST_SIMILARITY) == 13
