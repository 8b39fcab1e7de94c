"""Rows that share an id: one node, whatever their texts; no link is lost."""

from shelljoin.llm import components, neardup


def _text(word, n=60):
    return " ".join(f"{word}{i}" for i in range(n))


def test_an_id_with_two_texts_joins_both(spark):
    a, b = _text("a"), _text("b")
    rows = [(1, a), (1, b), (2, a + " x"), (3, b + " y"), (4, a), (5, b), (6, _text("c"))]
    got = neardup.groups(spark.createDataFrame(rows, "doc_id long, text string")).collect()
    assert sorted((r.doc_id, r.component_id, r.kept) for r in got) == [(1, 1, True), (1, 1, True), (2, 1, False), (3, 1, False), (4, 1, False), (5, 1, False), (6, 6, True)]


def test_ids_in_several_classes_and_odd_rows(spark):
    a, b, c = _text("a"), _text("b"), _text("c")
    rows = [(2, a), (9, a), (9, b), (12, b), (12, c), (20, c + " z"), (20, None), (None, a), (30, ""), (2, a), (2, a)]
    got = neardup.groups(spark.createDataFrame(rows, "doc_id long, text string")).collect()
    assert len(got) == len(rows)
    for r in got:
        alone = r.doc_id in (None, 30) or r.n_shingles == 0
        assert r.component_id == (r.doc_id if alone else 2) and r.kept == (alone or r.doc_id == 2)


def test_components_in_rounds_and_at_once(spark, monkeypatch):
    edges = [(i, i + 1) for i in range(0, 60)] + [(100, i) for i in range(101, 160)] + [(7, 7), (200, 201), (201, 200), (-5, 159)]
    want = {i: 0 for i in range(61)} | {i: -5 for i in [*range(100, 160), -5]} | {200: 200, 201: 200}
    df = spark.createDataFrame(edges, "u long, v long")
    for small in (1 << 14, 0):
        monkeypatch.setattr(components, "SMALL", small)
        assert dict(map(tuple, components.components(df).collect())) == want
        assert components.components(df.limit(0)).count() == 0
