from pathlib import Path

import duckdb
import pyarrow as pa
import pytest
from pyspark.errors import PySparkException

from shelljoin.functions import catalog as functions
from shelljoin.operators import relational, surroundings
from shelljoin.sources import point_dump
from shelljoin.streaming import catalog as streams

DATA = "/root/testdata/sf0.001"
ALL = relational.QUERIES | surroundings.QUERIES | functions.QUERIES | streams.QUERIES
SQL = relational.SQL | surroundings.SQL | functions.SQL | streams.SQL


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    for file in Path(DATA).glob("*.parquet"):
        con.execute(f"CREATE VIEW {file.stem} AS SELECT * FROM '{file}'")
    return con


@pytest.mark.parametrize("name", sorted(SQL))
def test_same_rows_as_sql(spark, duck, name):
    found = ALL[name](spark, DATA)
    result = duck.execute(SQL[name])
    names = [c[0] for c in result.description]
    assert sorted(found.columns) == sorted(names)
    want = sorted(repr(r) for r in result.fetchall())
    assert sorted(repr(tuple(r)) for r in found.select(*names).collect()) == want


def test_approximate_counts(spark, duck):
    exact = dict(duck.execute("SELECT l_returnflag, count(DISTINCT l_partkey) FROM lineitem GROUP BY 1").fetchall())
    for r in ALL["agg_approx"](spark, DATA).collect():
        assert abs(r.parts - exact[r.l_returnflag]) <= 0.05 * exact[r.l_returnflag]


def test_point_dump_ranges(tmp_path, monkeypatch):
    monkeypatch.setattr(point_dump, "SPLIT", 3)
    monkeypatch.setattr(point_dump, "BATCH", 2)
    rows = pa.RecordBatch.from_pydict({"id": list(range(10)), "x": [0.5] * 10, "y": [1.5] * 10, "z": [float(i) for i in range(10)]})
    writer = point_dump.Writer(str(tmp_path))
    lost, kept = writer.write(iter([rows])), writer.write(iter([rows]))
    writer.abort([lost])
    writer.commit([kept])
    reader = point_dump.Reader(str(tmp_path))
    parts = reader.partitions()
    assert [p.value[2] for p in parts] == [3, 3, 3, 1]
    assert [i for p in parts for b in reader.read(p) for i in b.column(0).to_pylist()] == list(range(10))


def test_point_dump_refuses_torn_files(spark, tmp_path):
    (tmp_path / "a.points").write_bytes(b"x" * 21)
    point_dump.register(spark)
    with pytest.raises(PySparkException, match="part of a record"):
        spark.read.format("point_dump").load(str(tmp_path)).collect()
