from pyspark.sql import functions as F

from shelljoin.operators.catalog import FORTY, halos, particles
from shelljoin.operators.shell_count import shell_count
from shelljoin.streaming.catalog import stream_segments, streamed_counts

SF = "/root/testdata/sf0.001"


def test_a_part_has_a_row_for_each_halo(spark, tmp_path):
    p, h = particles(spark, SF), halos(spark, SF)
    p.repartition(2).write.parquet(f"{tmp_path}/in")
    stream = spark.readStream.schema(p.schema).option("maxFilesPerTrigger", 1).parquet(f"{tmp_path}/in")
    stream_segments(stream, h, FORTY, f"{tmp_path}/out").awaitTermination()
    for batch in (0, 1):
        part = spark.read.parquet(f"{tmp_path}/out/batch={batch}")
        assert part.columns == ["halo_id", *FORTY.names]
        assert part.count() == part.select("halo_id").distinct().count()
    added, whole = streamed_counts(spark, f"{tmp_path}/out", h, FORTY), shell_count(p, h, FORTY, method="merged_theta")
    assert added.columns == whole.columns and added.count() == h.count()
    assert added.exceptAll(whole).count() == 0
    assert added.agg(F.sum("c39")).first()[0] > 0
