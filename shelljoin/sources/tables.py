"""Readers and writers of points and counts in Spark's formats and in flat binary files."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..points import AXES, PointSpec
from . import point_dump

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")
#: Formats that bring no schema of their own.
_BARE = ("csv", "json", "text")


def load_tables(spark: SparkSession, sf_dir: str) -> dict[str, DataFrame]:
    return {t: spark.read.parquet(f"{sf_dir}/{t}.parquet") for t in TABLES}


def point_schema(spec: PointSpec, kind: str = "long") -> T.StructType:
    return T.StructType.fromDDL(", ".join([*(f"`{c}` long" for c in spec.id_cols), *(f"`{a}` {kind}" for a in spec.axes)]))


def read_points(spark: SparkSession, path: str, spec: PointSpec = PointSpec(), fmt: str = "parquet", kind: str = "long", **options) -> DataFrame:
    """The spec's columns of a table of points; only these are read. fmt: parquet, orc, csv, json, text (csv lines) or point_dump.

    A row whose axes can't be read as kind has nulls there, as Spark's readers give them."""
    if fmt == "point_dump":
        point_dump.register(spark)
        return spec.select(spark.read.format(fmt).load(path))
    if fmt == "text":
        schema = point_schema(spec, kind)
        parts = F.split("value", ",")
        return spec.select(spark.read.text(path).select(*[F.try_element_at(parts, F.lit(i + 1)).try_cast(f.dataType).alias(f.name) for i, f in enumerate(schema)]))
    reader = spark.read.options(**options)
    return spec.select((reader.schema(point_schema(spec, kind)) if fmt in _BARE else reader).format(fmt).load(path))


def write_points(df: DataFrame, path: str, fmt: str = "parquet", slab_width: int | None = None, mode: str = "errorifexists") -> None:
    """df to path. With slab_width, by folders of slabs along x and sorted within, so that readers of a box skip files and row groups."""
    if slab_width is None:
        df.write.mode(mode).format(fmt).save(path)
        return
    slabs = df.withColumn("slab", F.floor(F.col(AXES[0]) / slab_width).cast("int"))
    slabs.repartition("slab").sortWithinPartitions("slab", *AXES[1:]).write.mode(mode).partitionBy("slab").format(fmt).save(path)


def write_counts(counts: DataFrame, path: str, fmt: str = "parquet", mode: str = "errorifexists") -> None:
    """Counts to path, in order of halos within files."""
    counts.sortWithinPartitions("halo_id").write.mode(mode).format(fmt).save(path)
