"""Tables in and out: Parquet by default, other formats, streams, small literal tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def read(spark: SparkSession, path: str, form: str = "parquet", schema=None, **options) -> DataFrame:
    """Any built-in format; give a schema for text formats, so that nothing is read to infer it."""
    reader = spark.read.format(form).options(**options)
    return (reader.schema(schema) if schema else reader).load(path)


def write(df: DataFrame, path: str, form: str = "parquet", mode: str = "overwrite", by: tuple[str, ...] = (), **options) -> None:
    writer = df.write.format(form).mode(mode).options(**options)
    (writer.partitionBy(*by) if by else writer).save(path)


def write_bucketed(df: DataFrame, name: str, buckets: int, *columns: str, path: str | None = None) -> None:
    """A table whose later joins on the columns need no shuffle; with a path its files stand there."""
    writer = df.write.mode("overwrite").bucketBy(buckets, *columns).sortBy(*columns)
    (writer.option("path", path) if path else writer).saveAsTable(name)


def stream(spark: SparkSession, sf_dir: str, name: str, files_per_trigger: int | None = None) -> DataFrame:
    """A file stream over one table of a folder."""
    schema = table(spark, sf_dir, name).schema
    reader = spark.readStream.schema(schema).option("pathGlobFilter", f"{name}.parquet")
    if files_per_trigger:
        reader = reader.option("maxFilesPerTrigger", files_per_trigger)
    return reader.parquet(sf_dir)


def shared_folder(spark: SparkSession) -> str:
    """The folder named in spark.checkpoint.dir, or a local one where none is named."""
    import tempfile

    named = spark.conf.get("spark.checkpoint.dir", None)
    master = spark.sparkContext.master
    if not named and (not master.startswith("local") or master.startswith("local-cluster")):
        raise RuntimeError("name a folder that driver and executors share in spark.checkpoint.dir")
    return named.rstrip("/") if named else "file://" + tempfile.mkdtemp(prefix="depviews-")
