"""The given tables, files of examples and models, staged results."""

from __future__ import annotations

import tempfile

from pyspark.sql import DataFrame, SparkSession

EXAMPLES = "lid long, rid long, label boolean, _corrupt string"


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def checkpoint_folder(spark: SparkSession) -> str:
    """The shared folder of the cluster (`spark.checkpoint.dir`); an own one only in local mode and where none is set."""
    folder = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not folder:
        master = spark.sparkContext.master
        if not master.startswith("local") or master.startswith("local-cluster"):
            raise ValueError("set spark.checkpoint.dir to a folder that driver and executors share")
        folder = "file://" + tempfile.mkdtemp(prefix="ruletune-")
    if spark.sparkContext.getCheckpointDir() is None:
        spark.sparkContext.setCheckpointDir(folder)
    return folder.rstrip("/")


def settled(df: DataFrame) -> DataFrame:
    """Cut the lineage with a reliable checkpoint."""
    checkpoint_folder(df.sparkSession)
    return df.checkpoint()


def read_examples(spark: SparkSession, path: str, fmt: str = "parquet") -> DataFrame:
    """(lid, rid, label) from CSV, JSON or Parquet; unreadable rows of text formats raise when `check_examples` meets their nulls."""
    if fmt == "parquet":
        return spark.read.parquet(path).select("lid", "rid", "label")
    reader = spark.read.schema(EXAMPLES).option("mode", "PERMISSIVE").option("columnNameOfCorruptRecord", "_corrupt")
    return (reader.option("header", True).csv(path) if fmt == "csv" else reader.json(path)).select("lid", "rid", "label")


def register_views(spark: SparkSession, sf_dir: str, names: list[str]) -> None:
    for name in names:
        load(spark, sf_dir, name).createOrReplaceTempView(name)


def write_stage(df: DataFrame, path: str, by: list[str] | None = None) -> DataFrame:
    """A stage as Parquet, read again; partitioned by columns of few values if given."""
    writer = df.write.mode("overwrite")
    (writer.partitionBy(*by) if by else writer).parquet(path)
    return df.sparkSession.read.parquet(path)


def write_bucketed(df: DataFrame, table: str, key: str = "rid", buckets: int = 64) -> DataFrame:
    """A table bucketed and sorted by record id, so that joins on it need no shuffle."""
    df.write.mode("overwrite").bucketBy(buckets, key).sortBy(key).saveAsTable(table)
    return df.sparkSession.table(table)
