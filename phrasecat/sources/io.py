"""Tables, text corpora, stage tables."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

CORPUS = T.StructType(
    [
        T.StructField("doc_id", T.LongType()), T.StructField("text", T.StringType()), T.StructField("label", T.StringType()),
        T.StructField("ts", T.TimestampType()), T.StructField("site", T.LongType()),
    ]
)


def read_table(spark: SparkSession, sf_dir: str, name: str, columns: list[str] | None = None) -> DataFrame:
    """A given table; only the named columns are scanned."""
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*columns) if columns else df


def read_corpus(spark: SparkSession, path: str, fmt: str, schema: T.StructType = CORPUS, **options) -> DataFrame:
    """A user's corpus with a fixed schema: parquet, orc, json, csv, or text (one document a line, or a file with wholetext)."""
    if fmt == "text":
        lines = spark.read.text(path, **options)
        return lines.select(F.xxhash64("value").alias("doc_id"), F.col("value").alias("text"))
    return spark.read.format(fmt).schema(schema).options(**options).load(path)


def as_corpus(df: DataFrame, id_col: str, text_col: str, label_col: str | None = None, ts_col: str | None = None, site_col: str | None = None) -> DataFrame:
    """The columns of a corpus from any table; what is missing is null."""
    pick = lambda c, kind: (F.col(c) if c else F.lit(None)).cast(kind)
    return df.select(
        pick(id_col, "long").alias("doc_id"), pick(text_col, "string").alias("text"), pick(label_col, "string").alias("label"),
        pick(ts_col, "timestamp").alias("ts"), pick(site_col, "long").alias("site"),
    )


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share (spark.checkpoint.dir); one of this machine only where all runs in this process."""
    sc = spark.sparkContext
    base = sc.getConf().get("spark.checkpoint.dir") or spark.conf.get("spark.checkpoint.dir", None)
    if not base:
        found = sc._jsc.sc().getCheckpointDir()
        if found.isDefined():
            return found.get().rstrip("/")
        if not sc.master.startswith("local") or sc.master.startswith("local-cluster"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that driver and executors share")
        import tempfile

        base = tempfile.mkdtemp(prefix="phrasecat-")
        sc.setCheckpointDir(base)
    return base.rstrip("/")


def settle(df: DataFrame, label: str = "state", **options) -> DataFrame:
    """Write to the shared folder and read back: the state of an iteration, cut from its lineage, safe against lost executors."""
    spark = df.sparkSession
    where = f"{shared_dir(spark)}/phrasecat-{label}-{uuid.uuid4().hex}"
    df.write.options(**options).parquet(where)
    path = spark._jvm.org.apache.hadoop.fs.Path(where)
    path.getFileSystem(spark._jsc.hadoopConfiguration()).deleteOnExit(path)
    out = spark.read.schema(df.schema).parquet(where)
    out._settled_at = where
    return out


def drop_settled(*frames: DataFrame | None) -> None:
    """Deletes the tables behind frames that ``settle`` returned, once nothing reads them any more: a loop keeps its last rounds only."""
    for df in frames:
        if df is not None and (where := getattr(df, "_settled_at", None)):
            spark = df.sparkSession
            path = spark._jvm.org.apache.hadoop.fs.Path(where)
            path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)


def save_stage(df: DataFrame, base: str, stage: str, version: str, partition_by: list[str] | None = None) -> str:
    """A stage table in a directory of its own version; an earlier version is never overwritten."""
    where = f"{base}/{stage}/version={version}"
    (df.write.partitionBy(*partition_by) if partition_by else df.write).mode("errorifexists").parquet(where)
    return where


def load_stage(spark: SparkSession, base: str, stage: str, version: str) -> DataFrame:
    return spark.read.parquet(f"{base}/{stage}/version={version}")
