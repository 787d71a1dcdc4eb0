"""Helpers shared by the training-data operators: tables, shared-folder storage, Arrow row maps."""

from __future__ import annotations

import pickle
import struct
import tempfile
import uuid
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark import cloudpickle
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


class Layout:
    """A binary record layout that can be sent to workers (``struct.Struct`` can't)."""

    def __init__(self, form: str):
        self.form, self.size = form, struct.calcsize(form)

    def pack(self, *values) -> bytes:
        return struct.pack(self.form, *values)

    def unpack(self, raw: bytes) -> tuple:
        return struct.unpack(self.form, raw)

    def unpack_from(self, raw: bytes, at: int = 0) -> tuple:
        return struct.unpack_from(self.form, raw, at)


class Sent:
    """A broadcast of a small object of our own classes, pickled by value."""

    def __init__(self, spark: SparkSession, thing: object):
        self.raw = spark.sparkContext.broadcast(cloudpickle.dumps(thing))

    @property
    def value(self):
        return pickle.loads(self.raw.value)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder all executors share; a temporary one only where none is configured and all runs in this process (tests)."""
    sc = spark.sparkContext
    base = sc.getConf().get("spark.checkpoint.dir") or spark.conf.get("spark.checkpoint.dir", None)
    if base:
        return base.rstrip("/")
    current = sc._jsc.sc().getCheckpointDir()
    if current.isDefined():
        return current.get().rstrip("/")
    if not sc.master.startswith("local") or sc.master.startswith("local-cluster"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that driver and executors share")
    base = tempfile.mkdtemp(prefix="phrasecat-")
    sc.setCheckpointDir(base)
    return base


def stored(df: DataFrame, label: str) -> DataFrame:
    """Write to a fresh table in the shared folder and read it back: cuts lineage, survives lost executors.

    Spark's committer makes the write safe under task retries; the folder goes when the application ends.
    """
    spark = df.sparkSession
    where = f"{shared_dir(spark)}/phrasecat-{label}-{uuid.uuid4().hex}"
    df.write.parquet(where)
    jvm, conf = spark._jvm, spark._jsc.hadoopConfiguration()
    path = jvm.org.apache.hadoop.fs.Path(where)
    path.getFileSystem(conf).deleteOnExit(path)
    return spark.read.schema(df.schema).parquet(where)


def pieces(batches: Iterator[pa.RecordBatch], rows: int = 512) -> Iterator[pa.RecordBatch]:
    """The same rows in small views, so that a task turns few of them into Python objects at a time."""
    for batch in batches:
        for at in range(0, batch.num_rows, rows):
            yield batch.slice(at, rows)


def texts_of(docs: DataFrame, *more: str) -> DataFrame:
    """doc_id, text (null: empty) and the named columns, all else pruned."""
    return docs.select("doc_id", F.coalesce(F.col("text"), F.lit("")).alias("text"), *more)


def map_texts(docs: DataFrame, row: Callable[[str], tuple], schema: str, *, id_col: str = "doc_id") -> DataFrame:
    """One output row per text, Arrow batch by Arrow batch: ``row(text)`` gives the columns after ``id_col``."""
    full = f"{id_col} {dict(docs.dtypes)[id_col]}, {schema}"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in pieces(batches):
            cols = list(zip(*(row(t.as_py()) for t in batch.column(1)), strict=True))
            yield from_columns([batch.column(0), *cols], out)

    out = arrow_schema(docs.sparkSession, full)
    return docs.mapInArrow(run, full)


def arrow_schema(spark: SparkSession, ddl: str) -> pa.Schema:
    from pyspark.sql.pandas.types import to_arrow_schema
    from pyspark.sql.types import StructType

    return to_arrow_schema(StructType.fromDDL(ddl))


def from_columns(columns: list, schema: pa.Schema) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays(
        [c.cast(f.type) if isinstance(c, pa.Array) else pa.array(c, type=f.type) for c, f in zip(columns, schema, strict=True)], schema=schema
    )


#: A node with more than 1 / HUBS of all edge ends is a hub.
HUBS = 1000


def components(edges: DataFrame, label: str, *, most_rounds: int = 60) -> DataFrame:
    """Connected components of ``edges(a, b)`` as ``(node, root)``, root the smallest node.

    Alternates the two star operations (large-star, small-star): each round links every node's larger
    neighbours, then its smaller ones, to the smallest, so depth shrinks geometrically and a hub's edges
    are rewritten, never paired.  Each round's edges go to the shared folder.  ``min`` per node is
    pre-aggregated before its shuffle.
    """

    def star(e: DataFrame, large: bool, total: int) -> DataFrame:
        both = e.union(e.select("b", "a")) if large else e.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b"))
        low = both.groupBy("a").agg(F.min("b").alias("m"), F.count("*").alias("n")).select("a", F.least("m", "a").alias("m"), (F.col("n") * HUBS > 2 * total).alias("hub"))
        # a hub's edges meet its minimum by a broadcast of fewer than HUBS rows and are spread by their other end
        marked = both.join(F.broadcast(low.filter("hub").select("a", F.col("m").alias("hub_m"))), "a", "left")
        key = lambda node, far: F.struct(node.alias("k"), far.alias("far"))
        near = low.filter("NOT hub").select(key(F.col("a"), F.lit(False)).alias("key"), "m")
        far = F.col("hub_m").isNotNull()
        joined = marked.withColumn("key", key(F.when(far, F.col("b")).otherwise(F.col("a")), far)).join(near, "key", "left").select("a", "b", F.coalesce("hub_m", "m").alias("m"))
        if large:
            out = joined.filter(F.col("b") > F.col("a")).select(F.col("b").alias("a"), F.col("m").alias("b"))
        else:
            out = joined.select(F.col("b").alias("a"), F.col("m").alias("b")).union(low.select("a", F.col("m").alias("b")))
        return out.filter(F.col("a") != F.col("b")).distinct()

    now = stored(edges.select("a", "b").filter(F.col("a") != F.col("b")).distinct(), label)
    mark, total = None, now.count()
    for _ in range(most_rounds):
        now = stored(star(star(now, True, total), False, total), label)
        # converged when every edge points at a root: no node is both a child and a parent, and every child has one parent
        found = now.agg(F.count("*"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first()
        if not found[0] or (found[0], found[1]) == mark:
            break
        mark, total = (found[0], found[1]), found[0]
    else:
        raise RuntimeError("components did not settle")
    return now.select(F.col("a").alias("node"), F.col("b").alias("root")).union(
        now.select(F.col("b").alias("node"), F.col("b").alias("root")).distinct()
    )
