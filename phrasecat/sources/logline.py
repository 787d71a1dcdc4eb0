"""A Python data source of log lines, batch and stream: ``spark.read.format("logline")``.

With the option ``path`` it reads the files of lines that ``load`` wrote from a table of events, a partition per file; without, and
as a stream, it makes synthetic lines up.
"""

from __future__ import annotations

import os
import uuid
from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition, SimpleDataSourceStreamReader
from pyspark.sql.types import StructType

from phrasecat.sources.io import shared_dir

KINDS = ("click", "error", "purchase", "signup", "view")


def line(i: int) -> tuple[int, str, str]:
    kind = KINDS[(i * 7919 + i // 5) % len(KINDS)]
    return i, f"{kind} handler unit {i % 17} took {i * 37 % 1000} ms", kind


class Lines(InputPartition):
    def __init__(self, path: str):
        self.path = path


class Files(DataSourceReader):
    """Files of lines ``<doc_id> TAB <user> TAB <kind>`` (empty: no user, a field less: no kind) in a folder that driver and executors share."""

    def __init__(self, path: str):
        self.path = path

    def partitions(self) -> list[Lines]:
        return [Lines(f"{self.path}/{f}") for f in sorted(os.listdir(self.path)) if f.startswith("part-")] or [Lines("")]

    def read(self, partition: Lines) -> Iterator[tuple]:
        if not partition.path:
            return
        with open(partition.path, encoding="utf-8", newline="\n") as lines:
            for one in lines:
                i, user, kind = [*one.removesuffix("\n").split("\t", 2), None][:3]
                yield int(i), f"{kind} handler unit {int(user) % 17} took {int(i) * 37 % 1000} ms" if user and kind is not None else None, kind


class Slice(InputPartition):
    def __init__(self, start: int, end: int):
        self.start, self.end = start, end


class Batch(DataSourceReader):
    def __init__(self, options: dict):
        self.rows, self.parts = int(options.get("rows", 1000)), int(options.get("parts", 4))

    def partitions(self) -> list[Slice]:
        cuts = [round(i * self.rows / self.parts) for i in range(self.parts + 1)]
        return [Slice(a, b) for a, b in zip(cuts[:-1], cuts[1:], strict=True)]

    def read(self, partition: Slice) -> Iterator[tuple]:
        return map(line, range(partition.start, partition.end))


class Stream(SimpleDataSourceStreamReader):
    def __init__(self, options: dict):
        self.rows, self.step = int(options.get("rows", 1000)), int(options.get("rowsPerBatch", 100))

    def initialOffset(self) -> dict:
        return {"at": 0}

    def read(self, start: dict) -> tuple[Iterator[tuple], dict]:
        end = min(self.rows, start["at"] + self.step)
        return iter([line(i) for i in range(start["at"], end)]), {"at": end}

    def readBetweenOffsets(self, start: dict, end: dict) -> Iterator[tuple]:
        return iter([line(i) for i in range(start["at"], end["at"])])


class LogLines(DataSource):
    @classmethod
    def name(cls) -> str:
        return "logline"

    def schema(self) -> str:
        return "doc_id long, text string, label string"

    def reader(self, schema: StructType) -> DataSourceReader:
        return Files(self.options["path"]) if "path" in self.options else Batch(self.options)

    def simpleStreamReader(self, schema: StructType) -> SimpleDataSourceStreamReader:
        return Stream(self.options)


def register(spark: SparkSession) -> None:
    spark.dataSource.register(LogLines)


def load(events: DataFrame) -> DataFrame:
    """(doc_id, text, label): rows (event_id, user_id, event_type) as files in the shared folder, read by the source.

    Event types hold no line breaks.  The shared folder must be one that plain file calls reach.
    """
    spark = events.sparkSession
    where = f"{shared_dir(spark)}/phrasecat-lines-{uuid.uuid4().hex}"
    events.select(F.concat_ws("\t", F.col("event_id").cast("string"), F.coalesce(F.col("user_id").cast("string"), F.lit("")), "event_type").alias("value")).write.text(where)
    path = spark._jvm.org.apache.hadoop.fs.Path(where)
    system = path.getFileSystem(spark._jsc.hadoopConfiguration())
    system.deleteOnExit(path)
    if (scheme := system.getUri().getScheme()) != "file":
        raise RuntimeError(f"the log lines lie in a {scheme} store, which plain file calls do not reach")
    return spark.read.format("logline").option("path", path.toUri().getPath()).load()
