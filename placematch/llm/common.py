"""What the operators of this folder share: the shared folder, materialising, and passes over whole texts."""

from __future__ import annotations

import gc
import re
import tempfile
import time
import uuid
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.pandas.types import to_arrow_schema

WHITE = "\t\n\x0b\x0c\r \x85\xa0                　"


_TEMPORARY: dict[str, str] = {}


def shared_folder(spark: SparkSession) -> str:
    """The folder that driver and executors share; a temporary one only where the session names none and runs in one
    process, as in tests. On a cluster without the setting this raises: each machine would see a folder of its own."""
    there = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if not there and not re.fullmatch(r"local(\[[^\]]*\])?", spark.sparkContext.master):
        raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    if not there:
        there = _TEMPORARY.setdefault(spark.sparkContext.applicationId, "") or tempfile.mkdtemp(prefix="placematch-")
        _TEMPORARY[spark.sparkContext.applicationId] = there
    return there.rstrip("/")


BATCH = 2048


class Scratch:
    """Tables written to the shared folder: a lost executor re-reads them, and lineage ends there."""

    def __init__(self, spark: SparkSession, name: str):
        self.spark, self.base, self.n = spark, f"{shared_folder(spark)}/{name}-{uuid.uuid4().hex[:12]}", 0
        self.paths: list[str] = []

    def keep(self, df: DataFrame, partition_by: list[str] | None = None) -> DataFrame:
        self.n += 1
        path = f"{self.base}/{self.n}"
        writer = df.write.option("compression", "zstd")
        (writer.partitionBy(*partition_by) if partition_by else writer).parquet(path)
        self.paths.append(path)
        return self.spark.read.schema(df.schema).parquet(path)

    def drop(self, *frames_back: int) -> None:
        """Deletes tables by their number (from 1); all without a number."""
        jvm = self.spark.sparkContext._jvm
        for i in frames_back or range(1, self.n + 1):
            path = jvm.org.apache.hadoop.fs.Path(f"{self.base}/{i}")
            path.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration()).delete(path, True)


def let_go(spark: SparkSession) -> None:
    """Lets Spark delete the shuffle files of plans that are done with."""
    for _ in range(2):  # the second finds what the first has set free
        gc.collect()
        spark.sparkContext._jvm.System.gc()
        time.sleep(0.4)


_held: dict[str, Callable[[], None]] = {}


def hold(name: str, clear: Callable[[], None]) -> None:
    """Says that a Python worker fills the named memo; memos of other names are cleared, as workers outlive operators."""
    for other in [k for k in _held if k != name]:
        _held.pop(other)()
    _held[name] = clear


def text_pass(df: DataFrame, columns: list, schema: str | T.StructType, make: Callable[[], Callable], rows: int = 512, memo: tuple[str, Callable[[], None]] = ("", bool)) -> DataFrame:
    """One Arrow pass over df.select(columns). make() runs once in each task and gives a function from a dict of
    Python lists to a dict of lists (or Arrow arrays) by output column. Whole texts, bounded batches, no shuffle. memo: the
    name of the memo that the pass fills, and what clears it."""
    if isinstance(schema, str):
        schema = T._parse_datatype_string(schema)
    arrow = to_arrow_schema(schema)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hold(*memo)
        work = make()
        for batch in batches:
            for at in range(0, batch.num_rows, rows):
                part = batch.slice(at, rows)
                out = work({name: part.column(i).to_pylist() for i, name in enumerate(part.schema.names)})
                yield pa.RecordBatch.from_arrays([x if isinstance(x, pa.Array) else pa.array(x, f.type) for f in arrow for x in (out[f.name],)], schema=arrow)

    conf = df.sparkSession.conf
    if int(conf.get("spark.sql.execution.arrow.maxRecordsPerBatch")) > BATCH:
        conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", BATCH)  # long texts: 10,000 of them are too many at once
    return df.select(*columns).mapInArrow(run, schema)


def held_out(doc_id="doc_id", parts: int = 4, part: int = 2):
    """Rows kept from training: crc32 of the id as text leaves that remainder (a null id: '')."""
    return F.pmod(F.crc32(F.coalesce(F.col(doc_id).cast("string"), F.lit("")).cast("binary")), F.lit(parts)) == part
