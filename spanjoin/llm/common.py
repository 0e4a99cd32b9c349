"""Helpers that the corpus operators share."""

from __future__ import annotations

import atexit
import contextlib
import ctypes
import gc
import re
import tempfile
import uuid
from collections.abc import Callable, Iterator

import pyarrow as pa
import pyarrow.compute
from pyspark import StorageLevel
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import StructType

WORDS = re.compile(rb"[^\x20\x09-\x0D]+")
#: Bytes of an Arrow batch on its way to a Python worker.
BATCH_BYTES = 8 << 20


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def col(name: str) -> Column:
    """The column of that very name, dots and all."""
    return F.col("`" + name.replace("`", "``") + "`")


def shared_folder(spark: SparkSession) -> str:
    """The folder that driver and executors share: ``spark.checkpoint.dir``. One of our own only in local mode, if that is unset."""
    sc = spark.sparkContext
    found = sc.getConf().get("spark.checkpoint.dir") or spark.conf.get("spark.checkpoint.dir", None) or sc.getCheckpointDir()
    if not found:
        if not sc.master.startswith("local") or sc.master.startswith("local-cluster"):
            raise ValueError("spark.checkpoint.dir must name a folder that the driver and all executors share")
        sc.setCheckpointDir(f"file://{tempfile.mkdtemp(prefix='spanjoin-')}")
        found = sc.getCheckpointDir()
    return found.rstrip("/")


def fresh_path(spark: SparkSession, label: str) -> str:
    return f"{shared_folder(spark)}/{label}-{uuid.uuid4().hex}"


def written(df: DataFrame, label: str) -> tuple[DataFrame, str]:
    """Write to the shared folder and read back: lineage ends there, and any executor can read it after a loss.

    What isn't discarded before is deleted when Python ends.
    """
    spark, path = df.sparkSession, fresh_path(df.sparkSession, label)
    df.write.option("compression", "zstd").parquet(path)
    _paths[path] = spark
    return spark.read.schema(df.schema).parquet(path), path


def materialise(df: DataFrame, label: str) -> tuple[DataFrame, DataFrame]:
    """Compute once and keep on the executors' disks. Lineage goes on, so what a lost executor held is computed again.

    The first value reads the kept rows by a plan of its own, so that plans don't grow with rounds. The second value is
    for ``discard``; ``release`` frees all that is left. Freeing early costs time but no result.
    """
    spark, held = df.sparkSession, df.persist(StorageLevel.DISK_ONLY)
    kept = held.select("*")
    kept.count()
    _held.append(held)
    rows = kept._jdf.queryExecution().toRdd()
    return DataFrame(spark._jsparkSession.internalCreateDataFrame(rows, kept._jdf.schema(), False), spark), held


#: Rows of a file that ``compact`` writes.
ROWS_OF_FILE = 500_000


def compact(df: DataFrame, label: str) -> tuple[DataFrame, str]:
    """``written`` in as few files as its rows need, however many tasks made them: for what many tasks make little of."""
    held, used = materialise(df, label)
    found = written(held.coalesce(1 + held.count() // ROWS_OF_FILE), label)
    discard(df.sparkSession, used)
    release_shuffles(df.sparkSession)
    return found


_held: list[DataFrame] = []
_paths: dict[str, SparkSession] = {}


def discard(spark: SparkSession, *used: str | DataFrame) -> None:
    """Free what ``materialise`` or ``written`` made."""
    jvm = spark.sparkContext._jvm
    for x in used:
        if isinstance(x, DataFrame):
            x.unpersist()
            _held[:] = [y for y in _held if y is not x]
        else:
            where = jvm.org.apache.hadoop.fs.Path(x)
            where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(where, True)
            _paths.pop(x, None)


def release_shuffles(spark: SparkSession) -> None:
    """Let the context cleaner drop shuffle files of plans that nothing refers to any more."""
    gc.collect()
    spark.sparkContext._jvm.System.gc()


def release(spark: SparkSession) -> None:
    """Free all that operators have kept; DataFrames in use compute it again."""
    while _held:
        _held.pop().unpersist()
    release_shuffles(spark)


@atexit.register
def _delete_paths() -> None:
    for path, spark in list(_paths.items()):
        try:
            discard(spark, path)
        except Exception:  # the session may be gone, and its folder with it
            return


def _trimmed(run: Callable) -> Callable:
    """``run``, after which the worker gives its free memory back; workers are kept for later tasks of other kinds."""

    def to_the_end(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        yield from run(batches)
        pa.default_memory_pool().release_unused()
        with contextlib.suppress(OSError, AttributeError):  # not every C library can
            ctypes.CDLL(None).malloc_trim(0)

    return to_the_end


def map_arrow(df: DataFrame, run: Callable, schema: StructType | str) -> DataFrame:
    """``mapInArrow`` with batches of bounded bytes, whatever the length of the texts; a single row may be longer."""
    spark, name = df.sparkSession, "spark.sql.execution.arrow.maxBytesPerBatch"
    if int(spark.conf.get(name).rstrip("b")) > BATCH_BYTES:
        spark.conf.set(name, BATCH_BYTES)
    names = df.columns
    if any("." in x for x in names):  # mapInArrow would take them for fields
        return df.toDF(*[f"c{i}" for i in range(len(names))]).mapInArrow(_trimmed(lambda batches: run(x.rename_columns(names) for x in batches)), schema)
    return df.mapInArrow(_trimmed(run), schema)


def sized(df: DataFrame, fits: bool) -> DataFrame:
    """``df``, to be broadcast if its rows were counted and fit; else the join deals both sides."""
    return F.broadcast(df) if fits else df


def partitions(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


def row_key(*cols: str):
    """A digest of the named columns. Rows that agree in all of them share it, and get the same result anyway."""
    return F.unhex(F.md5(F.concat_ws("\x1f", *[F.coalesce(col(c).cast("string"), F.lit("\x00")) for c in cols])))


def slices(batches: Iterator[pa.RecordBatch], column: str = "text", most_bytes: int = 8 << 20, most_rows: int = 1024) -> Iterator[pa.RecordBatch]:
    """Cut Arrow batches so that each holds a bounded amount of text (or a single row), whatever Spark's batch size."""
    for batch in batches:
        if not batch.num_rows:
            continue
        lengths = pa.compute.fill_null(pa.compute.binary_length(batch.column(column)), 0).to_pylist()
        start = total = 0
        for i, n in enumerate(lengths):
            if i > start and (total + n > most_bytes or i - start >= most_rows):
                yield batch.slice(start, i - start)
                start, total = i, 0
            total += n
        yield batch.slice(start)


def texts(batch: pa.RecordBatch, column: str = "text") -> list[str]:
    return ["" if x is None else x for x in batch.column(column).to_pylist()]


def raw_texts(batch: pa.RecordBatch, column: str = "text") -> list[bytes]:
    col = batch.column(column)
    return [b"" if x is None else x for x in col.cast(pa.large_binary() if pa.types.is_large_string(col.type) else pa.binary()).to_pylist()]
