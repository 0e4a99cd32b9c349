"""Stored covers: one nested row for each object, or heads apart from their packed bodies."""

from __future__ import annotations

import atexit
import tempfile
import uuid
from collections.abc import Sequence

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.refine import bitmaps

HEAD = ["id", "seq", "lo", "hi", "n_black", "n_white", "gap", "n_spans", "density"]

#: Bytes of bitmaps that a reader takes at once, about.
READ = 16 << 20

_made: dict[str, SparkSession] = {}


def shared_path(spark: SparkSession, label: str) -> str:
    """A new path in the folder that ``spark.checkpoint.dir`` names; one of our own only in local mode, where that is unset.

    What lies there is deleted when Python ends, if ``discard`` didn't before.
    """
    sc = spark.sparkContext
    found = sc.getConf().get("spark.checkpoint.dir") or spark.conf.get("spark.checkpoint.dir", None) or sc.getCheckpointDir()
    if not found:
        if not sc.master.startswith("local") or sc.master.startswith("local-cluster"):
            raise ValueError("spark.checkpoint.dir must name a folder that the driver and all executors share")
        sc.setCheckpointDir(f"file://{tempfile.mkdtemp(prefix='spanjoin-')}")
        found = sc.getCheckpointDir()
    path = f"{found.rstrip('/')}/{label}-{uuid.uuid4().hex}"
    _made[path] = spark
    return path


def discard(*paths: str) -> None:
    for path in paths:
        if spark := _made.pop(path, None):
            where = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
            where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(where, True)


@atexit.register
def _discard_all() -> None:
    try:
        discard(*list(_made))
    except Exception:  # the session may be gone, and its folder with it
        return


def written(df: DataFrame, label: str) -> tuple[DataFrame, str]:
    """Write to the shared folder and read back; lineage ends there."""
    path = shared_path(df.sparkSession, label)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path), path


def materialise(df: DataFrame, label: str) -> DataFrame:
    return written(df, label)[0]


def nested(heads: DataFrame, body: DataFrame | None = None, keys: Sequence[str] = ("id",)) -> DataFrame:
    """One row for each object: its containers in order, each with its blob if ``body`` is given."""
    fields = ["seq", "lo", "hi", "n_black", "n_white", "n_spans", "gap", "density"]
    if body is not None:
        packed = ["packer", "raw_len", "blob"]
        heads = heads.join(body.select(*keys, "seq", *packed), [*keys, "seq"])
        fields += packed
    return heads.groupBy(*keys).agg(F.array_sort(F.collect_list(F.struct(*fields))).alias("cover"))


def write_nested(cover: DataFrame, path: str) -> None:
    cover.write.parquet(path)


def read_nested(spark: SparkSession, path: str, fields: Sequence[str]) -> DataFrame:
    """Containers of a nested store. Unnesting zipped fields, not the structs, keeps the blobs out of the scan."""
    cover = spark.read.parquet(path)
    zipped = F.arrays_zip(*[F.col(f"cover.{f}").alias(f) for f in fields])
    return cover.select("id", F.explode(zipped).alias("c")).select("id", *[F.col(f"c.{f}").alias(f) for f in fields])


def write_split(heads: DataFrame, packer: str, path: str) -> None:
    """``heads`` have ``spans``. Heads are sorted by start, so that their files' ranges prune; bodies are packed already, but for raw ones."""
    heads.select(*HEAD).sortWithinPartitions("lo").write.parquet(f"{path}/head")
    size = heads.agg(F.avg(F.shiftright("hi", 3) - F.shiftright("lo", 3) + 1)).first()[0] or 1
    # a reader takes 4,096 rows of a row group at once
    rows = {"parquet.block.row.count.limit": max(1, int(READ / size))} if size * 4096 > READ else {}
    bitmaps(heads, ["id", "seq"], packer).write.options(**rows).option("compression", "zstd" if packer == "raw" else "none").parquet(f"{path}/body")


def read_split(spark: SparkSession, path: str) -> tuple[DataFrame, DataFrame]:
    return spark.read.parquet(f"{path}/head"), spark.read.parquet(f"{path}/body")


def load_body(body: DataFrame, candidates: DataFrame) -> DataFrame:
    """Bodies of the containers that ``candidates`` (``id``, ``seq``) name."""
    return body.join(candidates.select("id", "seq").distinct(), ["id", "seq"], "left_semi")
