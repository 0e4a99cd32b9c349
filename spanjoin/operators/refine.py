"""Exact tests of container pairs: on bitmaps, on span lists, and on whole covers."""

from __future__ import annotations

from collections.abc import Iterator, Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions import bitmap, packers


def spans_intersect(a: Sequence[tuple[int, int]], b: Sequence[tuple[int, int]]) -> bool:
    """Whether two ascending span lists share a cell."""
    i = j = 0
    while i < len(a) and j < len(b):
        if a[i][1] < b[j][0]:
            i += 1
        elif b[j][1] < a[i][0]:
            j += 1
        else:
            return True
    return False


def covers_intersect(a: Sequence[tuple[int, int, bytes]], b: Sequence[tuple[int, int, bytes]]) -> bool:
    """Pass over two covers (first and last cell, bitmap; both ascending) side by side, and stop at the first hit."""
    i = j = 0
    while i < len(a) and j < len(b):
        if a[i][0] <= b[j][1] and b[j][0] <= a[i][1] and bitmap.intersect(a[i][0], a[i][2], b[j][0], b[j][2]):
            return True
        if a[i][1] <= b[j][1]:
            i += 1
        else:
            j += 1
    return False


#: Bytes of bitmaps that a worker makes at a time, if they aren't those of one container.
PACKED = 32 << 20


def bitmaps(heads: DataFrame, keys: Sequence[str], packer: str = "raw") -> DataFrame:
    """``keys``, ``packer``, ``raw_len``, ``blob`` from heads with ``spans``."""
    schema = T.StructType([*[heads.schema[k] for k in keys], T.StructField("packer", T.StringType()), T.StructField("raw_len", T.LongType()), T.StructField("blob", T.BinaryType())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            lists = batch.column("spans")
            ends, lo, hi = lists.offsets.to_numpy(), lists.values.field("lo").to_numpy(), lists.values.field("hi").to_numpy()
            sizes = np.cumsum((hi[ends[1:] - 1] >> 3) - (lo[ends[:-1]] >> 3) + 1)
            at = 0
            while at < batch.num_rows:
                # as many as PACKED bytes, one at least
                upto = int(np.searchsorted(sizes, (sizes[at - 1] if at else 0) + PACKED, side="right"))
                n = max(1, min(upto - at, 4096))
                part = batch.slice(at, n)
                raw, starts = bitmap.encode_many(lo, hi, ends[at : at + n + 1])
                at += n
                if packer == "raw" and starts[-1] < 1 << 31:
                    blobs = pa.BinaryArray.from_buffers(pa.binary(), n, [None, pa.py_buffer(starts.astype(np.int32)), pa.py_buffer(raw)])
                else:
                    blobs = pa.array([packers.pack(packer, raw[a:b].tobytes()) for a, b in zip(starts[:-1].tolist(), starts[1:].tolist(), strict=True)], pa.binary())
                yield pa.RecordBatch.from_arrays([*[part.column(k) for k in keys], pa.array([packer] * n), pa.array(np.diff(starts)), blobs], schema.names)

    return heads.select(*keys, "spans").mapInArrow(run, schema)


#: Candidates of one S container in a run; a container with more is sent to several runs.
RUN = 8192


def refine_bitmaps(candidates: DataFrame, outer: DataFrame, bodies: DataFrame) -> DataFrame:
    """``r_id``, ``s_id`` of pairs that share a cell.

    ``candidates``: ``r_id``, ``r_seq``, ``s_id``, ``s_seq``, ``s_lo``, ``s_hi``; ``outer``: R's containers with ``spans``; ``bodies``:
    ``id``, ``seq``, ``packer``, ``raw_len``, ``blob``. Each packed body is sent once, ahead of the spans that meet its hull, and
    unpacked once; all its spans' bytes are anded with it in one go. R's spans are rows, not lists that each candidate would
    carry. A body with many candidates goes to several runs, so that no task has to take them all.
    """
    spark = candidates.sparkSession
    asked = candidates.groupBy(F.col("s_id").alias("id"), F.col("s_seq").alias("seq")).agg((F.count("*") / RUN).cast("int").alias("more"))
    sent = bodies.join(asked, ["id", "seq"]).select(F.col("id").alias("s_id"), F.col("seq").alias("s_seq"), F.explode(F.sequence(F.lit(0), F.col("more"))).alias("salt"), "packer", "raw_len", "blob")
    many = asked.where("more > 0").select(F.col("id").alias("s_id"), F.col("seq").alias("s_seq"), "more")
    named = candidates.select("r_id", "r_seq", "s_id", "s_seq", "s_lo", "s_hi").join(many, ["s_id", "s_seq"], "left")
    named = named.select("r_id", "r_seq", "s_id", "s_seq", F.pmod(F.xxhash64("r_id"), F.coalesce("more", F.lit(0)) + 1).cast("int").alias("salt"), "s_lo", "s_hi")
    ours = outer.select(F.col("id").alias("r_id"), F.col("seq").alias("r_seq"), F.explode("spans").alias("s")).select("r_id", "r_seq", "s.lo", "s.hi")
    met = named.join(ours, ["r_id", "r_seq"]).where("lo <= s_hi and hi >= s_lo").select("s_id", "s_seq", "salt", "r_id", "s_lo", "lo", "hi")
    keys = ["s_id", "s_seq", "salt"]
    both = sent.unionByName(met, allowMissingColumns=True)
    both = both.repartition(int(spark.conf.get("spark.sql.shuffle.partitions")), *keys).sortWithinPartitions(*keys, F.col("r_id").asc_nulls_first())

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        raw = b""
        for batch in batches:
            r_id, s_id = batch.column("r_id"), batch.column("s_id").to_numpy()
            body = r_id.is_null().to_numpy(zero_copy_only=False)
            r_id, s_lo, lo, hi = (batch.column(c).fill_null(0).to_numpy() for c in ("r_id", "s_lo", "lo", "hi"))
            hit = np.zeros(len(s_id), bool)
            starts = np.flatnonzero(body).tolist()
            for a, b in zip([0, *starts], [*starts, len(s_id)], strict=True):
                if a < len(s_id) and body[a]:
                    raw = packers.unpack(batch.column("packer")[a].as_py(), batch.column("blob")[a].as_py(), batch.column("raw_len")[a].as_py())
                    a += 1
                if a < b:
                    hit[a:b] = bitmap.holds(int(s_lo[a]), raw, lo[a:b], hi[a:b])
            pairs = np.unique(np.stack([r_id[hit], s_id[hit]], axis=1), axis=0)
            yield pa.RecordBatch.from_arrays([pa.array(pairs[:, 0]), pa.array(pairs[:, 1])], ["r_id", "s_id"])

    return both.mapInArrow(run, "r_id long, s_id long")


def refine_spans(pairs: DataFrame) -> DataFrame:
    """The same from rows with ``r_spans`` and ``s_spans``, without bitmaps."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            r, s = batch.column("r_spans"), batch.column("s_spans")
            ends = [x.offsets.to_numpy().tolist() for x in (r, s)]
            flat = [x.values.field(n).to_numpy() for x in (r, s) for n in ("lo", "hi")]
            keep = []
            for a, b, c, d in zip(ends[0], ends[0][1:], ends[1], ends[1][1:], strict=False):
                lo_a, hi_a, lo_b, hi_b = flat[0][a:b], flat[1][a:b], flat[2][c:d], flat[3][c:d]
                at = np.searchsorted(hi_b, lo_a)
                keep.append(bool((lo_b[np.minimum(at, len(lo_b) - 1)] <= hi_a)[at < len(lo_b)].any()))
            yield pa.RecordBatch.from_arrays([batch.column("r_id"), batch.column("s_id")], ["r_id", "s_id"]).filter(pa.array(keep, pa.bool_()))

    return pairs.select("r_id", "s_id", "r_spans", "s_spans").mapInArrow(run, "r_id long, s_id long")


def spans_exist(a, b):
    """A column that tells whether two ascending span arrays share a cell, within the JVM; spans of ``a`` outside the hull of ``b`` aren't held against its spans."""
    first, last = F.element_at(b, 1)["lo"], F.element_at(b, -1)["hi"]
    return F.exists(a, lambda x: (x["lo"] <= last) & (x["hi"] >= first) & F.exists(b, lambda y: (x["lo"] <= y["hi"]) & (y["lo"] <= x["hi"])))
