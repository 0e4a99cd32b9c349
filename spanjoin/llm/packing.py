"""Packing of token ids into rows of fixed capacity, best fit decreasing.

Each task gathers pieces up to ``window`` tokens, packs them, and goes on; memory is bounded by the window, nothing is
shuffled, and the input's partitions fix the result. Within a window, pieces go by falling length into the open row with
the least room that still takes them. A segment tree over room sizes finds that row in logarithmic steps. Texts longer
than a row are split into full rows and a rest, without loss.

A packed row has its ids as a little-endian row of the id matrix, cumulative segment lengths, and position ids that start
anew with each segment. Rows: null and empty texts have no tokens and take no part; repeated rows are packed each.
"""

from __future__ import annotations

import base64
from collections.abc import Callable, Iterator

import numpy as np
from spanjoin import _tokenizer_assets
import pyarrow as pa
import tiktoken
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import common as C

CAPACITY = 2048
WINDOW = 4 << 20


class Rooms:
    """Open rows by the room they have left."""

    def __init__(self, capacity: int) -> None:
        self.leaves = 1 << capacity.bit_length()
        self.some = bytearray(2 * self.leaves)
        self.rows: list[list[int]] = [[] for _ in range(capacity + 1)]

    def put(self, room: int, row: int) -> None:
        self.rows[room].append(row)
        at = room + self.leaves
        while at and not self.some[at]:
            self.some[at] = 1
            at >>= 1

    def take(self, size: int) -> tuple[int, int] | None:
        """The row with the least room of ``size`` or more, and that room."""
        some, at = self.some, size + self.leaves
        while not some[at]:
            while at & 1:  # a right child: look further up
                at >>= 1
            if not at:
                return None
            at += 1
            if at & (at - 1) == 0:  # went over the tree's right edge
                return None
        while at < self.leaves:
            at = 2 * at if some[2 * at] else 2 * at + 1
        room = at - self.leaves
        row = self.rows[room].pop()
        if not self.rows[room]:
            some[at] = 0
            while at > 1 and not some[at ^ 1]:
                at >>= 1
                some[at] = 0
        return row, room


def best_fit_decreasing(lengths: list[int], capacity: int) -> list[list[int]]:
    """Rows of piece numbers; ties in length go by number."""
    rooms, rows = Rooms(capacity), []
    for i in sorted(range(len(lengths)), key=lambda i: -lengths[i]):
        size = lengths[i]
        found = rooms.take(size)
        if found is None:
            found = len(rows), capacity
            rows.append([])
        row, room = found
        rows[row].append(i)
        if room > size:
            rooms.put(room - size, row)
    return rows


SCHEMA = T.StructType(
    [
        T.StructField("row_id", T.LongType()),
        T.StructField("n_tokens", T.IntegerType()),
        T.StructField("doc_ids", T.ArrayType(T.LongType())),
        T.StructField("doc_starts", T.ArrayType(T.LongType())),
        T.StructField("cu_seqlens", T.ArrayType(T.IntegerType())),
        T.StructField("ids", T.BinaryType()),
        T.StructField("positions", T.BinaryType()),
    ]
)


def pack(docs: DataFrame, encoder: Callable[[], Callable[[str], list[int]]], id_col: str = "doc_id", text_col: str = "text", capacity: int = CAPACITY, window: int = WINDOW, pad: int = 0, dtype: str = "<u2") -> DataFrame:
    """``encoder`` makes a worker's function from a text to its ids. ``dtype`` holds ids and positions; the last rows' rest is ``pad``."""
    rows = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).alias("text"))
    most = np.iinfo(np.dtype(dtype)).max

    def packed(pieces: list[tuple[int | None, int, np.ndarray]], first: int) -> Iterator[pa.RecordBatch]:
        bins = best_fit_decreasing([len(x[2]) for x in pieces], capacity)
        for lo in range(0, len(bins), 1024):
            out: list[list] = [[] for _ in range(7)]
            for n, own in enumerate(bins[lo : lo + 1024], lo):
                sizes = np.array([len(pieces[i][2]) for i in own])
                ends = np.cumsum(sizes)
                ids, positions = np.full(capacity, pad, dtype), np.zeros(capacity, dtype)
                ids[: ends[-1]] = np.concatenate([pieces[i][2] for i in own])
                positions[: ends[-1]] = np.arange(ends[-1]) - np.repeat(ends - sizes, sizes)
                for col, x in zip(out, (first + n, int(ends[-1]), [pieces[i][0] for i in own], [pieces[i][1] for i in own], [0, *ends.tolist()], ids.tobytes(), positions.tobytes()), strict=True):
                    col.append(x)
            kinds = [pa.int64(), pa.int32(), pa.list_(pa.int64()), pa.list_(pa.int64()), pa.list_(pa.int32()), pa.binary(), pa.binary()]
            yield pa.RecordBatch.from_arrays([pa.array(x, k) for x, k in zip(out, kinds, strict=True)], SCHEMA.names)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encode, pieces, held = encoder(), [], 0
        first = TaskContext.get().partitionId() << 40
        for batch in C.slices(batches):
            for doc, text in zip(batch.column("id").to_pylist(), C.texts(batch), strict=True):
                found = encode(text)
                if found and max(found) > most:
                    raise ValueError(f"ids above {most} don't fit {dtype}")
                ids = np.array(found, dtype)
                for start in range(0, len(ids), capacity):
                    piece = ids[start : start + capacity]
                    if held + len(piece) > window and pieces:
                        yield from packed(pieces, first)
                        first, pieces, held = first + len(pieces), [], 0
                    pieces.append((doc, start, piece))
                    held += len(piece)
        if pieces:
            yield from packed(pieces, first)

    return C.map_arrow(rows, run, SCHEMA)


def unpack(packed: DataFrame, dtype: str = "<u2") -> DataFrame:
    """``doc_id``, ``start`` and ``ids`` of each segment again."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out: list[list] = [[], [], []]
            for docs, starts, cuts, raw in zip(*(batch.column(c).to_pylist() for c in ("doc_ids", "doc_starts", "cu_seqlens", "ids")), strict=True):
                ids = np.frombuffer(raw, dtype)
                for doc, start, a, b in zip(docs, starts, cuts, cuts[1:], strict=False):
                    for col, x in zip(out, (doc, start, ids[a:b].astype(np.int32)), strict=True):
                        col.append(x)
            yield pa.RecordBatch.from_arrays([pa.array(out[0], pa.int64()), pa.array(out[1], pa.int64()), pa.array(out[2], pa.list_(pa.int32()))], ["doc_id", "start", "ids"])

    return C.map_arrow(packed, run, "doc_id long, start long, ids array<int>")


def write_packed(packed: DataFrame, path: str) -> None:
    """The sink: one fixed-size binary id row, position row and segment list for each packed row."""
    packed.write.option("compression", "none").parquet(path)


def tiktoken_encoder(path: str, pattern: str = _tokenizer_assets.PATTERN) -> Callable[[], Callable[[str], list[int]]]:
    def make() -> Callable[[str], list[int]]:
        with open(path, "rb") as lines:
            ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, lines)}
        return tiktoken.Encoding("own", pat_str=pattern, mergeable_ranks=ranks, special_tokens={}).encode_ordinary

    return make


def op5_bfd_packing(spark, sf_dir: str) -> DataFrame:
    return pack(C.table(spark, sf_dir, "documents"), tiktoken_encoder(_tokenizer_assets.path("byte_bpe_50k.tiktoken")))
