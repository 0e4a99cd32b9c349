"""Document fingerprints: invertible Bloom lookup sketches over paragraph digests.

A text's paragraphs are its lines, cut further after any word whose hash is divisible by ``CUT``, so that two versions
of a long line cut alike away from the edit. Each paragraph's digest also takes the number of equal ones before it.
A sketch has three tables of cells; each digest adds one to the count, itself to the key sum and its check to the check
sum of a cell in each. Sketches of one size subtract cell by cell, and peeling the cells that hold a single digest gives
back the digests on either side. Where peeling sticks, both versions are sketched again at ``GROWTH`` times the cells.
The likeness of two versions is then the share of their paragraphs in common, both sides' own counted once.

Rows: a null text counts as empty; two empty texts are alike (1). Equal texts give equal fingerprints. In the query the
order is by id downwards, nulls after all ids, and equal ids by a hash of the text; a sole row is its own successor.
"""

from __future__ import annotations

import base64
import hashlib
import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.ml.feature import Bucketizer
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import common as C

CUT = 4
BASE = 24
GROWTH = 4
#: Retries end at so many cells for each paragraph; by then only digests that collide everywhere are left.
SPARE = 64
TABLES = 3
MULTIPLIER = 0x9E3779B97F4A7C15
INVERSE = pow(MULTIPLIER, -1, 1 << 64)
REMEMBERED = 300_000


def _mix(x: np.ndarray, seed: int = 0) -> np.ndarray:
    x = x + np.uint64((seed * 0xD6E8FEB86659FD93 + 0x632BE59BD9B4E019) % (1 << 64))
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


class _Hashes(dict):
    def __missing__(self, word: bytes) -> int:
        found = self[word] = xxhash.xxh64_intdigest(word)
        return found


class Digests:
    """Paragraph digests of texts, ``owner`` in order, in one worker."""

    def __init__(self) -> None:
        self.words = _Hashes()

    def of(self, texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        if len(self.words) > REMEMBERED:
            self.words.clear()
        split = [x.replace(b"\n", b" \n ").split(b" ") if x else [] for x in texts]
        lengths = np.fromiter(map(len, split), np.int64, len(split))
        total = int(lengths.sum())
        if not total:
            return np.zeros(0, np.int64), np.zeros(0, np.uint64)
        h = np.fromiter(map(self.words.__getitem__, (w for x in split for w in x)), np.uint64, total)
        owner = np.repeat(np.arange(len(texts)), lengths)
        ends = (h % np.uint64(CUT) == 0) | (h == np.uint64(self.words[b"\n"]))
        ends[np.cumsum(lengths)[lengths > 0] - 1] = True
        stop = np.flatnonzero(ends) + 1
        start = np.concatenate([[0], stop[:-1]])
        up = np.full(total, MULTIPLIER, np.uint64)
        down = np.full(total, INVERSE, np.uint64)
        up[0] = down[0] = 1
        sums = np.concatenate([np.zeros(1, np.uint64), np.cumsum(h * np.cumprod(up))])
        piece = _mix((sums[stop] - sums[start]) * np.cumprod(down)[start], 1)
        owner = owner[start]
        order = np.lexsort((piece, owner))
        piece, owner = piece[order], owner[order]
        new = np.ones(len(piece), bool)
        new[1:] = (piece[1:] != piece[:-1]) | (owner[1:] != owner[:-1])
        first = np.flatnonzero(new)
        nth = np.arange(len(piece)) - np.repeat(first, np.diff(np.concatenate([first, [len(piece)]])))
        return owner, _mix(piece + nth.astype(np.uint64) * np.uint64(INVERSE), 2)


def _cells(keys: np.ndarray, size: int) -> list[np.ndarray]:
    part = size // TABLES
    return [(_mix(keys, 16 + size * TABLES + j) % np.uint64(part)).astype(np.int64) + j * part for j in range(TABLES)]


def sketches(owner: np.ndarray, keys: np.ndarray, n: int, size: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Count, key sum and check sum of ``n`` sketches of ``size`` cells, one after another."""
    count, key, check = np.zeros(n * size, np.int64), np.zeros(n * size, np.uint64), np.zeros(n * size, np.uint64)
    checks = _mix(keys, 3)
    for at in _cells(keys, size):
        at = at + owner * size
        np.add.at(count, at, 1)
        np.add.at(key, at, keys)
        np.add.at(check, at, checks)
    return count, key, check


def peel(count: np.ndarray, key: np.ndarray, check: np.ndarray, n: int, size: int) -> tuple[np.ndarray, list[tuple[np.ndarray, np.ndarray, np.ndarray]]]:
    """Which of ``n`` differences peel to nothing, and what they gave: owner, digest and side (1: of the minuend)."""
    found, at = [], np.flatnonzero(count)
    while len(at):
        at = at[np.abs(count[at]) == 1]
        side = count[at]
        sign = side.astype(np.uint64)  # -1 wraps, so products with it negate
        keys = key[at] * sign
        pure = (_mix(keys, 3) == check[at] * sign)
        at, keys, side = at[pure], keys[pure], side[pure]
        owner = at // size
        # the cell that gave it is one of its own
        pure = np.zeros(len(at), bool)
        for own in _cells(keys, size):
            pure |= own == at - owner * size
        keys, side, owner = keys[pure], side[pure], owner[pure]
        if not len(keys):
            break
        order = np.lexsort((keys, owner))
        keys, side, owner = keys[order], side[order], owner[order]
        new = np.ones(len(keys), bool)
        new[1:] = (keys[1:] != keys[:-1]) | (owner[1:] != owner[:-1])
        keys, side, owner = keys[new], side[new], owner[new]
        found.append((owner, keys, side))
        sign, touched = side.astype(np.uint64), []
        for own in _cells(keys, size):
            own = own + owner * size
            np.subtract.at(count, own, side)
            np.subtract.at(key, own, keys * sign)
            np.subtract.at(check, own, _mix(keys, 3) * sign)
            touched.append(own)
        at = np.unique(np.concatenate(touched))
    left = (count != 0) | (key != 0) | (check != 0)
    return ~left.reshape(n, size).any(axis=1), found


def likeness(owner: np.ndarray, keys: np.ndarray, n_texts: int, left: np.ndarray, right: np.ndarray, base: tuple | None = None, size: int = BASE) -> np.ndarray:
    """For each pair of texts by number: the share of paragraphs in common. ``base``: their sketches at ``size`` cells."""
    totals = np.bincount(owner, minlength=n_texts)
    most = SPARE * TABLES * max(1, int(totals.max(initial=0)))
    starts = np.concatenate([[0], np.cumsum(totals)])
    out, open_ = np.zeros(len(left)), np.arange(len(left))
    while len(open_):
        n, a, b = len(open_), left[open_], right[open_]
        if size > most * GROWTH:  # digests that share all their cells at every size; compared as they are
            for i, x, y in zip(open_.tolist(), a.tolist(), b.tolist(), strict=True):
                mine, theirs = (keys[starts[j] : starts[j + 1]] for j in (x, y))
                common = len(np.intersect1d(mine, theirs))
                out[i] = common / (len(mine) + len(theirs) - common)
            break
        if base is not None and size == BASE:
            parts = [x.reshape(-1, size)[a].reshape(-1) - x.reshape(-1, size)[b].reshape(-1) for x in base]
        else:
            used, place = np.unique(np.concatenate([a, b]), return_inverse=True)
            take = np.concatenate([np.arange(starts[i], starts[i + 1]) for i in used])
            made = sketches(np.repeat(np.arange(len(used)), totals[used]), keys[take], len(used), size)
            parts = [x.reshape(-1, size)[place[:n]].reshape(-1) - x.reshape(-1, size)[place[n:]].reshape(-1) for x in made]
        done, found = peel(*parts, n, size)
        mine, theirs = np.zeros(n, np.int64), np.zeros(n, np.int64)
        for who, _, side in found:
            mine += np.bincount(who[side > 0], minlength=n)
            theirs += np.bincount(who[side < 0], minlength=n)
        union = totals[a] + theirs
        share = np.where(union > 0, (totals[a] - mine) / np.maximum(union, 1), 1.0)
        out[open_[done]] = share[done]
        open_, size = open_[~done], size * GROWTH
    return out


def texts_of(base: tuple, totals: np.ndarray, n: int) -> list[str]:
    """Fingerprints as text: the number of paragraphs, then the cells' counts, key sums and checks."""
    count, key, check = (x.reshape(n, BASE) for x in base)
    flat = np.concatenate([totals[:, None].astype("<u4").view(np.uint8), count.astype("<u4").view(np.uint8), key.astype("<u8").view(np.uint8), check.astype("<u4").view(np.uint8)], axis=1)
    return [base64.b64encode(x.tobytes()).decode() for x in flat]


def with_next(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """Rows dealt into runs of neighbouring ids, each run in order and ended by a copy of the row after it.

    ``run``, ``follows`` (true for that copy), ``id``, ``text``; partitions hold whole runs, sorted. The runs' bounds and
    first rows are all that the driver sees: four for each shuffle partition.
    """
    spark = docs.sparkSession
    rows = docs.select(F.col(id_col).alias("id"), F.coalesce(F.col(text_col), F.lit("")).alias("text")).withColumn("tie", F.xxhash64("text"))
    many = 4 * C.partitions(spark)
    bounds = sorted({float(x) for x in rows.agg(F.percentile_approx("id", [i / many for i in range(1, many)], 50 * many)).first()[0] or []})
    runs = rows.withColumn("place", F.col("id").cast("double"))
    if bounds:
        # a binary search in the JVM; nulls go behind the last range
        runs = Bucketizer(splits=[-math.inf, *bounds, math.inf], inputCol="place", outputCol="range", handleInvalid="keep").transform(runs)
        runs = runs.withColumn("run", F.when(F.col("id").isNull(), len(bounds) + 1).otherwise(len(bounds) - F.col("range").cast("int")))
    else:
        runs = runs.withColumn("run", F.lit(0))
    runs = runs.select("id", "text", "tie", "run")
    heads = sorted((x.run, x.head) for x in runs.groupBy("run").agg(F.max(F.struct("id", "tie")).alias("head")).collect())
    extra = F.lit(None).cast("int")
    if heads:
        before = {head: heads[i - 1][0] for i, (_, head) in enumerate(heads)}
        known = spark.createDataFrame([(h[0], h[1], r) for h, r in before.items()], "head_id long, head_tie long, extra int")
        runs = runs.join(F.broadcast(known), F.col("id").eqNullSafe(F.col("head_id")) & (F.col("tie") == F.col("head_tie")), "left")
        extra = F.col("extra")
    dealt = runs.select("id", "text", "tie", F.explode(F.when(extra.isNull(), F.array(F.struct("run", F.lit(False).alias("follows")))).otherwise(F.array(F.struct("run", F.lit(False).alias("follows")), F.struct(extra.alias("run"), F.lit(True).alias("follows"))))).alias("to"))
    dealt = dealt.select("to.run", "to.follows", "id", "text", "tie").repartition(C.partitions(spark), "run")
    return dealt.sortWithinPartitions("run", "follows", F.desc_nulls_last("id"), F.desc("tie")).drop("tie")


def compare_versions(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Each text against its edited form, whose last third comes from the next text, and against the next text."""
    rows = with_next(docs, id_col, text_col)
    names = [id_col, "n_chars", "edited_sha256", "fingerprint", "edited_fingerprint", "near_edited", "near_next"]

    def compare(rows: list[tuple], digests: Digests) -> pa.RecordBatch:
        own = [i for i, x in enumerate(rows) if not x[1]]
        if own and own[-1] == len(rows) - 1:
            own.pop()
        sizes, edited = [], []
        for i in own:
            text, after = rows[i][3], rows[i + 1][3]
            n = len(text)
            sizes.append(n)
            edited.append((text[: n - n // 3] + after[: n // 3]).encode())
        raw = [x[3].encode() for x in rows] + edited
        owner, keys = digests.of(raw)
        n = len(raw)
        base = sketches(owner, keys, n, BASE)
        marks = texts_of(base, np.bincount(owner, minlength=n), n)
        mine = np.array(own, np.int64)
        near = likeness(owner, keys, n, np.concatenate([mine, mine]), np.concatenate([len(rows) + np.arange(len(own)), mine + 1]), base)
        made = [pa.array([rows[i][2] for i in own], ids), pa.array(sizes, pa.int64()), pa.array([hashlib.sha256(x).hexdigest() for x in edited], pa.string())]
        made += [pa.array([marks[i] for i in own], pa.string()), pa.array(marks[len(rows) :], pa.string()), pa.array(near[: len(own)]), pa.array(near[len(own) :])]
        return pa.RecordBatch.from_arrays(made, names)

    ids = pa.int64()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        digests, held = Digests(), []
        for batch in C.slices(batches, most_bytes=2 << 20, most_rows=512):
            held += zip(*(batch.column(c).to_pylist() for c in ("run", "follows", "id", "text")), strict=True)
            yield compare(held, digests)
            held = held[-1:]

    fields = [T.StructField(id_col, T.LongType()), T.StructField("n_chars", T.LongType()), *[T.StructField(c, T.StringType()) for c in names[2:5]], *[T.StructField(c, T.DoubleType()) for c in names[5:]]]
    return C.map_arrow(rows.withColumn("id", F.col("id").cast("long")), run, T.StructType(fields))


def op7_iblt_fingerprint(spark, sf_dir: str) -> DataFrame:
    return compare_versions(C.table(spark, sf_dir, "documents"))
