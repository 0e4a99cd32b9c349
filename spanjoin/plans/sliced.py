"""The two-phase join by slices of the curve, each in one task, without a row for any candidate.

The curve is cut where the spans' starts have their quantiles, so slices hold like numbers of spans. A container goes to
every slice that its hull meets, with its head and what it has there: R's spans, S's packed bitmap (cut only if it meets
several slices) or spans. Within a slice hulls meet through an index, certainty tests decide pairs from heads, and
bitmaps are opened for what is left. A candidate counts in the slice where the later of its hulls starts.

What is found goes on as lists of partners of an S object, so that a pair takes few bytes until the result is read.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import cached_property

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import packers
from ..operators import certainty

#: Spans of both sides in a slice, spans met at a time, pairs of objects marked at a time, and bytes of bitmaps opened at a time.
SLICE, MET, MARKED, OPENED = 200_000, 1 << 20, 8 << 20, 8 << 20
#: Bytes of S's pieces that are looked at together for objects that are alike, and ids in the lists of a run of rows.
HELD, LISTED = 32 << 20, 1 << 20
#: Spans met by one bitmap, and its bytes, from and up to which it is asked for all of them by a count for each cell.
MANY, SMALL_BITMAP = 1024, 1 << 20
#: Bytes of S's bitmaps in a slice, and slices made for their sake at most.
SLICE_BYTES, MOST_FOR_BYTES = 32 << 20, 1024
#: Partners of an S object are listed by blocks of R's ids, so that no list passes a million.
BLOCK_BITS = 20
STEP = 4
PIECE = "part int, side int, id long, seq int, lo long, hi long, n_white long, gap long, density double, packer string, raw_len long, first long, blob binary"
NAMES = [x.split()[0] for x in PIECE.split(", ")]
_MASK = np.array([0xFF00 >> i & 0xFF for i in range(8)], np.uint8)


def edges_of(outer: DataFrame, inner: DataFrame) -> list[int]:
    """Where the curve is cut: near the quantiles of the spans' starts, or of heads' where there are no spans. They only deal out work."""
    starts, n = None, 0
    for side in (outer, inner):
        one = side.select(F.explode("spans.lo").alias("lo")) if "spans" in side.columns else side.select("lo")
        starts = one if starts is None else starts.unionByName(one)
        n += side.agg(F.coalesce(F.sum("n_spans"), F.lit(0))).first()[0]
    held = inner.agg(F.coalesce(F.sum(F.shiftright("hi", 3) - F.shiftright("lo", 3) + 1), F.lit(0))).first()[0] if "spans" not in inner.columns else 0
    parts = max(int(outer.sparkSession.conf.get("spark.sql.shuffle.partitions")), -(-n // SLICE), min(held // SLICE_BYTES, MOST_FOR_BYTES))
    found = starts.agg(F.percentile_approx("lo", [i / parts for i in range(1, parts)], max(10_000, 20 * parts))).first()[0] if parts > 1 else None
    return sorted(set(found or []))


def _slices(lo: np.ndarray, hi: np.ndarray, edges: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Each row's place and each slice that it meets."""
    first, last = np.searchsorted(edges, lo, side="right"), np.searchsorted(edges, hi, side="right")
    many = last - first + 1
    take = np.repeat(np.arange(len(lo)), many)
    return take, np.repeat(first - (np.cumsum(many) - many), many) + np.arange(len(take))


def _bounds(part: np.ndarray, edges: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """First and last cell of each slice."""
    outer = np.concatenate([[0], edges, [np.iinfo(np.int64).max]])
    return outer[part], outer[part + 1] - 1


def _heads(batch: pa.RecordBatch, take: np.ndarray, part: np.ndarray, side: int) -> list[pa.Array]:
    rows = pa.array(take)
    return [pa.array(part.astype(np.int32)), pa.array(np.full(len(take), side, np.int32)), *(batch.column(c).take(rows) for c in ("id", "seq", "lo", "hi", "n_white", "gap", "density"))]


def spans_by_slice(nested: DataFrame, edges: list[int], side: int) -> DataFrame:
    """Pieces of containers with ``spans``; a piece's blob is the first cells of its spans, then their last cells."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        at = np.asarray(edges, np.int64)
        for whole in batches:
            for i in range(0, whole.num_rows, 4096):
                batch = whole.slice(i, 4096)
                lists = batch.column("spans")
                flat = lists.flatten()
                lo, hi = (flat.field(c).to_numpy() for c in ("lo", "hi"))
                ends = lists.offsets.to_numpy().astype(np.int64)
                ends = ends - ends[0]
                take, part = _slices(*(batch.column(c).to_numpy() for c in ("lo", "hi")), at)
                a, b = ends[take], ends[take + 1]
                for j in np.flatnonzero(np.bincount(take, minlength=batch.num_rows)[take] > 1).tolist():
                    first, last = _bounds(part[j : j + 1], at)
                    s, e = int(a[j]), int(b[j])
                    a[j], b[j] = s + np.searchsorted(hi[s:e], first[0]), s + np.searchsorted(lo[s:e], last[0], side="right")
                    b[j] = max(a[j], b[j])
                blobs = [lo[s:e].tobytes() + hi[s:e].tobytes() for s, e in zip(a.tolist(), b.tolist(), strict=True)]
                n = len(take)
                yield pa.RecordBatch.from_arrays([*_heads(batch, take, part, side), pa.nulls(n, pa.string()), pa.array(b - a), pa.nulls(n, pa.int64()), pa.array(blobs, pa.binary())], NAMES)

    return nested.select("id", "seq", "lo", "hi", "n_white", "gap", "density", "spans").mapInArrow(run, PIECE)


def bodies_by_slice(head: DataFrame, body: DataFrame, edges: list[int], side: int) -> DataFrame:
    """Pieces of packed containers. One that meets a single slice goes on as it is packed."""
    rows = body.join(head.select("id", "seq", "lo", "hi", "n_white", "gap", "density"), ["id", "seq"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        at = np.asarray(edges, np.int64)
        for whole in batches:
            for i in range(0, whole.num_rows, 64):
                batch = whole.slice(i, 64)
                lo, hi = (batch.column(c).to_numpy() for c in ("lo", "hi"))
                take, part = _slices(lo, hi, at)
                first, last = _bounds(part, at)
                start, stop = np.maximum(lo[take], first) >> 3, np.minimum(hi[take], last) >> 3
                cut = np.bincount(take, minlength=batch.num_rows) > 1
                names, lengths, blobs, open_, raw = [], [], [], -1, b""
                for k, j in enumerate(take.tolist()):
                    packer, raw_len, blob = batch.column("packer")[j].as_py(), batch.column("raw_len")[j].as_py(), batch.column("blob")[j]
                    if cut[j]:
                        if open_ != j:
                            open_, raw = j, packers.unpack(packer, blob.as_py(), raw_len)
                        own = int(lo[j]) >> 3
                        piece = raw[int(start[k]) - own : int(stop[k]) - own + 1]
                        packer, raw_len, blob = "raw", len(piece), pa.scalar(piece, pa.binary())
                    names.append(packer)
                    lengths.append(raw_len)
                    blobs.append(blob.as_py())
                yield pa.RecordBatch.from_arrays([*_heads(batch, take, part, side), pa.array(names, pa.string()), pa.array(lengths, pa.int64()), pa.array(start << 3), pa.array(blobs, pa.binary())], NAMES)

    return rows.mapInArrow(run, PIECE)


def heads_by_slice(head: DataFrame, edges: list[int], side: int) -> DataFrame:
    """Heads alone, as pieces without a blob."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        at = np.asarray(edges, np.int64)
        for whole in batches:
            for i in range(0, whole.num_rows, 4096):
                batch = whole.slice(i, 4096)
                take, part = _slices(*(batch.column(c).to_numpy() for c in ("lo", "hi")), at)
                n = len(take)
                blank = [pa.nulls(n, pa.string()), pa.array(np.zeros(n, np.int64)), pa.nulls(n, pa.int64()), pa.array([b""] * n, pa.binary())]
                yield pa.RecordBatch.from_arrays([*_heads(batch, take, part, side), *blank], NAMES)

    return head.select("id", "seq", "lo", "hi", "n_white", "gap", "density").mapInArrow(run, PIECE)


class Index:
    """Intervals by their first cell, apart by length, to find those that meet others."""

    def __init__(self, lo: np.ndarray, hi: np.ndarray) -> None:
        level = np.frexp((hi - lo).astype(np.float64))[1] // STEP
        self.order = np.lexsort((lo, level))
        self.lo, self.hi, level = lo[self.order], hi[self.order], level[self.order]
        cut = [0, *(np.flatnonzero(np.diff(level)) + 1).tolist(), len(lo)]
        self.groups = [(a, b, int((self.hi[a:b] - self.lo[a:b]).max())) for a, b in zip(cut, cut[1:], strict=False) if b > a]

    def ranges(self, lo: np.ndarray, hi: np.ndarray) -> list[tuple[np.ndarray, np.ndarray]]:
        return [(a + np.searchsorted(self.lo[a:b], lo - longest), a + np.searchsorted(self.lo[a:b], hi, side="right")) for a, b, longest in self.groups]

    def met(self, ranges, lo: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Places of those asked for, and of the intervals that they meet."""
        asked, found = [np.zeros(0, np.int64)], [np.zeros(0, np.int64)]
        for a, b in ranges:
            n = b - a
            q = np.repeat(np.arange(len(n)), n)
            k = np.arange(len(q)) + np.repeat(a - (np.cumsum(n) - n), n)
            keep = self.hi[k] >= lo[q]
            asked.append(q[keep])
            found.append(self.order[k[keep]])
        return np.concatenate(asked), np.concatenate(found)


class Alike:
    """Objects whose pieces in a slice are the same, as one: only the first of each class is looked at, what is found goes to all its members."""

    def __init__(self, rows: pa.Table) -> None:
        """``rows`` are ordered by ``id`` and ``seq``."""
        id_ = rows.column("id").to_numpy()
        start = np.concatenate([[0], np.flatnonzero(np.diff(id_)) + 1, [len(id_)]])
        head = np.column_stack([rows.column(c).to_numpy().view(np.int64) for c in ("lo", "hi", "n_white", "gap", "density")] + [rows.column("seq").to_numpy().astype(np.int64)]).tobytes()
        blob, ends, seen, cls = rows.column("blob").to_pylist(), start.tolist(), {}, []
        for a, b in zip(ends, ends[1:], strict=False):
            key = head[48 * a : 48 * b], *blob[a:b]
            cls.append(seen.setdefault(key, len(seen)))
        cls = np.array(cls, np.int64)
        order = np.argsort(cls, kind="stable")
        ids, size = id_[start[:-1]], np.bincount(cls)
        self.all, self.members, self.at = ids, order, np.concatenate([[0], np.cumsum(size)])
        # the first of each class stands for it
        first = order[self.at[:-1]]
        self.rows = rows if len(size) == len(ids) else rows.take(pa.array(np.flatnonzero(np.isin(np.repeat(np.arange(len(ids)), np.diff(start)), first))))
        by_id = np.argsort(ids[first])
        self.ids, self.of = ids[first][by_id], by_id

    def spread(self, ids: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Places among ``ids``, which stand for their classes, and the places in ``all`` of the members of those classes."""
        cls = self.of[np.searchsorted(self.ids, ids)]
        n = self.at[cls + 1] - self.at[cls]
        place = np.repeat(np.arange(len(ids)), n)
        return place, self.members[np.arange(len(place)) + np.repeat(self.at[cls] - (np.cumsum(n) - n), n)]


class _Outer:
    """R's pieces in a slice."""

    def __init__(self, pieces: list[pa.RecordBatch], alike: bool = False) -> None:
        rows = pa.Table.from_batches(pieces).combine_chunks()
        self.alike = Alike(rows) if alike else None
        rows = self.alike.rows.combine_chunks() if alike else rows
        self.head = {c: rows.column(c).to_numpy() for c in ("id", "lo", "hi", "n_white", "gap", "density")}
        self.ids, self.of = np.unique(self.head["id"], return_inverse=True)
        n = rows.column("raw_len").to_numpy()
        flat = [np.frombuffer(x, np.int64) for x in rows.column("blob").to_pylist()]
        self.lo, self.hi = (np.concatenate([x[h * m : (h + 1) * m] for x, m in zip(flat, n.tolist(), strict=True)]) for h in (0, 1))
        self.owner = np.repeat(np.arange(len(n)), n)
        self.spans, self.hulls = Index(self.lo, self.hi), Index(self.head["lo"], self.head["hi"])


def decided(r: dict, i: np.ndarray, s: dict, j: np.ndarray) -> np.ndarray:
    """``certainty.decide`` over arrays, of pairs whose hulls overlap."""
    return certainty.decided_arrays({c: r[c][i] for c in ("lo", "hi", "n_white", "gap")}, {c: s[c][j] for c in ("lo", "hi", "n_white", "gap")})


def _opened(batch: pa.RecordBatch) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """All bytes of S's pieces, where each starts, and how many it has."""
    raw = [packers.unpack(p, b, n) for p, b, n in zip(batch.column("packer").to_pylist(), batch.column("blob").to_pylist(), batch.column("raw_len").to_pylist(), strict=True)]
    length = np.array([len(x) for x in raw], np.int64)
    return np.frombuffer(b"".join([*raw, b"\0"]), np.uint8), np.cumsum(length) - length, length


class Bits:
    """Counts of ones up to any cell of many bitmaps at once."""

    def __init__(self, batch: pa.RecordBatch) -> None:
        self.raw, self.at, length = _opened(batch)
        self.first, self.stop = batch.column("first").to_numpy(), batch.column("first").to_numpy() + 8 * length

    @cached_property
    def upto(self) -> np.ndarray:
        kind = np.int32 if len(self.raw) < 1 << 28 else np.int64
        return np.concatenate([np.zeros(1, kind), np.cumsum(np.bitwise_count(self.raw), dtype=kind)])

    def _rank(self, place: np.ndarray) -> np.ndarray:
        byte = place >> 3
        return self.upto[byte] + np.bitwise_count(self.raw[byte] & _MASK[place & 7])

    def hold(self, j: np.ndarray, lo: np.ndarray, hi: np.ndarray) -> np.ndarray:
        """Whether bitmap ``j`` has a one from ``lo`` to ``hi``."""
        lo, stop = np.maximum(lo, self.first[j]), np.minimum(hi + 1, self.stop[j])
        move = 8 * self.at[j] - self.first[j]
        return (self._rank(np.maximum(lo, stop) + move) > self._rank(lo + move)) if len(j) else np.zeros(0, bool)


class _Meeting:
    """One slice: R's pieces against runs of S's."""

    def __init__(self, outer: _Outer, start: int, certain: bool, by_density: bool) -> None:
        self.r, self.start, self.certain, self.by_density = outer, start, certain, by_density
        n = len(outer.ids)
        self.rows = min(max(1, MARKED // max(n, 1)), 1 << 14) if certain or by_density else 1 << 14
        size = n * self.rows if certain or by_density else 0
        self.done, self.best = np.zeros(size, bool), np.zeros(size if by_density else 0, np.float32)

    def runs(self, batch: pa.RecordBatch) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        """``r_id`` and ``s_id`` of found pairs, by S's pieces in runs of bounded work."""
        lo, hi = (batch.column(c).to_numpy() for c in ("lo", "hi"))
        ranges = self.r.spans.ranges(lo, hi)
        work = np.cumsum(sum((b - a for a, b in ranges), np.zeros(len(lo), np.int64)))
        size = np.cumsum(batch.column("raw_len").to_numpy())
        at = 0
        while at < batch.num_rows:
            upto = min(int(np.searchsorted(work, (work[at - 1] if at else 0) + MET, side="right")), int(np.searchsorted(size, (size[at - 1] if at else 0) + OPENED, side="right")))
            n = max(1, min(upto - at, self.rows))
            yield self._run(batch.slice(at, n), [(a[at : at + n], b[at : at + n]) for a, b in ranges])
            at += n

    def _candidates(self, s: dict) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        """Places of R's and S's hulls that meet, in runs of bounded work; each candidate in the slice of its later start only."""
        r, at = self.r, 0
        ranges = r.hulls.ranges(s["lo"], s["hi"])
        work = np.cumsum(sum((b - a for a, b in ranges), np.zeros(len(s["lo"]), np.int64)))
        while at < len(work):
            n = max(1, int(np.searchsorted(work, (work[at - 1] if at else 0) + MET, side="right")) - at)
            j, i = r.hulls.met([(a[at : at + n], b[at : at + n]) for a, b in ranges], s["lo"][at : at + n])
            j += at
            own = np.maximum(r.head["lo"][i], s["lo"][j]) >= self.start
            yield i[own], j[own]
            at += n

    def _certain(self, s: dict, of: np.ndarray) -> np.ndarray:
        """Codes of pairs that heads decide."""
        r, found = self.r, [np.zeros(0, np.int64)]
        for i, j in self._candidates(s):
            sure = decided(r.head, i, s, j)
            found.append(of[j[sure]] * len(r.ids) + r.of[i[sure]])
        return np.unique(np.concatenate(found))

    def parted(self, batch: pa.RecordBatch, theirs: Alike) -> Iterator[pa.RecordBatch]:
        """Lists of R's ids by ``s_id``, ``block`` and ``seq``: those that heads decide against the object (``seq`` -1), and the candidates of each container that heads don't decide here."""
        r, n = self.r, len(self.r.ids)
        s = {c: batch.column(c).to_numpy() for c in ("id", "seq", "lo", "hi", "n_white", "gap")}
        ids, of = np.unique(s["id"], return_inverse=True)
        s_id, seq = np.concatenate([ids, s["id"]]), np.concatenate([np.full(len(ids), -1, np.int32), s["seq"]])
        for i, j in self._candidates(s):
            pair, sure = of[j] * n + r.of[i], decided(r.head, i, s, j)
            done = np.unique(pair[sure])
            left = np.flatnonzero(~sure)
            left = left[~_among(pair[left], done)]
            both = np.concatenate([done, np.unique((j[left] + len(ids)) * n + r.of[i[left]])])
            for row, own, block, lists in _lists(both // n, r.ids[both % n], s_id, r.alike, theirs, True):
                yield pa.RecordBatch.from_arrays([pa.array(own), pa.array(block), pa.array(seq[row]), lists], ["s_id", "block", "seq", "r_ids"])

    def _asked(self, batch: pa.RecordBatch, of: np.ndarray, ranges) -> np.ndarray:
        """Codes of pairs with a hit, by going through S's bitmaps one at a time with all spans that each meets."""
        r, bits, found = self.r, Bits(batch), [np.zeros(0, np.int64)]
        for j, (first, at, stop) in enumerate(zip(bits.first.tolist(), bits.at.tolist(), bits.stop.tolist(), strict=True)):
            n = stop - first
            upto = np.concatenate([[0], np.cumsum(np.unpackbits(bits.raw[at : at + n // 8]), dtype=np.int32)]) if n <= 8 * SMALL_BITMAP else None
            for a, b in ((int(a[j]), int(b[j])) for a, b in ranges):
                lo, hi = r.spans.lo[a:b], r.spans.hi[a:b]
                if upto is None:
                    hit = bits.hold(np.full(b - a, j), np.minimum(lo, stop), hi)
                else:
                    hit = upto[np.clip(hi - (first - 1), 0, n)] > upto[np.clip(lo - first, 0, n)]
                found.append(of[j] * len(r.ids) + r.of[r.owner[r.spans.order[a + np.flatnonzero(hit)]]])
        return np.concatenate(found)

    def _run(self, batch: pa.RecordBatch, ranges) -> tuple[np.ndarray, np.ndarray]:
        r = self.r
        s = {c: batch.column(c).to_numpy() for c in ("id", "lo", "hi", "n_white", "gap", "density")}
        ids, of = np.unique(s["id"], return_inverse=True)
        sure = self._certain(s, of) if self.certain else np.zeros(0, np.int64)
        spans = batch.column("packer").null_count > 0
        # with one container for each object there is no order to keep
        single = len(ids) == batch.num_rows and len(r.ids) == len(r.head["id"])
        if not spans and not self.certain and (not self.by_density or single) and sum(int((b - a).sum()) for a, b in ranges) >= MANY * batch.num_rows:
            both = np.unique(self._asked(batch, of, ranges))
            return r.ids[both % len(r.ids)], ids[both // len(r.ids)]
        if spans:
            j, k, test = *_span_hits(batch, r), None
        else:
            j, k = r.spans.met(ranges, s["lo"])
            bits = Bits(batch)
            test = lambda at: bits.hold(j[at], r.lo[k[at]], r.hi[k[at]])
        code = of[j] * len(r.ids) + r.of[r.owner[k]]
        self.done[sure] = True
        if self.certain and len(sure):
            left = np.flatnonzero(~self.done[code])
            j, k, code = j[left], k[left], code[left]
        found = [sure]
        if test is None:
            found.append(code)
        elif not self.by_density:
            found.append(code[test(slice(None))])
        elif len(code):
            # the densest candidate of each pair first; the others only where it has no hit
            dense = (r.head["density"][r.owner[k]] * s["density"][j]).astype(np.float32)
            np.maximum.at(self.best, code, dense)
            first = dense >= self.best[code]
            self.best[code] = 0
            at = np.flatnonzero(first)
            hit = code[at[test(at)]]
            self.done[hit] = True
            at = np.flatnonzero(~first & ~self.done[code])
            self.done[hit] = False
            found += [hit, code[at[test(at)]]]
        self.done[sure] = False
        both = np.unique(np.concatenate(found))
        return r.ids[both % max(len(r.ids), 1)], ids[both // max(len(r.ids), 1)]


def _among(codes: np.ndarray, ordered: np.ndarray) -> np.ndarray:
    """Whether each code is among ascending ones."""
    if not len(ordered):
        return np.zeros(len(codes), bool)
    return ordered[np.minimum(np.searchsorted(ordered, codes), len(ordered) - 1)] == codes


def _lists(row: np.ndarray, r_id: np.ndarray, s_id: np.ndarray, ours: Alike, theirs: Alike, within: bool = False) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray, pa.ListArray]]:
    """``row``, S's id, block of R's ids and list of these, for all members of both sides' classes, in runs of bounded size.

    ``row`` and ``r_id`` are pairs, ``s_id`` is by ``row``. ``within``: ids count from the start of their block, in four bytes.
    """
    if not len(row):
        return
    place, at = ours.spread(r_id)
    code = np.sort(row[place] * len(ours.all) + at)
    row, r_id = code // len(ours.all), ours.all[code % len(ours.all)]
    block = r_id >> BLOCK_BITS
    first = np.concatenate([[0], np.flatnonzero((np.diff(row) != 0) | (np.diff(block) != 0)) + 1])
    size = np.diff(np.append(first, len(row)))
    row, block = row[first], block[first]
    ids = (r_id & (1 << BLOCK_BITS) - 1).astype(np.int32) if within else r_id
    place, member = theirs.spread(s_id[row])
    member, work, at = theirs.all[member], np.cumsum(size[place]), 0
    while at < len(place):
        n = max(1, int(np.searchsorted(work, (work[at - 1] if at else 0) + LISTED, side="right")) - at)
        own = place[at : at + n]
        ends = np.concatenate([[0], np.cumsum(size[own])])
        take = np.arange(ends[-1]) + np.repeat(first[own] - ends[:-1], size[own])
        yield row[own], member[at : at + n], block[own], pa.ListArray.from_arrays(pa.array(ends.astype(np.int32)), pa.array(ids[take]))
        at += n


def _span_hits(batch: pa.RecordBatch, r: _Outer) -> tuple[np.ndarray, np.ndarray]:
    """Spans of S's pieces and of R that share a cell, as places of S's piece and of R's span."""
    n = batch.column("raw_len").to_numpy()
    flat = [np.frombuffer(x, np.int64) for x in batch.column("blob").to_pylist()]
    lo, hi = (np.concatenate([x[h * m : (h + 1) * m] for x, m in zip(flat, n.tolist(), strict=True)]) for h in (0, 1))
    owner, found = np.repeat(np.arange(len(n)), n), []
    ranges = r.spans.ranges(lo, hi)
    work = np.cumsum(sum((b - a for a, b in ranges), np.zeros(len(lo), np.int64)))
    at = 0
    while at < len(lo):
        m = max(1, int(np.searchsorted(work, (work[at - 1] if at else 0) + MET, side="right")) - at)
        q, k = r.spans.met([(a[at : at + m], b[at : at + m]) for a, b in ranges], lo[at : at + m])
        found.append((owner[q + at], k))
        at += m
    return tuple(np.concatenate(x) for x in zip(*found, strict=True)) if found else (np.zeros(0, np.int64), np.zeros(0, np.int64))


def _partners(r_id: np.ndarray, s_id: np.ndarray, ours: Alike, theirs: Alike) -> Iterator[pa.RecordBatch]:
    """Lists of R's ids by S's id and block of R's ids."""
    own, row = np.unique(s_id, return_inverse=True)
    for _, member, block, lists in _lists(row, r_id, own, ours, theirs):
        yield pa.RecordBatch.from_arrays([pa.array(member), pa.array(block), lists], ["s_id", "block", "r_ids"])


def _by_slice(outer: DataFrame, head: DataFrame, body: DataFrame | None) -> tuple[DataFrame, list[int]]:
    edges = edges_of(outer, head)
    if "spans" in outer.columns:
        inner = spans_by_slice(head, edges, 1) if body is None else bodies_by_slice(head, body, edges, 1)
        pieces = spans_by_slice(outer, edges, 0).unionByName(inner)
    else:
        pieces = heads_by_slice(outer, edges, 0).unionByName(heads_by_slice(head, edges, 1))
    return pieces.repartitionById(len(edges) + 1, "part").sortWithinPartitions("part", "side", "id", "seq"), edges


def _over(outer: DataFrame, head: DataFrame, body: DataFrame | None, made, schema: str, count: bool = False, **how) -> DataFrame:
    pieces, edges = _by_slice(outer, head, body)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        part, ours, theirs, meeting = -1, [], [], None

        def met() -> Iterator[pa.RecordBatch]:
            if theirs:
                rows = pa.Table.from_batches(theirs).combine_chunks()
                theirs.clear()
                yield from made(meeting, rows)

        for batch in batches:
            key = batch.column("part").to_numpy().astype(np.int64) * 2 + batch.column("side").to_numpy()
            cut = [0, *(np.flatnonzero(np.diff(key)) + 1).tolist(), len(key)]
            for a, b in zip(cut, cut[1:], strict=False):
                if a == b:
                    continue
                rows = batch.slice(a, b - a)
                if key[a] >> 1 != part:
                    yield from met()
                    part, ours, meeting = int(key[a] >> 1), [], None
                if key[a] & 1 == 0:
                    ours.append(rows)
                elif ours:
                    if meeting is None:
                        meeting = _Meeting(_Outer(ours, not count), edges[part - 1] if part else 0, **how)
                    if theirs and sum(x.nbytes for x in theirs) + rows.nbytes > HELD:
                        yield from met()
                    theirs.append(rows)
        yield from met()

    return pieces.mapInArrow(run, schema)


def partners(outer: DataFrame, head: DataFrame, body: DataFrame | None, certain: bool, by_density: bool) -> DataFrame:
    """``s_id``, ``block``, ``r_ids``: the ids of all R objects that share a cell, each once.

    ``outer``: R's containers with ``spans``; ``head``, ``body``: S's; without ``body``, ``head`` has ``spans``.
    """

    def made(meeting: _Meeting, rows: pa.Table) -> Iterator[pa.RecordBatch]:
        theirs = Alike(rows)
        for batch in theirs.rows.combine_chunks().to_batches():
            for pairs in meeting.runs(batch):
                yield from _partners(*pairs, meeting.r.alike, theirs)

    found = _over(outer, head, body, made, "s_id long, block long, r_ids array<long>", certain=certain, by_density=by_density)
    return found.groupBy("s_id", "block").agg(F.array_distinct(F.flatten(F.collect_list("r_ids"))).alias("r_ids"))


def pairs_of(listed: DataFrame) -> DataFrame:
    return listed.select(F.explode("r_ids").alias("r_id"), "s_id")


def count_candidates(outer: DataFrame, head: DataFrame) -> int:
    """Containers whose hulls overlap, from heads alone, counted where the later one starts: those that start up to a hull's end, less those that end before its start."""

    def made(meeting: _Meeting, rows: pa.Table) -> Iterator[pa.RecordBatch]:
        (r_lo, r_hi), (lo, hi) = ((h["lo"], h["hi"]) for h in (meeting.r.head, {c: rows.column(c).to_numpy() for c in ("lo", "hi")}))
        met = np.searchsorted(np.sort(r_lo), hi, side="right") - np.searchsorted(np.sort(r_hi), lo)
        # two that both start before the slice meet, but count in another
        both = int((r_lo < meeting.start).sum()) * int((lo < meeting.start).sum())
        yield pa.RecordBatch.from_arrays([pa.array([int(met.sum()) - both], pa.int64())], ["n"])

    heads = (x.select("id", "seq", "lo", "hi", "n_white", "n_spans", "gap", "density") for x in (outer, head))
    return _over(*heads, None, made, "n long", certain=False, by_density=False, count=True).agg(F.coalesce(F.sum("n"), F.lit(0))).first()[0]


def undecided(outer: DataFrame, head: DataFrame) -> DataFrame:
    """``id``, ``seq``: S's containers with a candidate whose pair of objects no candidate's heads decide. ``outer``, ``head``: heads of R and S.

    A pair may be decided in another slice than the candidate's, so both go on as lists to S's object, where they meet.
    """

    def made(meeting: _Meeting, rows: pa.Table) -> Iterator[pa.RecordBatch]:
        theirs = Alike(rows)
        for batch in theirs.rows.combine_chunks().to_batches():
            yield from meeting.parted(batch, theirs)

    def asked(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        last, done = None, np.zeros(0, np.int64)  # the list that may go on, and the ids decided for it
        for batch in batches:
            if not batch.num_rows:
                continue
            s_id, block, seq = (batch.column(c).to_numpy() for c in ("s_id", "block", "seq"))
            new = np.append(True, (np.diff(s_id) != 0) | (np.diff(block) != 0))
            new[0] = last != (s_id[0], block[0])
            own = np.cumsum(new)
            lists = batch.column("r_ids")
            owner = np.repeat(np.arange(len(s_id)), np.diff(lists.offsets.to_numpy()))
            code, sure = own[owner] << BLOCK_BITS | lists.flatten().to_numpy(), seq[owner] < 0
            # what was held is for number 0, the list that the batch before ended with
            done = np.union1d(done, code[sure])
            hit = np.unique(owner[~sure][~_among(code[~sure], done)])
            yield pa.RecordBatch.from_arrays([pa.array(s_id[hit]), pa.array(seq[hit])], ["id", "seq"])
            last, done = (s_id[-1], block[-1]), done[np.searchsorted(done, own[-1] << BLOCK_BITS) :] & (1 << BLOCK_BITS) - 1

    found = _over(outer, head, None, made, "s_id long, block long, seq int, r_ids array<int>", certain=False, by_density=False)
    parted = int(outer.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    # what is decided comes first
    return found.repartition(parted, "s_id").sortWithinPartitions("s_id", "block", "seq").mapInArrow(asked, "id long, seq int").distinct()
