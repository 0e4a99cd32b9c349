"""Byte-level BPE: encoding by a two-tier lookup, and decoding.

Tier one is a minimal perfect hash over the vocabulary: displacements by bucket, one slot for each token and the token's
bytes in it, so that a pre-token that is a token itself costs one probe. Tier two takes the other pre-tokens: a linked
list over their bytes, and a heap of the pairs that may merge, lowest rank first and leftmost among equals. Both are
built once from the rank file, whose size bounds what is broadcast. A batch of texts is parted ahead of its blanks, where
no pre-token reaches over, so that both tiers see each distinct word once; texts with tangled white space go whole.

Rows: a null text counts as empty and gives no ids. Columns of the input beside id and text pass only where asked for.
"""

from __future__ import annotations

import base64
import gc
import hashlib
from collections.abc import Iterable, Iterator
from functools import cache
from heapq import heapify, heappop, heappush
from itertools import chain

import numpy as np
from spanjoin import _tokenizer_assets
import pyarrow as pa
import pyarrow.compute as pc
import regex
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import common as C

MASK = (1 << 64) - 1
#: A worker keeps so many words shorter than LONG, and as many older ones; what it forgets it works out again.
REMEMBERED = 150_000
LONG = 64


def _slot(h: int, d: int, n: int) -> int:
    x = ((h ^ d * 0x9E3779B97F4A7C15) & MASK) * 0xBF58476D1CE4E5B9 & MASK
    return (x ^ x >> 31) % n


class PerfectHash:
    """Maps n distinct byte strings onto 0..n-1 without gaps; strings outside the set give -1."""

    def __init__(self, keys: list[bytes]) -> None:
        n = self.n = len(keys)
        self.buckets = max(1, n // 4)
        self.step = [0] * self.buckets
        self.keys: list[bytes] = [b""] * n
        self.index = [-1] * n
        by: list[list[int]] = [[] for _ in range(self.buckets)]
        hashes = [xxhash.xxh64_intdigest(k) for k in keys]
        for i, h in enumerate(hashes):
            by[h % self.buckets].append(i)
        free = [True] * n
        order = sorted(range(self.buckets), key=lambda b: -len(by[b]))
        for b in order:
            if len(by[b]) < 2:
                break
            d = 0
            while True:
                at = [_slot(hashes[i], d, n) for i in by[b]]
                if len(set(at)) == len(at) and all(free[s] for s in at):
                    break
                d += 1
            self.step[b] = d
            for i, s in zip(by[b], at, strict=True):
                free[s], self.keys[s], self.index[s] = False, keys[i], i
        spare = iter([s for s in range(n) if free[s]])
        for b in order:
            if len(by[b]) == 1:  # a bucket of one names its slot outright
                s = next(spare)
                self.step[b], self.keys[s], self.index[s] = -1 - s, keys[by[b][0]], by[b][0]

    def get(self, key: bytes) -> int:
        if not self.n:
            return -1
        h = xxhash.xxh64_intdigest(key)
        d = self.step[h % self.buckets]
        s = -1 - d if d < 0 else _slot(h, d, self.n)
        return self.index[s] if self.keys[s] == key else -1


class Vocabulary:
    """Tokens by id, the perfect hash over them, and the rank of each pair of tokens that makes a token."""

    def __init__(self, ranks: dict[bytes, int], pattern: str) -> None:
        self.pattern = pattern
        self.token = {r: t for t, r in ranks.items()}
        order = sorted(self.token)
        self.hash = PerfectHash([self.token[r] for r in order])
        self.rank = order
        self.byte = [ranks[bytes([b])] for b in range(256)]
        pairs = {(ranks[t[:i]], ranks[t[i:]]): r for t, r in ranks.items() for i in range(1, len(t)) if t[:i] in ranks and t[i:] in ranks}
        #: rank by left id, then by right id
        self.merge: list[dict[int, int]] = [{} for _ in range(max(order) + 1)]
        for (left, right), r in pairs.items():
            self.merge[left][right] = r
        #: of two bytes, 0 if they make no token
        self.first = [[ranks.get(bytes((a, b)), 0) for b in range(256)] for a in range(256)]

    @staticmethod
    def read(path: str, pattern: str = _tokenizer_assets.PATTERN) -> Vocabulary:
        with open(path, "rb") as lines:
            return Vocabulary({base64.b64decode(a): int(b) for a, b in map(bytes.split, lines)}, pattern)

    def whole(self, piece: bytes) -> int:
        i = self.hash.get(piece)
        return -1 if i < 0 else self.rank[i]

    def merged(self, piece: bytes) -> list[int]:
        """Merge bytes to tokens, lowest rank first. A heap entry is a rank with a place below it; outdated ones are passed over."""
        ids, merge, first = [self.byte[b] for b in piece], self.merge, self.first
        n = len(ids)
        shift = n.bit_length()
        mask = (1 << shift) - 1
        heap = [r << shift | i for i, (a, b) in enumerate(zip(piece, piece[1:], strict=False)) if (r := first[a][b])]
        if not heap:
            return ids
        after, before = [*range(1, n + 1)], [*range(-1, n - 1)]
        heapify(heap)
        ids.append(-1)  # stands behind the last byte and merges with nothing
        while heap:
            top = heappop(heap)
            i, rank = top & mask, top >> shift
            left, j = ids[i], after[i]
            if left < 0 or merge[left].get(ids[j]) != rank:
                continue
            ids[i], ids[j] = rank, -1
            after[i] = k = after[j]
            if k < n:
                before[k] = i
                if r := merge[rank].get(ids[k]):
                    heappush(heap, r << shift | i)
            if (h := before[i]) >= 0 and (r := merge[ids[h]].get(rank)):
                heappush(heap, r << shift | h)
        return [x for x in ids if x >= 0]


@cache
def _blanks() -> str:
    return "".join(f"\\x{{{c:X}}}" for c in range(0x110000) if chr(c).isspace())


def tangled(texts: pa.Array) -> np.ndarray:
    """Texts in which a blank (U+0020) has white space, or an end, on its right and white space on its left.

    Elsewhere no pre-token of ``_tokenizer_assets.PATTERN`` reaches over the place ahead of a blank.
    """
    return pc.match_substring_regex(texts, f"[{_blanks()}] (?:[{_blanks()}]|\\z)").to_numpy(zero_copy_only=False)


class Coder:
    """Encodes and decodes in one worker, remembering the ids of what it has met: pre-tokens, and words of several of them."""

    def __init__(self, vocabulary: Vocabulary) -> None:
        self.v = vocabulary
        self.split = regex.compile(vocabulary.pattern).findall
        self.known_pattern = vocabulary.pattern == _tokenizer_assets.PATTERN
        self.words: dict[str, tuple[int, ...]] = {}
        self.older: dict[str, tuple[int, ...]] = {}
        tokens = [vocabulary.token.get(i, b"") for i in range(max(vocabulary.token) + 1)]
        self.bytes, self.decimal = pa.array(tokens, pa.large_binary()), pa.array([b"%d," % i for i in range(len(tokens))], pa.large_binary())

    def encode(self, text: str) -> list[int]:
        known = self.words.get
        return [i for x in self.split(text) for i in known(x) or self.word(x)]

    def decode(self, ids: Iterable[int]) -> bytes:
        return b"".join(map(self.v.token.__getitem__, ids))

    def word(self, text: str) -> tuple[int, ...]:
        """Ids of a run of pre-tokens that isn't among the newer words."""
        found = self.older.get(text)
        if found is None:
            # letters alone, with a blank ahead or not, are one pre-token
            if self.known_pattern and text[text[:1] == " " :].isalpha() or len(parts := self.split(text)) == 1:
                raw = text.encode()
                one = self.v.whole(raw)
                found = (one,) if one >= 0 else tuple(self.v.merged(raw))
            else:
                known = self.words.get
                found = tuple([i for x in parts for i in known(x) or self.word(x)])
        if len(text) < LONG:
            if len(self.words) >= REMEMBERED:
                self.words, self.older = {}, self.words
            self.words[text] = found
        return found

    def batch(self, texts: pa.Array) -> Encoded:
        """Texts are parted ahead of each blank, their distinct words encoded once, and the ids put in their places."""
        whole = tangled(texts) if self.known_pattern else np.ones(len(texts), bool)
        split = pc.split_pattern(pc.if_else(pa.array(whole), pa.scalar("", texts.type), texts), " ")
        starts = split.offsets.to_numpy()[:-1].astype(np.int64)
        met = split.flatten().dictionary_encode()
        index = met.indices.to_numpy().astype(np.int64)
        first = split.flatten().take(pa.array(starts)).to_pylist()  # no blank ahead of these
        for i in np.flatnonzero(whole).tolist():
            first[i] = texts[i].as_py()
        index[starts] = len(met.dictionary) + np.arange(len(texts))
        words = [self.words.get(x) or self.word(x) for x in [*(" " + x for x in met.dictionary.to_pylist()), *first]]
        sizes = np.fromiter(map(len, words), np.int64, len(words))
        each = pa.LargeListArray.from_arrays(pa.array(np.append(0, np.cumsum(sizes))), pa.array(np.fromiter(chain.from_iterable(words), np.int32, int(sizes.sum()))))
        counts = np.add.reduceat(sizes[index], starts) if len(starts) else np.zeros(0, np.int64)
        return Encoded(self, counts, each.take(pa.array(index)).flatten())


class Encoded:
    """The ids of a batch of texts, one after another."""

    def __init__(self, coder: Coder, counts: np.ndarray, ids: pa.Array) -> None:
        self.coder, self.counts, self.ids = coder, counts, ids
        self.ends = np.append(0, np.cumsum(counts))

    def _joined(self, spelled: pa.Array) -> list[bytes]:
        lists = pa.LargeListArray.from_arrays(pa.array(self.ends), spelled.take(self.ids))
        return pc.binary_join(lists, pa.scalar(b"", pa.large_binary())).to_pylist()

    def column(self, name: str) -> pa.Array:
        """One of ``OUTPUTS``. Bytes are decoded from the ids."""
        if name == "n_tokens":
            return pa.array(self.counts)
        if name == "ids":
            return pa.ListArray.from_arrays(pa.array(self.ends.astype(np.int32)), self.ids)
        if name == "ids_sha256":
            return pa.array([hashlib.sha256(x[:-1]).hexdigest() for x in self._joined(self.coder.decimal)], pa.string())
        decoded = self._joined(self.coder.bytes)
        return pa.array(decoded, pa.binary()) if name == "decoded" else pa.array([hashlib.sha256(x).hexdigest() for x in decoded], pa.string())


OUTPUTS = {
    "n_tokens": T.LongType(),
    "ids": T.ArrayType(T.IntegerType()),
    "decoded": T.BinaryType(),
    "ids_sha256": T.StringType(),
    "decoded_sha256": T.StringType(),
}


def encode(docs: DataFrame, path: str, keep: list[str], outputs: list[str], text_col: str = "text", pattern: str = _tokenizer_assets.PATTERN) -> DataFrame:
    """The columns ``keep`` of ``docs`` and those of ``OUTPUTS`` that ``outputs`` names; an output replaces a column of its name."""
    keep = [k for k in keep if k not in outputs]
    shared = docs.sparkSession.sparkContext.broadcast(Vocabulary.read(path, pattern))
    rows = docs.select(C.col(text_col).alias("text"), *[C.col(k).alias(f"k{i}") for i, k in enumerate(keep)])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        coder = Coder(shared.value)
        gc.freeze()  # the tables and what is remembered hold no cycles; collecting over them took half of the time
        gc.disable()
        for batch in C.slices(batches, most_rows=4096):
            found = coder.batch(pc.fill_null(batch.column("text"), ""))
            yield pa.RecordBatch.from_arrays([*batch.columns[1:], *[found.column(k) for k in outputs]], [*keep, *outputs])
        gc.enable()
        gc.unfreeze()

    fields = [T.StructField(k, docs.schema[k].dataType) for k in keep] + [T.StructField(k, OUTPUTS[k]) for k in outputs]
    return C.map_arrow(rows, run, T.StructType(fields))


def decode(rows: DataFrame, path: str, ids_col: str = "ids", out_col: str = "decoded", pattern: str = _tokenizer_assets.PATTERN) -> DataFrame:
    """``rows`` with the bytes that their ids stand for; a null list gives null."""
    shared = rows.sparkSession.sparkContext.broadcast(Vocabulary.read(path, pattern))
    columns = [c for c in rows.columns if c != out_col]
    ids_at = rows.columns.index(ids_col)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        coder = Coder(shared.value)
        for batch in batches:
            made = [None if x is None else coder.decode(x) for x in batch.column(ids_at).to_pylist()]
            yield pa.RecordBatch.from_arrays([*[batch.column(c) for c in columns], pa.array(made, pa.binary())], [*columns, out_col])

    return C.map_arrow(rows, run, T.StructType([*[rows.schema[c] for c in columns], T.StructField(out_col, T.BinaryType())]))


def op4_byte_bpe(spark, sf_dir: str) -> DataFrame:
    docs = C.table(spark, sf_dir, "documents")
    return encode(docs, _tokenizer_assets.path("byte_bpe_multi_50k.tiktoken"), ["doc_id"], ["n_tokens", "ids_sha256", "decoded_sha256"])
