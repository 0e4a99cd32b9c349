"""Language identification by mixtures.

Each language is a distribution over hashed character trigrams, learned from labelled rows. A text's trigrams are taken
as draws from a mixture of languages, whose proportions expectation-maximisation estimates. The set of languages is
chosen by penalised likelihood: the languages are ranked by their share in the full mixture, and the set grows along
that ranking, up to all of them, while the log-likelihood less half a log of the sample size for each free proportion
rises. The chosen set's proportions are then iterated until they stand still. Overlapping trigrams repeat evidence, so
likelihoods and sample sizes are divided by three.

The prediction is the language with the largest proportion (the first by name among equals), its score that proportion.
Texts that are null or without a letter are ``und`` with score 0.

Rows: learning skips rows with a null label or id; it reads at most ``sample`` rows of each label in expectation, chosen
by a hash of the id, and learns the ``labels`` most frequent labels. With no labelled rows every text is ``und``. Equal
texts get equal predictions. Long texts are counted in pieces, and what is held at a time is bounded by ``CELLS``.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import common as C

BUCKETS = 1 << 15
#: Rows of each label that the classifier is fitted on, in expectation.
SAMPLE = 20_000
#: Labels that the classifier learns at most, the most frequent ones.
MOST_LABELS = 1_000
#: Characters that are counted in one go, and likelihoods (trigrams by languages) that are held in one go.
PIECE, CELLS = 1 << 20, 1 << 21
ROUNDS, STILL, LAST = 8, 1e-4, 200


@cache
def _folded() -> np.ndarray:
    """For each code point: itself if it is a letter, else a blank."""
    return np.array([c if chr(c).isalpha() else 32 for c in range(0x110000)], np.uint32)


def _codes(text: str) -> np.ndarray:
    return _folded()[np.frombuffer(text.encode("utf-32-le", "surrogatepass"), np.uint32)]


def _buckets(code: np.ndarray) -> np.ndarray:
    code = code.astype(np.uint64)
    mixed = (code[:-2] * np.uint64(0x9E3779B97F4A7C15) + code[1:-1] * np.uint64(0xC2B2AE3D27D4EB4F) + code[2:] * np.uint64(0x165667B19E3779F9)) * np.uint64(0xBF58476D1CE4E5B9)
    return (mixed >> np.uint64(49)).astype(np.int64)


def _of_long(text: str) -> np.ndarray:
    """Counts by bucket, piece by piece."""
    total, last = np.zeros(BUCKETS), np.array([32], np.uint32)
    for i in range(0, len(text) + 1, PIECE):
        part = text[i : i + PIECE].lower()
        code = np.concatenate([last, _codes(part if i + PIECE <= len(text) else part + " ")])
        blank = code == 32
        code = code[np.append(True, ~(blank[1:] & blank[:-1]))]
        if len(code) > 2:
            total += np.bincount(_buckets(code), minlength=BUCKETS)
        last = code[-2:]
    return total


def trigrams(texts: list[str]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Text number, bucket and count of each text's distinct trigrams; runs of other signs than letters count as one blank."""
    if any(len(x) > PIECE for x in texts):
        found = [(i, *trigrams([x])[1:]) if len(x) <= PIECE else (i, (at := np.flatnonzero(n := _of_long(x))), n[at]) for i, x in enumerate(texts)]
        return np.concatenate([np.full(len(b), i) for i, b, _ in found]), np.concatenate([b for _, b, _ in found]), np.concatenate([c for _, _, c in found])
    lowered = [x.lower() for x in texts]
    lengths = np.fromiter(map(len, lowered), np.int64, len(lowered)) + 2
    code = _codes(" " + "  ".join(lowered) + " ") if texts else np.zeros(0, np.uint32)
    owner = np.repeat(np.arange(len(texts)), lengths)
    blank = code == 32
    keep = np.ones(len(code), bool)
    keep[1:] = ~(blank[1:] & blank[:-1] & (owner[1:] == owner[:-1]))
    code, owner = code[keep], owner[keep]
    if len(code) < 3:
        return np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0, np.float64)
    one = owner[:-2] == owner[2:]
    both, counts = np.unique(owner[:-2][one] * BUCKETS + _buckets(code)[one], return_counts=True)
    return both // BUCKETS, both % BUCKETS, counts.astype(np.float64)


class _Draws:
    """Trigrams of some texts, and sums over them by text, a bounded number of likelihoods at a time."""

    def __init__(self, p: np.ndarray, owner: np.ndarray, bucket: np.ndarray, c: np.ndarray) -> None:
        self.present, self.owner = np.unique(owner, return_inverse=True)
        self.p, self.bucket, self.c, self.n = p, bucket, c, len(self.present)
        size = max(1024, CELLS // max(p.shape[1], 1))
        self.parts = [slice(i, i + size) for i in range(0, len(bucket), size)]
        self.cached = p[bucket] if len(self.parts) == 1 else None
        self.total = np.bincount(self.owner, c, self.n)

    def some(self, which: np.ndarray) -> _Draws:
        """The texts numbered ``which``, which ascend."""
        mine = np.isin(self.owner, which)
        return _Draws(self.p, self.owner[mine], self.bucket[mine], self.c[mine])

    def by_text(self, of_part, width: int) -> np.ndarray:
        """Sums of the rows that ``of_part`` gives for likelihoods, text numbers and counts."""
        out = np.zeros((self.n, width))
        for part in self.parts:
            own = self.owner[part]
            starts = np.flatnonzero(np.append(True, own[1:] != own[:-1]))
            p = self.cached if self.cached is not None else self.p[self.bucket[part]]
            out[own[starts]] += np.add.reduceat(of_part(p, own, self.c[part]), starts)
        return out

    def improved(self, w: np.ndarray) -> np.ndarray:
        """One round: the share of the draws that each language accounts for."""

        def part(p: np.ndarray, own: np.ndarray, c: np.ndarray) -> np.ndarray:
            joint = p * w[own]
            return joint * (c / joint.sum(axis=1))[:, None]

        return self.by_text(part, w.shape[1]) / self.total[:, None]

    def likelihood(self, w: np.ndarray) -> np.ndarray:
        return self.by_text(lambda p, own, c: (c * np.log((p * w[own]).sum(axis=1)))[:, None], 1)[:, 0] / 3


class Model:
    def __init__(self, labels: list[str], counts: np.ndarray) -> None:
        """``counts``: a row for each label, a column for each bucket."""
        self.labels = labels
        totals = counts.sum(axis=1, keepdims=True)
        self.p = np.ascontiguousarray(((counts + 0.1) / (totals + 0.1 * BUCKETS)).T) if labels else np.zeros((BUCKETS, 0))

    def predict(self, texts: list[str]) -> list[tuple[str, float, dict[str, float]]]:
        out = [("und", 0.0, {})] * len(texts)
        lettered = [i for i, x in enumerate(texts) if any(map(str.isalpha, x))]
        if not self.labels or not lettered:
            return out
        draws = _Draws(self.p, *trigrams([texts[i] for i in lettered]))
        for i, row in zip(draws.present.tolist(), self._mixtures(draws), strict=True):
            top = int(row.argmax())
            out[lettered[i]] = (self.labels[top], float(min(1.0, row[top])), {self.labels[j]: float(row[j]) for j in np.flatnonzero(row > 0)})
        return out

    def _mixtures(self, draws: _Draws) -> np.ndarray:
        """Proportions of the chosen languages for each text."""
        n, k = draws.n, len(self.labels)
        full = np.full((n, k), 1 / k)
        for _ in range(ROUNDS):
            full = draws.improved(full)
        rank = np.argsort(-full, axis=1, kind="stable")
        size = np.log(np.maximum(draws.total / 3, 1))
        singles = draws.by_text(lambda p, own, c: c[:, None] * np.log(p), k) / 3
        best, chosen = singles.max(axis=1), np.eye(k)[singles.argmax(axis=1)]
        open_, many = np.arange(n), np.zeros(n, bool)
        for j in range(2, k + 1):
            # sets grow while that pays; the others are done
            own = draws if len(open_) == n else draws.some(open_)
            w = np.zeros((len(open_), k))
            np.put_along_axis(w, rank[open_, :j], np.maximum(np.take_along_axis(full[open_], rank[open_, :j], 1), 1e-3), 1)
            w /= w.sum(axis=1, keepdims=True)
            for _ in range(ROUNDS // 2):
                w = own.improved(w)
            like = own.likelihood(w) - (j - 1) / 2 * size[open_]
            better = like > best[open_]
            open_ = open_[better]
            if not len(open_):
                break
            best[open_], chosen[open_], many[open_] = like[better], w[better], True
        open_ = np.flatnonzero(many)
        for _ in range(LAST):
            if not len(open_):
                break
            w = draws.some(open_).improved(chosen[open_])
            moving = np.abs(w - chosen[open_]).max(axis=1) > STILL
            chosen[open_] = w
            open_ = open_[moving]
        return chosen


def fit(rows: DataFrame, id_col: str = "doc_id", text_col: str = "text", label_col: str = "lang", sample: int = SAMPLE, labels: int = MOST_LABELS) -> Model:
    """Learn from the rows of ``rows`` that have an id and a label. What reaches the driver is labels x buckets counts at most."""
    rows = rows.select(C.col(id_col).alias("id"), C.col(text_col).alias("text"), C.col(label_col).cast("string").alias("label")).where("id is not null and label is not null")
    sizes = {x.label: x["count"] for x in rows.groupBy("label").count().orderBy(F.desc("count"), "label").limit(labels).collect()}
    if not sizes:
        return Model([], np.zeros((0, BUCKETS)))
    share = F.create_map(*[F.lit(x) for k, n in sizes.items() for x in (k, min(1.0, sample / n))])
    chosen = rows.where(F.pmod(F.xxhash64("id"), F.lit(1 << 20)) < share[F.col("label")] * (1 << 20)).select("text", "label")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total: dict[str, np.ndarray] = {}
        for batch in C.slices(batches, most_bytes=PIECE):
            names = batch.column("label").to_pylist()
            owner, bucket, c = trigrams(C.texts(batch))
            for label in set(names):
                mine = np.array([x == label for x in names])[owner]
                total[label] = total.get(label, 0) + np.bincount(bucket[mine], c[mine], BUCKETS)
        for label, counts in total.items():
            at = np.flatnonzero(counts)
            yield pa.RecordBatch.from_arrays([pa.array([label] * len(at)), pa.array(at.astype(np.int32)), pa.array(counts[at].astype(np.int64))], ["label", "bucket", "n"])

    found = C.map_arrow(chosen, run, "label string, bucket int, n long").groupBy("label", "bucket").agg(F.sum("n").alias("n"))
    names = sorted(sizes)
    counts = np.zeros((len(names), BUCKETS))
    place = {x: i for i, x in enumerate(names)}
    for batch in found.toArrow().to_batches():
        at = np.array([place[x] for x in batch.column("label").to_pylist()], int)
        np.add.at(counts, (at, batch.column("bucket").to_numpy()), batch.column("n").to_numpy())
    return Model(names, counts)


def predict(docs: DataFrame, model: Model, keep: list[str], text_col: str = "text") -> DataFrame:
    """The columns ``keep``, ``lang_pred``, ``score`` and ``mixture``, the proportions of the chosen languages; these replace columns of their names."""
    shared = docs.sparkSession.sparkContext.broadcast(model)
    made = [T.StructField("lang_pred", T.StringType()), T.StructField("score", T.DoubleType()), T.StructField("mixture", T.MapType(T.StringType(), T.DoubleType()))]
    keep = [k for k in keep if k not in {x.name for x in made}]
    rows = docs.select(C.col(text_col).alias("text"), *[C.col(k).alias(f"k{i}") for i, k in enumerate(keep)])
    schema = T.StructType([*[T.StructField(k, docs.schema[k].dataType) for k in keep], *made])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in C.slices(batches, most_bytes=2 << 20, most_rows=512):
            found = shared.value.predict(C.texts(batch))
            cols = [pa.array([x[0] for x in found]), pa.array([x[1] for x in found]), pa.array([list(x[2].items()) for x in found], pa.map_(pa.string(), pa.float64()))]
            yield pa.RecordBatch.from_arrays([*batch.columns[1:], *cols], schema.names)

    return C.map_arrow(rows, run, schema)


def held_out(id_col: str = "doc_id"):
    """True for the fifth of ids that learning never sees."""
    return F.coalesce(F.crc32(F.col(id_col).cast("string").cast("binary")) % 5 == 0, F.lit(False))


def op2_language_mixture(spark, sf_dir: str) -> DataFrame:
    docs = C.table(spark, sf_dir, "documents")
    model = fit(docs.where(~held_out()))
    return predict(docs, model, ["doc_id"]).select("doc_id", held_out().alias("held_out"), "lang_pred", "score", "mixture")
