"""URL filters: rules first, else naive Bayes over segmented host and path tokens.

Host labels are concatenated words. They are parted at anything but letters first, and digits fold into one token. Each
distinct run of letters' substrings are joined to a unigram table, counted over all page texts, and Viterbi search finds the split with the highest product of word probabilities; unknown pieces cost ten times
more for each further letter. A multinomial naive Bayes then scores the label words and the path tokens, hashed into
``FEATURES`` buckets, digits folded into one token. It learns from the pages that a rule decides.

Rules: a rule ``host/path`` fits its host and all subdomains if the url's path starts with the rule's; the longest that
fits wins (of equally long ones, the one listed first).

Rows: null urls, and urls without ``://``, have an empty host and path and are judged like any other. Repeated rows each
get a row. Without any labelled page the method allows everything.
"""

from __future__ import annotations

import math
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import common as C

RULES = (("block", "com/en/"), ("allow", "example.com/en/7"), ("allow", "net/de/"), ("block", "example.net/de/8"), ("block", "org/es/"))
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
#: Letters of a host label at most, by the rules of the name system; no longer word fits into one.
LONGEST_WORD = 63
FEATURES = 1 << 16
#: Labelled rows of each verdict that naive Bayes is fitted on, in expectation.
SAMPLE = 100_000
TOKEN = re.compile(r"[^\W\d_]+|\d+")


def host_of(url: Column) -> Column:
    at = F.instr(url, "://")
    rest = F.when(at > 0, F.expr("substring(url, instr(url, '://') + 3)"))
    return F.coalesce(F.translate(F.regexp_extract(rest, r"^([^/?#]*)", 1), UPPER, LOWER), F.lit(""))


def path_of(url: Column) -> Column:
    rest = F.when(F.instr(url, "://") > 0, F.expr("substring(url, instr(url, '://') + 3)"))
    return F.coalesce(F.regexp_extract(rest, r"^[^/?#]*([^?#]*)", 1), F.lit(""))


def rule_case(rules: tuple[tuple[str, str], ...], give: int) -> Column:
    """The verdict (``give`` 0) or text (1) of the longest rule that fits ``host`` and ``path``, else null."""
    out = F.lit(None).cast("string")
    for rule in reversed(sorted(rules, key=lambda x: -len(x[1]))):
        host, slash, rest = rule[1].partition("/")
        fits = ((F.col("host") == host) | F.col("host").endswith("." + host)) & F.col("path").startswith(slash + rest)
        out = F.when(fits, F.lit(rule[give])).otherwise(out)
    return out


def word_counts(pages: DataFrame, text_col: str = "html") -> DataFrame:
    """``word`` and ``n``, over the whole texts outside tags."""
    text = F.lower(F.regexp_replace(text_col, r"<[^>]*>", " "))
    words = pages.select(F.explode(F.split(text, r"[^\p{L}]+")).alias("word"))
    return words.where((F.length("word") > 0) & (F.length("word") <= LONGEST_WORD)).groupBy("word").agg(F.count("*").alias("n"))


def viterbi(label: str, known: dict[tuple[int, int], int], total: int) -> list[str]:
    """The most probable split; ``known`` has the count of each word by start and length."""
    n = len(label)
    best, back = [0.0] + [-math.inf] * n, [0] * (n + 1)
    for end in range(1, n + 1):
        for start in range(max(0, end - LONGEST_WORD), end):
            size = end - start
            count = known.get((start, size))
            score = best[start] + (math.log(count / total) if count else math.log(10 / max(total, 1)) - size * math.log(10))
            if score > best[end]:
                best[end], back[end] = score, start
    words, end = [], n
    while end:
        words.append(label[back[end] : end])
        end = back[end]
    return words[::-1]


def segment(labels: DataFrame, words: DataFrame, total: int) -> DataFrame:
    """``label`` and ``words`` for each distinct ``label``; a label's substrings meet the word table in a join."""
    starts = labels.select("label", F.explode(F.sequence(F.lit(1), F.length("label"))).alias("start"))
    parts = starts.select("label", "start", F.explode(F.sequence(F.lit(1), F.least(F.lit(LONGEST_WORD), F.length("label") - F.col("start") + 1))).alias("size"))
    parts = parts.withColumn("word", F.expr("substring(label, start, size)"))
    hits = parts.join(words, "word").groupBy("label").agg(F.collect_list(F.struct("start", "size", "n")).alias("known"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            names = batch.column("label").to_pylist()
            made = [viterbi(x, {(k["start"] - 1, k["size"]): k["n"] for k in ks or ()}, total) for x, ks in zip(names, batch.column("known").to_pylist(), strict=True)]
            yield pa.RecordBatch.from_arrays([batch.column("label"), pa.array(made, pa.list_(pa.string()))], ["label", "words"])

    return C.map_arrow(labels.join(hits, "label", "left").select("label", "known"), run, "label string, words array<string>")


def _bucket(token: str) -> int:
    return xxhash.xxh64_intdigest(token) % FEATURES


def tokens(path: str) -> list[str]:
    return ["/0" if x[0].isdigit() else "/" + x for x in TOKEN.findall(path.lower())]


class Bayes:
    """Log odds of block against allow: the prior's, from all labelled ``rows``, and each token bucket's."""

    def __init__(self, counts: np.ndarray, rows: tuple[int, int]) -> None:
        self.prior = math.log((rows[1] + 1) / (rows[0] + 1)) if sum(rows) else 0.0
        smooth = counts + 1.0
        odds = np.log(smooth / smooth.sum(axis=1, keepdims=True))
        self.odds = odds[1] - odds[0] if sum(rows) else np.zeros(FEATURES)

    def score(self, found: list[str]) -> float:
        return float(sum(self.odds[_bucket(x)] for x in found))


def fit(rows: DataFrame, sample: int = SAMPLE) -> Bayes:
    """From ``id``, ``words``, ``path`` and ``blocked``; the driver gets two counts for each bucket at most."""
    sizes = {bool(x.blocked): x["count"] for x in rows.groupBy("blocked").count().collect()}
    share = F.when(F.col("blocked"), min(1.0, sample / sizes.get(True, 1))).otherwise(min(1.0, sample / sizes.get(False, 1)))
    chosen = rows.where(F.pmod(F.xxhash64("id"), F.lit(1 << 20)) < share * (1 << 20)).select("words", "path", "blocked")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counts = np.zeros((2, FEATURES), np.int64)
        for batch in batches:
            for words, path, blocked in zip(*(batch.column(c).to_pylist() for c in ("words", "path", "blocked")), strict=True):
                for x in (words or []) + tokens(path):
                    counts[int(blocked), _bucket(x)] += 1
        side, at = np.nonzero(counts)
        yield pa.RecordBatch.from_arrays([pa.array(side.tolist(), pa.int32()), pa.array(at.tolist(), pa.int32()), pa.array(counts[side, at].tolist(), pa.int64())], ["side", "at", "n"])

    counts = np.zeros((2, FEATURES), np.int64)  # what reaches the driver
    for x in C.map_arrow(chosen, run, "side int, at int, n long").groupBy("side", "at").agg(F.sum("n").alias("n")).collect():
        counts[x.side, x["at"]] = x.n
    # the sample is drawn by verdict, so its ratio isn't that of the verdicts
    return Bayes(counts, (sizes.get(False, 0), sizes.get(True, 0)))


def judge(pages: DataFrame, rules: tuple[tuple[str, str], ...] = RULES, id_col: str = "page_id", url_col: str = "url", text_col: str = "html") -> DataFrame:
    """``id_col``, ``host``, ``path``, ``rule``, ``verdict``, ``host_words`` and ``odds``, the log odds of block."""
    rows = pages.select(F.col(id_col).alias("id"), F.col(url_col).alias("url"))
    rows = rows.select("id", host_of(F.col("url")).alias("host"), path_of(F.col("url")).alias("path"))
    rows = rows.select("*", rule_case(rules, 1).alias("rule"), rule_case(rules, 0).alias("ruled"))
    words, _ = C.materialise(word_counts(pages.select(text_col), text_col), "words")
    total = words.agg(F.sum("n")).first()[0] or 0
    hosts, _ = C.materialise(rows.select("host").distinct(), "hosts")
    labelled = hosts.select("host", F.posexplode(F.regexp_extract_all("host", F.lit(r"(\p{L}+|\p{Nd}+)"))).alias("i", "label"))
    digits = F.col("label").rlike(r"^\p{Nd}")
    pieces = segment(labelled.where(~digits).select("label").distinct(), words, total)
    pieces = labelled.join(pieces, "label").unionByName(labelled.where(digits).withColumn("words", F.array(F.lit("0"))))
    split = pieces.groupBy("host").agg(F.flatten(F.transform(F.array_sort(F.collect_list(F.struct("i", "words"))), lambda x: x["words"])).alias("words"))
    split, _ = C.materialise(split, "host-words")
    model = fit(rows.where("rule is not null").join(split, "host", "left").select("id", "words", "path", (F.col("ruled") == "block").alias("blocked")))
    shared = pages.sparkSession.sparkContext.broadcast(model)

    def of_hosts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            made = pa.array([shared.value.score(x) for x in batch.column("words").to_pylist()], pa.float64())
            yield pa.RecordBatch.from_arrays([*batch.columns, made], [*batch.schema.names, "host_odds"])

    names = ["id", "host", "path", "rule", "ruled"]

    def of_paths(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            made = pa.array([shared.value.score(tokens(x)) for x in batch.column("path").to_pylist()], pa.float64())
            yield pa.RecordBatch.from_arrays([*[batch.column(c) for c in names], made], [*names, "path_odds"])

    kind = rows.schema["id"].dataType.simpleString()
    scored = C.map_arrow(rows, of_paths, f"id {kind}, host string, path string, rule string, ruled string, path_odds double")
    scored = scored.join(C.map_arrow(split, of_hosts, "host string, words array<string>, host_odds double"), "host", "left")
    odds = F.lit(model.prior) + F.coalesce("host_odds", F.lit(0.0)) + F.col("path_odds")
    verdict = F.coalesce("ruled", F.when(odds > 0, "block").otherwise("allow"))
    return scored.select(F.col("id").alias(id_col), "host", "path", "rule", verdict.alias("verdict"), F.col("words").alias("host_words"), F.round(odds, 9).alias("odds"))


def op1_url_filter(spark, sf_dir: str) -> DataFrame:
    return judge(C.table(spark, sf_dir, "pages"))
