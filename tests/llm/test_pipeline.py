"""The pipeline's stages, each on its predecessor's rows, against brute force."""

import hashlib
from collections import Counter

import corpus_pipeline as pipeline
import pytest
from test_operators import WORD, documents
from test_round1 import plain_near_copies

from spanjoin.llm import common, decontam


@pytest.fixture(scope="module")
def stages(spark, tiny):
    """What each stage gave, the input first."""
    docs = common.table(spark, tiny, "documents")
    out = [docs.collect()]
    for i, (_, stage) in enumerate(pipeline.STAGES):
        docs, _ = common.written(stage(spark, docs, tiny), f"test-stage{i}")
        if i < len(pipeline.STAGES) - 1:
            assert sorted(docs.columns) == sorted(pipeline.COLUMNS)
        out.append(docs.collect())
    return out


def test_language(stages):
    kept = {x.doc_id for x in stages[1]}
    assert all(x in set(stages[0]) for x in stages[1])
    assert all(any(c.isalpha() for c in x.text) for x in stages[1]) and len(kept) >= 0.97 * len(stages[0])


def test_near_copies(stages):
    """The stage's rule is five words and a similarity of 0.8, not the two bits of ``op10``."""
    assert {x.doc_id for x in stages[2]} == plain_near_copies([(x.doc_id, x.text) for x in stages[1]])


def test_passages(stages):
    split = {x.doc_id: WORD.findall(x.text) for x in stages[2]}
    seen = Counter(tuple(w[i : i + 35]) for w in split.values() for i in range(len(w) - 34))
    expected = {}
    for x in stages[2]:
        w = split[x.doc_id]
        gone = set()
        for i in range(len(w) - 34):
            if seen[tuple(w[i : i + 35])] > 1:
                gone |= set(range(i, i + 35))
        if not gone:
            expected[x.doc_id] = x.text
        elif len(gone) < len(w):
            expected[x.doc_id] = " ".join(y for i, y in enumerate(w) if i not in gone)
    assert {x.doc_id: x.text for x in stages[3]} == expected
    assert all(x.n_chars == len(x.text) for x in stages[3] if x.text != {y.doc_id: y.text for y in stages[2]}[x.doc_id])


def test_leaks(stages, spark, tiny):
    items = {x.item_id: decontam.words_of(x.text) for x in common.table(spark, tiny, "benchmark").collect()}
    cut = lambda w: [tuple(w[i : i + 5]) for i in range(len(w) - 4)]
    assert min(map(len, items.values())) >= 5
    held: dict = {}
    for i, w in items.items():
        for s in cut(w):
            held.setdefault(s, set()).add(i)
    leaked = set()
    for x in stages[3]:
        words = decontam.words_of(x.text)
        for i in set().union(*(held.get(s, set()) for s in cut(words))):
            n, target = len(items[i]), Counter(cut(items[i]))
            for start in range(len(words) - n + 1):
                both = sum((Counter(cut(words[start : start + n])) & target).values())
                if both / (2 * (n - 4) - both) >= 0.8:
                    leaked.add(x.doc_id)
    assert leaked and {x.doc_id for x in stages[4]} == {x.doc_id for x in stages[3]} - leaked


def test_token_ids(stages):
    assert {x.doc_id for x in stages[5]} == {x.doc_id for x in stages[4]}
    assert all(x.decoded_sha256 == hashlib.sha256(x.text.encode()).hexdigest() and x.n_tokens == len(x.ids) for x in stages[5])


def test_awkward_rows_pass_through(spark, tiny):
    docs = spark.createDataFrame([(a, b, c, d, e, "x") for a, b, c, d, e in documents()], "doc_id long, text string, lang string, source string, n_chars long, key string")
    for i, (_, stage) in enumerate(pipeline.STAGES):
        docs, _ = common.materialise(stage(spark, docs, tiny), f"test-awkward{i}")
    assert docs.count() > 20
    none = spark.createDataFrame([], "doc_id long, text string, lang string, source string, n_chars long")
    for i, (_, stage) in enumerate(pipeline.STAGES):
        none, _ = common.materialise(stage(spark, none, tiny), f"test-empty{i}")
    assert none.count() == 0
