"""What the first review found: each of these failed before."""

import math
import random

import corpus_pipeline as pipeline
import numpy as np
import pytest

from spanjoin.llm import decontam, licences, nearcopies, urlfilter


def plain_near_copies(rows, similar=0.8):
    """Ids that stay, by all pairs."""
    cut = {i: {tuple(w[j : j + 5]) for j in range(max(1, len(w) - 4))} for i, t in rows for w in [t.lower().split()]}
    root = {i: i for i in cut}
    for i in sorted(cut):
        for j in sorted(cut):
            if j < i and root[i] != root[j] and len(cut[i] & cut[j]) >= similar * len(cut[i] | cut[j]):
                a, b = sorted((root[i], root[j]))
                root = {k: a if r == b else r for k, r in root.items()}
    return {i for i in cut if root[i] == i}


def edited(words, n, rng):
    out = list(words)
    for i in rng.sample(range(len(words)), n):
        out[i] = f"edit{rng.random()}"
    return out


def test_stage_catches_every_near_copy(spark, tiny):
    rng, rows = random.Random(3), []
    for k in range(24):
        for size, edits in ((100, (1, 2, 3)), (300, (1, 6, 12, 14)), (1000, (20, 40, 60)), (12, (1,))):
            words = [f"w{rng.randrange(5000)}" for _ in range(size)]
            rows += [" ".join(x) for x in (words, *(edited(words, n, rng) for n in edits))]
    rows += ["one", "One", "two words", "two  words", "two words more", "", " "]
    rows = list(enumerate(rows))
    docs = spark.createDataFrame([(i, t, "en", "s", len(t)) for i, t in rows], "doc_id long, text string, lang string, source string, n_chars long")
    expected = plain_near_copies(rows)
    assert len(expected) < 0.75 * len(rows)
    assert {x.doc_id for x in pipeline.near_copies(spark, docs, tiny).collect()} == expected


@pytest.mark.parametrize("block", [7, 40])
def test_large_candidate_groups_are_dealt(spark, block):
    """Dense groups, and groups that fall apart, over many small blocks."""
    rng, rows = random.Random(8), []
    for k in range(4):
        base = [f"w{rng.randrange(5000)}" for _ in range(200)]
        rows += [" ".join(edited(base, n, rng)) for n in [0, *([1, 2, 3, 4, 8, 14][: 2 + k] * 8)]]
    rows = list(enumerate(rows))
    docs = spark.createDataFrame([(i, t, "en", "s", len(t)) for i, t in rows], "doc_id long, text string, lang string, source string, n_chars long")
    assert {x.doc_id for x in nearcopies.dedup(docs, block=block).collect()} == plain_near_copies(rows)


def test_bands_and_radius_cover_the_similarity():
    rng = np.random.default_rng(4)
    for common, other in ((8, 1), (32, 4), (240, 30)):  # similarity 0.8
        for _ in range(300):
            x = rng.integers(1, 1 << 63, common + 2 * other, dtype=np.uint64)
            a, b = np.sort(x[: common + other]), np.sort(np.r_[x[:common], x[common + other :]])
            assert (nearcopies.bands(a) == nearcopies.bands(b)).any()
            assert nearcopies.forest([a, b]) == [(0, 1)]


def test_a_frequent_licence_is_found(spark):
    rows = [(i, f"p/d{i}/a.py", f"x = {i}" + ("\nReleased under the MIT License.\n" if i % 5 < 2 else "\n")) for i in range(200)]
    rows += [(900, "p/LICENSE", licences.TEMPLATES["MIT"][0]), (901, "q/LICENSE", licences.TEMPLATES["MIT"][1]), (902, "q/b.py", "y = 2")]
    got = {x.doc_id: x for x in licences.scan(spark.createDataFrame(rows, "doc_id long, path string, text string")).collect()}
    assert all(got[i].own_licence == ("MIT" if i % 5 < 2 else None) and got[i].licence == "MIT" for i in range(200))
    assert all(got[i].own_licence == "MIT" and got[i].licence_file for i in (900, 901))
    assert (got[902].licence, got[902].inherited_from, got[3].inherited_from) == ("MIT", "q", "p")


def test_prior_counts_all_labelled_rows(spark):
    rows = spark.createDataFrame([(i, ["word"], "/a", i % 10 > 0) for i in range(2000)], "id long, words array<string>, path string, blocked boolean")
    assert urlfilter.fit(rows).prior == urlfilter.fit(rows, sample=50).prior == math.log(1801 / 201)


def test_no_similar_window_is_missed():
    rng, missed = random.Random(5), 0
    for k in range(2000):
        words = [f"w{rng.randrange(10**6)}" for _ in range(49)]
        leaked = [*words[:24], "changed", *words[25:]]
        found = decontam.Benchmark([(k, " ".join(words))]).scan(" ".join(["before", *leaked, "after"]))
        missed += [x[:3] for x in found] != [(k, 1, 49)] or found[0][3] != 0.8
    assert missed == 0


def test_text_shorter_than_the_item():
    words = [f"w{i}" for i in range(40)]
    held = decontam.Benchmark([(7, " ".join(words))])
    assert held.scan(" ".join(words[:38])) == [(7, 0, 38, 34 / 36)]
    assert held.scan(" ".join(words[:33])) == [(7, 0, 33, 29 / 36)] and not held.scan(" ".join(words[:32]))
