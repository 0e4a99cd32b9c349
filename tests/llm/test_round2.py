"""Brute force for what had none, and the awkward cases of every operator."""

import math
import random
from collections import Counter

import numpy as np
import pytest
from spanjoin import _tokenizer_assets

from spanjoin.llm import bpe, common, decontam, iblt, langmix, licences, nearcopies, packing, registry, simhash, substrings, tokencount, urlfilter

RANKS = _tokenizer_assets.path("byte_bpe_multi_50k.tiktoken")


# ---- 6 ----


def plain_licence(texts, templates, similar=0.5):
    """Own licences by dense vectors over every run of lines."""
    words = lambda x: "".join(c if c.isascii() and c.isalnum() else " " for c in x.lower()).split()
    vocabulary = {w for own in templates.values() for t in own for w in words(t)}
    in_files = Counter(w for t in texts for w in set(words(t or "")))
    by_bucket: dict = {}
    for t in texts:
        for b in {licences.bucket_of(w.encode()) for w in set(words(t or "")) - vocabulary}:
            by_bucket[b] = by_bucket.get(b, 0) + 1
    weigh = lambda w: 1 + math.log((1 + len(texts)) / (1 + (in_files[w] if w in vocabulary else by_bucket.get(licences.bucket_of(w.encode()), 0))))

    def cosine(a, b):
        x, y = ({w: n * weigh(w) for w, n in Counter(v).items()} for v in (a, b))
        return sum(x[w] * y.get(w, 0) for w in x) / math.sqrt(sum(v * v for v in x.values()) * sum(v * v for v in y.values()))

    longest = max(len(words(t)) for own in templates.values() for t in own)
    out = []
    for text in texts:
        lines = [words(x) for x in (text or "").split("\n")]
        mostly = [x and 2 * sum(w in vocabulary for w in x) >= len(x) for x in lines]
        best, score = None, 0.0
        for i in range(len(lines)):
            for j in range(i, len(lines)):
                run = [w for x in lines[i : j + 1] for w in x]
                if j > i and not (all(mostly[i : j + 1]) and len(run) <= 2 * longest):
                    break
                if lines[j] and run:
                    for name in sorted(templates):
                        for t in templates[name]:
                            if (c := cosine(run, words(t))) >= similar and c > score + 1e-12:
                                best, score = name, c
        out.append((best, round(score, 9)))
    return out


TWO = {"Red": ("Anyone may use the red work for any purpose.",), "Blue": ("The blue work is licensed to nobody at all.", "All blue rights reserved.")}


@pytest.mark.parametrize("templates", [licences.TEMPLATES, TWO])
def test_licences_equal_dense_vectors(spark, templates):
    rng = random.Random(7)
    notices = [t for own in templates.values() for t in own]
    filler = "alpha the beta of work gamma is delta license blue version".split()
    texts = []
    for i in range(120):
        lines = [" ".join(rng.choice(filler) for _ in range(rng.randrange(1, 14))) for _ in range(rng.randrange(0, 5))]
        if i % 2:  # half of the files carry one and the same notice, some of them wrapped or edited
            words = (notices[0] if i % 4 == 1 else rng.choice(notices)).split()
            if i % 3 == 0:
                words[rng.randrange(len(words))] = "edited"
            cut = rng.randrange(1, len(words)) if i % 5 == 0 else len(words)
            lines[len(lines) // 2 : len(lines) // 2] = [" * " + " ".join(words[:cut]), *([" * " + " ".join(words[cut:])] if cut < len(words) else [])]
        texts.append("\n".join(lines))
    texts += [None, "", notices[0], notices[0]]
    docs = spark.createDataFrame([(i, f"d{i}/x", t, "y") for i, t in enumerate(texts)], "doc_id long, path string, text string, own_licence string")
    got = {x.doc_id: (x.own_licence, x.score) for x in licences.scan(docs, templates=templates).collect()}
    expected = plain_licence(texts, templates)
    assert [got[i] for i in range(len(texts))] == [(n, pytest.approx(s, abs=1e-8)) for n, s in expected]
    assert sum(n is not None for n, _ in expected) > 50
    small = licences.scan(docs.where("doc_id >= 122"), templates=templates).collect()
    assert len(small) == 2 and all(x.own_licence is not None for x in small)  # a table of nothing but one licence


def test_deep_directories_inherit(spark):
    deep = "/".join(f"d{i}" for i in range(90))
    files = spark.createDataFrame([(1, "d0/LICENSE", "Released under the MIT License."), (2, deep + "/x.py", "y")], "doc_id long, path string, text string")
    assert {x.doc_id: x.inherited_from for x in licences.scan(files).collect()} == {1: None, 2: "d0"}


# ---- 1 ----


def test_hosts_are_parted_at_hyphens_and_digits(spark):
    urls = ["http://casino-win24.com/a", "http://casinowin.com/a", "http://" + "casino" * 12 + ".com/"]
    pages = spark.createDataFrame([(i, u, "<p>casino win casino win com</p>") for i, u in enumerate(urls)], "page_id long, url string, html string")
    got = {x.page_id: x.host_words for x in urlfilter.judge(pages).collect()}
    assert got[0] == ["casino", "win", "0", "com"] and got[1] == ["casino", "win", "com"] and got[2] == ["casino"] * 12 + ["com"]


def test_bayes_agrees_with_rules_it_has_not_seen(spark):
    """Fitted on four fifths of the pages that a rule decides, held against the rest."""
    rng = random.Random(4)
    rows = [(i, ["shop", rng.choice(["red", "blue"]), rng.choice("abcdef")] if i % 2 else ["news", rng.choice(["red", "blue"]), rng.choice("abcdef")], f"/{rng.choice('xyz')}", bool(i % 2)) for i in range(500)]
    docs = spark.createDataFrame(rows, "id long, words array<string>, path string, blocked boolean")
    model = urlfilter.fit(docs.where("id % 5 > 0"))
    right = [(model.prior + model.score(x[1]) + model.score(urlfilter.tokens(x[2])) > 0) == x[3] for x in rows if x[0] % 5 == 0]
    assert sum(right) / len(right) > 0.95


# ---- 2 ----


def say(k, n, rng):
    return " ".join("".join(rng.choice("abcdefghijklmnopqrstuvwxyz"[5 * k % 21 : 5 * k % 21 + 6]) for _ in range(5)) for _ in range(n))


def test_mixtures_of_more_than_three_languages(spark):
    rng = random.Random(12)
    rows = [(i, say(i % 5, 80, rng), "abcde"[i % 5]) for i in range(200)]
    model = langmix.fit(spark.createDataFrame(rows, "doc_id long, text string, lang string"))
    label, score, mixture = model.predict([" ".join(say(k, n, rng) for k, n in ((0, 80), (1, 40), (2, 40), (3, 40)))])[0]
    assert set(mixture) == set("abcd") and label == "a" and abs(score - 0.4) < 0.06 and abs(sum(mixture.values()) - 1) < 1e-6
    tie = model.predict([t := say(1, 60, rng) + " " + say(2, 60, rng), t])
    assert tie[0] == tie[1]


def test_long_texts_are_counted_whole(monkeypatch):
    rng = random.Random(1)
    texts = [say(rng.randrange(4), 30, rng) + rng.choice([" 12  ", "--", " "]) * rng.randrange(4) for _ in range(12)]
    whole = [np.stack(x) for x in [langmix.trigrams(texts)]][0]
    monkeypatch.setattr(langmix, "PIECE", 7)
    assert (np.stack(langmix.trigrams(texts)) == whole).all()
    model = langmix.Model(["x", "y", "z"], np.random.default_rng(1).random((3, langmix.BUCKETS)))
    before = model.predict(texts)
    monkeypatch.setattr(langmix, "CELLS", 1)
    after = model.predict(texts)
    assert [x[0] for x in before] == [x[0] for x in after] and all(abs(x[1] - y[1]) < 1e-9 for x, y in zip(before, after, strict=True))


# ---- 8 ----


def test_long_texts_are_scanned_in_pieces(monkeypatch):
    rng = random.Random(2)
    words = [f"w{rng.randrange(300)}" for _ in range(5000)]
    items = [(i, " ".join(words[a : a + n])) for i, (a, n) in enumerate([(0, 9), (100, 40), (2000, 60), (4940, 60), (37, 5)])] + [(9, "w1 w2"), (10, None)]
    whole = decontam.Benchmark(items).scan(" ".join(words))
    monkeypatch.setattr(decontam, "PIECE", 50)
    held = decontam.Benchmark(items)
    assert held.piece < 3000 and held.scan(" ".join(words)) == whole and {x[0] for x in whole} >= {0, 1, 2, 3, 4}


def test_items_of_any_length(spark, monkeypatch):
    words = [f"w{i}" for i in range(400)]
    docs = spark.createDataFrame([(1, " ".join(words)), (1, " ".join(words)), (2, " ".join(words[:30]))], "doc_id long, text string")
    bench = spark.createDataFrame([(5, " ".join(words)), (6, None)], "item_id long, text string")
    assert {x.doc_id for x in decontam.matches(docs, bench).collect()} == {1}
    monkeypatch.setattr(decontam, "ITEM_BYTES", 500)
    assert {x.doc_id for x in decontam.matches(docs, bench).collect()} == {1} and decontam.matches(docs, bench).count() == 2


# ---- all ----


CLASH = ["key", "id", "fp", "spans", "text2", "word", "__text", "k0", "lang_pred", "score", "mixture", "n_words", "kept", "n_tokens", "ids", "path", "own_licence", "host", "verdict", "block", "part", "root", "a.b"]


def test_clashing_names_repeats_and_long_texts(spark, tiny):
    long_ = " ".join(f"w{i % 9000}" for i in range(60_000))
    rows = [(1, "a b c", "en"), (1, "a b c", "en"), (2, long_, "fr"), (3, None, None), (None, "", "en"), (4, "x" * 100_000, "de")]
    docs = spark.createDataFrame([(*r, *["z"] * len(CLASH)) for r in rows], "doc_id long, text string, lang string, " + ", ".join(f"`{c}` string" for c in CLASH))
    every = [c for c in docs.columns if c != "text"]
    assert langmix.predict(docs, langmix.fit(docs), every).count() == 6
    assert substrings.remove_repeated(docs, every, ["n_words", "kept"]).count() == 6
    coded = bpe.encode(docs, RANKS, every, ["n_tokens", "ids"])
    assert coded.count() == 6 and coded.columns.count("ids") == 1 and dict(coded.dtypes)["ids"] == "array<int>"
    assert simhash.dedup(docs).columns == nearcopies.dedup(docs).columns == docs.columns
    assert nearcopies.dedup(docs).count() == 6 and iblt.compare_versions(docs).count() == 6
    assert licences.scan(docs).count() == 6
    bench = spark.createDataFrame([(1, "a b c", "z"), (1, "a b c", "z")], "item_id long, text string, doc_id string")
    assert decontam.matches(docs, bench).count() == 2 and decontam.clean(docs, bench).columns == docs.columns
    assert packing.pack(docs, packing.tiktoken_encoder(RANKS)).selectExpr("sum(n_tokens)").first()[0] == coded.selectExpr("sum(n_tokens)").first()[0]
    assert tokencount.count_tokens(docs, _tokenizer_assets.path("piece_bpe_32k.model"), common.fresh_path(spark, "clash")).count() == 6
    pages = spark.createDataFrame([(1, "http://a.com/en/", "<p>a</p>", "q"), (1, "http://a.com/en/", "<p>a</p>", "q"), (None, None, None, None), (3, "http://" + "b" * 5000 + ".com/" + "c" * 50_000, "d" * 50_000, "q")], "page_id long, url string, html string, host string")
    assert urlfilter.judge(pages).count() == 4
    common.release(spark)


@pytest.mark.parametrize("name", sorted(registry.QUERIES))
def test_queries_over_the_given_tables(spark, tiny, name):
    """Every query as registered, with a row for each row of its table where its contract says so."""
    import __spark_entry__ as driver

    rows = driver.queries()[name](spark, tiny).collect()
    table, key = ("pages", "page_id") if name.startswith("op1_") else ("documents", "doc_id")
    ids = sorted(x[0] for x in common.table(spark, tiny, table).select(key).collect())
    if name not in ("op5_bfd_packing", "op8_decontaminate"):
        assert sorted(x[key] for x in rows) == ids
    assert rows
    common.release(spark)
