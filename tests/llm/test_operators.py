"""The corpus operators against brute force, on small tables with nulls, ties, repeats, empty and very long texts."""

import base64
import hashlib
import random
import re
from collections import Counter, defaultdict

import pytest
from spanjoin import _tokenizer_assets
import sentencepiece
import tiktoken
import xxhash
from hypothesis import given, settings
from hypothesis import strategies as st

from spanjoin.llm import bpe, common, decontam, iblt, langmix, licences, packing, simhash, substrings, tokencount, urlfilter

RANKS = _tokenizer_assets.path("byte_bpe_multi_50k.tiktoken")
WORD = re.compile(r"[^\x20\x09-\x0D]+")


def documents(seed: int = 1) -> list[tuple]:
    rng = random.Random(seed)
    vocabulary = ["".join(rng.choice("abcdefgh") for _ in range(rng.randrange(2, 7))) for _ in range(400)]
    passage = " ".join(rng.choice(vocabulary) for _ in range(60))
    out: list[str | None] = [None, "", "  \n\t ", "one", "one two", "x " * 300, "é漢字 🎉 ünï", "1 2 3 ..."]
    for i in range(60):
        text = " ".join(rng.choice(vocabulary) + rng.choice(["", "", ".", "\n"]) for _ in range(rng.randrange(1, 160)))
        out.append(text)
        if i % 5 == 0:
            out += [text, text.replace(" ", "  ", 2)]
        if i % 7 == 0:
            words = text.split()
            words[len(words) // 2] = "edited"
            out.append(" ".join(words))
        if i % 6 == 0:
            out.append(text[: rng.randrange(len(text) + 1)] + " " + passage + " " + rng.choice(vocabulary))
    out.append(" ".join(rng.choice(vocabulary) for _ in range(40_000)))
    rows = [(i * 3, x, "en" if i % 2 else "fr", f"src{i % 3}", len(x or "")) for i, x in enumerate(out)]
    return [*rows, rows[20], (None, out[12], None, None, None), (None, None, None, None, None)]


@pytest.fixture(scope="module")
def rows():
    return documents()


@pytest.fixture(scope="module")
def docs(spark, rows):
    return spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long").repartition(3)


@pytest.fixture(scope="module")
def empty(docs):
    return docs.limit(0)


def bag(found) -> Counter:
    return Counter(map(tuple, found))


# ---- 10 ----


def plain_fingerprint(text: str | None) -> int:
    low = "".join(c.lower() if "A" <= c <= "Z" else c for c in text or "")
    words = WORD.findall(low)
    parts = [" ".join(words[i : i + 3]) for i in range(max(1, len(words) - 2))] if words else []
    hashes = [xxhash.xxh64_intdigest(x.encode(), 42) for x in parts]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hashes) > len(hashes))


def plain_components(prints: list[tuple]) -> list[tuple]:
    distinct = sorted({p for _, p in prints})
    root = {p: p for p in distinct}

    def find(p):
        while root[p] != p:
            p = root[p]
        return p

    for i, a in enumerate(distinct):
        for b in distinct[:i]:
            if (a ^ b).bit_count() <= 2:
                root[find(a)] = find(b)
    least: dict = {}
    for i, p in prints:
        if i is not None:
            least[find(p)] = min(i, least.get(find(p), i))
    return [(i, p, least.get(find(p))) for i, p in prints]


@pytest.mark.parametrize("bound", [4096, 1])
def test_simhash_groups(docs, rows, bound):
    expected = plain_components([(r[0], plain_fingerprint(r[1])) for r in rows])
    got = simhash.groups(docs, shard_bound=bound).collect()
    assert bag((x.doc_id, x.fp % (1 << 64), x.component_id) for x in got) == bag(expected)


@settings(max_examples=30)
@given(st.lists(st.integers(0, (1 << 64) - 1), min_size=1, max_size=8, unique=True), st.data())
def test_bk_tree_finds_all_within(base, data):
    values = list(dict.fromkeys(base + [b ^ (1 << data.draw(st.integers(0, 63))) ^ (1 << data.draw(st.integers(0, 63))) for b in base for _ in range(3)]))
    tree = simhash.BKTree()
    for v in values:
        tree.add(v)
    for q in values:
        assert {values[i] for i in tree.within(q, 2)} == {v for v in values if (v ^ q).bit_count() <= 2}


def test_components_of_a_long_chain(spark):
    edges = spark.createDataFrame([(i, i + 1) for i in range(0, 70)] + [(200, 201), (201, 200)], "a long, b long")
    assert {(x.node, x.root) for x in simhash.components(edges).collect()} == {(i, 0) for i in range(71)} | {(200, 200), (201, 200)}


def test_simhash_dedup_keeps_one(docs, rows, empty):
    kept = simhash.dedup(docs)
    assert kept.columns == docs.columns
    expected = [x for x in plain_components([(r[0], plain_fingerprint(r[1])) for r in rows]) if x[0] is None or x[0] == x[2]]
    assert bag((x.doc_id,) for x in kept.collect()) == bag((x[0],) for x in expected)
    assert simhash.groups(empty).count() == 0 == simhash.dedup(empty).count()


# ---- 9 ----


def plain_removal(texts: list[str | None], window: int) -> list[tuple]:
    split = [WORD.findall(x or "") for x in texts]
    seen = Counter(tuple(w[i : i + window]) for w in split for i in range(len(w) - window + 1))
    out = []
    for w in split:
        gone = [False] * len(w)
        for i in range(len(w) - window + 1):
            if seen[tuple(w[i : i + window])] > 1:
                gone[i : i + window] = [True] * window
        kept = " ".join(x for x, g in zip(w, gone, strict=True) if not g)
        out.append((len(w), sum(gone), hashlib.sha256(kept.encode()).hexdigest()))
    return out


@pytest.mark.parametrize(("window", "k"), [(35, 8), (9, 4), (10, 3)])
def test_repeated_passages(docs, rows, window, k):
    expected = [(r[0], *x) for r, x in zip(rows, plain_removal([r[1] for r in rows], window), strict=True)]
    got = substrings.remove_repeated(docs, ["doc_id"], ["n_words", "n_removed", "kept_sha256"], window=window, k=k).collect()
    assert bag(got) == bag(expected)


def test_repeated_passages_branching(spark):
    """Paths that part and meet again, where no single context repeats."""
    rng = random.Random(4)
    texts = []
    for _ in range(120):
        words = [rng.choice("ab") if rng.random() < 0.1 else f"w{i % 45}" for i in range(rng.randrange(20, 110))]
        texts.append(" ".join(words))
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    expected = [(i, *x) for i, x in enumerate(plain_removal(texts, 12))]
    assert bag(substrings.remove_repeated(docs, ["doc_id"], ["n_words", "n_removed", "kept_sha256"], window=12, k=4).collect()) == bag(expected)


def test_repeated_passages_outputs(docs, empty):
    got = substrings.remove_repeated(docs, ["doc_id", "source"], ["kept", "removed", "n_removed"])
    for x in got.where("text is null" if "text" in got.columns else "n_removed > 0").collect():
        assert sum(s.stop - s.first for s in x.removed) == x.n_removed
    assert substrings.remove_repeated(empty, ["doc_id"], ["kept"]).count() == 0


# ---- 4, 3, 5 ----


@pytest.fixture(scope="module")
def reference():
    with open(RANKS, "rb") as lines:
        ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, lines)}
    return tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})


@pytest.fixture(scope="module")
def vocabulary():
    return bpe.Vocabulary.read(RANKS)


def test_perfect_hash_is_minimal(vocabulary):
    h = vocabulary.hash
    assert sorted(h.index) == list(range(h.n)) and all(h.get(k) == i for k, i in zip(h.keys, h.index, strict=True))
    assert h.get(b"no such token at all") == -1 and bpe.PerfectHash([]).get(b"x") == -1


@settings(max_examples=200, deadline=None)
@given(text=st.text(max_size=80) | st.lists(st.sampled_from(["the", " ", "\n", "aaaa", "é", "🎉", "'ll", "12", "<|endoftext|>"]), max_size=40).map("".join))
def test_encoding_equals_the_library(vocabulary, reference, text):
    coder = bpe.Coder(vocabulary)
    ids = coder.encode(text)
    assert ids == reference.encode_ordinary(text) and coder.decode(ids) == text.encode()


def test_encoding_rows(docs, rows, reference, empty):
    got = bpe.encode(docs, RANKS, ["doc_id"], ["n_tokens", "ids", "ids_sha256", "decoded", "decoded_sha256"]).collect()
    expected = []
    for r in rows:
        ids = reference.encode_ordinary(r[1] or "")
        expected.append((r[0], len(ids), tuple(ids), hashlib.sha256(",".join(map(str, ids)).encode()).hexdigest(), hashlib.sha256((r[1] or "").encode()).hexdigest()))
    assert bag((x.doc_id, x.n_tokens, tuple(x.ids), x.ids_sha256, x.decoded_sha256) for x in got) == bag(expected)
    back = bpe.decode(bpe.encode(docs, RANKS, ["doc_id"], ["ids"]), RANKS)
    assert bag((x.doc_id, bytes(x.decoded)) for x in back.collect()) == bag((r[0], (r[1] or "").encode()) for r in rows)
    assert bpe.encode(empty, RANKS, ["doc_id"], ["ids"]).count() == 0


@pytest.mark.parametrize("name", ["piece_bpe_32k.model", "byte_bpe_50k.json"])
def test_token_counts_and_cache(spark, docs, rows, name, empty):
    path, cache = _tokenizer_assets.path(name), common.fresh_path(spark, "cache-test")
    count = tokencount.counter(path)
    expected = bag((r[0], len((r[1] or "").encode()), count([r[1] or ""])[0]) for r in rows)
    assert bag(tokencount.count_tokens(docs.where("doc_id < 60"), path, cache).collect()) <= expected
    first = spark.read.parquet(cache).count()
    assert bag(tokencount.count_tokens(docs, path, cache).collect()) == expected
    stored = spark.read.parquet(cache)
    assert stored.count() == stored.select("digest").distinct().count() == len({r[1] or "" for r in rows}) > first
    tokencount.count_tokens(docs, path, cache).count()
    assert spark.read.parquet(cache).count() == stored.count()  # nothing was encoded again
    assert tokencount.count_tokens(empty, path, cache).count() == 0
    if name.endswith(".model"):
        assert count(["a b"]) == [len(sentencepiece.SentencePieceProcessor(model_file=path).encode("a b"))]


@given(st.lists(st.integers(1, 33), max_size=70), st.just(33))
def test_best_fit_decreasing(lengths, capacity):
    rows = packing.best_fit_decreasing(lengths, capacity)
    rooms: list[int] = []
    for size in sorted(lengths, reverse=True):
        fits = [i for i, r in enumerate(rooms) if r >= size]
        if fits:
            rooms[min(fits, key=lambda i: rooms[i])] -= size
        else:
            rooms.append(capacity - size)
    assert sorted(i for r in rows for i in r) == list(range(len(lengths)))
    assert sorted(capacity - sum(lengths[i] for i in r) for r in rows) == sorted(rooms)


@pytest.mark.parametrize("window", [1 << 22, 3000])
def test_packing_is_lossless(docs, rows, reference, window, empty):
    maker = packing.tiktoken_encoder(RANKS)
    packed = packing.pack(docs, maker, capacity=512, window=window)
    found = packed.collect()
    assert len({x.row_id for x in found}) == len(found)
    for x in found:
        assert len(x.ids) == len(x.positions) == 1024 and x.cu_seqlens[0] == 0 and x.cu_seqlens[-1] == x.n_tokens <= 512
        positions = memoryview(x.positions).cast("H").tolist()
        assert positions[: x.n_tokens] == [i for a, b in zip(x.cu_seqlens, x.cu_seqlens[1:], strict=False) for i in range(b - a)]
    parts = defaultdict(list)
    for x in packing.unpack(packed).orderBy("start").collect():
        parts[x.doc_id, x.start].append(tuple(x.ids))
    expected = defaultdict(list)
    for r in rows:
        ids = reference.encode_ordinary(r[1] or "")
        for s in range(0, len(ids), 512):
            expected[r[0], s].append(tuple(ids[s : s + 512]))
    assert {k: sorted(v) for k, v in parts.items()} == {k: sorted(v) for k, v in expected.items()}
    assert packing.pack(empty, maker).count() == 0


# ---- 7 ----


def test_versions(docs, rows, empty, spark):
    tie = {id(r): spark.createDataFrame([(r[1] or "",)], "t string").selectExpr("xxhash64(t)").first()[0] for r in rows}
    order = sorted(rows, key=lambda r: (r[0] is None, -(r[0] or 0), -tie[id(r)]))
    digests = iblt.Digests()

    def parts(text: str) -> set:
        return set(digests.of([text.encode()])[1].tolist())

    def near(a: set, b: set) -> float:
        return len(a & b) / len(a | b) if a | b else 1.0

    expected = []
    for i, r in enumerate(order):
        text, after = r[1] or "", order[(i + 1) % len(order)][1] or ""
        n = len(text)
        edited = text[: n - n // 3] + after[: n // 3]
        expected.append((r[0], n, hashlib.sha256(edited.encode()).hexdigest(), round(near(parts(text), parts(edited)), 9), round(near(parts(text), parts(after)), 9)))
    got = iblt.compare_versions(docs).collect()
    assert bag((x.doc_id, x.n_chars, x.edited_sha256, round(x.near_edited, 9), round(x.near_next, 9)) for x in got) == bag(expected)
    assert iblt.compare_versions(empty).count() == 0
    same = {}
    for x, r in ((x, r) for x in got for r in rows if r[0] == x.doc_id and r[0] is not None):
        assert same.setdefault(r[1] or "", x.fingerprint) == x.fingerprint


@settings(max_examples=40, deadline=None)
@given(st.integers(0, 400), st.integers(0, 400), st.integers(0, 300), st.integers(0, 10**6))
def test_peeling_gives_the_difference(a, b, common_, seed):
    import numpy as np

    rng = np.random.default_rng(seed)
    keys = rng.integers(0, 1 << 63, a + b + common_, dtype=np.uint64)
    owner = np.concatenate([np.zeros(a + common_, int), np.ones(b + common_, int)])
    both = np.concatenate([keys[: a + common_], keys[a:]])
    got = iblt.likeness(owner, both, 2, np.array([0]), np.array([1]))[0]
    assert got == (common_ / (a + b + common_) if a + b + common_ else 1.0)


# ---- 2 ----


def test_language_mixture(spark):
    rng = random.Random(2)
    say = {"aa": "the of and to in is that for it was on are with his they".split(), "bb": "der die und das ist nicht ein ich sie es auf wir mit".split(), "cc": "le les des est une dans pour que qui sur avec elle".split()}
    make = lambda k: " ".join(rng.choice(say[k]) for _ in range(rng.randrange(8, 60)))
    rows = [(i, make(k), k) for i, k in enumerate(rng.choice(list(say)) for _ in range(400))]
    rows += [(1000, None, "aa"), (1001, " 12 -- ", "bb"), (1002, make("aa") + " " + make("bb") * 2, None), (None, make("cc"), "cc"), (1003, "", "aa")]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string")
    model = langmix.fit(docs.where(~langmix.held_out()))
    got = {x.doc_id: x for x in langmix.predict(docs, model, ["doc_id", "lang"]).withColumn("held", langmix.held_out()).collect()}
    held = [x for x in got.values() if x.held and x.doc_id < 1000]
    assert len(held) > 40 and sum(x.lang == x.lang_pred for x in held) / len(held) > 0.97
    assert all(0 <= x.score <= 1 for x in got.values())
    for i in (1000, 1001, 1003):
        assert (got[i].lang_pred, got[i].score) == ("und", 0.0)
    assert got[1002].lang_pred == "bb" and set(got[1002].mixture) == {"aa", "bb"} and abs(sum(got[1002].mixture.values()) - 1) < 1e-6
    assert got[None].lang_pred == "cc" and not got[None].held
    none = langmix.fit(docs.limit(0))
    assert {x.lang_pred for x in langmix.predict(docs, none, ["doc_id"]).collect()} == {"und"}


# ---- 1 ----


def test_rules_and_segments(spark):
    urls = ["http://A.Example.COM/en/7x?q", "https://example.com/en/8", "http://x.net/de/1#a/b", "http://example.net/de/88", "http://notexample.net/de/88", "http://y.org/es/", "http://y.org/fr/", None, "nothing", "ftp://host.com", "http://h.com?x://y/z", "http://redhouse.com/en", "://"]
    rows = [(i, u, "<p>red house red house tree</p>" if i % 2 else None) for i, u in enumerate(urls)] + [(0, urls[0], "red")]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string")
    got = defaultdict(list)
    for x in urlfilter.judge(pages).collect():
        got[x.page_id].append(x)
    rule = lambda i: (got[i][0].host, got[i][0].path, got[i][0].rule, got[i][0].verdict)
    assert len(got[0]) == 2 and rule(0) == ("a.example.com", "/en/7x", "example.com/en/7", "allow")
    assert rule(1) == ("example.com", "/en/8", "com/en/", "block")
    assert rule(2) == ("x.net", "/de/1", "net/de/", "allow")
    assert rule(3) == ("example.net", "/de/88", "example.net/de/8", "block")
    assert rule(4)[2:] == ("net/de/", "allow") and rule(5)[2:] == ("org/es/", "block") and rule(6)[2] is None
    assert [rule(i)[:3] for i in (7, 8, 12)] == [("", "", None)] * 3
    assert rule(9)[:3] == ("host.com", "", None) and rule(10)[:3] == ("h.com", "", None)
    assert got[11][0].host_words[:2] == ["red", "house"]
    assert all(x.verdict in ("allow", "block") for v in got.values() for x in v)
    assert urlfilter.judge(pages.limit(0)).count() == 0


@given(st.lists(st.sampled_from(["red", "house", "tree", "q"]), min_size=1, max_size=6))
def test_viterbi_is_optimal(words):
    import math
    from itertools import combinations

    label, counts, total = "".join(words), {"red": 5, "house": 3, "tree": 2, "reds": 1}, 11
    known = {(i, j - i): counts[label[i:j]] for i in range(len(label)) for j in range(i + 1, len(label) + 1) if label[i:j] in counts}
    if len(label) > 12:
        return
    price = lambda w: math.log(counts[w] / total) if w in counts else math.log(10 / total) - len(w) * math.log(10)
    best = max(sum(price(label[a:b]) for a, b in zip((0, *c), (*c, len(label)), strict=True)) for k in range(len(label)) for c in combinations(range(1, len(label)), k))
    assert abs(sum(map(price, urlfilter.viterbi(label, known, total))) - best) < 1e-9


# ---- 8 ----


def plain_matches(texts: dict, items: dict) -> dict:
    out = {}
    for d, text in texts.items():
        words = decontam.words_of(text)
        for i, item in items.items():
            own = decontam.words_of(item)
            if not own:
                continue
            k = min(5, len(own))
            cut = lambda w: Counter(tuple(w[j : j + k]) for j in range(len(w) - k + 1))
            target = cut(own)
            for s in range(len(words) - len(own) + 1):
                window = cut(words[s : s + len(own)])
                both = sum((window & target).values())
                alike = both / (2 * sum(target.values()) - both)
                if alike >= 0.8 and alike > out.get((d, i), (0, 0))[1]:
                    out[d, i] = (s, alike)
    return out


@pytest.mark.parametrize("block", [20_000, 3])
def test_decontamination(spark, block):
    rng = random.Random(6)
    words = [f"w{i}" for i in range(60)]
    items = {i: " ".join(rng.choice(words) for _ in range(n)) for i, n in enumerate([3, 5, 8, 20, 20, 40, 60])}
    items |= {50: None, 51: "", 52: items[4]}
    texts: dict = {100: None, 101: ""}
    for i in range(60):
        own = [rng.choice(words) for _ in range(rng.randrange(0, 60))]
        if i % 2:
            passage = items[i % 7].split()
            if len(passage) > 30 and i % 3:
                passage[rng.randrange(3)] = "edit"
            at = rng.randrange(len(own) + 1)
            own[at:at] = [x.upper() + rng.choice(["", ",", "!"]) for x in passage]
        texts[i] = " ".join(own)
    docs = spark.createDataFrame(list(texts.items()), "doc_id long, text string")
    bench = spark.createDataFrame(list(items.items()), "item_id long, text string")
    got = {(x.doc_id, x.item_id): (x.start, x.similarity) for x in decontam.matches(docs, bench, block=block).collect()}
    expected = plain_matches(texts, items)
    assert set(got) == set(expected) and all(abs(got[k][1] - expected[k][1]) < 1e-12 and got[k][0] == expected[k][0] for k in got)
    kept = decontam.clean(docs, bench, block=block)
    assert {x.doc_id for x in kept.collect()} == set(texts) - {d for d, _ in expected}
    assert decontam.matches(docs.limit(0), bench).count() == 0 == decontam.matches(docs, bench.limit(0)).count()


# ---- 6 ----


def test_licences(spark):
    rng = random.Random(9)
    filler = lambda n: " ".join(rng.choice(["alpha", "beta", "gamma", "delta"]) for _ in range(n))
    rows = [(i, f"p/{'abc'[i % 3]}/f{i}", filler(40)) for i in range(60)]
    rows += [(100, "p/LICENSE", "Released under the MIT License."), (101, "p/a/LICENSE", "Licensed under the Apache License, Version 2.0."), (102, "p/a/deep/er/x", filler(9)), (103, "p/b/y", filler(90) + "\nThis work is licensed under the GNU General Public License, version 3.")]
    rows += [(104, None, None), (105, "q/z", ""), (106, "p/c/LICENSE", None), (107, "p/a/w", "the version of this work is under way " + filler(20))]
    files = spark.createDataFrame(rows, "doc_id long, path string, text string")
    got = {x.doc_id: x for x in licences.scan(files).collect()}
    assert len(got) == len(rows)
    assert (got[100].own_licence, got[100].licence_file) == ("MIT", True) and (got[101].own_licence, got[101].licence_file) == ("Apache-2.0", True)
    assert (got[103].own_licence, got[103].licence_file, got[103].licence) == ("GPL-3.0", False, "GPL-3.0")
    assert (got[102].licence, got[102].inherited_from) == ("Apache-2.0", "p/a") == (got[107].licence, got[107].inherited_from)
    assert all((got[i].licence, got[i].inherited_from) == (("Apache-2.0", "p/a") if i % 3 == 0 else ("MIT", "p")) for i in range(60))
    assert got[104].licence is None is got[105].licence and got[106].licence == "MIT"
    assert licences.scan(files.limit(0)).count() == 0


def test_extra_columns_with_clashing_names(spark):
    names = ["key", "id", "fp", "spans", "__spans", "tile", "component_id", "n_tokens", "kept"]
    docs = spark.createDataFrame([(1, "a b c", *["x"] * len(names)), (2, "a b c", *["y"] * len(names))], ["doc_id", "text", *names])
    assert simhash.dedup(docs).columns == docs.columns and simhash.dedup(docs).count() == 1
    assert substrings.remove_repeated(docs, ["doc_id"], ["n_words"]).count() == 2
    assert bpe.encode(docs, RANKS, ["doc_id"], ["n_tokens"]).count() == iblt.compare_versions(docs).count() == 2
    assert tokencount.count_tokens(docs, _tokenizer_assets.path("piece_bpe_32k.model"), common.fresh_path(spark, "clash")).count() == 2
