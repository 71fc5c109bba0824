"""Operators on whole texts against brute force, and the edge cases of every operator."""

import base64
import random
import re

import numpy as np
import pytest
from pyspark.sql import functions as F

from edgejoin.llm import bit_sliced, bpe, chunk_dedup, jaccard_join, language_id, mixing, multi_index, pii, quality, suffix_dedup

WORDS = [a + b for a in ("ba", "ke", "li", "mo", "nu", "pra", "sto") for b in ("ren", "tis", "lok", "mad", "fin", "gor", "zel", "wup", "x")]


def prose(rng, n):
    return " ".join(rng.choice(WORDS) for _ in range(n))


@pytest.fixture(scope="module")
def odd(spark):
    """Nulls everywhere, empty, blank and very long texts, repeated rows, and extra columns with names that operators use."""
    rng = random.Random(3)
    long = prose(rng, 30_000)
    rows = [
        (1, "same text of a few words that is repeated here", "en", "s", 9, 1.0), (1, "same text of a few words that is repeated here", "en", "s", 9, 1.0), (2, "same text of a few words that is repeated here", "en", "s", 9, 1.0),
        (3, None, "en", "s", None, 1.0), (4, "", None, None, 0, None), (5, " \n\t ", "en", "t", 4, 0.0), (None, "a text without an id", "fr", "t", 1, 1.0), (6, long, "en", "t", len(long), 1.0), (7, "x" * 100_000, None, "t", 1, 1.0),
        (8, "é" * 50 + " \U0001f600 " + "漢字" * 40, "zh", "t", 1, 1.0),
    ]
    return spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long, score double").withColumns({"node": F.lit(1), "bucket": F.lit("b"), "keep": F.lit(True), "tokens": F.lit("t")})


def test_chunks_repeat_exactly(spark):
    rng = random.Random(1)
    passage = prose(rng, 60)
    docs = [(i, prose(rng, 150) + " " + (passage if i % 5 == 0 else "") + " " + prose(rng, 100)) for i in range(60)]
    df = spark.createDataFrame(docs, "doc_id long, text string")
    rows = chunk_dedup.repeated_chunks(df).collect()
    texts = {i: t.encode() for i, t in docs}
    chunks = {}
    for i, t in docs:
        data = np.frombuffer(t.encode(), np.uint8)
        row, start, end = chunk_dedup.cut_points(data, np.array([0, len(data)]))
        assert start[0] == 0 and end[-1] == len(data) and (start[1:] == end[:-1]).all() and (np.diff(start) <= chunk_dedup.LARGEST).all()
        for a, b in zip(start, end):
            chunks.setdefault(t.encode()[a:b], []).append((i, int(a)))
    want = {x for k, v in chunks.items() if len(v) > 1 and len(k) >= chunk_dedup.SMALLEST for x in v}
    assert {(r.doc_id, r.start) for r in rows} == want
    assert {r.doc_id for r in rows} >= {i for i in range(0, 60, 5)} and not {r.doc_id for r in rows} - {i for i in range(0, 60, 5)}
    for r in rows:
        assert texts[r.doc_id][r.start : r.start + r.length] in texts[r.keeper_doc_id]


def test_short_texts_and_the_ends_of_copies_repeat(spark):
    rng = random.Random(21)
    docs = [(i, prose(rng, 150 + i)) for i in range(30)]
    docs += [(100 + i, t) for i, t in docs[:20]] + [(200, "a short text"), (201, "a short text"), (202, "."), (203, docs[25][1] + "."), (204, prose(rng, 90) + "."), (205, "another")]
    chunks = {}
    for i, t in docs:
        data = np.frombuffer(t.encode(), np.uint8)
        _, start, end = chunk_dedup.cut_points(data, np.array([0, len(data)]))
        before = None
        for k, (a, b) in enumerate(zip(start.tolist(), end.tolist())):
            chunk = t.encode()[a:b]
            chunks.setdefault((chunk, (k > 0, before) if b - a < chunk_dedup.SMALLEST else None), []).append((i, k, a, b - a))
            before = chunk
    want = {(*x, *v[0][:2], len(v)) for v in map(sorted, chunks.values()) if len(v) > 1 for x in v}
    df = spark.createDataFrame(docs, "doc_id long, text string")
    assert {tuple(r) for r in chunk_dedup.repeated_chunks(df).collect()} == want
    assert {x[0] for x in want if x[3] < chunk_dedup.SMALLEST} >= {200, 201} and sum(x[3] < chunk_dedup.SMALLEST for x in want) > 10
    rest = {r.doc_id: r.text for r in chunk_dedup.without_repeats(df).collect()}
    assert all(rest[100 + i] == "" for i in range(20)) and rest[201] == "" and all(rest[i] == t for i, t in docs if i < 30 or i in (200, 202, 204, 205))


def test_gear_is_the_rolling_hash():
    data = np.random.default_rng(0).integers(0, 256, 200, dtype=np.uint8)
    h, rolled = 0, []
    for b in data.tolist():
        h = ((h << 1) + int(chunk_dedup._GEAR[b])) & 0xFFFFFFFF
        rolled.append(h)
    assert chunk_dedup.gear(data).tolist()[32:] == rolled[32:]


def test_suffix_dedup_finds_every_long_passage(spark):
    rng = random.Random(2)
    passage, short = prose(rng, 55).split(), prose(rng, 12).split()
    texts = {}
    for i in range(40):
        w = prose(rng, rng.randint(5, 200)).split()
        at = rng.randint(0, len(w))
        texts[i] = w[:at] + (passage if i % 4 == 0 else short if i % 4 == 1 else []) + w[at:]
    texts[40] = texts[39] * 2 if len(texts[39]) >= 50 else passage
    df = spark.createDataFrame([(i, " ".join(w)) for i, w in texts.items()], "doc_id long, text string")
    grams = {}
    for i, w in texts.items():
        for k in range(len(w) - suffix_dedup.PASSAGE + 1):
            grams.setdefault(tuple(w[k : k + suffix_dedup.PASSAGE]), set()).add((i, k))
    must = {i for v in grams.values() if len(v) > 1 for i, _ in v}
    found = {}
    for base in (suffix_dedup.BASE, 20):  # 20: the difference cover recurses
        rows = suffix_dedup.passages(df, base=base).collect()
        found[base] = {r.doc_id for r in rows}
        assert must <= found[base]
        for r in rows:
            assert r.words >= suffix_dedup.LEAST and texts[r.doc_id][r.start_word : r.start_word + r.words] == texts[r.partner_doc_id][r.partner_start_word : r.partner_start_word + r.words]
    assert not found[suffix_dedup.BASE] & {i for i in range(40) if i % 4 == 2 and i not in must}


def test_suffix_ranks_order_suffixes(spark):
    rng = random.Random(5)
    strings = {s: [rng.randint(1, 3) for _ in range(rng.randint(1, 30))] for s in range(12)}
    df = spark.createDataFrame([(s, o, c) for s, x in strings.items() for o, c in enumerate(x)], "string long, offset int, letter long")
    for base in (10**6, 5):
        rank = {(r.string, r.offset): r["rank"] for r in suffix_dedup.suffix_ranks(df, base).collect()}
        assert len(rank) == sum(map(len, strings.values()))
        order = sorted(rank, key=lambda k: (rank[k]))
        suffixes = [strings[s][o:] for s, o in order]
        assert suffixes == sorted(suffixes)
        assert len(set(rank.values())) == len({tuple(x) for x in suffixes})


def classes_of(ids, sets, t=0.5):
    """doc_id: (class_id, links) by comparing every set with every other."""
    links, label = dict.fromkeys(ids, 0), {i: i for i in ids}
    pairs = [(i, j) for a, (i, x) in enumerate(zip(ids, sets)) for j, y in zip(ids[:a], sets) if i != j and x and y and len(x & y) / len(x | y) >= t]
    for i, j in pairs:
        links[i] += 1
        links[j] += 1
    for _ in ids:
        for i, j in pairs:
            label[i] = label[j] = min(label[i], label[j])
    return {i: (label[i], links[i]) for i in ids}


def trigrams(w):
    return {tuple(w[k : k + 3]) for k in range(max(1, len(w) - 2))}


def test_jaccard_join_is_exact(spark):
    rng = random.Random(4)
    texts = []
    for _ in range(30):
        w = prose(rng, rng.randint(1, 60)).split()
        texts.append(w)
        for _ in range(rng.randint(0, 3)):
            c = list(w)
            for _ in range(rng.randint(0, 6)):
                c[rng.randrange(len(c))] = rng.choice(WORDS)
            texts.append(c)
    texts += [texts[0], ["one"], ["one"]]
    df = spark.createDataFrame([(i, " ".join(w)) for i, w in enumerate(texts)], "doc_id long, text string")
    want = classes_of(list(range(len(texts))), [trigrams(w) for w in texts])
    assert {r.doc_id: (r.class_id, r.links) for r in jaccard_join.join(df).collect()} == want


def test_jaccard_join_counts_every_link_of_large_groups(spark, monkeypatch):
    monkeypatch.setattr(jaccard_join, "TILE", 4000)
    monkeypatch.setattr(jaccard_join, "BROADCAST_ROWS", 0)
    rng = random.Random(9)
    texts = []
    for copies in (150, 30, 9):  # n-grams that more than LONG sets have
        w = prose(rng, 60).split()
        for k in range(copies):
            c = list(w[: rng.randint(35, 60)])
            for _ in range(rng.randint(0, 8)):
                c[rng.randrange(len(c))] = rng.choice(WORDS)
            texts += [c] * (1 + (k % 10 == 0))  # copies of a set other than the smallest id's have links too
    rng.shuffle(texts)
    df = spark.createDataFrame([(i, " ".join(w)) for i, w in enumerate(texts)], "doc_id long, text string")
    want = classes_of(list(range(len(texts))), [trigrams(w) for w in texts])
    assert jaccard_join.candidates(df).where("grouped").count() > jaccard_join.LONG
    assert {r.doc_id: (r.class_id, r.links) for r in jaccard_join.join(df).collect()} == want


@pytest.mark.parametrize("left", [None, 0, 30, 90])
def test_linked_sets_of_large_cells(monkeypatch, left):
    monkeypatch.setattr(jaccard_join, "SETS", 16)
    monkeypatch.setattr(jaccard_join, "GRAMS", 300)
    rng = np.random.default_rng(5)
    base = [rng.integers(0, 2**63, 40, dtype=np.uint64) for _ in range(3)]
    sets = [np.unique(np.concatenate((b[: rng.integers(20, 41)], rng.integers(0, 2**63, rng.integers(0, 20), dtype=np.uint64)))) for b in base for _ in range(30)]
    weight = rng.integers(1, 5, len(sets))
    links, label = np.zeros(len(sets), int), list(range(len(sets)))
    for _ in range(3):
        links[:] = 0
        for i in range(len(sets)):
            for j in range(i + 1, len(sets)):
                if (left is None or i < left <= j) and len(np.intersect1d(sets[i], sets[j])) / len(np.union1d(sets[i], sets[j])) >= 0.5:
                    links[i] += weight[j]
                    links[j] += weight[i]
                    label = [min(label[i], label[j]) if x in (label[i], label[j]) else x for x in label]
    got, first = jaccard_join.linked(sets, weight, 0.5, left)
    assert got.tolist() == links.tolist() and first.tolist() == label


def test_overlaps_of_frequent_and_rare_elements(monkeypatch):
    monkeypatch.setattr(jaccard_join, "STEP", 8)
    monkeypatch.setattr(jaccard_join, "WIDE", 5)
    rng = np.random.default_rng(6)
    sets = [np.unique(rng.zipf(1.3, 40) % 500).astype(np.uint64) for _ in range(25)]
    for rare in (1, 30, 10**9):
        monkeypatch.setattr(jaccard_join, "RARE", rare)
        got = jaccard_join.overlaps(sets[:10], sets[10:])
        assert got.tolist() == [[len(np.intersect1d(x, y)) for y in sets[10:]] for x in sets[:10]]


def test_texts_of_one_id_are_each_joined(spark):
    rng = random.Random(14)
    w = prose(rng, 200).split()
    cut = lambda a, b: " ".join(w[a:b])
    # The texts of id 1 are like each other, and each is like one other document.
    df = spark.createDataFrame([(1, cut(0, 100)), (1, cut(30, 130)), (2, cut(0, 70)), (3, cut(60, 130)), (4, prose(rng, 80))], "doc_id long, text string")
    assert {tuple(r) for r in jaccard_join.join(df).collect()} == {(1, 1, 2), (2, 1, 1), (3, 1, 1), (4, 4, 0)}


@pytest.mark.parametrize("t", [0.5, 0.8])
def test_similar_over_leaves(t):
    rng = np.random.default_rng(1)
    base = [np.unique(rng.integers(0, 2**63, 40, dtype=np.uint64)) for _ in range(12)]
    sets = [np.unique(np.concatenate((b[: len(b) - k], rng.integers(0, 2**63, k, dtype=np.uint64)))) for b in base for k in (0, 3, 8, 20)]
    want = {(i, j) for i in range(len(sets)) for j in range(i + 1, len(sets)) if len(np.intersect1d(sets[i], sets[j])) / len(np.union1d(sets[i], sets[j])) >= t}
    assert {(i, j) for i, j, _ in jaccard_join.similar(sets, None, t)} == want
    half = len(sets) // 2
    assert {(i, j + half) for i, j, _ in jaccard_join.similar(sets[:half], sets[half:], t)} == {(i, j) for i, j in want if i < half <= j}


def test_components(spark):
    rng = random.Random(8)
    edges = [(rng.randrange(60), rng.randrange(60)) for _ in range(45)] + [(100 + i, 101 + i) for i in range(20)]
    label = {v: v for e in edges for v in e}
    for _ in range(100):
        for a, b in edges:
            label[a] = label[b] = min(label[a], label[b])
    want = {v: c for v, c in label.items() if sum(x == c for x in label.values()) > 1}
    df = spark.createDataFrame(edges, "a long, b long")
    for base in (10**6, 2):
        assert {r.node: r.component for r in jaccard_join.components(df, base).collect()} == want


def test_bpe_is_the_public_tokenizer():
    tiktoken = pytest.importorskip("tiktoken")
    with open(bpe.VOCABULARY, "rb") as lines:
        ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, lines)}
    encoding = tiktoken.Encoding("own", pat_str=bpe.PATTERN, mergeable_ranks=ranks, special_tokens={})
    codec, rng = bpe.codec(), random.Random(6)
    texts = ["", " ", "Hello world, it's 2024!", "<|endoftext|>", "a" * 5000, "\n\n  x  \r\n", "!" * 999, prose(rng, 500)]
    texts += ["".join(chr(rng.choice([32, 10, 97, 98, 99, 0x4E2D, 0x1F600, 0xE9, 39, 115, 48, 0x300, 0xA0])) for _ in range(200)) for _ in range(100)]
    for text in texts:
        ids = codec.encode(text)
        assert ids == encoding.encode_ordinary(text)
        assert codec.decode(ids, 3) == text


def test_dropping_states_changes_nothing():
    with open(bpe.VOCABULARY, "rb") as lines:
        ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, lines)}
    rng, small, large = random.Random(7), bpe.Transducer(ranks, 50), bpe.codec().machine
    for _ in range(200):
        data = " ".join(rng.sample(WORDS, 3)).encode()
        assert small.encode(data) == large.encode(data)


def test_utf8_stream():
    rng = random.Random(9)
    for _ in range(3000):
        data = bytes(rng.choice([0xE4, 0xB8, 0xAD, 0xF0, 0x9F, 0x98, 0x80, 0x41, 0xC3, 0xA9, 0xED, 0xA0, 0xFF, 0xC0, 0xF4, 0x90, 0xE0]) for _ in range(12))
        stream, cuts = bpe.Utf8Stream(), sorted(rng.sample(range(13), 3))
        assert "".join(stream.feed(data[i:j]) for i, j in zip([0, *cuts], [*cuts, 12])) + stream.close() == data.decode("utf-8", "replace")


def test_cross_parsing_counts_phrases():
    rng = random.Random(10)
    training = (("a", prose(rng, 300)), ("b", "".join(rng.choice("qvjkz ") for _ in range(2000))))
    parser = language_id.CrossParser(training)
    texts = [prose(rng, 40), "zz qvq jjk", "ü", "12 !!", prose(rng, 200)]

    def brute(text, train, block):
        cleaned = re.sub(r"[^a-zü]+", " ", text) if any(map(str.isalpha, text)) else ""
        count = 0
        for b in range(0, len(cleaned), block):
            s, i = cleaned[b : b + block], 0
            while i < len(s):
                j = i + 1
                while j <= len(s) and s[i:j] in train:
                    j += 1
                i, count = max(i + 1, j - 1), count + 1
        return count

    for block in (16, 512):
        counts, _ = parser.phrases(texts, block)
        assert counts.tolist() == [[brute(t, re.sub(r"[^a-z]+", " ", train), block) for _, train in training] for t in texts]


def test_language_accuracy_on_held_out_rows(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    training = language_id.training_texts(docs.where("doc_id < 120"))
    found = {r.doc_id: r.language for r in language_id.identify(docs, training).collect()}
    truth = {r.doc_id: r.lang for r in docs.where("doc_id >= 120").collect()}
    assert sum(found[i] == x for i, x in truth.items()) / len(truth) > 0.95


def test_a_tiny_language_changes_no_other(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text", "lang")
    tiny = spark.createDataFrame([(-1, "wola mezu kipa", "xx"), (-2, "q", "yy")], "doc_id long, text string, lang string")
    plain, training = language_id.training_texts(docs), language_id.training_texts(docs.union(tiny))
    assert [x for x in training if x[0] not in ("xx", "yy")] == list(plain)
    found = {r.doc_id: r.language for r in language_id.identify(docs.union(tiny), training).collect()}
    alone = {r.doc_id: r.language for r in language_id.identify(docs, plain).collect()}
    assert {i: found[i] for i in alone} == alone and found[-1] == "xx"


def test_ordinal_model_on_held_out_texts():
    rng = random.Random(11)
    make = {2: lambda: prose(rng, 60), 1: lambda: prose(rng, 50) + " idiotic scumbag " + prose(rng, 10), 0: lambda: " ".join(x.upper() + "!!" for x in prose(rng, 60).split())}
    texts, grades = zip(*[(make[g](), g) for g in (0, 1, 2, 2, 2) for _ in range(120)])
    model = quality.fit(list(texts), np.array(grades))
    assert (np.diff(model.thresholds) > 0).all()
    test = [(make[g](), g) for g in (0, 1, 2) for _ in range(60)]
    tails = model.tails(np.array([model.score(t) for t, _ in test]))
    assert np.mean([(p[1] >= 0.5) == (g == 2) for p, (_, g) in zip(tails, test)]) > 0.95
    assert (tails[:, 0] >= tails[:, 1]).all()


def test_a_word_of_most_toxic_texts_counts_however_common():
    rng = random.Random(13)
    make = {2: lambda: prose(rng, rng.randint(30, 90)), 1: lambda: prose(rng, rng.randint(20, 60)) + " idiotren " + prose(rng, rng.randint(10, 30))}
    make[0] = lambda: " ".join(x.upper() + "!!" for x in prose(rng, rng.randint(30, 90)).split())
    texts, grades = zip(*[(make[g](), g) for g, n in ((0, 60), (1, 180), (2, 360)) for _ in range(n)])
    model = quality.fit(list(texts), np.array(grades))
    test = [(make[g](), g) for g in (0, 1, 2) for _ in range(60)]
    keep = model.tails(np.array([model.score(t) for t, _ in test]))[:, 1] >= 0.5
    assert np.mean([k == (g == 2) for k, (_, g) in zip(keep, test)]) > 0.95


def test_pii_on_held_out_examples():
    model, right, wrong = pii.trained(), 0, 0
    for text, truth in pii.examples(400, seed=123):
        got = {(a, b, k) for a, b, k, _ in model.best(text)}
        right += len(got & set(truth))
        wrong += len(got ^ set(truth))
    assert right / (right + wrong) > 0.95
    text = "Call +1 (743) 555-3824 or mail ann.19@mail5.example.com, v1.2.3 on 2024-10-11; password=602ad27cf5550de1c"
    assert pii.masked(text, model.find(text)) == "Call [PHONE] or mail [EMAIL], v1.2.3 on 2024-10-11; password=[SECRET]"


@pytest.mark.parametrize("text", [
    "IBAN GB29 NWBK 6016 1331 9268 19 was paid", "to NL91 ABNA 0417 1640 00, please", "GB29NWBK60161331926819 it is", "by DE89 3704 0044 0532 0130 00\n", "IE29 AIBK 9311 5212 3456 78 PAID",
])
def test_pii_spaced_and_lettered_ibans(text):
    iban = re.search(r"[A-Z]{2}\d{2}(?: ?[A-Z]{4})?[\d ]*\d", text)[0]
    assert pii.masked(text, pii.trained().find(text)) == text.replace(iban, "[IBAN]")


@pytest.mark.parametrize("text", ["password=correcthorse", "a db_password=correcthorse here", "pwd:swordfishes and more"])
def test_pii_secrets_of_letters(text):
    assert pii.masked(text, pii.trained().find(text)) == re.sub(r"[=:]\w+", lambda m: m[0][0] + "[SECRET]", text)


@pytest.mark.parametrize("text", ["the author suggests three", "PM10 DATA FROM 2004", "token = lexer.next()", "password is required", "a token economy", "Passwords: several kinds"])
def test_pii_plain_words_after_key_words_stay(text):
    assert pii.trained().find(text) == []


@pytest.mark.parametrize("key", ["password = ", "password=", "my pwd : ", "password =\t", "secret = '", "api_key = \"", "line one\nauth_token : "])
@pytest.mark.parametrize("value", ["Hunter2!x", "correcthorse", "602ad27cf5550de1"])
def test_pii_keys_with_spaces_round_the_sign(key, value):
    text = f"{key}{value}{key[-1] if key[-1] in '\"' + chr(39) else ''} ok"
    assert pii.masked(text, pii.trained().find(text)) == text.replace(value, "[SECRET]")


def test_pii_search_is_the_best_segmentation():
    model, rng = pii.trained(), random.Random(12)
    for text, _ in pii.examples(60, seed=77):
        atoms = pii.atoms_of(text)
        spans = [(i, j, max(model.scores(f))) for i, j, f in pii.candidates(text, atoms)]

        def best(at, spans=spans, n=len(atoms)):
            return 0.0 if at >= n else max([best(at + 1), *(s + best(j) for i, j, s in spans if i == at)])

        if len(spans) <= 14:
            assert sum(s for *_, s in model.best(text)) == pytest.approx(max(0.0, best(0)))
    del rng


def test_mixing_fills_budgets(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    labels = spark.read.parquet(f"{sf}/labels.parquet")
    light = mixing.lightened(docs, labels)
    plan = {r["__source"]: r for r in mixing.budgets(light).collect()}
    rows = mixing.mixed(light, light).collect()
    for source, p in plan.items():
        mine = sorted((r for r in rows if r["__source"] == source), key=lambda r: (r["__key"], r["__id"]))
        left = p.remainder
        for r in mine:
            left -= r["__tokens"]
            assert r["__epochs"] == p.epochs and r["__extra"] == int(left >= 0)
            if left < 0:
                break
    targets = {s: 1.0 for s in plan}
    got = {r["__source"]: r.budget for r in mixing.budgets(light, targets).collect()}
    assert len(set(got.values())) == 1 and min(p.epochs for p in plan.values()) >= 0


def test_bit_slices_add_and_select():
    rng = np.random.default_rng(2)
    x = rng.standard_normal((300, 9))
    ids = np.arange(300) * 3
    low, step = x.min(), (x.max() - x.min()) / 127
    q, _ = bit_sliced.quantised(x, low, step)
    planes = bit_sliced.sliced(q)
    sums = bit_sliced.summed(bit_sliced.apart(planes, q[:5]))
    bits = np.unpackbits(sums.view(np.uint8), axis=2, bitorder="little")[:, :, :300]
    assert (sum(bits[b].astype(int) << b for b in range(len(bits))) == np.abs(q[None] - q[:5, None]).sum(2)).all()
    a, b, d = bit_sliced.neighbours(ids, x, ids[:20], x[:20], low, step, 7)
    for i in range(20):
        exact = np.abs(x - x[i]).sum(1)
        exact[i] = np.inf
        assert b[a == ids[i]].tolist() == ids[np.argsort(exact, kind="stable")[:7]].tolist()


def test_waves_of_queries_meet_every_row(spark):
    rng = np.random.default_rng(8)
    x = rng.integers(-9, 9, (230, 5)).astype(float)  # with ties
    ids = np.arange(-40, 190) * 10
    df = spark.createDataFrame([(int(i), v.tolist()) for i, v in zip(ids, x)], "vec_id long, embedding array<double>")
    want = set()
    for i in np.flatnonzero(ids % 50 == 0):
        d = np.abs(x - x[i]).sum(1)
        others = [j for j in np.lexsort((ids, d)) if j != i][:10]
        want |= {(int(ids[i]), int(ids[j]), float(d[j]), r + 1) for r, j in enumerate(others)}
    for wave in (1 << 20, 400):
        got = bit_sliced.top_k(df, every=bit_sliced.EVERY, block=64, wave=wave).collect()
        assert len(got) == len(want) and set(map(tuple, got)) == want


def test_multi_index_finds_all_pairs(spark):
    rng = np.random.default_rng(3)
    x = rng.standard_normal((300, 16))
    y = x[:100] + 0.05 * rng.standard_normal((100, 16))
    rows = [(i, v.tolist()) for i, v in enumerate(np.concatenate((x, y, x[:5])))]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    m = np.concatenate((x, y, x[:5]))
    m /= np.sqrt((m * m).sum(1))[:, None]
    c = m @ m.T
    want = {(i, j) for i in range(len(m)) for j in range(i + 1, len(m)) if c[i, j] >= 0.95}
    exact = {(r.vec_a, r.vec_b) for r in multi_index.near_duplicates(df).collect()}
    assert exact == want


@pytest.mark.parametrize("wave", [1 << 20, 40_000])
def test_pairs_of_a_low_cosine_are_met_without_copies(spark, wave):
    # At this cosine the bound leaves almost every code word: a vector sent to each would be there once a word.
    rng = np.random.default_rng(17)
    x = np.concatenate((rng.standard_normal((1200, 16)), np.tile(rng.standard_normal(16), (300, 1))))
    ids = rng.permutation(len(x)) * 3 - 900
    m = x / np.sqrt((x * x).sum(1))[:, None]
    c = m @ m.T
    assert not (np.abs(c - 0.35) < 1e-9).any()
    want = {(min(a, b), max(a, b)): v for a, b, v in ((int(ids[i]), int(ids[j]), c[i, j]) for i, j in np.argwhere(c >= 0.35) if i != j)}
    df = spark.createDataFrame([(int(i), v.tolist()) for i, v in zip(ids, x)], "vec_id long, embedding array<double>")
    found = multi_index.near_duplicates(df, 0.35, wave=wave)
    assert "Exchange" not in found._jdf.queryExecution().executedPlan().toString()
    got = found.toArrow()
    pairs = dict(zip(zip(got["vec_a"].to_pylist(), got["vec_b"].to_pylist()), got["cosine"].to_pylist()))
    assert got.num_rows == len(want) and pairs.keys() == want.keys() and all(abs(pairs[p] - want[p]) < 1e-9 for p in want)


@pytest.mark.parametrize("wave", [1 << 20, 6000])
def test_classes_of_vectors_miss_no_link(spark, wave):
    # Groups whose members lie around the threshold, where a search that ends at a calibrated radius loses some.
    rng = np.random.default_rng(13)
    base = rng.standard_normal((12, 16))
    x = np.concatenate([b + s * rng.standard_normal((25, 16)) for b, s in zip(base, np.linspace(0.05, 0.35, 12))] + [base[:3], base[:3], rng.standard_normal((100, 16))])
    ids = rng.permutation(len(x)) * 7 - 300
    m = x / np.sqrt((x * x).sum(1))[:, None]
    like = m @ m.T >= 0.95
    np.fill_diagonal(like, False)
    label = ids.copy()
    for _ in ids:
        label = np.array([min(label[i], *label[like[i]]) if like[i].any() else label[i] for i in range(len(ids))])
    want = {(int(i), int(c), int(n)) for i, c, n in zip(ids, label, like.sum(1))}
    df = spark.createDataFrame([(int(i), v.tolist()) for i, v in zip(ids, x)] + [(5000, []), (None, [1.0] * 16)], "vec_id long, embedding array<double>")
    assert set(map(tuple, multi_index.classes(df, wave=wave).collect())) == want | {(5000, 5000, 0)}
    assert multi_index.classes(df.limit(0)).count() == 0


def test_stray_widths_lose_no_vector(spark):
    rng = np.random.default_rng(4)
    x = rng.standard_normal((40, 6))
    rows = [(i, v.tolist()) for i, v in enumerate(np.concatenate((x, x[:5] + 1e-6)))]
    stray = [(100 + i, [1.0] * 7) for i in range(20)] + [(200, [1.0] * 5)]
    plain, mixed = (spark.createDataFrame(r, "vec_id long, embedding array<double>") for r in (rows, rows + stray))
    for run in (bit_sliced.top_k, multi_index.near_duplicates):
        want = sorted(map(tuple, run(plain).collect()))
        assert want and sorted(map(tuple, run(mixed).collect())) == want


def test_odd_rows_and_empty_tables(spark, odd, sf):
    labels = spark.read.parquet(f"{sf}/labels.parquet")
    empty, n = odd.limit(0), odd.count()
    assert {(r.doc_id, r.keeper_doc_id) for r in chunk_dedup.repeated_chunks(odd).collect()} >= {(7, 7)}
    assert chunk_dedup.repeated_chunks(empty).count() == 0 and chunk_dedup.without_repeats(odd).count() == 9 - 1
    assert suffix_dedup.passages(odd).where("doc_id not in (6, 7)").count() == 0 and suffix_dedup.passages(empty).count() == 0
    joined = jaccard_join.join(odd).collect()
    assert len(joined) == odd.where("doc_id is not null").select("doc_id").distinct().count() and jaccard_join.join(empty).count() == 0
    assert {(r.doc_id, r.class_id) for r in joined if r.links} == {(1, 1), (2, 1)} and all(r.class_id == r.doc_id for r in joined if not r.links)
    encoded = bpe.encode(odd, ("doc_id", "tokens", "score")).collect()
    assert len(encoded) == n and all(r.round_trip in (True, None) for r in encoded) and bpe.encode(empty).count() == 0
    training = language_id.training_texts(odd)
    assert language_id.identify(odd, training).count() == n and language_id.identify(odd, ()).where("language is not null").count() == 0
    assert quality.train(odd, labels.limit(0)) is None and quality.assess(odd, None).where("keep").count() == n
    assert pii.find_pii(empty).count() == 0 and pii.find_pii(odd).count() == 0
    light = mixing.lightened(odd, labels)
    assert mixing.mixed(light, light).count() == n
    none = mixing.lightened(empty, labels)
    assert mixing.mixed(none, none).count() == 0
    vectors = spark.createDataFrame([(1, [1.0, 0.0]), (1, [1.0, 0.0]), (2, [1.0, 0.0]), (None, [1.0, 1.0]), (3, None), (4, []), (5, [0.0, 0.0]), (6, [float("nan"), 1.0])], "vec_id long, embedding array<double>").withColumn("cell", F.lit("c"))
    assert [(r.vec_a, r.vec_b) for r in multi_index.near_duplicates(vectors).collect()] == [(1, 2)]
    assert multi_index.near_duplicates(vectors.limit(0)).count() == 0 and bit_sliced.top_k(vectors.limit(0)).count() == 0
    assert {(r.vec_id, r.neighbor_id) for r in bit_sliced.top_k(vectors, 1).collect()} == {(1, 2), (2, 1), (5, 1)}


def test_stages_keep_columns_and_rows(spark, odd, sf):
    columns = odd.columns
    for stage in (quality.stage, jaccard_join.stage, pii.stage, mixing.stage):
        out = stage(spark, odd, sf)
        assert out.columns == columns and stage(spark, odd.limit(0), sf).count() == 0
    assert jaccard_join.stage(spark, odd, sf).where("doc_id is null").count() == 1
    assert jaccard_join.stage(spark, odd, sf).where("doc_id = 2").count() == 0
    assert bpe.stage(spark, odd, sf).count() == odd.count()


def test_pipeline(spark, sf):
    import corpus_pipeline

    docs = spark.read.parquet(f"{sf}/documents.parquet")
    rows = corpus_pipeline.run(spark, sf).collect()
    assert rows and {r.doc_id for r in rows} <= {r.doc_id for r in docs.collect()} and all(r.round_trip for r in rows)
    kept, lost = docs, set()
    for _, stage in corpus_pipeline.STAGES[:2]:
        kept = stage(spark, kept, sf)
    assert {r.doc_id for r in rows} == {r.doc_id for r in kept.collect()} and not lost
    codec = bpe.codec()
    for r in rows[:50]:
        assert not pii.trained().find(codec.decode(r.tokens))
