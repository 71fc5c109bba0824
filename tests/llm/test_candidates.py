"""Candidate search, packed shuffles, streaming decode and suffix recursion against brute force."""

import random

import numpy as np
import pytest

from edgejoin.llm import bpe, jaccard_join, packed, quality, suffix_dedup
from tests.llm.test_text_ops import prose

U = np.uint64


def records(sets):
    """key, node, size, place of the leading n-grams of sets, through the functions of the steps."""
    node = np.array([jaccard_join.mix(np.array([i + 1], U))[0] for i in range(len(sets))])
    size = np.array([len(s) for s in sets])
    owner = np.repeat(np.arange(len(sets)), size)
    made = jaccard_join.repeated(np.concatenate([np.array(sorted(s), U) for s in sets]), node[owner], size[owner])
    return node, jaccard_join.leading(made[1], made[2], made[3], made[4], 0.5)


@pytest.mark.parametrize("step", [64, 1 << 18])
def test_candidates_hold_every_similar_pair(monkeypatch, step):
    monkeypatch.setattr(jaccard_join, "STEP", step)
    monkeypatch.setattr(jaccard_join, "HELD", 500)
    rng = random.Random(21)
    sets = []
    for group in (90, 3, 2, 7):  # one list of more than LONG sets
        base = [rng.getrandbits(63) for _ in range(40)]
        for _ in range(group):
            mine = set(base)
            for _ in range(rng.randrange(12)):
                mine.discard(rng.choice(base))
                mine.add(rng.getrandbits(63))
            sets.append(mine)
    common = [rng.getrandbits(63) for _ in range(6)]
    sets += [set(rng.sample(common, k)) for k in (1, 1, 2, 2, 3, 5, 6)] + [{rng.getrandbits(63) for _ in range(30)} for _ in range(5)]
    distinct = []
    for s in sets:
        if s not in distinct:
            distinct.append(s)
    node, (key, who, size, place) = records(distinct)
    kept = jaccard_join.lists_of(key, who, size, place, 0.5)
    a, b = jaccard_join.pairs_of_lists(key[kept], who[kept], size[kept], place[kept], 0.5)
    got = {frozenset(p) for p in zip(a.tolist(), b.tolist())}
    assert len(got) == len(a)
    want = {frozenset((int(node[i]), int(node[j]))) for i, x in enumerate(distinct) for j, y in enumerate(distinct) if i < j and len(x & y) / len(x | y) >= 0.5}
    assert want and want <= got


def test_packed_steps_keep_every_record(spark):
    rng = random.Random(4)
    rows = [(i, " ".join(str(rng.randrange(50)) for _ in range(rng.randrange(30)))) for i in range(300)]
    df = spark.createDataFrame([*rows, (None, "7 7"), (5, None)], "doc_id long, text string")

    def block(batch):
        pairs = [(int(w), d) for d, t in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()) if d is not None for w in (t or "").split()]
        key, doc = np.array([p[0] for p in pairs], U), np.array([p[1] for p in pairs], np.int64)
        return [key << U(56), key, doc]

    steps = [
        packed.Step(["<u8", "<u8", "<i8"], lambda key, doc: [doc.astype(U) << U(50), key, doc], runs=1, keyed=False),
        packed.Step(["<u8", "<u8", "<i8"], lambda spread, key, doc: {"key": key.astype(np.int64), "doc": doc}),
    ]
    got = sorted(map(tuple, packed.shuffled(df, block, steps, "key long, doc long").collect()))
    assert got == sorted((int(w), d) for d, t in rows for w in t.split())


def test_decode_gives_texts_back(spark):
    rng = random.Random(9)
    texts = [None, "", "x", "é" * 40_000, prose(rng, 3000), "\U0001F44D\U0001F3FD ok", " "]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    back = {r.doc_id: r.text for r in bpe.decode(bpe.encode(df).select("doc_id", "tokens")).collect()}
    assert back == dict(enumerate(texts))
    codec = bpe.codec()
    for bad in ([-1], [10**6], [50256]):
        with pytest.raises(ValueError):
            codec.decode(bad)
    ids = codec.encode(texts[5] * 3)
    assert codec.decode(ids, 1) == texts[5] * 3


def test_suffix_recursion_changes_nothing(spark):
    rng = random.Random(12)
    shared = prose(rng, 120)
    texts = [prose(rng, 60) + " " + shared + " " + prose(rng, 60) for _ in range(3)] + [shared, shared, prose(rng, 300)] + [prose(random.Random(1), 400)] * 4
    df = spark.createDataFrame([(i, t) for i, t in enumerate(texts)] + [(0, texts[0]), (None, shared)], "doc_id long, text string")
    rows = [sorted(map(tuple, suffix_dedup.passages(df, base=base).collect()), key=repr) for base in (10, 10**6)]
    assert rows[0] == rows[1]
    assert {r[0] for r in rows[0]} == {0, 1, 2, 3, 4, 6, 7, 8, 9}
    for doc, start, n, other, at in rows[0]:
        assert texts[doc].split()[start : start + n] == texts[other].split()[at : at + n]


def test_a_trained_model_takes_odd_texts(spark):
    rng = random.Random(5)
    good, bad = ["river stone meadow " + prose(rng, 40) for _ in range(60)], ["zzz junk spam " + prose(rng, 40) for _ in range(60)]
    model = quality.fit(good + bad, np.array([2] * 60 + [0] * 60))
    assert (np.diff(model.thresholds) > 0).all()
    df = spark.createDataFrame([(1, good[0]), (2, bad[0]), (3, None), (4, ""), (5, (good[1] + " ") * 3000), (None, "x"), (1, good[0])], "doc_id long, text string")
    rows = quality.assess(df, model).collect()
    assert len(rows) == 7 and all(0 <= r.tail_probability <= r.expected_grade <= 2 for r in rows)
    by = {r.doc_id: r for r in rows}
    assert by[1].score > by[2].score and by[3].score == by[4].score == 0.0 and by[1].keep and not by[2].keep


def test_grades_that_no_word_tells_apart_are_scored_by_their_share():
    rng = random.Random(17)
    model = quality.fit([prose(rng, 30) for _ in range(30)], np.array([2] * 20 + [0] * 10))
    assert not model.weights.any() and (np.diff(model.thresholds) > 0).all()
    assert model.tails(np.array([model.score(prose(rng, 30))]))[0, 1] > 0.5
