"""What the first two stages of the pipeline do for most words and n-grams, against plain forms of the same."""

import random

import numpy as np
import pyarrow as pa

from edgejoin.llm import jaccard_join, quality
from edgejoin.llm.text import raw, span_hash, window_hash, word_bounds

U = np.uint64


def sorted_rows(monkeypatch):
    rows = []
    lexsort = np.lexsort
    monkeypatch.setattr(np, "lexsort", lambda keys: rows.append(len(keys[0])) or lexsort(keys))
    return rows


def test_ngrams_of_one_text_are_not_ordered(monkeypatch):
    rng = np.random.default_rng(3)
    alone = rng.permutation(np.arange(1000, 21_000)).astype(U)
    keys, node = np.concatenate((alone, [5, 6, 5, 7, 7, 5])).astype(U), np.concatenate((alone % U(50), [1, 1, 2, 3, 3, 1])).astype(U)
    size = np.full(len(keys), 400, np.int32)
    rows = sorted_rows(monkeypatch)
    got = jaccard_join.repeated(keys, node, size)
    assert sum(rows) <= 6
    assert sorted(zip(got[1].tolist(), got[0].tolist(), got[2].tolist())) == [(5, 1, 2), (5, 2, 2)]  # a text twice is one


def test_sets_that_share_too_little_to_lead_are_not_ordered(monkeypatch):
    # Node 1 shares 4 of 10, node 2 shares 5 of 10, which is the least that leads anything at 0.5.
    node = np.repeat(np.array([1, 2], U), [4, 5])
    key, often, size = np.arange(9).astype(U), np.full(9, 2, np.uint16), np.full(9, 10, np.int32)
    rows = sorted_rows(monkeypatch)
    key, node, size, place = jaccard_join.leading(key, often, node, size, 0.5)
    assert sum(rows) <= 5
    assert (node.tolist(), key.tolist(), place.tolist()) == ([2], [4], [6])


def test_gram_sets_are_the_distinct_runs_of_words():
    rng = random.Random(8)
    texts = ["", "a", None, "a b", "a b c", " \n", "x x x x x", *(" ".join(rng.choice("abc") for _ in range(rng.randrange(9))) for _ in range(200)), ""]
    data, offsets = raw(pa.array(texts))
    grams, bounds = jaccard_join.gram_sets(data, offsets, 3)
    name: dict[tuple, int] = {}
    for r, text in enumerate(texts):
        w = (text or "").split()
        want = {tuple(w[i : i + 3]) for i in range(max(1, len(w) - 2))} if w else set()
        mine = grams[bounds[r] : bounds[r + 1]].tolist()
        assert mine == sorted(mine) and len(set(mine)) == len(mine) == len(want)
        hashes, _ = window_hash(*(lambda s, e, first: (span_hash(data, s, e), first[r : r + 2]))(*word_bounds(data, offsets)), 3)
        assert set(hashes.tolist()) == set(mine)
        if len(want) == 1:
            assert name.setdefault(next(iter(want)), mine[0]) == mine[0]
    assert len(set(name.values())) == len(name)


def test_shapes_of_plain_words_are_those_of_the_expressions(monkeypatch):
    rng = random.Random(6)
    words = ["".join(rng.choice("aBé9²½٣_.,;:!?-'\"()ßİ文Ⅷ") for _ in range(rng.randrange(1, 7))) for _ in range(20_000)]
    plain = lambda w: quality._CLASSES[1].sub("9", quality._CLASSES[0].sub(lambda m: "A" if m[0].isupper() and len(m[0]) > 1 else "a", w))
    assert [quality.shape_of(w) for w in words] == [plain(w) for w in words]
    monkeypatch.setattr(quality, "_CLASSES", None)  # not looked at for these
    assert [quality.shape_of(w) for w in ("und", "USA!", "Été,", "I", "x.")] == ["a", "A!", "a,", "a", "a."]
