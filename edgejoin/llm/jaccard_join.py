"""Exact n-gram Jaccard join: the class and the number of links of every document.

A document is the set of its word n-grams, as 64-bit hashes. A node is a distinct set with the documents that have it; equal
sets are linked with Jaccard 1, so that thousands of copies are one node and not millions of pairs.

Nodes that can be similar are brought together by an exact filter. In any order of all n-grams, the first that two partners
share is among the m - ceil(t m) + 1 first of either, as they share ceil(t m) of the m of either. The order is by the number
of sets that have an n-gram, rarest first: a set with that many n-grams of its own has no partner and leaves, and lines
that thousands of texts share come last and link nothing. Two sets are candidates if they share a leading n-gram, their sizes
allow the threshold, and what is left of both after that n-gram is enough. The sets of an n-gram that more than `LONG` lead
with are not paired one by one: they are a group, named by its least set, and all its pairs are candidates.

Candidates meet in cells. A set's block is named by the least set among it, its candidates and its groups, so that near copies
have one block; blocks of over about `TILE` n-grams are split. A cell is a pair of blocks with the sets that have a candidate
there: copies travel once a cell and not once a pair. In a small cell, n-grams are hashed into `GROUPS` groups, the counts of a
set are a point, and the points go into an R-tree of packed leaves. The overlap of two sets is at most the sum of the coordinate
minima, and that of two leaves at most the sum of the minima of their upper corners; leaf pairs and then pairs whose bound is too
small are dropped, the others verified by intersecting the sets. In a large cell, which near copies fill, the overlaps of all its
sets are the product of the matrix of sets and n-grams with itself. A pair has one cell, so it is counted once.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from edgejoin.functions.session import cut
from edgejoin.llm.packed import Step, shuffled
from edgejoin.llm.text import mix, raw, slices, small_batches, small_side, span_hash, window_hash, word_bounds

N = 3
THRESHOLD = 0.5
GROUPS = 64
LEAF = 16
#: N-grams of a block; sets and n-grams whose overlaps are counted at a time, and n-grams a column of the matrix each.
TILE, SETS, GRAMS, WIDE = 2_000_000, 1024, 500_000, 2048
#: An increment of an overlap takes about as long as so many products of a matrix.
RARE = 300
#: Cells of documents, counted with the documents, up to which they are broadcast: some 16 MB.
BROADCAST_ROWS = 500_000
#: Ids of such documents up to which they are broadcast alone, so that no other text is shuffled.
BROADCAST_IDS = 2_000_000
#: Sets up to which the list of one n-gram is paired, and sets of a cell up to which it has an R-tree; pairs that are looked at, and held, at a time.
LONG, STEP, HELD = 64, 1 << 18, 1 << 21
#: Sets that share an n-gram are ordered as if no n-gram were more frequent: any one order of all n-grams will do.
OFTEN = (1 << 16) - 1
#: Edges that one task links.
BASE_EDGES = 3_000_000
SCHEMA = "doc_id bigint, class_id bigint, links bigint"
U = np.uint64


def gram_sets(data: np.ndarray, offsets: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
    """Distinct n-gram hashes of every row, ascending in each row, and where each row begins."""
    starts, ends, first = word_bounds(data, offsets)
    words = span_hash(data, starts, ends)
    counts = np.diff(first)
    sizes = np.where(counts >= n, counts - n + 1, counts > 0)
    hashes, _ = window_hash(words, first, n)
    begin = np.concatenate(([0], np.cumsum(sizes)))
    for i, j in zip(begin[:-1].tolist(), begin[1:].tolist()):
        hashes[i:j].sort()
    fresh = np.ones(len(hashes), bool)
    fresh[1:] = hashes[1:] != hashes[:-1]
    fresh[begin[:-1][sizes > 0]] = True
    return hashes[fresh], np.concatenate(([0], np.cumsum(fresh)))[begin]


def signatures(grams: np.ndarray, bounds: np.ndarray) -> np.ndarray:
    """One 64-bit hash for each set."""
    total = np.concatenate((np.zeros(1, U), np.cumsum(mix(grams ^ U(0xA5A5A5A5A5A5A5A5)))))
    return mix(total[bounds[1:]] - total[bounds[:-1]] + np.diff(bounds).astype(U) * U(0x9E3779B97F4A7C15))


def _source(docs: DataFrame) -> DataFrame:
    return docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), F.col("text").cast("string").alias("text")).where("doc_id is not null and text is not null")


def checks(grams: np.ndarray, bounds: np.ndarray) -> np.ndarray:
    """Another such hash. Sets are told apart by 64 bits, and taken to be equal by 128."""
    return signatures(mix(grams + U(0x632BE59BD9B4E019)), bounds)


def nodes(docs: DataFrame, n: int = N) -> DataFrame:
    """node, check, size and doc_id of every document with a word."""

    small_batches(docs.sparkSession)

    def run(batches):
        for batch in slices(batches):
            grams, bounds = gram_sets(*raw(batch.column(1)), n)
            size = np.diff(bounds)
            some = np.flatnonzero(size)
            ids = batch.column(0).to_numpy(zero_copy_only=False)
            columns = (signatures(grams, bounds)[some].view(np.int64), checks(grams, bounds)[some].view(np.int64), size[some].astype(np.int64), ids[some])
            yield pa.RecordBatch.from_arrays([pa.array(x) for x in columns], names=["node", "check", "size", "doc_id"])

    return _source(docs).mapInArrow(run, "node bigint, check bigint, size bigint, doc_id bigint")


def _runs(values: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Where the runs of equal values begin, and how long they are."""
    fresh = np.ones(len(values), bool)
    fresh[1:] = values[1:] != values[:-1]
    at = np.flatnonzero(fresh)
    return at, np.diff(at, append=len(values))


def repeated(keys: np.ndarray, node: np.ndarray, size: np.ndarray) -> list[np.ndarray]:
    """node, key, often, node, size of each n-gram that more than one node has: how many have it."""
    order = np.argsort(keys)
    twice = np.zeros(len(keys) + 1, bool)
    twice[1:-1] = keys[order[1:]] == keys[order[:-1]]
    order = order[twice[1:] | twice[:-1]]  # most n-grams stand in one text alone
    order = order[np.lexsort((node[order], keys[order]))]
    keys, node, size = keys[order], node[order], size[order]
    fresh = np.ones(len(keys), bool)
    fresh[1:] = (keys[1:] != keys[:-1]) | (node[1:] != node[:-1])
    keys, node, size = keys[fresh], node[fresh], size[fresh]
    _, count = _runs(keys)
    often = np.repeat(count, count)
    many = np.flatnonzero(often > 1)
    many = many[np.argsort(node[many], kind="stable")]  # side by side, a node's records name it once
    return [node[many], keys[many], np.minimum(often[many], OFTEN), node[many], size[many]]


def leading(key: np.ndarray, often: np.ndarray, node: np.ndarray, size: np.ndarray, t: float) -> list[np.ndarray]:
    """key, node, size, place of the leading n-grams of each node; places count from 1 over all its n-grams, rarest first."""
    order = np.argsort(node)
    first, shared = _runs(node[order])
    some = shared >= np.ceil(size[order[first]] * t - 1e-9)  # of other nodes, even the rarest is none
    order = order[np.repeat(some, shared)]
    order = order[np.lexsort((key[order], often[order], node[order]))]
    node, key, size = node[order], key[order], size[order].astype(np.int64)
    first, shared = _runs(node)
    place = np.arange(len(node)) - np.repeat(first, shared) + 1 + size - np.repeat(shared, shared)  # those of no other set first
    kept = place <= size - np.ceil(size * t - 1e-9) + 1
    return [key[kept], node[kept], size[kept], place[kept]]


def _fits(sx, sy, rx, ry, t):
    """Whether sets of these sizes may reach the threshold with a first common n-gram that leaves them so many others."""
    return (np.minimum(sx, sy) >= t * np.maximum(sx, sy) - 1e-9) & (1 + np.minimum(rx, ry) >= t / (1 + t) * (sx + sy) - 1e-9)


def lists_of(key: np.ndarray, node: np.ndarray, size: np.ndarray, place: np.ndarray, t: float) -> np.ndarray:
    """The records, in the order of (key, node), of nodes that have a possible partner among those of their key."""
    order = np.lexsort((node, key))
    start, length = _runs(key[order])
    size, rest = size[order].astype(np.int64), (size - place)[order].astype(np.int64)
    kept = np.zeros(len(order), bool)
    for many in np.unique(length[length > 1]).tolist():
        first = start[length == many]
        if many > LONG:
            kept[(first[:, None] + np.arange(many)).ravel()] = True
            continue
        step = max(1, STEP // many**2)
        for begin in range(0, len(first), step):
            rows = first[begin : begin + step, None] + np.arange(many)
            s, r = size[rows], rest[rows]
            fits = _fits(s[:, :, None], s[:, None, :], r[:, :, None], r[:, None, :], t) & ~np.eye(many, dtype=bool)
            kept[rows] = fits.any(2)
    return order[kept]


def pairs_of_lists(key: np.ndarray, node: np.ndarray, size: np.ndarray, place: np.ndarray, t: float) -> tuple[np.ndarray, np.ndarray]:
    """Distinct pairs of nodes that one list, the nodes of one key, holds and that may reach the threshold by size and place."""
    order = np.lexsort((node, key))
    key, size, place = key[order], size[order].astype(np.int64), place[order].astype(np.int64)
    names, at = np.unique(node[order], return_inverse=True)
    start, length = _runs(key)
    size_of = np.zeros(len(names), np.int64)
    size_of[at] = size
    held, waiting, done = [], 0, np.empty(0, np.int64)
    for many in np.unique(length[length > 1]).tolist():
        rows = start[length == many][:, None] + np.arange(many)
        who, where = at[rows], place[rows]
        if many > LONG:
            # One list for all keys with the same nodes; the least place of each node allows the most.
            who, same = np.unique(who, axis=0, return_inverse=True)
            least = np.full(who.shape, np.iinfo(np.int64).max)
            np.minimum.at(least, same.ravel(), where)
            where = least
        rest = size_of[who] - where
        # Long lists a few of their rows at a time, short ones many lists at a time.
        wide = max(1, min(many, STEP // many))
        for top in range(0, many - 1, wide):
            i = np.arange(top, min(top + wide, many - 1))
            after = many - 1 - i
            i = np.repeat(i, after)
            j = np.arange(len(i)) - np.repeat(np.cumsum(after) - after, after) + i + 1
            step = max(1, STEP // max(1, len(i)))
            for begin in range(0, len(who), step):
                x, y = who[begin : begin + step, i], who[begin : begin + step, j]
                fits = _fits(size_of[x], size_of[y], rest[begin : begin + step, i], rest[begin : begin + step, j], t)
                held.append(np.unique(x[fits] * len(names) + y[fits]))
                waiting += len(held[-1])
                if waiting > HELD:
                    done, held, waiting = np.unique(np.concatenate((done, *held))), [], 0
    done = np.unique(np.concatenate((done, *held)))
    return names[done // max(1, len(names))], names[done % max(1, len(names))]


def grouped(key: np.ndarray, node: np.ndarray, size: np.ndarray, place: np.ndarray) -> list[np.ndarray]:
    """least, node, size, place, key of records in the order of (key, node), least being the least node of their key. Of a key
    of more than `LONG` nodes only the members are left, once for all keys with this least node: place 0, and it for the key."""
    first, length = _runs(key)
    least = np.repeat(node[first], length)
    long = np.repeat(length, length) > LONG
    many = np.flatnonzero(long)
    many = many[np.lexsort((node[many], least[many]))]
    fresh = np.ones(len(many), bool)
    fresh[1:] = (least[many][1:] != least[many][:-1]) | (node[many][1:] != node[many][:-1])
    kept = np.concatenate((np.flatnonzero(~long), many[fresh]))
    return [least[kept], node[kept], size[kept], np.where(long, 0, place)[kept], np.where(long, least, key)[kept]]


def candidates(docs: DataFrame, n: int = N, t: float = THRESHOLD) -> DataFrame:
    """a, b, grouped: distinct pairs of nodes, or node a in the group of b; every pair that reaches the threshold is one of these
    pairs or of the pairs within a group.

    N-grams meet by key, then the n-grams of a node, then the leading ones by key. The lists of a group of near copies begin
    with the same node, and there they meet again: the group's pairs, which many n-grams give, are made and made distinct in
    one place. No record makes more than `LONG` pairs.
    """

    def block(batch: pa.RecordBatch) -> list[np.ndarray]:
        grams, bounds = gram_sets(*raw(batch.column(1)), n)
        size = np.diff(bounds)
        return [grams, np.repeat(signatures(grams, bounds), size), np.repeat(size, size)]

    def lists(key, node, size, place):
        kept = lists_of(key, node, size, place, t)
        least, *rest = grouped(key[kept], node[kept], size[kept], place[kept])
        return [mix(least), *rest]  # mixed, as a least hash is no even one

    def pairs(node, size, place, key):
        one, all_ = np.flatnonzero(place > 0), np.flatnonzero(place == 0)
        a, b = pairs_of_lists(key[one], node[one], size[one], place[one], t)
        of, member = np.unique(np.column_stack((key[all_], node[all_])), axis=0).T
        return {"a": np.concatenate((a, member)).view(np.int64), "b": np.concatenate((b, of)).view(np.int64), "grouped": np.repeat([False, True], [len(a), len(of)])}

    steps = [
        Step(["<u8", "<u8", "<i4"], repeated, runs=2),
        Step(["<u8", "<u8", "<u2", "<u8", "<i4"], lambda *columns: leading(*columns, t), runs=2, keyed=False),
        Step(["<u8", "<u8", "<i4", "<i4"], lists),
        Step(["<u8", "<u8", "<i4", "<i4", "<u8"], pairs, runs=1, keyed=False),
    ]
    return shuffled(_source(docs), block, steps, "a bigint, b bigint, grouped boolean").distinct()


def _merged(label: np.ndarray, x: np.ndarray, y: np.ndarray) -> np.ndarray:
    """Labels after the edges x - y: the smallest label of either end, by pointer jumping."""
    while True:
        low = np.minimum(label[x], label[y])
        after = label.copy()
        for end in (label[x], label[y]):
            np.minimum.at(after, end, low)
        while not np.array_equal(after, after[after]):
            after = after[after]
        if np.array_equal(after, label):
            return label
        label = after


def _linked(table: pa.Table) -> pa.Table:
    """Components of the edges of one table."""
    a, b = (np.asarray(table.column(c)) for c in ("a", "b"))
    names, ends = np.unique(np.concatenate((a, b)), return_inverse=True)
    label = _merged(np.arange(len(names)), ends[: len(a)], ends[len(a) :])
    return pa.table({"node": names, "component": names[label]})


def components(edges: DataFrame, base: int = BASE_EDGES) -> DataFrame:
    """node and component, the smallest node that edges (a, b) link it to, of every node of an edge between two.

    Alternating large and small stars run until at most `base` edges are left for one task, or nothing changes.
    """
    edges = cut(edges.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).where("a <> b").distinct())
    while edges.count() > base:
        both = edges.union(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
        least = both.groupBy("a").agg(F.min("b").alias("m")).select("a", F.least("a", "m").alias("m"))
        large = both.where("b > a").join(least, "a").select(F.col("b").alias("a"), F.col("m").alias("b")).distinct()
        low = large.groupBy("a").agg(F.min("b").alias("m"))
        small = large.join(low, "a").where("b <> m").select(F.col("b").alias("a"), F.col("m").alias("b")).union(low.select("a", F.col("m").alias("b"))).distinct()
        small = cut(small)
        if not small.exceptAll(edges).limit(1).count() and not edges.exceptAll(small).limit(1).count():
            # Every edge leads to the smallest node of its component.
            ends = edges.select(F.col("b").alias("node"), F.col("b").alias("component")).distinct()
            return edges.select(F.col("a").alias("node"), F.col("b").alias("component")).union(ends)
        edges = small
    return edges.withColumn("all", F.lit(0)).groupBy("all").applyInArrow(_linked, "node bigint, component bigint")


class Leaves:
    """An R-tree level over count vectors: points packed in leaves along a space-filling order, with upper corners."""

    def __init__(self, counts: np.ndarray, sizes: np.ndarray, leaf: int = LEAF):
        spread = np.argsort(-counts.astype(np.float64).var(0), kind="stable")[:3]
        order = np.lexsort((*(counts[:, d] for d in spread), sizes)) if len(counts) else np.empty(0, np.int64)
        self.order = order
        self.begin = np.arange(0, len(order), leaf)
        self.upper = np.maximum.reduceat(counts[order], self.begin, axis=0) if len(order) else counts
        self.most = np.maximum.reduceat(sizes[order], self.begin) if len(order) else sizes
        self.fewest = np.minimum.reduceat(sizes[order], self.begin) if len(order) else sizes
        self.end = np.append(self.begin[1:], len(order))


def similar(sets: list[np.ndarray], others: list[np.ndarray] | None, t: float, groups: int = GROUPS) -> list[tuple[int, int, float]]:
    """Pairs (i, j, jaccard) of sets and others, or of sets among themselves with i < j, of Jaccard t or more."""
    alone = others is None
    right = sets if alone else others
    vector = lambda xs: np.stack([np.bincount((x >> U(58)).astype(np.int64), minlength=groups)[:groups] for x in xs]).astype(np.int32)
    ca, sa = vector(sets), np.array([len(x) for x in sets])
    cb, sb = (ca, sa) if alone else (vector(right), np.array([len(x) for x in right]))
    a, b = Leaves(ca, sa), None
    b = a if alone else Leaves(cb, sb)
    need = t / (1 + t)
    out = []
    for i in range(len(a.begin)):
        low = np.arange(i if alone else 0, len(b.begin))
        low = low[(b.fewest[low] * t <= a.most[i] + 1e-9) & (a.fewest[i] * t <= b.most[low] + 1e-9)]
        bound = np.minimum(a.upper[i], b.upper[low]).sum(1)
        low = low[bound >= need * (a.fewest[i] + b.fewest[low]) - 1e-9]
        left = a.order[a.begin[i] : a.end[i]]
        if not len(low):
            continue
        members = np.concatenate([np.empty(0, np.int64), *(b.order[b.begin[k] : b.end[k]] for k in low if not alone or k > i)])
        for x in left.tolist():
            with_ = np.concatenate((left[left > x], members)) if alone else members
            if not len(with_):
                continue
            top = np.minimum(ca[x], cb[with_]).sum(1)
            with_ = with_[top >= need * (sa[x] + sb[with_]) - 1e-9]
            if not len(with_):
                continue
            parts = [right[y] for y in with_.tolist()]
            both = np.concatenate(parts)
            hit = np.searchsorted(sets[x], both)
            same = sets[x][np.minimum(hit, len(sets[x]) - 1)] == both
            ends = np.cumsum([len(p) for p in parts])
            total = np.concatenate(([0], np.cumsum(same)))
            overlap = total[ends] - total[np.concatenate(([0], ends[:-1]))]
            value = overlap / (sa[x] + sb[with_] - overlap)
            for y, v in zip(with_[value >= t - 1e-12].tolist(), value[value >= t - 1e-12].tolist()):
                out.append((min(x, y), max(x, y), v) if alone else (x, y, v))
    return out


def overlaps(sets: list[np.ndarray], others: list[np.ndarray]) -> np.ndarray:
    """How many elements each of the sets and each of the others share; of one list with itself the diagonal means nothing.

    Elements of many sets are columns of a matrix of zeros and ones; those of few are counted pair by pair.
    """
    rows, columns = len(sets), len(others)
    out = np.zeros((rows, columns), np.float32)
    grams = np.concatenate([*sets, *others])
    cut_at = sum(len(x) for x in sets)
    names, at = np.unique(grams, return_inverse=True)
    x, y = at[:cut_at], at[cut_at:]
    of_x, of_y = np.repeat(np.arange(rows), [len(v) for v in sets]), np.repeat(np.arange(columns), [len(v) for v in others])
    left, right = np.bincount(x, minlength=len(names)), np.bincount(y, minlength=len(names))
    work = left * right
    many = work * RARE >= rows * columns
    wide = np.flatnonzero(many)
    column = np.full(len(names), -1)
    column[wide] = np.arange(len(wide))
    for begin in range(0, len(wide), WIDE):
        matrices = []
        for item, owner, height in ((x, of_x, rows), (y, of_y, columns)):
            here = np.flatnonzero((column[item] >= begin) & (column[item] < begin + WIDE))
            matrix = np.zeros((height, min(WIDE, len(wide) - begin)), np.float32)
            matrix[owner[here], column[item[here]] - begin] = 1
            matrices.append(matrix)
        out += matrices[0] @ matrices[1].T
    few = np.flatnonzero(~many[x] & (right[x] > 0))
    by_name = np.argsort(y, kind="stable")
    start = np.cumsum(right) - right
    total = np.cumsum(right[x[few]])
    begin = 0
    while begin < len(few):
        end = max(begin + 1, int(np.searchsorted(total, (total[begin - 1] if begin else 0) + 4 * STEP, "right")))
        part = few[begin:end]
        times = right[x[part]]
        partner = np.repeat(start[x[part]] - np.cumsum(times) + times, times) + np.arange(times.sum())
        np.add.at(out.ravel(), np.repeat(of_x[part], times) * columns + of_y[by_name[partner]], np.float32(1))
        begin = end
    return out


def _tiles(sizes: np.ndarray, some: np.ndarray) -> list[np.ndarray]:
    """some, by size, in parts of at most `SETS` that have about `GRAMS` elements."""
    some = some[np.argsort(sizes[some], kind="stable")]
    tiles, begin, total = [], 0, np.cumsum(sizes[some])
    while begin < len(some):
        end = int(np.searchsorted(total, (total[begin - 1] if begin else 0) + GRAMS, "right"))
        end = min(max(begin + 1, end), begin + SETS)
        tiles.append(some[begin:end])
        begin = end
    return tiles


def linked(sets: list[np.ndarray], weight: np.ndarray, t: float, left: int | None = None) -> tuple[np.ndarray, np.ndarray]:
    """For each set the weight of those that it has a Jaccard of t or more with, and the first set that such links lead to. The
    first `left` sets are compared with the others, or all among themselves."""
    links, label = np.zeros(len(sets), np.int64), np.arange(len(sets))
    alone = left is None
    if len(sets) <= LONG:
        found = similar(sets, None, t) if alone else similar(sets[:left], sets[left:], t) if 0 < left < len(sets) else []
        if found:
            x, y = (np.array(c) + d for c, d in zip(list(zip(*found))[:2], (0, 0 if alone else left)))
            np.add.at(links, x, weight[y])
            np.add.at(links, y, weight[x])
            label = _merged(label, x, y)
        return links, label
    sizes = np.array([len(x) for x in sets])
    first = _tiles(sizes, np.arange(len(sets) if alone else left))
    second = first if alone else _tiles(sizes, np.arange(left, len(sets)))
    for i, a in enumerate(first):
        for b in second[i:] if alone else second:
            if min(sizes[a[-1]], sizes[b[-1]]) < t * max(sizes[a[0]], sizes[b[0]]) - 1e-9:
                continue
            both = overlaps([sets[k] for k in a], [sets[k] for k in b])
            like = both / (sizes[a][:, None] + sizes[b] - both) >= t - 1e-12
            if b is a:
                np.fill_diagonal(like, False)
            links[a] += like @ weight[b]
            if b is not a:
                links[b] += weight[a] @ like
            x, y = np.nonzero(like)
            label = _merged(label, a[x], b[y])
    return links, label


def _links(docs: DataFrame, n: int, t: float) -> tuple[DataFrame, DataFrame, DataFrame]:
    """Three tables: node, check, doc_id, documents of each document's sets; node, doc_id, links, other: a node by its smallest
    id, the documents of other sets that it has links to, in one of its cells, and a document that they lead to there; a, b:
    links of documents, as many as join all that are linked."""
    rows = cut(nodes(docs, n))
    known = cut(rows.groupBy("node", "check").agg(F.min("doc_id").alias("doc_id"), F.count_distinct("doc_id").alias("documents"), F.max("size").alias("size")))
    found = cut(candidates(docs, n, t))
    pairs, members = found.where("not grouped").select("a", "b"), found.where("grouped").select(F.col("a").alias("node"), F.col("b").alias("of"))
    ends = pairs.union(pairs.select("b", "a")).union(members).toDF("node", "other")
    # Least as unsigned numbers, as the groups were named.
    unsigned = lambda c: c.bitwiseXOR(F.lit(-(1 << 63)))
    leader = cut(ends.groupBy("node").agg(F.least(unsigned(F.col("node")), F.min(unsigned(F.col("other")))).alias("leader")))
    parts = leader.join(known.select("node", "size"), "node").groupBy("leader").agg(F.ceil(F.sum("size") / TILE).alias("parts"))
    block = cut(leader.join(parts, "leader").select("node", F.xxhash64("leader", F.pmod(F.xxhash64("node"), "parts")).alias("block")))
    cells = pairs.join(block.toDF("a", "x"), "a").join(block.toDF("b", "y"), "b").select("a", "b", "x", "y", F.least("x", "y").alias("i"), F.greatest("x", "y").alias("j"))
    members = members.join(block, "node")
    within = members.join(members.select("of", F.col("block").alias("other")).distinct(), "of").select("node", "block", F.least("block", "other"), F.greatest("block", "other"))
    inside = cells.select("a", "x", "i", "j").union(cells.select("b", "y", "i", "j")).union(within).toDF("node", "block", "i", "j")
    placed = inside.groupBy("node", "block").agg(F.collect_set(F.struct("i", "j")).alias("cells"))
    placed = cut(placed.join(known, "node").select("doc_id", "node", "check", "documents", "block", F.col("cells.i").alias("i"), F.col("cells.j").alias("j")))

    small_batches(docs.sparkSession)

    def with_grams(batches):
        for batch in slices(batches):
            grams, bounds = gram_sets(*raw(batch.column(1)), n)
            same = (signatures(grams, bounds).view(np.int64) == batch.column(2).to_numpy()) & (checks(grams, bounds).view(np.int64) == batch.column(3).to_numpy())
            mine = np.flatnonzero(same)
            i, j = batch.column(6).take(pa.array(mine)), batch.column(7).take(pa.array(mine))
            again = np.repeat(mine, np.diff(i.offsets.to_numpy()))
            packed = [grams[bounds[r] : bounds[r + 1]].tobytes() for r in mine.tolist()]
            packed = pa.array(packed, pa.binary()).take(pa.array(np.searchsorted(mine, again)))
            yield pa.RecordBatch.from_arrays([packed, *(batch.column(c).take(pa.array(again)) for c in (0, 2, 4, 5)), i.flatten(), j.flatten()], names=["grams", "doc_id", "node", "documents", "block", "i", "j"])

    texts = _source(docs)
    wide = placed.agg(F.sum(F.size("i") + 1)).first()[0] or 0
    if wide <= BROADCAST_ROWS:
        sent = F.broadcast(placed)  # texts then stay where they are; beyond that size those in cells are shuffled
    else:
        sent, texts = placed, texts.join(small_side(placed.select("doc_id"), BROADCAST_IDS), "doc_id", "left_semi")
    chosen = texts.join(sent, "doc_id").select("doc_id", "text", "node", "check", "documents", "block", "i", "j").mapInArrow(with_grams, "grams binary, doc_id bigint, node bigint, documents bigint, block bigint, i bigint, j bigint")

    def verify(key, table):
        ids, node, documents, block = (np.asarray(table.column(c)) for c in ("doc_id", "node", "documents", "block"))
        # By node and not by id: texts of one id that differ are sets of their own. Those of the first block come first.
        once = np.unique(np.column_stack((block != key[0].as_py(), ids, node)), axis=0, return_index=True)[1]
        ids, node, documents = ids[once], node[once], documents[once]
        grams = table.column("grams")
        sets = [np.frombuffer(grams[k].as_py(), dtype=U) for k in once.tolist()]
        one = key[0].as_py() == key[1].as_py()
        links, label = linked(sets, documents, t, None if one else int((block[once] == key[0].as_py()).sum()))
        some = np.flatnonzero(links)
        return pa.table({"node": node[some], "doc_id": ids[some], "links": links[some], "other": ids[label[some]]})

    met = cut(chosen.groupBy("i", "j").applyInArrow(verify, "node bigint, doc_id bigint, links bigint, other bigint"))
    own = rows.select("node", "check", "doc_id").distinct().join(known.select("node", "check", "documents", F.col("doc_id").alias("least")), ["node", "check"])
    edges = met.select(F.col("doc_id").alias("a"), F.col("other").alias("b")).union(own.where("documents > 1").select("least", "doc_id"))
    return own.select("node", "doc_id", "documents"), met, edges.where("a <> b")


def join(docs: DataFrame, n: int = N, t: float = THRESHOLD) -> DataFrame:
    """doc_id, class_id, links of every document: the pairs of documents with a Jaccard similarity of at least t are the links.

    class_id is the smallest id that links lead to over any number of documents, and links the number of other documents that
    the document has one to, copies of the same set and every copy of another counted. docs: doc_id, text; other columns are not
    read. A text of fewer than n words has its words as one n-gram. Null texts and texts without a word have no link; rows with a
    null id are left out; repeated rows are one document; texts of one id that differ are each compared, not with each other, and
    each is a link of its own; of an empty table the result is empty.
    """
    own, met, edges = _links(docs, n, t)
    group = components(edges).toDF("doc_id", "class_id")
    met = met.groupBy("node").agg(F.sum("links").alias("met"))
    total = cut(own.join(met, "node", "left").groupBy("doc_id").agg(F.sum(F.col("documents") - 1 + F.coalesce("met", F.lit(0))).alias("links"), F.count("*").alias("texts")))
    several = cut(total.where("texts > 1").select("doc_id"))
    if several.limit(1).count():
        # Links between texts of one id were counted with the others.
        def among(key, table):
            grams, bounds = gram_sets(*raw(pa.concat_arrays(table.column("text").chunks)), n)
            sets = [np.frombuffer(x, dtype=U) for x in {grams[i:j].tobytes() for i, j in zip(bounds[:-1].tolist(), bounds[1:].tolist()) if i < j}]
            return pa.table({"doc_id": [key[0].as_py()], "same": [int(linked(sets, np.ones(len(sets), np.int64), t)[0].sum())]})

        same = _source(docs).join(small_side(several), "doc_id", "left_semi").groupBy("doc_id").applyInArrow(among, "doc_id bigint, same bigint")
        total = total.join(same, "doc_id", "left").select("doc_id", (F.col("links") - F.coalesce("same", F.lit(0))).alias("links"))
    ids = docs.select(F.col("doc_id").cast("bigint").alias("doc_id")).where("doc_id is not null").distinct()
    return ids.join(total, "doc_id", "left").join(group, "doc_id", "left").select("doc_id", F.coalesce("class_id", "doc_id").alias("class_id"), F.coalesce("links", F.lit(0)).cast("bigint").alias("links"))


def op10_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return join(spark.read.parquet(f"{sf_dir}/documents.parquet"))


def stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """docs less every document that is linked, over any number of links, to one of a smaller id.

    Rows with a null id stay, and of rows of one id all.
    """
    group = components(_links(docs, N, THRESHOLD)[2])
    lost = small_side(cut(group.where("node <> component").select(F.col("node").alias("__lost"))))
    return docs.join(lost, F.col("doc_id").cast("bigint") == F.col("__lost"), "left_anti")


QUERIES = {"op10_jaccard_join": op10_jaccard_join}

SQL = f"""
WITH RECURSIVE words AS (
  SELECT doc_id, list_filter(regexp_split_to_array(text, '[\\x00-\\x20]+'), lambda x: x <> '') AS w FROM documents WHERE doc_id IS NOT NULL AND text IS NOT NULL),
grams AS (
  SELECT DISTINCT doc_id, array_to_string(w[i : i + {N - 1}], ' ') AS g
  FROM (SELECT doc_id, w, unnest(range(1, greatest(len(w) - {N - 1}, 1) + 1)) AS i FROM words WHERE len(w) > 0)),
sized AS (SELECT doc_id, count(*) AS m, md5(string_agg(g, chr(10) ORDER BY g)) AS s FROM grams GROUP BY 1),
least AS (SELECT s, min(doc_id) AS doc_id, any_value(m) AS m FROM sized GROUP BY 1),
own AS (SELECT g.doc_id, g.g, l.m FROM grams g JOIN least l USING (doc_id)),
often AS (SELECT g FROM own GROUP BY g HAVING count(*) > 1),
live AS (SELECT own.* FROM own JOIN often USING (g)),
shared AS (SELECT x.doc_id AS a, y.doc_id AS b, count(*) AS o, any_value(x.m) AS mx, any_value(y.m) AS my
  FROM live x JOIN live y ON x.g = y.g AND x.doc_id <> y.doc_id GROUP BY 1, 2),
alike AS (SELECT a, b FROM shared WHERE CAST(o AS DOUBLE) / (mx + my - o) >= {THRESHOLD} UNION ALL SELECT doc_id, doc_id FROM least),
linked AS (SELECT p.doc_id AS a, q.doc_id AS b FROM alike JOIN least x ON x.doc_id = a JOIN sized p ON p.s = x.s JOIN least y ON y.doc_id = b JOIN sized q ON q.s = y.s
  WHERE p.doc_id <> q.doc_id),
reached AS (SELECT a, b FROM linked UNION SELECT r.a, l.b FROM reached r JOIN linked l ON r.b = l.a)
SELECT doc_id, least(doc_id, coalesce((SELECT min(b) FROM reached WHERE a = doc_id), doc_id)) AS class_id, (SELECT count(*) FROM linked WHERE a = doc_id) AS links
FROM (SELECT DISTINCT doc_id FROM documents WHERE doc_id IS NOT NULL)
"""
ORACLE = {"op10_jaccard_join": SQL}
