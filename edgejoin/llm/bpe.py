"""Byte-level BPE by a transducer that is determinised while it runs, and streaming decoding.

The BPE encoding of a prefix is the encoding of a shorter prefix and one more token, and a token may follow another if and
only if the two stay apart when their bytes are merged alone. So a left-to-right machine needs, at each byte, the
encodings that end where a vocabulary token may still be open. Those are its state: a last emitted token, and for each
open start the trie node of the bytes since and the tokens up to it. Tokens that all open starts agree on are emitted;
the lookahead is bounded by the longest token. States and arcs are made when first met and dropped when they grow too
many, as lazy automata do; what the machine says does not depend on that.

Texts are first split by the vocabulary's pattern, at whose pieces the machine starts anew.
"""

from __future__ import annotations

import base64
import gc
import os
from array import array
from collections.abc import Iterator
from contextlib import contextmanager
from functools import lru_cache

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import regex
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from edgejoin.llm.text import slices, small_batches

VOCABULARY = os.environ.get("EDGEJOIN_BPE_VOCABULARY", "/opt/tokenizers/byte_bpe_50k.tiktoken")
PATTERN = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"
MOST_STATES = 300_000
MOST_PIECES = 400_000
#: Up to so many tokens below a trie node, an open start there is dropped when none of them may follow.
FEW = 128


class Transducer:
    """Encodes the bytes of one piece; `ranks` maps token bytes to rank, which is also the id."""

    def __init__(self, ranks: dict[bytes, int], most_states: int = MOST_STATES):
        self.ranks, self.most = ranks, most_states
        self.tokens = {i: t for t, i in ranks.items()}
        self.child: list[dict[int, int]] = [{}]
        self.token_at: list[int | None] = [None]
        for token, rank in ranks.items():
            node = 0
            for byte in token:
                following = self.child[node].get(byte)
                if following is None:
                    following = len(self.child)
                    self.child[node][byte] = following
                    self.child.append({})
                    self.token_at.append(None)
                node = following
            self.token_at[node] = rank
        self.below: list[tuple[int, ...] | None] = [()] * len(self.child)
        for node in range(len(self.child) - 1, -1, -1):  # children have higher numbers than their parents
            found: tuple[int, ...] | None = ()
            for following in self.child[node].values():
                more, own = self.below[following], self.token_at[following]
                found = None if found is None or more is None else found + more + (() if own is None else (own,))
            self.below[node] = found if found is None or len(found) <= FEW else None
        #: The two tokens that each token is merged from, and the reverse; None of single bytes.
        self.halves: list[tuple[int, int] | None] = [None] * (max(self.tokens, default=0) + 1)
        self.joined: dict[tuple[int, int], int] = {}
        for token, rank in sorted(ranks.items(), key=lambda x: x[1]):
            if len(token) > 1 and len(parts := self.merged(token, rank)) == 2:
                self.halves[rank] = parts[0], parts[1]
                self.joined[parts[0], parts[1]] = rank
        #: By left * vocabulary + right, and by token * trie + node.
        self.pair: dict[int, bool] = {}
        self.hope: dict[int, bool] = {}
        self.wide = len(self.halves)
        self.reset()

    def reset(self) -> None:
        self.number: dict[tuple, int] = {}
        self.state: list[tuple] = []
        self.arcs: list[dict[int, tuple[int, tuple[int, ...]]]] = []
        self.final: list[tuple[int, ...]] = []
        self.known((None, ((0, ()),)))

    def known(self, key: tuple) -> int:
        at = self.number.get(key)
        if at is None:
            at = self.number[key] = len(self.state)
            self.state.append(key)
            self.arcs.append({})
            self.final.append(key[1][-1][1])
        return at

    def merged(self, data: bytes, below: int = 1 << 60) -> list[int]:
        """Plain merging by the ranks under `below`."""
        parts = [data[i : i + 1] for i in range(len(data))]
        while len(parts) > 1:
            rank, at = min((self.ranks.get(parts[i] + parts[i + 1], 1 << 60), i) for i in range(len(parts) - 1))
            if rank >= below:
                break
            parts[at : at + 2] = [parts[at] + parts[at + 1]]
        return [self.ranks[p] for p in parts]

    def together(self, left: int, right: int) -> bool:
        """Whether the two tokens stay two when their bytes are merged as one string.

        Merging is undone from the seam: of the symbols that face each other there, the one made later is parted first. If
        two facing symbols make a token of lower rank than what was just parted, merging would have crossed the seam.
        """
        key = left * self.wide + right
        found = self.pair.get(key)
        if found is not None:
            return found
        halves, joined, since = self.halves, self.joined, 1 << 60
        while found is None:
            if joined.get((left, right), since) < since:
                found = False
                break
            for part_left in (left > right, left <= right):
                token = left if part_left else right
                if halves[token] is not None:
                    since = token + (not part_left)
                    if part_left:
                        left = halves[token][1]
                    else:
                        right = halves[token][0]
                    break
            else:
                found = True
        if len(self.pair) > 400_000:
            self.pair.clear()
        self.pair[key] = found
        return found

    def hopeful(self, last: int, node: int) -> bool:
        """Whether a token that begins with the bytes of node, and has more, may stand after last; assumed of busy nodes."""
        below = self.below[node]
        if below is None:
            return True
        key = last * len(self.child) + node
        found = self.hope.get(key)
        if found is None:
            if len(self.hope) > 400_000:
                self.hope.clear()
            pair, row = self.pair, last * self.wide
            for token in below:
                found = pair.get(row + token)
                if found is None:
                    found = self.together(last, token)
                if found:
                    break
            found = self.hope[key] = bool(found)
        return found

    def arc(self, at: int, byte: int) -> tuple[int, tuple[int, ...]]:
        last, live = self.state[at]
        child, token_at, after, best = self.child, self.token_at, [], None
        for node, path in live:
            node = child[node].get(byte)
            if node is None:
                continue
            before = path[-1] if path else last
            if child[node] and (before is None or self.hopeful(before, node)):
                after.append((node, path))
            if best is None:
                token = token_at[node]
                if token is not None and (before is None or self.together(before, token)):
                    best = (*path, token)
        if best is None:
            raise ValueError("the vocabulary lacks single bytes or is not closed under its merges")
        if not after:
            # No other start is open: all is said, and the machine is at the last token alone.
            made = self.arcs[at][byte] = (self.known((best[-1], ((0, ()),))), best)
            return made
        after.append((0, best))
        n, shared = 0, after[0][1]
        for _, path in after:
            n = min(len(shared), len(path))
            while shared[:n] != path[:n]:
                n -= 1
            shared = shared[:n]
            if not n:
                break
        if n:
            last, best = shared[n - 1], shared
            after = [(node, path[n:]) for node, path in after]
        made = self.arcs[at][byte] = (self.known((last, tuple(after))), best if n else ())
        return made

    def encode(self, data: bytes) -> tuple[int, ...]:
        if len(self.state) > self.most:
            self.reset()
        at, arcs, out = 0, self.arcs, ()
        for byte in data:
            made = arcs[at].get(byte)
            if made is None:
                made = self.arc(at, byte)
            at, said = made
            if said:
                out += said
        return out + self.final[at]


class Utf8Stream:
    """UTF-8 decoded piecewise: bytes of a character that is not complete wait for the next piece.

    The machine's state is the number of continuation bytes still due with the range of the next one; a byte that fits no
    arc gives U+FFFD for the bytes so far, as the standard's maximal-subpart practice does.
    """

    def __init__(self):
        self.held = b""

    @staticmethod
    def due(data: bytes) -> int:
        """How many last bytes of data begin a character that is still open."""
        for back in range(1, min(3, len(data)) + 1):
            lead = data[-back]
            if lead & 0xC0 == 0x80:
                continue
            size = 2 if 0xC2 <= lead <= 0xDF else 3 if 0xE0 <= lead <= 0xEF else 4 if 0xF0 <= lead <= 0xF4 else 0
            if back >= size:
                return 0
            if back > 1:
                low = {0xE0: 0xA0, 0xF0: 0x90}.get(lead, 0x80)
                high = {0xED: 0x9F, 0xF4: 0x8F}.get(lead, 0xBF)
                if not low <= data[-back + 1] <= high:
                    return 0
            return back
        return 0

    def feed(self, data: bytes) -> str:
        data = self.held + data
        back = self.due(data)
        self.held = data[len(data) - back :]
        return data[: len(data) - back].decode("utf-8", "replace")

    def close(self) -> str:
        rest, self.held = self.held, b""
        return rest.decode("utf-8", "replace")


class Pieces(dict):
    """Token ids of pieces as the bytes of 32-bit integers, made when first asked for; only short pieces are kept."""

    def __init__(self, machine: Transducer):
        self.machine = machine

    def __missing__(self, piece: str) -> bytes:
        ids = array("i", self.machine.encode(piece.encode("utf-8", "surrogatepass"))).tobytes()
        if len(piece) < 64:
            self[piece] = ids
        return ids


class ByteBpe:
    def __init__(self, path: str, pattern: str = PATTERN, most_states: int = MOST_STATES, most_pieces: int = MOST_PIECES):
        with open(path, "rb") as lines:
            ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, lines)}
        self.machine = Transducer(ranks, most_states)
        self.most_pieces = most_pieces
        self.split = regex.compile(pattern).findall
        self.pieces = Pieces(self.machine)
        #: Bytes of each id; an id without a token is null.
        self.tokens = pa.array([self.machine.tokens.get(i) for i in range(len(self.machine.halves))], pa.large_binary())

    def packed(self, text: str) -> bytes:
        """The ids of a text as the bytes of 32-bit integers."""
        if len(self.pieces) > self.most_pieces:
            self.pieces.clear()
        return b"".join(map(self.pieces.__getitem__, self.split(text)))

    def encode(self, text: str) -> list[int]:
        return array("i", self.packed(text)).tolist()

    def decoded(self, ids: np.ndarray, ends: np.ndarray, step: int = 1 << 16) -> Iterator[str]:
        """The texts of ids that lie side by side, each up to its end; a text's bytes go through the stream `step` at a time."""
        if len(ids) and not 0 <= int(ids.min()) <= int(ids.max()) < len(self.tokens):
            raise ValueError("an id is outside the vocabulary")
        taken = self.tokens.take(pa.array(ids))
        if taken.null_count:
            raise ValueError("an id has no token")
        data = taken.buffers()[2].to_pybytes() if len(ids) else b""
        bounds = np.frombuffer(taken.buffers()[1], np.int64)[: len(ids) + 1] if len(ids) else np.zeros(1, np.int64)
        stream, start = Utf8Stream(), 0
        for end in bounds[ends].tolist():
            if end - start <= step:
                yield stream.feed(data[start:end]) + stream.close()
            else:
                yield "".join([stream.feed(data[at : min(at + step, end)]) for at in range(start, end, step)]) + stream.close()
            start = end

    def decode(self, ids, step: int = 1 << 16) -> str:
        """Text of token ids."""
        return next(self.decoded(np.asarray(ids, np.int32), np.array([len(ids)]), step))


@lru_cache(maxsize=2)
def codec(path: str = VOCABULARY, most_states: int = MOST_STATES, most_pieces: int = MOST_PIECES) -> ByteBpe:
    return ByteBpe(path, PATTERN, most_states, most_pieces)


@contextmanager
def uncollected():
    """No search for reference cycles inside: states and pieces hold none, and searching their millions takes a third of the time."""
    was = gc.isenabled()
    gc.disable()
    try:
        yield
    finally:
        if was:
            gc.enable()


def _encoded(texts: list[str | None], bpe: ByteBpe) -> tuple[pa.Array, pa.Array, pa.Array]:
    packed = [b"" if text is None else bpe.packed(text) for text in texts]
    ends = np.cumsum([len(x) // 4 for x in packed])
    values = np.frombuffer(b"".join(packed), np.int32)
    same = [None if text is None else back == text for text, back in zip(texts, bpe.decoded(values, ends))]
    absent = pa.array([t is None for t in texts])
    lists = pa.ListArray.from_arrays(pa.array(np.concatenate(([0], ends)), pa.int32()), pa.array(values))
    counts = pa.array(np.diff(ends, prepend=0), pa.int32())
    return pc.if_else(absent, pa.scalar(None, pa.list_(pa.int32())), lists), pc.if_else(absent, None, counts), pa.array(same, pa.bool_())


def encode(docs: DataFrame, keep: tuple[str, ...] = ("doc_id",), vocabulary: str = VOCABULARY, most_states: int = MOST_STATES, most_pieces: int = MOST_PIECES) -> DataFrame:
    """The kept columns with n_tokens, tokens and round_trip (decoding gives the text back) of each row of docs.

    Every row gives one row, repeated rows and null keys too. A null text has null tokens, an empty one none. Column names
    of the result win over kept ones of the same name. Special tokens are not known: their strings are ordinary text.
    """
    made = ("n_tokens", "tokens", "round_trip")
    keep = tuple(c for c in keep if c not in made)
    source = docs.select(F.col("text").cast("string").alias("__text"), *keep)
    schema = ", ".join([*(f"`{f.name}` {f.dataType.simpleString()}" for f in source.select(*keep).schema), "n_tokens int, tokens array<int>, round_trip boolean"])

    small_batches(docs.sparkSession)

    def run(batches):
        with uncollected():
            bpe = codec(vocabulary, most_states, most_pieces)
            for part in slices(batches, 0, 1 << 20):
                tokens, counts, same = _encoded(part.column(0).to_pylist(), bpe)
                yield pa.RecordBatch.from_arrays([*(part.column(i) for i in range(1, part.num_columns)), counts, tokens, same], names=[*keep, *made])

    return source.mapInArrow(run, schema)


def decode(rows: DataFrame, vocabulary: str = VOCABULARY) -> DataFrame:
    """doc_id and text of rows (doc_id, tokens). Null tokens give a null text; an id outside the vocabulary raises."""

    def run(batches):
        bpe = codec(vocabulary)
        for batch in batches:
            lists = batch.column(1)
            ids = lists.flatten().to_numpy(zero_copy_only=False).astype(np.int64)
            ends = np.cumsum(pc.fill_null(pc.list_value_length(lists), 0).to_numpy(zero_copy_only=False))
            texts = [text if known else None for text, known in zip(bpe.decoded(ids, ends), lists.is_valid().to_pylist())]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(texts, pa.string())], names=["doc_id", "text"])

    return rows.select(F.col("doc_id").cast("bigint").alias("doc_id"), "tokens").mapInArrow(run, "doc_id bigint, text string")


def op4_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return encode(spark.read.parquet(f"{sf_dir}/documents.parquet"))


def stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    # Workers of a pipeline hold what earlier stages left in their JVM and caches: fewer states, the same tokens.
    return encode(docs, tuple(c for c in docs.columns if c != "text"), VOCABULARY, 80_000, 100_000)


QUERIES = {"op4_byte_bpe": op4_byte_bpe}
ORACLE: dict[str, str] = {}
