"""Language identification by cross-parsing entropy.

For each language a suffix automaton holds every substring of a training text of that language. A document is parsed
against it into the longest phrases that occur in the training text; the fewer phrases, the closer the language. Phrases
times the logarithm of the training length over the document's length estimate the cross entropy in bits a character.
Training texts may differ in length. A letter that a text lacks costs in every language what a phrase of the longest text
does, so that a short text gains nothing by the letters it lacks; among texts of one length this is the plain estimate.

Case is folded, and what lies between letters counts as one space, so that markup and digits have no language. A batch
is parsed in step: texts are cut in blocks of `block` characters, each parsed on its own (the last phrase of a
block ends with it, in every language alike), and all blocks of the batch move by one character at a time as numpy
vectors through a table of transitions.
"""

from __future__ import annotations

from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from edgejoin.llm.text import slices, small_batches

TRAIN_CHARS = 40_000
TRAIN_DOCS = 48
BLOCK = 512
SCHEMA = "doc_id bigint, language string, phrases bigint, chars bigint, bits_per_char double, runner_up string, runner_up_bits double"


def automaton(codes: list[int], width: int) -> np.ndarray:
    """Transitions of the suffix automaton of a code sequence: state 1 is the root, 0 the absence of a transition."""
    length, link, step = [0, 0], [0, 0], [{}, {}]
    last = 1
    for code in codes:
        new = len(length)
        length.append(length[last] + 1)
        link.append(1)
        step.append({})
        at = last
        while at and code not in step[at]:
            step[at][code] = new
            at = link[at]
        if at:
            to = step[at][code]
            if length[at] + 1 == length[to]:
                link[new] = to
            else:
                copy = len(length)
                length.append(length[at] + 1)
                link.append(link[to])
                step.append(dict(step[to]))
                while at and step[at].get(code) == to:
                    step[at][code] = copy
                    at = link[at]
                link[to] = link[new] = copy
        last = new
    table = np.zeros((len(step), width), np.int32)
    for state, arcs in enumerate(step):
        for code, to in arcs.items():
            table[state, code] = to
    return table


@lru_cache(maxsize=1)
def _letters() -> np.ndarray:
    return np.fromiter((chr(i).isalpha() for i in range(0x110000)), bool, 0x110000)


def letters(texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """Code points of the joined texts with every run of other characters than letters as one space, and the texts' lengths.

    A text without a letter has length 0.
    """
    ends = np.cumsum([0, *map(len, texts)])
    cps = points("".join(texts)).copy()
    if not len(cps):
        return cps, np.zeros(len(texts), np.int64)
    alpha = _letters()[cps]
    keep = alpha.copy()
    keep[1:] |= alpha[:-1]
    keep[ends[:-1][ends[:-1] < len(cps)]] |= True
    cps[~alpha] = 32
    has = np.concatenate(([0], np.cumsum(alpha)))
    blank = np.flatnonzero((has[ends[1:]] == has[ends[:-1]]) & (ends[1:] > ends[:-1]))
    for i in blank.tolist():
        keep[ends[i] : ends[i + 1]] = False
    kept = np.concatenate(([0], np.cumsum(keep)))
    return cps[keep], kept[ends[1:]] - kept[ends[:-1]]


class CrossParser:
    """Parses texts against the training texts of languages, in the languages' alphabetical order."""

    def __init__(self, training: tuple[tuple[str, str], ...]):
        self.languages = [name for name, _ in training]
        sources = [letters([text])[0] for _, text in training]
        alphabet = sorted({int(c) for source in sources for c in np.unique(source)})
        self.code = np.zeros(0x110000, np.int32)
        for i, c in enumerate(alphabet):
            self.code[c] = i + 1
        self.width = len(alphabet) + 1
        self.tables = [automaton(self.code[source].tolist(), self.width).ravel() for source in sources]
        self.bits = np.log2([max(2, len(source)) for source in sources])

    def phrases(self, texts: list[str], block: int = BLOCK) -> tuple[np.ndarray, np.ndarray]:
        """Phrase counts (text, language), and the number of characters of each text as parsed."""
        return self.parsed(texts, block)[::2]

    def parsed(self, texts: list[str], block: int = BLOCK) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Phrase counts, costs in bits (both text, language), and the number of characters of each text as parsed."""
        codes, lengths = letters(texts)
        codes = self.code[codes]
        total = np.zeros((len(texts), len(self.tables)), np.int64)
        ends = np.cumsum(lengths)
        n = -(-lengths // block)
        row = np.repeat(np.arange(len(texts)), n)
        if not len(row):
            return total, total.astype(float), lengths
        rank = np.arange(len(row)) - np.repeat(np.cumsum(n) - n, n)
        start = (ends - lengths)[row] + rank * block
        size = np.minimum(block, ends[row] - start)
        order = np.argsort(-size, kind="stable")
        start, size, row = start[order], size[order], row[order]
        active = np.searchsorted(-size, -np.arange(size[0]), "left")
        states = [np.zeros(len(row), np.int32) for _ in self.tables]
        counts = [np.zeros(len(row), np.int32) for _ in self.tables]
        roots = [t[self.width : 2 * self.width] for t in self.tables]
        for p, k in enumerate(active.tolist()):
            c = codes[start[:k] + p]
            for table, state, count, root in zip(self.tables, states, counts, roots):
                to = table.take(state[:k] * self.width + c)
                fails = to == 0
                count[:k] += fails
                state[:k] = np.where(fails, root.take(c), to)
        for i, count in enumerate(counts):
            total[:, i] = np.bincount(row, weights=count, minlength=len(texts)).astype(np.int64)
        bits = total * self.bits
        longest = self.bits.max()
        for i in np.flatnonzero(self.bits < longest).tolist():  # a character without an arc from the root is a phrase of its own
            lacks = np.concatenate(([0], np.cumsum(roots[i].take(codes) == 0)))
            bits[:, i] += (lacks[ends] - lacks[ends - lengths]) * (longest - self.bits[i])
        return total, bits, lengths


def points(text: str) -> np.ndarray:
    return np.frombuffer(text.encode("utf-32-le", "surrogatepass"), dtype="<u4")


@lru_cache(maxsize=2)
def parser(training: tuple[tuple[str, str], ...]) -> CrossParser:
    return CrossParser(training)


def training_texts(docs: DataFrame, label: str = "lang", chars: int = TRAIN_CHARS, most_docs: int = TRAIN_DOCS) -> tuple[tuple[str, str], ...]:
    """Language and training text: whole labelled documents in the order of a hash of their ids, at most `most_docs` a language,
    cut to `chars` characters. No language bounds another's text.

    `chars` and `most_docs` bound what is fetched. Per language, the rows of the smallest hashes are found by a partial
    minimum for each of 4 * most_docs hash classes, so that no task sorts a language.
    """
    h = F.xxhash64(F.col("doc_id").cast("bigint"))
    ids = docs.select(F.col(label).cast("string").alias("label"), F.col("doc_id").cast("bigint").alias("doc_id"), h.alias("h")).where("label is not null and doc_id is not null")
    best = ids.groupBy("label", F.pmod("h", F.lit(4 * most_docs)).alias("class")).agg(F.min(F.struct("h", "doc_id")).alias("m"))
    chosen: dict[str, list[tuple[int, int]]] = {}
    for r in best.select("label", "m.h", "m.doc_id").collect():
        chosen.setdefault(r[0], []).append((r[1], r[2]))
    wanted = {d: (lang, h) for lang, rows in chosen.items() for h, d in sorted(rows)[:most_docs]}
    if not wanted:
        return ()
    found: dict[str, dict[int, str]] = {}
    for r in docs.where(F.col("doc_id").isin(list(wanted))).select("doc_id", "text").where("text is not null").collect():
        lang, h = wanted[r[0]]
        found.setdefault(lang, {}).setdefault(h, r[1])
    texts = {lang: " ".join(rows[h] for h in sorted(rows)).lower() for lang, rows in found.items()}
    texts = {lang: t[:chars] for lang, t in texts.items()}
    return tuple((lang, texts[lang]) for lang in sorted(texts) if any(map(str.isalpha, texts[lang])))


def identify(docs: DataFrame, training: tuple[tuple[str, str], ...], block: int = BLOCK) -> DataFrame:
    """The language of every row of docs (doc_id, text), with phrases, characters, bits a character, and the second best.

    Ties go to the alphabetically first language. A text that is null or has no letter, and any text where there is no training text,
    has a null language and 0 phrases. Every row gives one row, repeated rows and null ids too.
    """

    small_batches(docs.sparkSession)

    def run(batches):
        for batch in slices(batches, most=2 << 20):
            model = parser(training) if training else None
            texts = [(t or "").lower() for t in batch.column(1).to_pylist()]
            n = np.array([len(t) for t in texts], np.int64)
            if model is None:
                blank = [None] * len(texts)
                rows = [blank, [0] * len(texts), n, blank, blank, blank]
            else:
                count, bits, n = model.parsed(texts, block)
                score = bits / np.maximum(n, 1)[:, None]
                order = np.argsort(score, axis=1, kind="stable")
                at, empty = np.arange(len(n)), n == 0
                best, second = order[:, 0], order[:, min(1, len(model.languages) - 1)]
                names = np.array([*model.languages, None], dtype=object)
                none = len(model.languages)
                value = lambda which: np.where(empty, np.nan, score[at, which])
                rows = [names[np.where(empty, none, best)], count[at, best], n, value(best), names[np.where(empty, none, second)], value(second)]
            kinds = [pa.string(), pa.int64(), pa.int64(), pa.float64(), pa.string(), pa.float64()]
            yield pa.RecordBatch.from_arrays([batch.column(0), *(pa.array(x, k, from_pandas=True) for x, k in zip(rows, kinds))], names=[f.split()[0] for f in SCHEMA.split(", ")])

    return docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(run, SCHEMA)


def op5_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    return identify(docs, training_texts(docs))


QUERIES = {"op5_language_id": op5_language_id}
ORACLE: dict[str, str] = {}
