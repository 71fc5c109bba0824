"""Repeated passages from a distributed suffix array by difference cover.

Texts are first cut into phrases at places that content chooses: a word position is a cut if its hash of `K` words is the
least of some `SPAN` consecutive ones. Equal passages are cut alike but near their ends, so a passage of `PASSAGE` words that
occurs twice has the same phrases inside. A phrase of digest d is a letter; phrases that occur once in the table end a
string, and the strings of the others are what is sorted: nothing that repeats is lost, and the suffix array is over
phrases and not bytes.

Suffixes are sorted by a difference cover modulo 3: those at offsets 1 and 2 modulo 3 are named by the rank of their first
three letters, the names form two strings a third as long, and the ranks of their suffixes, found the same way (or at once
by prefix doubling in one task once at most `BASE` letters are left), order the sample. The other suffixes are ordered by
their letter and the rank of the next suffix, and merged. Neighbours in the order that share phrases repeat each other.

A passage of `PASSAGE` words or more is always found; a run of phrases of fewer than `LEAST` words never counts, and what
lies between may. `LEAST` is what is left of a passage when the words before its first and after its last cut are gone.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from edgejoin.functions.session import cut, forget, partitions
from edgejoin.llm.packed import Step, shuffled
from edgejoin.llm.text import mix, raw, span_hash, window_hash, word_bounds

PASSAGE = 50
K, SPAN = 5, 16
LEAST = PASSAGE - K + 1 - 2 * (SPAN - 1) - 1 + K
BASE = 250_000
SCHEMA = "doc_id bigint, start_word int, words int, partner_doc_id bigint, partner_start_word int"
U = np.uint64


def cuts(hashes: np.ndarray, begin: np.ndarray, span: int = SPAN) -> np.ndarray:
    """Whether each hash is the least of some `span` consecutive ones of its row; rows begin at `begin`."""
    size = np.diff(begin)
    pad = span - 1
    # Rows apart by `pad` of the largest value: no window then mixes two rows.
    at = np.repeat(np.arange(len(size)) * pad, size) + np.arange(len(hashes)) + pad
    wide = np.full(len(hashes) + (len(size) + 1) * pad, np.iinfo(U).max, U)
    wide[at] = hashes
    low = wide.copy()
    width = 1
    while width < span:
        step = min(width, span - width)
        low = np.minimum(low[: len(low) - step], low[step:])
        width += step
    # Windows that reach over the end of a row are none of it, unless the row is shorter than a window.
    row = np.repeat(np.arange(len(size)), size)
    rank = np.arange(len(hashes)) - begin[:-1][row]
    whole = rank + span <= size[row]
    whole |= (rank == 0) & (size[row] > 0)
    top = np.zeros(len(wide), U)
    top[at[whole]] = low[at[whole]]
    high = top.copy()
    width = 1
    while width < span:
        step = min(width, span - width)
        moved = high.copy()
        moved[step:] = np.maximum(high[step:], high[:-step])
        high = moved
        width += step
    return high[at] == hashes


def _block(batch: pa.RecordBatch) -> list[np.ndarray]:
    data, offsets = raw(batch.column(1))
    starts, ends, first = word_bounds(data, offsets)
    words = span_hash(data, starts, ends)
    counts = np.diff(first)
    long = counts >= K
    hashes, at = window_hash(words, first, K)
    row = np.repeat(np.arange(len(counts)), np.where(long, counts - K + 1, counts > 0))
    keep = long[row] if len(row) else np.empty(0, bool)
    hashes, at, row = hashes[keep], at[keep], row[keep]
    begin = np.searchsorted(row, np.arange(len(counts) + 1))
    place = np.flatnonzero(cuts(hashes, begin))
    # A phrase reaches from a cut to the K-th word of the next cut of the row.
    same = row[place[1:]] == row[place[:-1]] if len(place) else np.empty(0, bool)
    a, b = place[:-1][same], place[1:][same]
    word, until = at[a], at[b] + K
    digest = span_of_words(words, word, until)
    ids = batch.column(0).to_numpy(zero_copy_only=False)
    owner = row[a]
    texts = span_of_words(words, first[:-1], first[1:])
    return [digest, ids[owner], texts[owner], word - first[:-1][owner], until - word]


def span_of_words(words: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    """64-bit digest of runs of word hashes."""
    if not len(start):
        return np.empty(0, U)
    base = U(0xD1342543DE82EF95)
    inverse = U(pow(0xD1342543DE82EF95, -1, 1 << 64))
    up, down = np.full(len(words) + 1, base, U), np.full(len(words) + 1, inverse, U)
    up[0] = down[0] = 1
    up, down = np.cumprod(up), np.cumprod(down)
    total = np.concatenate((np.zeros(1, U), np.cumsum(words * up[:-1])))
    return mix((total[end] - total[start]) * down[start] + (end - start).astype(U))


def repeated_phrases(docs: DataFrame) -> DataFrame:
    """letter, doc_id, row, word, words of each occurrence of a phrase that occurs more than once; row tells texts of one id apart."""

    def group(digest, doc, text, word, words):
        order = np.argsort(digest, kind="stable")
        ranked = digest[order]
        new = np.ones(len(ranked), bool)
        new[1:] = ranked[1:] != ranked[:-1]
        run = np.cumsum(new) - 1
        many = order[(np.bincount(run)[run] > 1)] if len(run) else order
        letter = (digest[many] >> U(2) | U(1)).view(np.int64)  # above 0, which ends strings
        return {"letter": letter, "doc_id": doc[many], "row": text[many].view(np.int64), "word": word[many], "words": words[many]}

    source = docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), F.col("text").cast("string").alias("text")).where("doc_id is not null and text is not null")
    return shuffled(source, _block, [Step(["<u8", "<i8", "<u8", "<i4", "i1"], group)], "letter bigint, doc_id bigint, row bigint, word int, words tinyint")


def strings_of(phrases: DataFrame) -> DataFrame:
    """string, offset, letter, doc_id, word, words, before, same_a, same_b, length: phrases that follow each other in a text are one string.

    A string is known by a hash of its text's id, row and first word; `before` is the letter before, 0 at the start. Strings of
    the same letters have the same 128 bits; `length` is a string's number of words.
    """

    def chain(table: pa.Table) -> pa.Table:
        doc, row, letter, word, words = (np.asarray(table.column(c)) for c in ("doc_id", "row", "letter", "word", "words"))
        order = np.lexsort((word, row, doc))
        doc, row, letter, word, words = doc[order], row[order], letter[order], word[order], words[order].astype(np.int32)
        once = np.ones(len(doc), bool)
        once[1:] = (doc[1:] != doc[:-1]) | (row[1:] != row[:-1]) | (word[1:] != word[:-1])
        doc, row, letter, word, words = doc[once], row[once], letter[once], word[once], words[once]
        fresh = np.ones(len(doc), bool)
        fresh[1:] = (doc[1:] != doc[:-1]) | (row[1:] != row[:-1]) | (word[1:] != word[:-1] + words[:-1] - K)
        start = np.flatnonzero(fresh)
        run = np.cumsum(fresh) - 1
        name = mix(mix(doc[start].view(U)) + row[start].view(U) + word[start].astype(U) * U(0x9E3779B97F4A7C15)).view(np.int64)
        before = np.concatenate(([0], letter[:-1]))[: len(letter)]
        before[fresh] = 0
        offset = np.arange(len(doc)) - start[run] if len(doc) else np.empty(0, np.int64)
        end = np.append(start[1:], len(doc))[: len(start)]
        same = [span_of_words(mix(letter.view(U) + U(salt)), start, end).view(np.int64)[run] for salt in (0, 0x5851F42D4C957F2D)]
        length = (word[end - 1] + words[end - 1] - word[start])[run] if len(doc) else words
        return pa.table({"string": name[run], "offset": offset.astype(np.int32), "letter": letter, "doc_id": doc, "word": word, "words": words, "before": before, "same_a": same[0], "same_b": same[1], "length": length.astype(np.int32)})

    schema = "string bigint, offset int, letter bigint, doc_id bigint, word int, words int, before bigint, same_a bigint, same_b bigint, length int"
    wide = F.lit(partitions(phrases.sparkSession))
    return phrases.withColumn("bucket", F.pmod(F.xxhash64("doc_id"), wide).cast("int")).groupBy("bucket").applyInArrow(chain, schema)


def numbered(rows: DataFrame, by: list[str], name: str) -> DataFrame:
    """rows with their position from 1 up in the order of `by`: ranges of it are sorted apart, and counts of earlier ranges added."""
    parts = cut(rows.repartitionByRange(*by).sortWithinPartitions(*by).withColumn("__part", F.spark_partition_id()).withColumn("__place", F.monotonically_increasing_id() % F.lit(1 << 33)))
    sizes = parts.groupBy("__part").agg(F.count("*").alias("n"))
    before = sizes.select("__part", F.coalesce(F.sum("n").over(Window.orderBy("__part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("__before"))  # a row a partition
    return parts.join(F.broadcast(before), "__part").withColumn(name, F.col("__before") + F.col("__place") + 1).drop("__part", "__place", "__before")


def doubled(string: np.ndarray, offset: np.ndarray, letter: np.ndarray) -> np.ndarray:
    """Rank from 1 up of each suffix by prefix doubling; equal suffixes have equal ranks. Rows are in the order of (string, offset)."""
    if not len(letter):
        return np.empty(0, np.int64)
    rank = np.unique(letter, return_inverse=True)[1].astype(np.int64) + 1
    last = np.append(string[1:] != string[:-1], True)
    ends = np.flatnonzero(last)
    end_of = ends[np.searchsorted(ends, np.arange(len(letter)))]
    step, most = 1, int(np.bincount(np.searchsorted(ends, np.arange(len(letter)))).max())
    while step < most:
        at = np.arange(len(letter)) + step
        following = np.where(at <= end_of, rank[np.minimum(at, len(letter) - 1)], 0)
        rank = np.unique(rank * (len(letter) + 1) + following, return_inverse=True)[1].astype(np.int64) + 1
        step *= 2
    return rank


def suffix_ranks(text: DataFrame, base: int = BASE) -> DataFrame:
    """string, offset, rank of every suffix of the strings in text (string and offset from 0 up, letter above 0).

    Ranks order the suffixes; equal suffixes have equal ranks.
    """
    n, longest = text.agg(F.count("*"), F.max("offset")).first()
    if n <= base or longest == 0:

        def whole(table: pa.Table) -> pa.Table:
            s, o, c = (np.asarray(table.column(x)) for x in ("string", "offset", "letter"))
            order = np.lexsort((o, s))
            return pa.table({"string": s[order], "offset": o[order].astype(np.int32), "rank": doubled(s[order], o[order], c[order])})

        if longest == 0 and n > base:
            letters = numbered(text.select("letter").distinct(), ["letter"], "rank")
            return text.join(letters, "letter").select("string", F.col("offset").cast("int").alias("offset"), "rank")
        return text.withColumn("all", F.lit(0)).groupBy("all").applyInArrow(whole, "string bigint, offset int, rank bigint")
    ahead = Window.partitionBy("string").orderBy("offset")
    triples = cut(text.select("string", "offset", F.col("letter").alias("a"), F.coalesce(F.lead("letter", 1).over(ahead), F.lit(0)).alias("b"), F.coalesce(F.lead("letter", 2).over(ahead), F.lit(0)).alias("c")))
    # Names of the triples of all suffixes: those of the sample make the next strings, and all serve the merge as a common order.
    names = cut(numbered(triples.select("a", "b", "c").distinct(), ["a", "b", "c"], "name"))
    named = cut(triples.join(names, ["a", "b", "c"]).select("string", "offset", "name"))
    most = names.agg(F.max("name")).first()[0]
    forget(triples, names)
    sample = named.where("offset % 3 <> 0").select((F.col("string") * 2 + F.col("offset") % 3 - 1).alias("string"), F.floor(F.col("offset") / 3).cast("int").alias("offset"), F.col("name").alias("letter"))
    below = suffix_ranks(sample, base)
    ranked = below.select(F.shiftright("string", 1).alias("string"), (F.col("offset") * 3 + F.col("string") % 2 + 1).cast("int").alias("offset"), "rank")
    joined = cut(named.join(ranked, ["string", "offset"], "left"))
    forget(named)
    full = joined.select("string", "offset", "name", "rank", F.coalesce(F.lead("rank", 1).over(ahead), F.lit(0)).alias("r1"), F.coalesce(F.lead("rank", 2).over(ahead), F.lit(0)).alias("r2"))
    wide = partitions(full.sparkSession)

    def merge(table: pa.Table) -> pa.Table:
        s, o, name, rank, r1, r2 = (np.asarray(table.column(x)) for x in ("string", "offset", "name", "rank", "r1", "r2"))
        kind = o % 3
        # In a name's suffixes all three letters agree: class 0 against 1 is decided by the ranks of the next suffixes,
        # against 2 by those of the next but one.
        zero, one, two = (np.flatnonzero(kind == k) for k in (0, 1, 2))
        zero = zero[np.lexsort((r1[zero], name[zero]))]
        some = np.flatnonzero(kind != 0)
        some = some[np.lexsort((rank[some], name[some]))]
        place = np.zeros(len(s), np.int64)
        for other, key in ((one, r1), (two, r2)):
            pair_o = other[np.lexsort((key[other], name[other]))]
            both = np.concatenate((zero, pair_o))
            tag = np.concatenate((np.zeros(len(zero)), np.ones(len(pair_o))))
            order = np.lexsort((tag, key[both], name[both]))
            seen = np.cumsum(tag[order])
            found = np.zeros(len(both))
            found[order] = seen
            place[zero] += found[: len(zero)].astype(np.int64)
        place[zero] += np.arange(len(zero))
        taken = np.zeros(len(s), bool)
        taken[place[zero]] = True
        place[some] = np.flatnonzero(~taken)
        # Equal suffixes get one rank, or the orders of classes 1 and 2 would not agree a level up.
        at = np.empty(len(s), np.int64)
        at[place] = np.arange(len(s))
        x, y = at[:-1], at[1:]
        zero_in = (kind[x] == 0) | (kind[y] == 0)
        two_in = (kind[x] == 2) | (kind[y] == 2)
        same = np.where(zero_in, np.where(two_in, r2[x] == r2[y], r1[x] == r1[y]), rank[x] == rank[y]) & (name[x] == name[y])
        first = np.where(np.concatenate(([False], same))[: len(s)], 0, np.arange(len(s)))
        place = np.maximum.accumulate(first)[place] if len(s) else place
        return pa.table({"string": s, "offset": o, "bucket": table.column("bucket"), "place": place})

    bucketed = full.withColumn("bucket", F.floor(F.col("name") * wide / (most + 1)).cast("int")).withColumn("rank", F.coalesce("rank", F.lit(0)))
    merged = cut(bucketed.groupBy("bucket").applyInArrow(merge, "string bigint, offset int, bucket int, place bigint"))
    forget(joined)
    sizes = merged.groupBy("bucket").agg(F.count("*").alias("n"))
    before = sizes.select("bucket", F.coalesce(F.sum("n").over(Window.orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("before"))  # a row a bucket
    return merged.join(F.broadcast(before), "bucket").select("string", "offset", (F.col("before") + F.col("place") + 1).alias("rank"))


def neighbours(ranked: DataFrame, n: int) -> DataFrame:
    """Pairs of suffixes that follow each other in the order of ranks, share their first letter, and not the letter before:
    of those that do, a longer run tells. Columns of the first as they are, of the second with p_.

    ranked: rank, string, offset, doc_id, word, letter, before. Ranges of ranks are sorted apart; the ends of each range are
    rows themselves, from which the pairs across ranges come.
    """
    columns = ["string", "offset", "doc_id", "word", "letter", "before"]
    kinds = dict(zip(columns, ("bigint", "int", "bigint", "int", "bigint", "bigint")))
    wide = partitions(ranked.sparkSession)

    def pairs(table: pa.Table) -> pa.Table:
        rank, string, offset = (np.asarray(table.column(c)) for c in ("rank", "string", "offset"))
        order = np.lexsort((offset, string, rank))
        data = {c: np.asarray(table.column(c))[order] for c in columns}
        a, b = np.arange(len(order) - 1), np.arange(1, len(order))
        keep = (data["letter"][a] == data["letter"][b]) & ((data["before"][a] != data["before"][b]) | (data["before"][a] == 0))
        a, b = np.append(a[keep], [0, len(order) - 1]), np.append(b[keep], [0, len(order) - 1])
        end = np.append(np.zeros(keep.sum(), np.int32), [1, 2]).astype(np.int32)
        bucket = np.asarray(table.column("bucket"))[:1]
        return pa.table({"bucket": np.repeat(bucket, len(a)), "end": end} | {c: data[c][a] for c in columns} | {f"p_{c}": data[c][b] for c in columns})

    schema = ", ".join(["bucket int, end int", *(f"{c} {k}" for c, k in kinds.items()), *(f"p_{c} {k}" for c, k in kinds.items())])
    found = cut(ranked.withColumn("bucket", F.expr(f"cast(rank * {wide} div {n + 1} as int)")).groupBy("bucket").applyInArrow(pairs, schema))
    ends = found.where("end > 0")  # two rows a range
    by = Window.orderBy("bucket", "end")
    across = ends.select("bucket", "end", *columns, *(F.lead(c).over(by).alias(f"p_{c}") for c in columns)).where("end = 2 and letter = p_letter and (before <> p_before or before = 0)")
    chosen = [*columns, *(f"p_{c}" for c in columns)]
    return found.where("end = 0").select(*chosen).union(across.select(*chosen))


def passages(docs: DataFrame, least: int = LEAST, base: int = BASE) -> DataFrame:
    """Every maximal run of phrases of at least `least` words that the next suffix in order repeats, for both sides.

    docs: doc_id, text; other columns are not read. Rows: doc_id, first word (from 0) and number of words of the run, and
    where the same words stand in the partner. Of strings of equal letters one is sorted, and the others have the whole of it as
    their partner: copies cost a row and no suffixes. Each document with a passage of PASSAGE words that occurs again, in another
    document or its own, has a row. Null, empty and short texts have no phrases; rows with a null id are left out; rows
    equal in id and text are one document; of an empty table the result is empty.
    """
    hashed = cut(strings_of(repeated_phrases(docs)))
    whole = hashed.where("offset = 0")
    least_of = whole.groupBy("same_a", "same_b").agg(F.min(F.struct("string", "doc_id", "word")).alias("one"))
    equal = whole.join(least_of, ["same_a", "same_b"]).where(F.col("string") != F.col("one.string")).where(F.col("length") >= least)
    equal = equal.select("doc_id", "word", "length", F.col("one.doc_id").alias("to"), F.col("one.word").alias("at"))
    equal = equal.union(equal.select("to", "at", "length", "doc_id", "word")).toDF(*(f.split()[0] for f in SCHEMA.split(", "))).distinct()
    # Small whole numbers leave room for a bit a level in the numbers of the strings below.
    keys = numbered(least_of.select("one.string"), ["string"], "number")
    letters = cut(hashed.drop("same_a", "same_b", "length").join(keys, "string").drop("string").withColumnRenamed("number", "string"))
    ranks = suffix_ranks(letters.select("string", "offset", "letter"), base)
    return common_runs(neighbours(ranks.join(letters, ["string", "offset"]), letters.count()), letters, least).union(equal)


def common_runs(pairs: DataFrame, letters: DataFrame, least: int) -> DataFrame:
    """Rows of SCHEMA from neighbouring suffixes: the letters they share from their starts, as words."""
    arrays = letters.groupBy("string").agg(F.array_sort(F.collect_list(F.struct("offset", "letter", "word", "words"))).alias("s"))
    arrays = arrays.select("string", F.transform("s", lambda x: x["letter"]).alias("l"), F.transform("s", lambda x: x["word"] + x["words"]).alias("e"))
    both = pairs.join(arrays, "string").join(arrays.select(F.col("string").alias("p_string"), F.col("l").alias("p_l")), "p_string")

    def run(batches):
        for batch in batches:
            rows = []
            columns = [batch.column(c).to_pylist() for c in ("offset", "doc_id", "word", "p_offset", "p_doc_id", "p_word")]
            lists = [(batch.column(c).offsets.to_numpy(), batch.column(c).values.to_numpy()) for c in ("l", "e", "p_l")]
            for k, (o, doc, word, po, pdoc, pword) in enumerate(zip(*columns)):
                x, e, y = (v[at[k] : at[k + 1]] for at, v in lists)
                m = min(len(x) - o, len(y) - po)
                differ = np.flatnonzero(x[o : o + m] != y[po : po + m])
                m = int(differ[0]) if len(differ) else m
                if m and (words := int(e[o + m - 1]) - word) >= least:
                    rows.append((doc, word, words, pdoc, pword))
                    rows.append((pdoc, pword, words, doc, word))
            names = [f.split()[0] for f in SCHEMA.split(", ")]
            kinds = [pa.int64(), pa.int32(), pa.int32(), pa.int64(), pa.int32()]
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows) if rows else [()] * 5, kinds)], names=names)

    return both.select("offset", "doc_id", "word", "p_offset", "p_doc_id", "p_word", "l", "e", "p_l").mapInArrow(run, SCHEMA).distinct()


def op9_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return passages(spark.read.parquet(f"{sf_dir}/documents.parquet"))


QUERIES = {"op9_suffix_dedup": op9_suffix_dedup}
ORACLE: dict[str, str] = {}
