"""Personal data by a semi-Markov conditional random field.

A text's islands are the longest runs of words with a digit or an at sign, of the letter groups that may follow an IBAN's
head, and of values that a key word and a sign announce. They are cut into atoms: runs of letters and digits, runs
of white space, single other characters. A segmentation of an island puts every atom outside (score 0) or in a segment of
up to `MOST_ATOMS` atoms with a type; a segment scores by features of the whole span, which see both boundaries. Dynamic
programming finds the segmentation of the highest total, so boundaries and types are chosen together. What lies between
islands fits no shape: only an IBAN reaches over words without a digit, and only an announced value needs neither digit nor
at sign. Features see the text around an island, but no segment leaves it.

Weights maximise the conditional likelihood of islands made by `examples`, with decoys such as versions, amounts, dates and
plain numbers; they are trained where they are first needed and depend on nothing but this module.
"""

from __future__ import annotations

import math
import random
import re
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from edgejoin.llm.text import small_batches

KINDS = ("EMAIL", "PHONE", "IP", "CARD", "SSN", "IBAN", "SECRET")
MOST_ATOMS = 24
MOST_CHARS = 254
SCHEMA = "doc_id bigint, start int, end int, kind string, score double"

_ISLAND = re.compile(r"(?<!\S)[^\s\d@]*+[\d@]\S*+(?:[^\S\n]++[^\s\d@]*+[\d@]\S*+)*+")
_ATOM = re.compile(r"[^\W_]+|\s+|[\W_]", re.UNICODE)
_TRIGGER = re.compile(r"[\d@]")
_CONTEXT = re.compile(r"(password|passwd|pwd|secret|token|api_?key|apikey|auth|credential|private)\w*[\"']?\s*[=:]?\s*[\"']?$", re.I)
#: What announces a value without a digit: a key word by itself or before an underscore, and a sign, on one line.
_KEYED = re.compile(r"(?:passw(?:or)?d|pwd|secret|token|api_?key|auth|credentials?|private_?key)(?:_\w*)?[\"']?[^\S\n]*[=:][^\S\n]*[\"']?$", re.I)
_SIGN = re.compile(r"[=:][^\S\n]*[\"']?(?=[^\s=:\"'])")
_HEAD = re.compile(r"[A-Z]{2}\d{2}")
_REST = re.compile(r"\S*")
_WINDOW = 32
_SHAPES = {
    "email": re.compile(r"[\w.+%-]+@[^\W_](?:[\w-]*[^\W_])?(?:\.[^\W_](?:[\w-]*[^\W_])?)*\.[^\W\d_]{2,24}"),
    "phone": re.compile(r"(?:\+\d{1,3}[ .-]?)?(?:\(\d{2,4}\)[ .-]?|\d{2,4}[ .-])\d{3,4}[ .-]\d{3,4}"),
    "phone run": re.compile(r"\+\d{8,15}"),
    "phone groups": re.compile(r"\+\d{1,3}(?:[ .-]\d{2,4}){3,5}"),
    "ip": re.compile(r"(?:(?:25[0-5]|2[0-4]\d|1?\d?\d)\.){3}(?:25[0-5]|2[0-4]\d|1?\d?\d)"),
    "ssn": re.compile(r"(?!000|666|9)\d{3}-(?!00)\d\d-(?!0000)\d{4}"),
    "iban": re.compile(r"[A-Z]{2}\d{2}(?: ?[A-Z0-9]{4}){2,7}(?: ?[A-Z0-9]{1,4})?"),
    "upper key": re.compile(r"(?=[A-Z]*\d?)(?:AKIA|ASIA)[A-Z0-9]{16}"),
    "prefixed key": re.compile(r"(?:sk|pk|ghp|gho|xox[abp]|glpat)[-_][A-Za-z0-9_-]{16,}"),
    "hex": re.compile(r"(?=[0-9a-f]*[a-f])(?=[0-9a-f]*\d)[0-9a-f]{16,128}"),
    "mixed run": re.compile(r"(?=[A-Za-z0-9+/_-]*[a-z])(?=[A-Za-z0-9+/_-]*[A-Z])(?=[A-Za-z0-9+/_-]*\d)[A-Za-z0-9+/_-]{20,}={0,2}"),
    "word": re.compile(r"[^\s=:\"']{6,}"),
}
_GROUPED = re.compile(r"\d{13,19}|\d{4}([ -])\d{4}\1\d{4}\1\d{1,7}|\d{4}([ -])\d{6}\2\d{5}")


def luhn(digits: str) -> bool:
    total = 0
    for i, d in enumerate(reversed(digits)):
        x = int(d) * (1 + i % 2)
        total += x - 9 * (x > 9)
    return total % 10 == 0


def iban_sum(span: str) -> bool:
    """Whether the check digits hold: the head moved to the end and letters read as 10 to 35, the remainder by 97 is 1."""
    code = span.replace(" ", "")
    return int("".join(str(int(c, 36)) for c in code[4:] + code[:4])) % 97 == 1


def announced(text: str, start: int) -> bool:
    return text[max(0, start - _WINDOW) : start].rstrip(" \t\"'")[-1:] in ("=", ":") and _KEYED.search(text, max(0, start - _WINDOW), start) is not None


def islands(text: str) -> list[tuple[int, int]]:
    """Start and end of the parts of a text that are searched, in their order; none touch on one line."""
    spans = []
    for island in _ISLAND.finditer(text):
        start, end = island.span()
        for head in _HEAD.finditer(text, start, end):
            whole = _SHAPES["iban"].match(text, head.start())
            if whole and whole.end() > end:
                end = _REST.match(text, whole.end()).end()
        spans.append((start, end))
    spans += [(m.end(), _REST.match(text, m.end()).end()) for m in _SIGN.finditer(text) if announced(text, m.end())]
    out: list[tuple[int, int]] = []
    for start, end in sorted(spans):
        gap = text[out[-1][1] : start] if out else "\n"
        if not gap or gap.isspace() and "\n" not in gap:
            out[-1] = out[-1][0], max(out[-1][1], end)
        else:
            out.append((start, end))
    return out


def span_features(text: str, start: int, end: int) -> tuple[str, ...]:
    """Names of the features of a candidate segment; none if no shape holds, and then it cannot be a segment."""
    span = text[start:end]
    found = [name for name, shape in _SHAPES.items() if shape.fullmatch(span)]
    if _GROUPED.fullmatch(span):
        digits = re.sub(r"\D", "", span)
        if digits.isascii():
            found.append("card luhn" if luhn(digits) else "card length")
            if digits[0] in "3456" and len(digits) in (14, 15, 16):
                found.append("card issuer")
    if not found:
        return ()
    bare = not _TRIGGER.search(span)
    if bare and not announced(text, start):
        return ()
    if "iban" in found:
        found.append("iban sum" if span.isascii() and iban_sum(span) else "iban no sum")
        found.append("iban letters" if any(c.isalpha() for c in span[4:]) else "iban digits")
        if re.search(r"[A-Z]\W*[A-Z]{4}(?![A-Z])", span[4:]):
            found.append("iban words")
    before, after = text[start - 1 : start], text[end : end + 1]
    keyed = bool(_CONTEXT.search(text[max(0, start - _WINDOW) : start]))
    if found == ["word"] and not keyed:
        return ()
    if before and (before.isalnum() or before in "._+@-/" and "email" not in found):
        found.append("grows left")
    if after and (after.isalnum() or after == "@" or after in ".-" and text[end + 1 : end + 2].isalnum()):
        found.append("grows right")
    if after and after in " -" and text[end + 1 : end + 2].isdigit():
        found.append("number right")
    found.append("keyed" if keyed else "not keyed")
    if "word" in found and keyed:
        end_of = "ends" if not after.strip() or after in "\"'" else "goes on" if after in "!?$&*~^" else "stops"
        code = after in ("(", "[", ".") or any(c in "()[]{}<>.,;$" for c in span)
        found.append(f"{'bare' if bare else 'mixed'} {'code' if bare and code else 'word'} {end_of}")
    if before in ("\"", "'") and after == before:
        found.append("quoted")
    found.append(f"digits {int(4 * sum(c.isdigit() for c in span) / len(span))}")
    found.append(f"length {min(6, len(span).bit_length())}")
    return tuple(found)


def candidates(text: str, atoms: list[tuple[int, int]]) -> list[tuple[int, int, tuple[str, ...]]]:
    """First atom, atom after the last, and features of every candidate segment."""
    out = []
    kinds = [0 if text[a].isspace() else 1 if text[a].isalnum() else 2 for a, _ in atoms]
    for i, (start, _) in enumerate(atoms):
        bare = announced(text, start)
        if kinds[i] == 0 or kinds[i] == 2 and text[start] not in "+(._%-":
            continue
        for j in range(i + 1, min(len(atoms), i + MOST_ATOMS) + 1):
            end = atoms[j - 1][1]
            if end - start > MOST_CHARS:
                break
            if kinds[j - 1] == 0 or kinds[j - 1] == 2 and text[end - 1] not in "=_-" or end - start < 6 or not bare and not _TRIGGER.search(text, start, end):
                continue
            found = span_features(text, start, end)
            if found:
                out.append((i, j, found))
    return out


def _random_text(rng: random.Random, n: int) -> str:
    return "".join(rng.choice("abcdefghijklmnopqrstuvwxyzéüñ") for _ in range(n))


def _capitals(rng: random.Random, n: int) -> str:
    return "".join(rng.choice("ABCDEFGHIJKLMNOPQRSTUVWXYZ") for _ in range(n))


def _entity(rng: random.Random, kind: str) -> tuple[str, str, str]:
    """What stands before, the entity, and what stands after."""
    d = lambda n: "".join(rng.choice("0123456789") for _ in range(n))
    w = lambda: "".join(rng.choice("abcdefghijklmnopqrstuvwxyz") for _ in range(rng.randint(3, 8)))
    if kind == "EMAIL":
        local = rng.choice([w(), f"{w()}.{w()}", f"{w()}.{d(2)}", f"{w()}{d(2)}", f"{w()}_{w()}", f"{w()}+{w()}"])
        return "", f"{local}@{rng.choice([w(), w() + d(1), w() + '.' + w()])}.{rng.choice(['com', 'org', 'net', 'de', 'fr', 'es', 'io', 'co.uk'])}", ""
    if kind == "PHONE":
        return "", rng.choice([f"+{d(1)} ({d(3)}) {d(3)}-{d(4)}", f"({d(3)}) {d(3)}-{d(4)}", f"{d(3)}-{d(3)}-{d(4)}", f"+{d(2)} {d(3)} {d(3)} {d(4)}", f"+{d(11)}", f"+{d(2)} {d(2)} {d(2)} {d(2)} {d(2)}", f"{d(3)}.{d(3)}.{d(4)}"]), ""
    if kind == "IP":
        return "", ".".join(str(rng.randint(0, 255)) for _ in range(4)), ""
    if kind == "CARD":
        first = rng.choice("3456") + d(14)
        number = next(first + c for c in "0123456789" if luhn(first + c)) if rng.random() < 0.5 else rng.choice("3456") + d(15)
        return "", number if rng.random() < 0.7 else rng.choice(" -").join(number[i : i + 4] for i in range(0, 16, 4)), ""
    if kind == "SSN":
        return "", f"{rng.randint(100, 665)}-{rng.randint(10, 99)}-{rng.randint(1000, 9999)}", ""
    if kind == "IBAN":
        land, bank, body = rng.choice(["DE", "FR", "GB", "ES", "NL"]), _capitals(rng, 4) if rng.random() < 0.4 else "", d(rng.choice([10, 14, 18, 20]))
        digits = next(c for c in (f"{k:02d}" for k in range(2, 99)) if iban_sum(land + c + bank + body)) if rng.random() < 0.5 else d(2)
        code = land + digits + (bank or d(4)) + body
        return "", " ".join(code[k : k + 4] for k in range(0, len(code), 4)) if rng.random() < 0.5 else code, ""
    h = lambda n: "".join(rng.choice("0123456789abcdef") for _ in range(n - 2)) + rng.choice("abcdef") + d(1)
    made = rng.randint(0, 6)
    if made == 0:
        return rng.choice(["", "key "]), "AKIA" + "".join(rng.choice("ABCDEFGHIJKLMNOPQRSTUVWXYZ0123456789") for _ in range(15)) + d(1), ""
    if made == 1:
        return rng.choice(["password=", "secret=", "token: ", "api_key=", "pwd: "]), h(rng.choice([18, 20, 32])), ""
    if made == 2:
        return rng.choice(["api_key = \"", "token: \"", "\""]), h(40), "\""
    if made == 3:
        return "", rng.choice(["sk-", "ghp_", "pk_"]) + "".join(rng.choice("abcdefABCDEF0123456789XYZxyz") for _ in range(28)) + d(1), ""
    if made == 4:
        return rng.choice(["password=", "passwd: ", "password = ", "pwd : ", "secret = \""]), rng.choice([w() + d(4) + "!" + w(), w().title() + d(rng.randint(1, 3)) + rng.choice(["", "!", "!" + w()[:2]])]).ljust(6, "x"), ""
    if made == 5:
        return rng.choice(["password = ", "token = ", "api_key = ", "auth_token : "]), h(rng.choice([12, 18, 32])), ""
    return rng.choice(["password=", "passwd: ", "pwd = ", "secret_key=", "token: \"", "auth="]), rng.choice([w() + w(), w() + "-" + w(), w() + "!" + w(), _capitals(rng, 8)]).ljust(6, "x"), ""


def _decoy(rng: random.Random) -> str:
    d = lambda n: "".join(rng.choice("0123456789") for _ in range(n))
    return rng.choice([
        d(rng.randint(1, 6)), f"{d(1)}.{d(1)}.", f"{d(1)}.{d(2)}.{d(1)}", f"v{d(1)}.{d(1)}.{d(3)}", f"20{d(2)}-{rng.randint(10, 12)}-{rng.randint(10, 28)}", f"{d(2)}:{d(2)}:{d(2)}",
        f"${d(3)}.{d(2)}", f"{d(1)},{d(3)},{d(3)}", f"{d(2)}%", f"#{d(4)}", f"{_random_text(rng, 5)}{d(2)}", f"{d(10)}", f"{d(22)}", f"{rng.randint(256, 999)}.{d(3)}.{d(3)}.{d(3)}",
        f"{d(2)}/{d(2)}/20{d(2)}", f"{d(3)}-{d(2)}", f"@{_random_text(rng, 6)}", f"{d(1)}.{d(1)}.{d(1)}.{d(1)}.{d(1)}", f"{d(4)}-{d(4)}", f"ISBN{d(9)}", f"{d(8)}",
        f"{_capitals(rng, 2)}{d(2)} {_capitals(rng, 4)} {_capitals(rng, 4)}", f"{_capitals(rng, 2)}{d(2)} {_capitals(rng, 4)} {d(4)} {_capitals(rng, 4)}", f"token = {_random_text(rng, 6)}({d(1)})", f"token = {_random_text(rng, 5)}.{_random_text(rng, 4)}()", f"secret: {_random_text(rng, 4)}.{_random_text(rng, 5)}",
    ])


def examples(n: int, seed: int = 7) -> list[tuple[str, list[tuple[int, int, str]]]]:
    """Island texts with their true segments."""
    rng = random.Random(seed)
    out = []
    for _ in range(n):
        text, truth = "", []
        for k in range(rng.randint(1, 3)):
            text += " " * (k > 0)
            if rng.random() < 0.6:
                kind = rng.choice(KINDS)
                before, entity, after = _entity(rng, kind)
                truth.append((len(text) + len(before), len(text) + len(before) + len(entity), kind))
                text += before + entity + after + rng.choice(["", "", "", ".", ",", ")", "###", "%%%"])
            else:
                text += _decoy(rng)
        out.append((text, truth))
    return out


def atoms_of(text: str, start: int = 0, end: int | None = None) -> list[tuple[int, int]]:
    return [m.span() for m in _ATOM.finditer(text, start, len(text) if end is None else end)]


class SemiCrf:
    def __init__(self, weights: dict[tuple[str, str], float]):
        self.weights = weights
        names: dict[str, list[float]] = {}
        for (name, kind), w in weights.items():
            names.setdefault(name, [0.0] * len(KINDS))[KINDS.index(kind)] = w
        self.rows = names

    def scores(self, found: tuple[str, ...]) -> list[float]:
        rows = [self.rows[f] for f in ("bias", *found) if f in self.rows]
        return [sum(column) for column in zip(*rows)] if rows else [0.0] * len(KINDS)

    def best(self, text: str, start: int = 0, end: int | None = None) -> list[tuple[int, int, str, float]]:
        """Segments of the best segmentation of the island from start to end: start, end, type, score."""
        atoms = atoms_of(text, start, end)
        ending: dict[int, list[tuple[int, float, int]]] = {}
        for i, j, found in candidates(text, atoms):
            scores = self.scores(found)
            k = max(range(len(KINDS)), key=scores.__getitem__)
            if scores[k] > 0:
                ending.setdefault(j, []).append((i, scores[k], k))
        value, back = [0.0] * (len(atoms) + 1), [None] * (len(atoms) + 1)
        for j in range(1, len(atoms) + 1):
            value[j] = value[j - 1]
            for i, score, k in ending.get(j, ()):
                if value[i] + score > value[j]:
                    value[j], back[j] = value[i] + score, (i, score, k)
        out, j = [], len(atoms)
        while j:
            if back[j] is None:
                j -= 1
            else:
                i, score, k = back[j]
                out.append((atoms[i][0], atoms[j - 1][1], KINDS[k], score))
                j = i
        return out[::-1]

    def find(self, text: str) -> list[tuple[int, int, str, float]]:
        """Segments of a whole text. An island's context is the text around it."""
        return [segment for start, end in islands(text) for segment in self.best(text, start, end)]


@lru_cache(maxsize=1)
def trained(n: int = 1500, rounds: int = 60, rate: float = 0.3, decay: float = 2e-4) -> SemiCrf:
    """Weights by gradient ascent on the mean log-likelihood, with the partition function by the forward and backward sums."""
    names: dict[str, int] = {"bias": 0}
    data = []
    for text, truth in examples(n):
        atoms = atoms_of(text)
        spans = candidates(text, atoms)
        gold = {(a, b): KINDS.index(k) for a, b, k in truth}
        for _, _, found in spans:
            for f in found:
                names.setdefault(f, len(names))
        rows = [(i, j, np.array([0, *(names[f] for f in found)]), gold.get((atoms[i][0], atoms[j - 1][1]), -1)) for i, j, found in spans]
        if rows:
            data.append((len(atoms), rows))
    w = np.zeros((len(names), len(KINDS)))
    m, v = np.zeros_like(w), np.zeros_like(w)
    features = [r[2] for _, rows in data for r in rows]
    flat, owner = np.concatenate(features), np.repeat(np.arange(len(features)), [len(f) for f in features])
    gold = np.array([r[3] for _, rows in data for r in rows])
    for step in range(1, rounds + 1):
        scores = np.zeros((len(features), len(KINDS)))
        np.add.at(scores, owner, w[flat])
        mass = np.exp(np.clip(scores, -30, 30))
        sums = mass.sum(1)
        share = np.zeros(len(features))
        at = 0
        for size, rows in data:
            forward, backward = [0.0] * (size + 1), [0.0] * (size + 1)
            ends: dict[int, list[tuple[int, float]]] = {}
            starts: dict[int, list[tuple[int, float]]] = {}
            for k, (i, j, _, _) in enumerate(rows):
                ends.setdefault(j, []).append((i, sums[at + k]))
                starts.setdefault(i, []).append((j, sums[at + k]))
            forward[0] = backward[size] = 1.0
            for j in range(1, size + 1):
                forward[j] = forward[j - 1] + sum(forward[i] * x for i, x in ends.get(j, ()))
            for i in range(size - 1, -1, -1):
                backward[i] = backward[i + 1] + sum(backward[j] * x for j, x in starts.get(i, ()))
            for k, (i, j, _, _) in enumerate(rows):
                share[at + k] = forward[i] * backward[j] / forward[size]
            at += len(rows)
        slope = -mass * share[:, None]
        slope[gold >= 0, gold[gold >= 0]] += 1
        g = np.zeros_like(w)
        np.add.at(g, flat, slope[owner])
        g = g / len(data) - decay * w
        m = 0.9 * m + 0.1 * g
        v = 0.99 * v + 0.01 * g * g
        w += rate * (m / (1 - 0.9**step)) / (np.sqrt(v / (1 - 0.99**step)) + 1e-8)
    return SemiCrf({(name, kind): float(w[i, k]) for name, i in names.items() for k, kind in enumerate(KINDS) if math.fabs(w[i, k]) > 1e-12})


@lru_cache(maxsize=1)
def _loaded(weights: tuple) -> SemiCrf:
    return SemiCrf(dict(weights))


def find_pii(docs: DataFrame) -> DataFrame:
    """doc_id, start, end (characters, end exclusive), kind and score of every segment found.

    Null and empty texts have none; repeated rows give repeated rows; a null doc_id stays null.
    """
    small_batches(docs.sparkSession)
    weights = tuple(trained().weights.items())

    def run(batches):
        model = _loaded(weights)
        for batch in batches:
            ids, rows = [], []
            for key, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                for row in model.find(text) if text else ():
                    ids.append(key)
                    rows.append(row)
            a, b, kind, score = zip(*rows) if rows else ((), (), (), ())
            yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), pa.array(a, pa.int32()), pa.array(b, pa.int32()), pa.array(kind, pa.string()), pa.array(score, pa.float64())], names=["doc_id", "start", "end", "kind", "score"])

    return docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(run, SCHEMA)


def masked(text: str, spans: list[tuple[int, int, str, float]]) -> str:
    out, at = [], 0
    for a, b, kind, _ in spans:
        out += [text[at:a], f"[{kind}]"]
        at = b
    return "".join([*out, text[at:]])


def op7_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    return find_pii(spark.read.parquet(f"{sf_dir}/documents.parquet"))


def stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """docs with every segment found replaced by its type in brackets, and n_chars, where there is one, counted anew."""
    small_batches(spark)
    weights = tuple(trained().weights.items())

    @F.pandas_udf("string")
    def clean(texts):
        model = _loaded(weights)
        return texts.map(lambda t: masked(t, model.find(t)) if t else t)

    out = docs.withColumn("text", clean(F.col("text").cast("string")))
    return out.withColumn("n_chars", F.length("text").cast(docs.schema["n_chars"].dataType)) if "n_chars" in docs.columns else out


QUERIES = {"op7_pii": op7_pii}
ORACLE: dict[str, str] = {}
