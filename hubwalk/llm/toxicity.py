"""Toxicity by a weighted lexicon.

Texts are folded first: compatibility forms, case, marks, look-alike letters of other scripts and digits or signs that stand
for letters all become one skeleton, so that disguised spellings meet the plain one.  An Aho-Corasick automaton finds the
lexicon's terms at word borders; those inside an exception phrase do not count.  Weights are summed, normalised by the
length of the text, and turned into a probability.

Learning uses a bounded sample of labelled rows (``per_class`` of either label, by a hash of the id).  A term, a word's
skeleton or its beginning, enters the lexicon if rows of label 1 prevail among the rows that have it in both halves of the
sample; its weight is the smoothed log ratio of its frequencies.  Exception phrases are learned beside it: a term with the word
before or after it, where rows of label 0 prevail; a short table of common phrases is always there.  The last step is a
logistic curve over the normalised sum.

Defined results: null and empty texts score like a text without any term, which is always under 0.5; without both labels in
the sample, or without a term that qualifies, nothing is learned and every score is 0; rows are neither dropped nor merged; several labels of one id are used as they are; other
columns are not looked at.
"""

from __future__ import annotations

import math
import unicodedata
import uuid
from collections import Counter
from collections.abc import Iterator

import ahocorasick
import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Memo, crc_mod, drop_saved, held, saved

PER_CLASS, MAX_TERMS, MIN_EACH, MIN_RATIO, MIN_CHARS = (6000, 12000), 5000, 2, 10.0, 3
#: Bytes that a worker may keep for skeletons of words met before.
MEMO_ROOM = 32 << 20
PREVAIL, CHANCE, WIDER = 0.8, 1e-6, 1.2
#: A phrase is an exception if so many rows of label 0 have it and no more than a tenth of its rows are of label 1.
EXCEPTION_ROWS, EXCEPTION_SHARE = 3, 0.1
STEMS = (5, 6, 7)
HELD_OUT = (5, 0)
#: Letters that look alike, digits and signs read as letters.  ``l`` and ``i`` share a skeleton, as 1 is either.
LOOKS = {"а": "a", "е": "e", "о": "o", "р": "p", "с": "c", "х": "x", "у": "y", "і": "i", "ј": "j", "ѕ": "s", "к": "k", "м": "m", "т": "t", "в": "b", "н": "h", "ԁ": "d", "ո": "n", "α": "a", "β": "b", "ε": "e", "η": "n", "ι": "i", "κ": "k", "ν": "v", "ο": "o", "ρ": "p", "τ": "t", "υ": "u", "χ": "x", "ı": "i", "ⅼ": "i", "ɡ": "g", "ɑ": "a", "ℓ": "i", "0": "o", "1": "i", "3": "e", "4": "a", "5": "s", "7": "t", "8": "b", "9": "g", "@": "a", "$": "s", "!": "i", "|": "i", "l": "i"}
HIDDEN = "­​‌‍⁠﻿"
EXCEPTIONS = ("clown fish", "trash can", "trash bin", "sore loser", "not stupid", "not an idiot", "not worthless")
WORDS = regex.compile(r"[\w@$!|­​‌‍⁠﻿\p{M}]+")
_TABLE = str.maketrans({**LOOKS, **dict.fromkeys(HIDDEN, "")})


def fold_word(word: str) -> str:
    """The skeleton of a word; signs at its ends are punctuation, inside it letters."""
    word = word.strip("!|@") or word
    if not word.isascii():
        word = "".join(c for c in unicodedata.normalize("NFKD", word) if not unicodedata.combining(c))
    return word.lower().translate(_TABLE)


def fold(text: str, memo: Memo | None = None) -> str:
    """The skeletons of a text's words with single blanks between and around."""
    memo = memo or Memo(MEMO_ROOM)
    new, old, out = memo.new, memo.old, [""]
    for w in WORDS.findall(text):
        x = new.get(w)
        if x is None:
            x = old.get(w)
            if x is None:
                x = fold_word(w)
            if len(w) <= 48:
                memo.put(w, x)
                new, old = memo.new, memo.old
        out.append(x)
    return " ".join([*out, ""])


class Lexicon:
    """Terms with weights: ``word`` matches whole words, ``word*`` their beginnings; and the curve over the normalised sum."""

    def __init__(self, terms: dict[str, float], exceptions: tuple[str, ...] = EXCEPTIONS, slope: float = 0.0, shift: float = -math.inf):
        self.terms, self.exceptions, self.slope, self.shift = terms, exceptions, slope, shift

    def parts(self) -> tuple:
        return self.terms, self.exceptions, self.slope, self.shift

    def ready(self) -> Lexicon:
        self.memo, self.automaton = Memo(MEMO_ROOM), ahocorasick.Automaton()
        found: dict[str, list] = {}
        for t, w in self.terms.items():
            found.setdefault(f" {t[:-1]}" if t.endswith("*") else f" {t} ", []).append(w)
        for e in self.exceptions:
            found.setdefault(fold(e, self.memo), []).append(None)
        for k, ws in found.items():
            self.automaton.add_word(k, (len(k.rstrip()), k.endswith(" "), ws))
        if found:
            self.automaton.make_automaton()
        return self

    def matches(self, folded: str) -> dict[int, float]:
        """Largest weight by place of the blank before the word, without words inside an exception phrase."""
        best: dict[int, float] = {}
        safe: list[tuple[int, int]] = []
        if len(self.automaton):
            for end, (size, whole, weights) in self.automaton.iter(folded):
                start = end - whole - size + 1  # of the blank before the term
                for w in weights:
                    if w is None:
                        safe.append((start, start + size))
                    elif w > best.get(start, 0.0):
                        best[start] = w
        return {s: w for s, w in best.items() if not any(a <= s < b for a, b in safe)} if safe else best

    def load(self, text: str | None) -> tuple[float, int]:
        """Sum of weights (of one word the largest) and number of words."""
        folded = fold(text or "", self.memo)
        return sum(self.matches(folded).values()), folded.count(" ") - 1

    def phrases(self, text: str | None) -> set[str]:
        """Every counted word with the word before it and with the word after it."""
        folded = fold(text or "", self.memo)
        out: set[str] = set()
        for start in self.matches(folded):
            end = folded.index(" ", start + 1)
            out |= {folded[folded.rfind(" ", 0, start) + 1 : end], folded[start + 1 : folded.find(" ", end + 1)]}
        return {p for p in out if " " in p.strip()}

    def measure(self, text: str | None) -> float:
        total, n = self.load(text)
        return total / math.log2(4 + max(n, 0))

    def score(self, text: str | None) -> float:
        if self.shift == -math.inf:
            return 0.0
        return 1 / (1 + math.exp(-max(-40.0, min(40.0, self.slope * self.measure(text) + self.shift))))


def candidates(folded: str) -> set[str]:
    words = {w for w in folded.split() if len(w) >= MIN_CHARS}
    return words | {w[:k] + "*" for w in words for k in STEMS if len(w) > k}


def learn(labelled: DataFrame, text: str = "text", label: str = "toxic") -> Lexicon:
    """Fits the lexicon on all rows given, with a text and a label 0 or 1; see :func:`labelled_sample`."""
    spark = labelled.sparkSession
    sample = labelled.filter(F.col(label).isin(0, 1)).select(F.col(label).cast("int").alias("label"), F.col(text).alias("text"), F.pmod(F.xxhash64(text), F.lit(2)).cast("int").alias("half"))

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total: Counter = Counter()  # of a bounded sample
        memo = Memo(MEMO_ROOM)
        for batch in batches:
            for y, t, h in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                total.update((c, y, h) for c in candidates(fold(t or "", memo)))
                total[("", y, h)] += 1
        keys = list(total)
        yield pa.RecordBatch.from_arrays([pa.array([k[0] for k in keys], pa.string()), pa.array([k[1] for k in keys], pa.int32()), pa.array([k[2] for k in keys], pa.int32()), pa.array([total[k] for k in keys], pa.int64())], names=["term", "label", "half", "n"])

    cell = lambda y, h: F.sum(F.when((F.col("label") == y) & (F.col("half") == h), F.col("n")).otherwise(0)).alias(f"n{y}{h}")
    counts = sample.mapInArrow(count, "term string, label int, half int, n long").groupBy("term").agg(*[cell(y, h) for y in (0, 1) for h in (0, 1)])
    counts = counts.withColumn("all1", F.col("n10") + F.col("n11"))
    sums = counts.filter("term = ''").collect()
    n1, n0 = (sums[0]["all1"], sums[0]["n00"] + sums[0]["n01"]) if sums else (0, 0)
    if not n1 or not n0:
        return Lexicon({})
    least = math.ceil(math.log(CHANCE) / math.log(max(1e-3, n1 / (n1 + n0))))  # fewer could be of label 1 by chance
    good = F.col("all1") >= max(least, 2 * MIN_EACH)
    for h in (0, 1):
        good = good & (F.col(f"n1{h}") >= MIN_EACH) & (F.col(f"n1{h}") >= PREVAIL * (F.col(f"n0{h}") + F.col(f"n1{h}")))
    terms, found = {}, counts.filter((F.col("term") != "") & good).orderBy(F.col("all1").desc(), "term").limit(MAX_TERMS).collect()
    uses = {r["term"]: r["all1"] for r in found}
    for r in found:
        if r["term"].endswith("*") and any(r["all1"] < WIDER * n for t, n in uses.items() if t != r["term"] and t.startswith(r["term"][:-1])):
            continue  # hardly more than one word or longer beginning has
        ratio = ((r["all1"] + 0.5) / (n1 + 1)) / ((r["n00"] + r["n01"] + 0.5) / (n0 + 1))
        if ratio >= MIN_RATIO:
            terms[r["term"]] = math.log(ratio)
    if not terms:
        return Lexicon({})
    own = Lexicon(terms)
    own.exceptions += learned_exceptions(sample, own)
    given, key = spark.sparkContext.broadcast(own.parts()), uuid.uuid4().hex  # MAX_TERMS terms at most

    def measured(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        use = held(key, lambda: Lexicon(*given.value).ready())
        for batch in batches:
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([round(use.measure(t.as_py()), 2) for t in batch.column(1)], pa.float64())], names=["label", "x"])

    points = sample.select("label", "text").mapInArrow(measured, "label int, x double").groupBy("label", "x").agg(F.count(F.lit(1)).alias("n")).toPandas()
    slope, shift = logistic(points["x"].to_numpy(float), points["label"].to_numpy(float), points["n"].to_numpy(float))
    own.slope, own.shift = slope, min(shift, -0.1)
    return own


def learned_exceptions(sample: DataFrame, lexicon: Lexicon) -> tuple[str, ...]:
    """Phrases around the lexicon's terms in which a term does not speak for label 1; ``MAX_TERMS`` at most."""
    given, key = sample.sparkSession.sparkContext.broadcast(lexicon.parts()), uuid.uuid4().hex  # MAX_TERMS terms at most

    def around(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        use = held(key, lambda: Lexicon(*given.value).ready())
        for batch in batches:
            pairs = [(p, y) for y, t in zip(batch.column(0).to_pylist(), batch.column(1), strict=True) for p in sorted(use.phrases(t.as_py()))]
            yield pa.RecordBatch.from_arrays([pa.array([p for p, _ in pairs], pa.string()), pa.array([y for _, y in pairs], pa.int32())], names=["phrase", "label"])

    one = F.sum("label")
    counts = sample.select("label", "text").mapInArrow(around, "phrase string, label int").groupBy("phrase").agg(F.count(F.lit(1)).alias("n"), one.alias("n1"))
    safe = counts.filter((F.col("n") - F.col("n1") >= EXCEPTION_ROWS) & (F.col("n1") <= EXCEPTION_SHARE * F.col("n")))
    return tuple(r["phrase"] for r in safe.orderBy(F.col("n").desc(), "phrase").limit(MAX_TERMS).collect())


def logistic(x: np.ndarray, y: np.ndarray, n: np.ndarray, ridge: float = 0.01) -> tuple[float, float]:
    """Slope and shift by Newton steps, classes of equal total weight, a small penalty on the slope."""
    n = n / np.where(y == 1, n[y == 1].sum(), n[y == 0].sum())
    slope = shift = 0.0
    for _ in range(60):
        p = 1 / (1 + np.exp(-np.clip(slope * x + shift, -40, 40)))
        g = np.array([(n * (y - p) * x).sum() - ridge * slope, (n * (y - p)).sum()])
        v = n * p * (1 - p)
        h = np.array([[(v * x * x).sum() + ridge, (v * x).sum()], [(v * x).sum(), v.sum() + 1e-6]])
        d = np.clip(np.linalg.solve(h, g), -2, 2)
        slope, shift = slope + d[0], shift + d[1]
    return float(slope), float(shift)


def rate(docs: DataFrame, lexicon: Lexicon, text: str = "text", keep: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """Per row: the kept columns, score and predicted."""
    given, key = docs.sparkSession.sparkContext.broadcast(lexicon.parts()), uuid.uuid4().hex
    names = [c for c in keep if c not in ("score", "predicted")]
    rows = docs.select(*names, F.col(text).alias("__text"))
    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in rows.schema if f.name != "__text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = held(key, lambda: Lexicon(*given.value).ready())
        for batch in batches:
            found = np.array([own.score(x.as_py()) for x in batch.column(batch.num_columns - 1)], float)
            yield pa.RecordBatch.from_arrays([*batch.columns[:-1], pa.array(found, pa.float64()), pa.array((found >= 0.5).astype(np.int32), pa.int32())], names=[*names, "score", "predicted"])

    return rows.mapInArrow(run, f"{schema}, score double, predicted int")


def labelled_sample(docs: DataFrame, labels: DataFrame, per_class: tuple[int, int] = PER_CLASS) -> DataFrame:
    """Documents with labels that may be learned from: about ``per_class`` rows of label 1 and 0, by a hash of the id.

    The drawn labels number no more than that by construction, so they are broadcast."""
    own = labels.select(F.col("doc_id").alias("__id"), F.col("toxic").cast("int").alias("toxic")).filter(F.col("toxic").isin(0, 1) & F.col("__id").isNotNull() & (crc_mod(F.col("__id"), HELD_OUT[0]) != HELD_OUT[1]))
    sizes = {r["toxic"]: r["n"] for r in own.groupBy("toxic").agg(F.count(F.lit(1)).alias("n")).collect()}
    part = [math.ceil(1e6 * min(1.0, per_class[1 - k] / max(1, sizes.get(k, 0)))) for k in (0, 1)]
    drawn = own.filter(F.pmod(F.xxhash64("__id"), F.lit(1_000_000)) < F.when(F.col("toxic") == 1, part[1]).otherwise(part[0]))
    return docs.select("doc_id", "text").join(F.broadcast(drawn), F.col("doc_id") == F.col("__id")).select("doc_id", "text", "toxic")


def learned(docs: DataFrame, labels: DataFrame, per_class: tuple[int, int] = PER_CLASS) -> Lexicon:
    """The lexicon of the labelled sample, which is written once and read for each step of learning."""
    sample = saved(labelled_sample(docs, labels, per_class), "toxsample")
    lexicon = learn(sample)
    drop_saved(sample)
    return lexicon


def held_out_report(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """Learns from the labelled rows that are not held out and scores every row."""
    rows = docs.select("doc_id", "text", (crc_mod(F.col("doc_id"), HELD_OUT[0]) == HELD_OUT[1]).alias("held_out"))
    return rate(rows, learned(docs, labels), keep=("doc_id", "held_out"))


def accepted(docs: DataFrame, lexicon: Lexicon) -> DataFrame:
    """``docs`` without the rows predicted toxic, columns as they were."""
    names = docs.columns
    given, key = docs.sparkSession.sparkContext.broadcast(lexicon.parts()), uuid.uuid4().hex
    at = names.index("text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = held(key, lambda: Lexicon(*given.value).ready())
        for batch in batches:
            yield batch.filter(pa.array([own.score(x.as_py()) < 0.5 for x in batch.column(at)], pa.bool_()))

    return docs.mapInArrow(run, docs.schema)
