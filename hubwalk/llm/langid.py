"""Language of a text by unigram piece models whose segmentations are summed over.

Pieces are those of a fixed public vocabulary; only their probabilities are learned, per language, by expectation
maximisation.  The probability of a word is the sum over all ways to cut it into pieces, found by a forward pass; pieces of
this vocabulary do not reach over a word's border, so a text's likelihood is the product of its words'.  A prediction is the
language of the largest posterior, which is also the score.

Learning uses a bounded sample: about ``per_lang`` rows of each language, taken by a hash of the id (all rows of a
rare language).  Class priors count all rows that may be learned from.

Defined results: ``und`` and score 0 for a null text or one without a letter; ties go to the first language by name; a table
without rows to learn from gives ``und`` everywhere; rows are neither dropped nor merged; other columns are not looked at.
"""

from __future__ import annotations

import math
import re
import uuid
from collections import Counter
from collections.abc import Iterator

import ahocorasick
import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import chunks, crc_mod, drop_saved, held, saved

PER_LANG, ROUNDS, SMOOTH, WORD_CHARS = 1200, 2, 0.1, 64
#: Bytes that a worker may keep for scores of words met before; an entry is a row of the table and a key.
MEMO_ROOM, KEY_BYTES = 64 << 20, 180
CHUNK_WORDS, CHUNK_BYTES = 8192, 1 << 20
WORDS = re.compile(r"[^\W\d_]+")
LETTER = regex.compile(r"\p{L}")
START = "▁"  # the vocabulary's mark of a word's beginning
WIDE = 1 << 10  # a piece is shorter than that
UNKNOWN = 1e-9  # of a character that no piece covers, in every language
HELD_OUT = (4, 2)  # modulus and remainder of the rows never learned from


class Pieces:
    """The vocabulary: number of each piece in lower case."""

    def __init__(self, path: str):
        import sentencepiece

        model = sentencepiece.SentencePieceProcessor(model_file=path)
        found = (model.id_to_piece(i) for i in range(model.get_piece_size()) if not (model.is_control(i) or model.is_unknown(i) or model.is_byte(i)))
        self.number: dict[str, int] = {}
        for p in found:
            if START not in p[1:]:
                self.number.setdefault(p.lower(), len(self.number))
        self.longest = max(map(len, self.number), default=1)
        self.automaton = ahocorasick.Automaton()
        for p, k in self.number.items():
            self.automaton.add_word(p, k * WIDE + len(p))
        self.automaton.make_automaton()

    def arcs(self, word: str) -> list[list[tuple[int, int]]]:
        """For each end in the marked word the (start, piece) pairs; piece -1 covers a character that none does."""
        text, number, longest = START + word, self.number, self.longest
        out: list[list[tuple[int, int]]] = []
        for end in range(1, len(text) + 1):
            here = [(s, k) for s in range(max(0, end - longest), end) if (k := number.get(text[s:end])) is not None]
            if not here or here[-1][0] != end - 1:
                here.append((end - 1, -1))
            out.append(here)
        return out


def pieces(path: str) -> Pieces:
    return held(("pieces", path), lambda: Pieces(path))


def words_of(text: str) -> list[str]:
    return [w if len(w) <= WORD_CHARS else w[k : k + WORD_CHARS] for w in WORDS.findall(text.lower()) for k in range(0, len(w), WORD_CHARS)]


def expected(own: Pieces, probs: np.ndarray | None, word: str, times: float, counts: np.ndarray) -> None:
    """Adds the expected uses of each piece in a word; without probabilities all pieces are as likely."""
    arcs = own.arcs(word)
    n, flat = len(arcs), 1.0 / len(own.number)
    p = lambda k: UNKNOWN if k < 0 else (flat if probs is None else probs[k])
    forward, backward = [1.0] + [0.0] * n, [0.0] * n + [1.0]
    for end, here in enumerate(arcs, 1):
        forward[end] = sum(forward[s] * p(k) for s, k in here)
    if forward[n] <= 0:
        return
    for end in range(n, 0, -1):
        b = backward[end]
        for s, k in arcs[end - 1]:
            x = p(k) * b
            if k >= 0:
                counts[k] += times * forward[s] * x / forward[n]
            backward[s] += x


class Model:
    """Languages, their log priors and a (piece, language) table of probabilities; scores words and texts."""

    def __init__(self, path: str, langs: list[str], prior: np.ndarray, probs: np.ndarray):
        self.path, self.langs, self.prior, self.probs = path, langs, prior, probs

    def parts(self) -> tuple:
        return self.path, self.langs, self.prior, self.probs

    def ready(self) -> Model:
        self.own = Pieces(self.path)
        self.rows = np.vstack([self.probs, np.full((1, len(self.langs)), UNKNOWN)])  # the last is of what no piece covers
        self.room = max(CHUNK_WORDS, MEMO_ROOM // (8 * len(self.langs) + KEY_BYTES))
        self.row_of: dict[str, int] = {}  # of the words met so far, in the table
        self.table = np.zeros((self.room, len(self.langs)))
        return self

    def words(self, words: list[str]) -> np.ndarray:
        """Log probability of each word (of ``WORD_CHARS`` characters at most) in each language: the forward pass of all of them, end by end."""
        found, sizes, widths = [], [], []
        for w in words:
            here = list(self.own.automaton.iter(START + w))
            found += here
            sizes.append(len(here))
            widths.append(len(w) + 1)
        arcs = np.fromiter((x for pair in found for x in pair), np.int64, 2 * len(found)).reshape(-1, 2)
        word, end = np.repeat(np.arange(len(words)), sizes), arcs[:, 0] + 1
        piece, length = arcs[:, 1] // WIDE, arcs[:, 1] % WIDE
        # a character without a piece of its own gets one
        wide = np.array(widths)
        lone = np.arange(wide.max() + 1)[None, :] <= wide[:, None]
        lone[:, 0] = False
        lone[word[length == 1], end[length == 1]] = False
        more, at = np.nonzero(lone)
        word, end = np.concatenate([word, more]), np.concatenate([end, at])
        start = np.concatenate([end[: len(piece)] - length, at - 1])
        piece = np.concatenate([piece, np.full(len(more), len(self.rows) - 1)])
        order = np.lexsort((word, end))
        word, start, piece = word[order], start[order], piece[order]
        cuts = np.searchsorted(end[order], np.arange(wide.max() + 2))
        forward = np.zeros((wide.max() + 1, len(words), len(self.langs)))
        forward[0] = 1.0
        for e in range(1, wide.max() + 1):
            part = slice(cuts[e], cuts[e + 1])
            w = word[part]
            first = np.flatnonzero(np.diff(w, prepend=-1))
            forward[e, w[first]] = np.add.reduceat(forward[start[part], w] * self.rows[piece[part]], first, axis=0)
        return np.log(np.maximum(forward[wide, np.arange(len(words))], 1e-304))

    def learn_words(self, words: list[str]) -> None:
        """Puts words that are not in the table yet into it; a longer word is scored in pieces of ``WORD_CHARS``."""
        for k in range(0, len(words), CHUNK_WORDS):
            part = words[k : k + CHUNK_WORDS]
            cut = [w[i : i + WORD_CHARS] for w in part for i in range(0, len(w), WORD_CHARS)]
            own = np.repeat(np.arange(len(part)), [-(-len(w) // WORD_CHARS) for w in part])
            low = len(self.row_of)
            self.row_of.update((w, low + i) for i, w in enumerate(part))
            self.table[low : low + len(part)] = 0
            for i in range(0, len(cut), CHUNK_WORDS):
                np.add.at(self.table, low + own[i : i + CHUNK_WORDS], self.words(cut[i : i + CHUNK_WORDS]))

    def predict(self, texts: list[str | None]) -> list[tuple[str, float]]:
        """Language and score of each text; the texts should hold some megabytes at most."""
        out, asked = [("und", 0.0)] * len(texts), {}
        for i, text in enumerate(texts):
            if text and self.langs and LETTER.search(text):
                asked[i] = Counter(WORDS.findall(text.lower()))
        for group in self._groups(asked):
            new = {w: None for _, part in group for w in part if w not in self.row_of}
            if len(self.row_of) + len(new) > self.room:
                self.row_of.clear()
                new = {w: None for _, part in group for w in part}
            self.learn_words(list(new))
            for i, part in group:
                at = [self.row_of[w] for w in part]
                asked[i] = (asked[i] if isinstance(asked[i], np.ndarray) else self.prior) + np.array(list(part.values()), float) @ self.table[at]
        for i, score in asked.items():
            score = score if isinstance(score, np.ndarray) else self.prior
            best = int(np.argmax(score))
            out[i] = self.langs[best], float(1 / np.exp(np.maximum(score - score[best], -700)).sum())
        return out

    def _groups(self, asked: dict[int, Counter]) -> Iterator[list[tuple[int, dict[str, int]]]]:
        """The words of texts, in groups that fit into the table."""
        group, held_words = [], 0
        for i, counted in list(asked.items()):
            rows = list(counted.items())
            for k in range(0, len(rows), self.room):
                part = dict(rows[k : k + self.room])
                if group and held_words + len(part) > self.room:
                    yield group
                    group, held_words = [], 0
                group.append((i, part))
                held_words += len(part)
        if group:
            yield group


def learn(docs: DataFrame, path: str, per_lang: int = PER_LANG, rounds: int = ROUNDS, text: str = "text", lang: str = "lang") -> Model:
    """Fits the probabilities on a bounded sample of the rows of ``docs`` whose language is not null."""
    spark = docs.sparkSession
    rows = docs.filter(F.col(lang).isNotNull() & F.col(text).isNotNull()).select(F.col(lang).alias("lang"), F.col(text).alias("text"), F.pmod(F.xxhash64("doc_id"), F.lit(1_000_000)).alias("draw"))
    sizes = {r["lang"]: r["n"] for r in rows.groupBy("lang").agg(F.count(F.lit(1)).alias("n")).collect()}
    langs = sorted(sizes)
    own = pieces(path)
    if not langs:
        return Model(path, [], np.zeros(0), np.zeros((len(own.number), 0)))
    keep = F.lit(False)
    for k in langs:
        keep = keep | ((F.col("lang") == k) & (F.col("draw") < math.ceil(1e6 * min(1.0, per_lang / sizes[k]))))

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total: Counter = Counter()
        for batch in batches:
            for k, t in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                total.update((k, w) for w in words_of(t))
        yield pa.RecordBatch.from_arrays([pa.array([k for k, _ in total], pa.string()), pa.array([w for _, w in total], pa.string()), pa.array(list(total.values()), pa.int64())], names=["lang", "word", "n"])

    sample = rows.filter(keep).select("lang", "text").mapInArrow(count, "lang string, word string, n long")
    words = saved(sample.groupBy("lang", "word").agg(F.sum("n").alias("n")), "langwords")
    probs: np.ndarray | None = None
    for _ in range(rounds):
        given = spark.sparkContext.broadcast(probs)  # pieces x languages: a fixed vocabulary

        def step(batches: Iterator[pa.RecordBatch], given=given) -> Iterator[pa.RecordBatch]:
            own, table = pieces(path), {}  # one row of probabilities a language
            for batch in batches:
                for k, w, n in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                    if k not in table:
                        table[k] = np.zeros(len(own.number)), None if given.value is None else given.value[:, langs.index(k)].tolist()
                    expected(own, table[k][1], w, n, table[k][0])
            for k, (counts, _) in table.items():
                used = np.flatnonzero(counts)
                yield pa.RecordBatch.from_arrays([pa.array([k] * len(used), pa.string()), pa.array(used, pa.int32()), pa.array(counts[used], pa.float64())], names=["lang", "piece", "n"])

        uses = words.mapInArrow(step, "lang string, piece int, n double").groupBy("lang", "piece").agg(F.sum("n").alias("n")).toPandas()
        counts = np.full((len(own.number), len(langs)), SMOOTH)
        np.add.at(counts, (uses["piece"].to_numpy(int), uses["lang"].map(langs.index).to_numpy(int)), uses["n"].to_numpy(float))
        probs = counts / counts.sum(axis=0)
    drop_saved(words)
    total = sum(sizes.values())
    return Model(path, langs, np.log(np.array([sizes[k] / total for k in langs])), probs)


def identify(docs: DataFrame, model: Model, text: str = "text", keep: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """Per row: the kept columns, lang_pred and score."""
    given, key = docs.sparkSession.sparkContext.broadcast(model.parts()), uuid.uuid4().hex  # a fixed vocabulary times languages
    names = [c for c in keep if c not in ("lang_pred", "score")]
    rows = docs.select(*names, F.col(text).alias("__text"))
    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in rows.schema if f.name != "__text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = held(key, lambda: Model(*given.value).ready())
        for batch in batches:
            for part in chunks(batch, batch.num_rows, CHUNK_BYTES):
                found = own.predict(part.column(part.num_columns - 1).to_pylist())
                made = [pa.array([x for x, _ in found], pa.string()), pa.array([x for _, x in found], pa.float64())]
                yield pa.RecordBatch.from_arrays([*part.columns[:-1], *made], names=[*names, "lang_pred", "score"])

    return rows.mapInArrow(run, f"{schema}, lang_pred string, score double")


def held_out_report(docs: DataFrame, path: str) -> DataFrame:
    """Learns from the rows that are not held out and predicts every row."""
    flagged = docs.select("doc_id", "text", "lang", (crc_mod(F.col("doc_id"), HELD_OUT[0]) == HELD_OUT[1]).alias("held_out"))
    model = learn(flagged.filter(~F.col("held_out")), path)
    return identify(flagged, model, keep=("doc_id", "held_out"))
