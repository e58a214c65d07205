"""Byte-pair encoding and decoding.

Encoding walks each pre-token once: an Aho-Corasick automaton over the vocabulary lists the tokens that start at each
byte, the longest one that may stand after the token before it is taken, and a dead end steps back.  Whether two tokens
may stand side by side is a property of the merge list alone, so the first complete walk is the one that merging would give.
Decoding gathers bytes through a table of offsets into the joined vocabulary.

Defined results: null text counts as empty (no ids); the added token of the file is one id wherever its string occurs;
order of rows and extra columns are kept by :func:`encode` and :func:`decode`.
"""

from __future__ import annotations

import hashlib
import json
from collections.abc import Iterator

import ahocorasick
import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import Memo, chunks, held

#: The published split pattern of this family of byte-level vocabularies.
SPLIT = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"
#: What a worker may keep: bytes for the ids of words met before, and pairs whose border is known.
MEMO_ROOM, MEMO_CHARS, PAIRS = 64 << 20, 48, 250_000


def byte_alphabet() -> dict[str, int]:
    """The printable stand-in of each byte: itself where it is visible Latin-1, else the next free code point from 256 on."""
    shown = [b for b in range(256) if 33 <= b <= 126 or 161 <= b <= 172 or 174 <= b <= 255]
    hidden = [b for b in range(256) if b not in set(shown)]
    return {chr(b): b for b in shown} | {chr(256 + i): b for i, b in enumerate(hidden)}


class Codec:
    """One vocabulary file (byte-level, ``tokenizers`` JSON), loaded."""

    def __init__(self, path: str, memo_room: int = MEMO_ROOM):
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        back, vocab = byte_alphabet(), spec["model"]["vocab"]
        raw = lambda s: bytes(back[c] for c in s)
        self.added = {t["content"]: t["id"] for t in spec["added_tokens"]}
        size = 1 + max([*vocab.values(), *self.added.values()])
        words = [b""] * size
        for s, i in vocab.items():
            words[i] = raw(s)
        for s, i in self.added.items():
            words[i] = s.encode()
        self.size, self.words = size, words
        self.lengths = np.fromiter(map(len, words), np.int64, size)
        self.offsets = np.concatenate([[0], np.cumsum(self.lengths)])
        self.blob = np.frombuffer(b"".join(words), np.uint8)
        # merge result by pair; what each token was merged from
        self.joined: dict[tuple[int, int], int] = {}
        self.parts: list[tuple[int, int] | None] = [None] * size
        self.rank: list[int] = [-1] * size
        for rank, m in enumerate(spec["model"]["merges"]):
            left, right = m.split(" ") if isinstance(m, str) else m
            pair, made = (vocab[left], vocab[right]), vocab[left + right]
            self.joined[pair] = made
            if self.parts[made] is None:
                self.parts[made], self.rank[made] = pair, rank
        self.automaton = ahocorasick.Automaton()
        for s, i in vocab.items():
            self.automaton.add_word(raw(s).decode("latin-1"), (len(s), i))
        self.automaton.make_automaton()
        self.split = regex.compile(SPLIT).findall
        self.around = regex.compile("|".join(map(regex.escape, sorted(self.added, key=len, reverse=True)))) if self.added else None
        self.pairs: dict[int, bool] = {}
        self.memo = Memo(memo_room)

    def compatible(self, left: int, right: int) -> bool:
        """Whether merging the joined bytes of two tokens would keep the border between them."""
        pair = left * self.size + right
        known = self.pairs.get(pair)
        if known is None:
            if len(self.pairs) >= PAIRS:
                self.pairs.clear()
            known = self.pairs[pair] = self._border_holds(left, right)
        return known

    def _border_holds(self, left: int, right: int) -> bool:
        # Undo merges from the latest on.  Between the undoing of one merge and the next, the tokens at the border stood
        # side by side; a merge of them that ranks before the one undone last would have happened first.
        joined, rank, parts = self.joined, self.rank, self.parts
        horizon = len(joined)  # rank of the merge undone last: only earlier merges can have broken the border
        tie_left = False  # on equal rank the left occurrence merges first
        while True:
            made = joined.get((left, right))
            if made is not None and (rank[made] < horizon or (rank[made] == horizon and not tie_left)):
                return False
            if rank[left] < 0 and rank[right] < 0:
                return True
            if rank[left] > rank[right]:
                horizon, tie_left = rank[left], True
                left = parts[left][1]
            else:
                horizon, tie_left = rank[right], False
                right = parts[right][0]

    def encode_piece(self, piece: bytes) -> list[int]:
        """Ids of one pre-token by longest matches with backtracking."""
        n = len(piece)
        starts: list[list] = [[] for _ in range(n)]
        for end, (_, i) in self.automaton.iter(piece.decode("latin-1")):
            size = len(self.words[i])
            starts[end + 1 - size].append((size, i))  # in order of their end: the longest is last
        dead = bytearray(n + 1)
        out: list[int] = []
        stack: list[tuple[int, list]] = []  # position and the candidates not yet tried there
        pos, options = 0, list(starts[0])
        while pos < n:
            while options:
                size, i = options.pop()
                if not dead[pos + size] and (not out or self.compatible(out[-1], i)):
                    out.append(i)
                    stack.append((pos, options))
                    pos += size
                    options = list(starts[pos]) if pos < n else []
                    break
            else:
                dead[pos] = 1  # any way through here passes the same tokens on the left: the prefix has one encoding
                if not out:
                    raise ValueError("no encoding of these bytes")
                out.pop()
                pos, options = stack.pop()
        return out

    def _packed(self, piece: str) -> bytes:
        old = self.memo.old.get(piece)
        if old is None:
            old = np.array(self.encode_piece(piece.encode()), "<u4").tobytes()
        return self.memo.put(piece, old) if len(piece) <= MEMO_CHARS else old

    def _run(self, text: str) -> bytes:
        new, packed = self.memo.new, self._packed
        out = []
        for piece in self.split(text):
            x = new.get(piece)
            if x is None:
                x = packed(piece)
                new = self.memo.new
            out.append(x)
        return b"".join(out)

    def encode_packed(self, text: str | None, added: bool = True) -> bytes:
        """Ids of a whole text as little-endian unsigned 32-bit integers; ``added=False`` takes the added strings as text."""
        if not text:
            return b""
        if not added or self.around is None or not (found := list(self.around.finditer(text))):
            return self._run(text)
        out, at = [], 0
        for m in found:
            out += [self._run(text[at : m.start()]), self.added[m[0]].to_bytes(4, "little")]
            at = m.end()
        return b"".join([*out, self._run(text[at:])])

    def encode(self, text: str | None, added: bool = True) -> np.ndarray:
        return np.frombuffer(self.encode_packed(text, added), "<u4")

    def decode_bytes(self, ids: np.ndarray, step: int = 1 << 18) -> bytes:
        out = []
        for k in range(0, len(ids), step):
            part = ids[k : k + step].astype(np.int64)
            sizes = self.lengths[part]
            ends = np.cumsum(sizes)
            index = np.arange(ends[-1]) + np.repeat(self.offsets[part] - (ends - sizes), sizes)
            out.append(self.blob[index].tobytes())
        return b"".join(out)

    def decode(self, ids: np.ndarray) -> str:
        return self.decode_bytes(ids).decode("utf-8", "replace")


def codec(path: str) -> Codec:
    """One codec per worker process and file."""
    return held(("codec", path), lambda: Codec(path))


def _with(df: DataFrame, column: str, kind: T.DataType, make) -> DataFrame:
    """``df`` and one more column (or one in place of it), computed over slices of an Arrow batch."""
    names = [c for c in df.columns if c != column]
    schema = T.StructType([f for f in df.schema if f.name != column] + [T.StructField(column, kind)])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in chunks(batch):
                yield pa.RecordBatch.from_arrays([part.column(part.schema.get_field_index(c)) for c in names] + [make(part)], names=[*names, column])

    return df.mapInArrow(run, schema)


def encode(df: DataFrame, path: str, text: str = "text", ids: str = "ids") -> DataFrame:
    """Adds ``ids`` array<int>; an existing column of that name is replaced."""

    def make(part: pa.RecordBatch) -> pa.Array:
        rows = [codec(path).encode(x) for x in part.column(part.schema.get_field_index(text)).to_pylist()]
        ends = np.concatenate([[0], np.cumsum([len(r) for r in rows])]).astype(np.int32)
        return pa.ListArray.from_arrays(pa.array(ends), pa.array(np.concatenate([*rows, np.empty(0, "<u4")]).astype(np.int32)))

    return _with(df, ids, T.ArrayType(T.IntegerType()), make)


def decode(df: DataFrame, path: str, ids: str = "ids", text: str = "decoded") -> DataFrame:
    """Adds ``decoded`` string; null ids give an empty text."""

    def make(part: pa.RecordBatch) -> pa.Array:
        return pa.array([codec(path).decode(np.array(x or [], np.uint32)) for x in part.column(part.schema.get_field_index(ids)).to_pylist()], pa.string())

    return _with(df, text, T.StringType(), make)


def round_trip(docs: DataFrame, path: str, keep: tuple[str, ...] = ("doc_id",), with_ids: bool = False) -> DataFrame:
    """Encodes and decodes every whole text in one pass; per row the number of ids and the digests of ids and decoded text."""
    kinds = {"n_tokens": (T.LongType(), pa.int64()), "ids_sha256": (T.StringType(), pa.string()), "decoded_sha256": (T.StringType(), pa.string())}
    if with_ids:
        kinds["ids"] = T.ArrayType(T.IntegerType()), pa.list_(pa.int32())
    keep = tuple(c for c in keep if c not in kinds)
    schema = T.StructType([docs.schema[c] for c in keep] + [T.StructField(c, k) for c, (k, _) in kinds.items()])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = codec(path)
        for batch in batches:
            for part in chunks(batch):
                found = {c: [] for c in kinds}
                for x in part.column(part.num_columns - 1):
                    packed = own.encode_packed(x.as_py())
                    ids = np.frombuffer(packed, "<u4")
                    found["n_tokens"].append(len(ids))
                    found["ids_sha256"].append(hashlib.sha256(packed).hexdigest())
                    found["decoded_sha256"].append(hashlib.sha256(own.decode(ids).encode()).hexdigest())
                    if with_ids:
                        found["ids"].append(ids.astype(np.int32))
                yield pa.RecordBatch.from_arrays([*part.columns[:-1], *(pa.array(v, kinds[c][1]) for c, v in found.items())], names=[*keep, *kinds])

    return docs.select(*keep, F.col("text").alias("__text")).mapInArrow(run, schema)
