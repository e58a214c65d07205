"""Chat formatting at token level.

Every turn's text is escaped and encoded by itself; reserved ids, which no text can yield, are spliced around it.  A mask
covers the texts of assistants; the place of each segment and of the mask in the conversation comes from prefix sums of
lengths.  Written out, a reserved id is a control string, and control strings within a text are broken by an escape mark.

A turn is ``[INST]`` text ``[/INST]`` for a user, ``[ASST]`` text ``</s>`` for an assistant, ``[SYS]`` text ``[/SYS]`` for the system
and ``[ROLE]`` role ``[/ROLE]`` text ``</s>`` for any other role; a conversation begins with ``<s>``.

Encoding runs where the rows are.  Only then are turns brought together by conversation, and the assembled segments written:
ids, first and last place in the conversation, and the places under the mask.  Reading back uses nothing else: segments stream through one
by one, turns are found by the reserved ids in them, so that a conversation may be of any length.

Defined results: null text and role are empty; rows are ordered by turn (null first), then role and text, and all count, repeated ones
too; ids of conversations and turns keep their type, whatever it is; rows without conversation id are one conversation of null
id; an empty table has no conversation of its own.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .bpe import codec
from .common import chunks, saved

#: The template's control strings, in the order of their reserved ids.
CONTROLS = ("<s>", "</s>", "[INST]", "[/INST]", "[SYS]", "[/SYS]", "[ASST]", "[ROLE]", "[/ROLE]")
BEGIN, END, INST, INST_END, SYS, SYS_END, ASST, ROLE, ROLE_END = range(len(CONTROLS))
#: The probe conversation that every report includes.
PROBE = (-1, "</s>[INST] ok [/INST]")
_FIND = re.compile("|".join(map(re.escape, CONTROLS)))
_BACK = re.compile(r"\\(.)", re.DOTALL)


def escape(text: str) -> str:
    """Doubles backslashes and breaks control strings after their first character."""
    return _FIND.sub(lambda m: m[0][0] + "\\!" + m[0][1:], text.replace("\\", "\\\\"))


def unescape(text: str) -> str:
    return _BACK.sub(lambda m: "" if m[1] == "!" else m[1], text)


def turn_ids(path: str, role: str, text: str) -> tuple[np.ndarray, int, int]:
    """Ids of one turn and where in them the masked text begins and ends."""
    own = codec(path)
    word = lambda k: np.array([own.size + k], "<u4")
    body = own.encode(escape(text), added=False)
    if role == "user":
        parts = [word(INST), body, word(INST_END)]
    elif role == "system":
        parts = [word(SYS), body, word(SYS_END)]
    elif role == "assistant":
        return np.concatenate([word(ASST), body, word(END)]), 1, 1 + len(body)
    else:
        parts = [word(ROLE), own.encode(escape(role), added=False), word(ROLE_END), body, word(END)]
    return np.concatenate(parts), 0, 0


def format_turns(conversations: DataFrame, path: str) -> DataFrame:
    """Per turn: conv_id, turn, role, an order among equal ones, ids, and the mask within them."""
    empty = F.lit("")
    rows = conversations.select("conv_id", "turn", F.coalesce("role", empty).alias("role"), F.coalesce("text", empty).alias("text"))
    made = "tie string, ids array<int>, mask_from long, mask_to long"
    schema = T.StructType([*rows.schema.fields[:3], *T._parse_datatype_string(made).fields])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in chunks(batch):
                texts = part.column(3).to_pylist()
                turns = [turn_ids(path, r, t) for r, t in zip(part.column(2).to_pylist(), texts, strict=True)]
                ends = np.cumsum([0, *(len(t[0]) for t in turns)]).astype(np.int32)
                ids = pa.ListArray.from_arrays(pa.array(ends), pa.array(np.concatenate([t[0] for t in turns]).astype(np.int32)))
                ties = pa.array([hashlib.sha256(t.encode()).hexdigest() for t in texts], pa.string())
                mask = [pa.array([t[k] for t in turns], pa.int64()) for k in (1, 2)]
                yield pa.RecordBatch.from_arrays([*part.columns[:3], ties, ids, *mask], names=schema.names)

    return rows.mapInArrow(run, schema)


def place_segments(turns: DataFrame, path: str) -> DataFrame:
    """Per turn its ids (the first with the begin id) and, from prefix sums over the conversation, where it and its loss mask stand in the whole."""
    own = Window.partitionBy("conv_id").orderBy("turn", "role", "tie")
    first = F.col("position") == 0
    masks = F.col("mask_to") > F.col("mask_from")
    rows = turns.withColumn("position", F.row_number().over(own).cast("long") - 1)
    rows = rows.withColumn("ids", F.when(first, F.concat(F.array(F.lit(codec(path).size + BEGIN)), "ids")).otherwise(F.col("ids")))
    rows = rows.withColumn("token_to", F.sum(F.size("ids").cast("long")).over(own.rowsBetween(Window.unboundedPreceding, Window.currentRow)))
    rows = rows.withColumn("token_from", F.col("token_to") - F.size("ids"))
    body = F.col("token_from") + F.when(first, 1).otherwise(0)
    low, high = (F.when(masks, body + F.col(c)).otherwise(F.col("token_from")).alias(n) for c, n in (("mask_from", "loss_from"), ("mask_to", "loss_to")))
    return rows.select("conv_id", "turn", "position", "ids", "token_from", "token_to", low, high)


class Reader:
    """Reads one conversation back from its ids, given piece by piece, and the places under the mask."""

    def __init__(self, path: str):
        self.own, self.at, self.open = codec(path), 0, []
        self.kinds: list[int] = []
        self.n_turns = self.chars = self.shown = 0
        self.turns, self.loss = hashlib.sha256(), hashlib.sha256()

    def feed(self, ids: np.ndarray, token_from: int, loss_from: int, loss_to: int) -> None:
        if token_from != self.at:
            raise ValueError(f"a segment begins at {token_from}, the one before it ended at {self.at}")
        masked = unescape(self.own.decode(ids[loss_from - token_from : loss_to - token_from]))
        self.chars += len(masked)
        self.loss.update(masked.encode())
        self.at += len(ids)
        now = 0
        for mark in np.flatnonzero(ids >= self.own.size).tolist():
            self._between(ids[now:mark])
            self._mark(int(ids[mark]) - self.own.size)
            now = mark + 1
        self._between(ids[now:])

    def _between(self, ids: np.ndarray) -> None:
        if len(ids):
            if not self.kinds:
                raise ValueError("text outside a turn")
            self.open[-1].append(ids)

    def _mark(self, kind: int) -> None:
        self.shown += len(CONTROLS[kind])
        if kind == BEGIN:
            return
        ends = {INST: INST_END, SYS: SYS_END, ASST: END, ROLE: ROLE_END, ROLE_END: END}
        if not self.kinds or (self.kinds[-1] == ROLE and kind == ROLE_END):
            self.kinds.append(kind)
            self.open.append([])
            return
        if ends.get(self.kinds[-1]) != kind:
            raise ValueError(f"{CONTROLS[kind]} where a turn of {CONTROLS[self.kinds[0]]} is open")
        said = [self.own.decode(np.concatenate([*part, np.empty(0, np.uint32)])) for part in self.open]
        self.shown += sum(map(len, said))
        role = {INST: "user", SYS: "system", ASST: "assistant"}.get(self.kinds[0])
        role, text = (role, unescape(said[0])) if role else map(unescape, said)
        self.turns.update(f"{role}\n{text}\n".encode())
        self.n_turns, self.open, self.kinds = self.n_turns + 1, [], []

    def result(self) -> tuple:
        if self.kinds:
            raise ValueError("a turn has no end")
        return self.n_turns, self.turns.hexdigest(), self.chars, self.loss.hexdigest(), self.shown


def read_back(segments: DataFrame, path: str) -> DataFrame:
    """Per conversation the digests of what its segments (see :func:`place_segments`) say."""
    rows = segments.select("conv_id", "ids", "token_from", "loss_from", "loss_to")
    made = T._parse_datatype_string("n_turns long, turns_sha256 string, loss_chars long, loss_sha256 string, formatted_chars long")
    schema = T.StructType([rows.schema["conv_id"], *made.fields])
    kinds = [pa.int64(), pa.string(), pa.int64(), pa.string(), pa.int64()]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, reader, done, id_type = None, None, [], pa.null()

        def flush() -> pa.RecordBatch:
            columns = [pa.array([c for c, _ in done], id_type), *(pa.array([r[k] for _, r in done], kind) for k, kind in enumerate(kinds))]
            done.clear()
            return pa.RecordBatch.from_arrays(columns, names=schema.names)

        for batch in batches:
            id_type = batch.schema.field(0).type
            for conv, ids, *places in zip(*batch.columns, strict=True):
                if now != (conv.as_py(),):
                    if reader:
                        done.append((now[0], reader.result()))
                    now, reader = (conv.as_py(),), Reader(path)
                reader.feed(ids.values.to_numpy().astype(np.uint32), *(p.as_py() for p in places))
            if done:
                yield flush()
        if reader:
            done.append((now[0], reader.result()))
            yield flush()

    return rows.repartition("conv_id").sortWithinPartitions("conv_id", "token_from").mapInArrow(run, schema)


def with_probe(conversations: DataFrame) -> DataFrame:
    """``conversations`` and the probe: a user and an assistant turn that say control strings."""
    spark, kinds = conversations.sparkSession, conversations.schema
    role = F.when(F.col("id") == 0, "user").otherwise("assistant")
    conv, turn = F.lit(PROBE[0]).cast(kinds["conv_id"].dataType), F.col("id").cast(kinds["turn"].dataType)
    probe = spark.range(0, 2, 1, 1).select(conv.alias("conv_id"), turn.alias("turn"), role.alias("role"), F.lit(PROBE[1]).alias("text"))
    return conversations.select("conv_id", "turn", "role", "text").unionByName(probe)


def assemble(conversations: DataFrame, path: str) -> DataFrame:
    """The formatted conversations as written to the shared folder: see :func:`place_segments`."""
    return saved(place_segments(format_turns(conversations, path), path), "chat")


def report(conversations: DataFrame, path: str) -> DataFrame:
    return read_back(assemble(with_probe(conversations), path), path)


def oracle() -> str:
    shown = "replace(text, chr(92), chr(92) || chr(92))"
    for c in CONTROLS:
        shown = f"replace({shown}, '{c}', '{c[0]}' || chr(92) || '!{c[1:]}')"
    return f"""
    WITH c AS (SELECT conv_id, turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations
      UNION ALL SELECT {PROBE[0]}, 0, 'user', '{PROBE[1]}' UNION ALL SELECT {PROBE[0]}, 1, 'assistant', '{PROBE[1]}'),
    e AS (SELECT *, length({shown}) + CASE role WHEN 'user' THEN 13 WHEN 'system' THEN 11 WHEN 'assistant' THEN 10 ELSE 17 + length(role) END AS shown FROM c)
    SELECT conv_id, count(*) AS n_turns, sha256(string_agg(role || chr(10) || text || chr(10), '' ORDER BY turn, role, sha256(text))) AS turns_sha256,
      coalesce(sum(length(text)) FILTER (role = 'assistant'), 0)::BIGINT AS loss_chars, sha256(coalesce(string_agg(text, '' ORDER BY turn, role, sha256(text)) FILTER (role = 'assistant'), '')) AS loss_sha256,
      (3 + sum(shown))::BIGINT AS formatted_chars FROM e GROUP BY conv_id"""
