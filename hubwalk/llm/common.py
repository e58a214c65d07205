"""Small helpers that the operators share."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..store import drop_saved, fresh_path


def saved(df: DataFrame, tag: str) -> DataFrame:
    """Writes ``df`` as Parquet to the shared folder and reads it again: lineage ends there, and lost executors cost nothing."""
    spark = df.sparkSession
    path = fresh_path(spark, tag)
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def ascii_lower(text: Column) -> Column:
    """Lower-cases A-Z only; null counts as empty."""
    return F.translate(F.coalesce(text, F.lit("")), UPPER, LOWER)


def let(value: Column, use: Callable[[Column], Column]) -> Column:
    """``use(value)`` with the value evaluated once a row, also where a lambda function within ``use`` reads it for every element."""
    return F.get(F.transform(F.array(value), use), F.lit(0))


def n_fields(text: Column) -> Column:
    """Blank-separated fields of a text: 0 for null and empty, else blanks + 1."""
    text = F.coalesce(text, F.lit(""))
    return F.when(text == "", F.lit(0).cast("long")).otherwise((F.octet_length(text) - F.octet_length(F.replace(text, F.lit(" "), F.lit(""))) + 1).cast("long"))


def crc_mod(doc_id: Column, k: int) -> Column:
    """crc32 of the id as decimal text, modulo k; a null id counts as empty text."""
    return F.pmod(F.crc32(F.coalesce(doc_id.cast("string"), F.lit("")).cast("binary")), F.lit(k))


_HELD: dict = {}


def held(key, make):
    """What ``make`` returns, made once in a worker process.

    A worker outlives its query, so whatever an earlier operator left in it is let go first: a process holds the state of one operator."""
    if key not in _HELD:
        _HELD.clear()
        _HELD[key] = make()
    return _HELD[key]


class Memo:
    """A mapping that takes about ``room`` bytes at most: two generations, the older of which is forgotten whole.

    Keys are strings, values strings or bytes; an entry is counted with what Python adds to it."""

    ENTRY = 200

    def __init__(self, room: int):
        self.half, self.used, self.new, self.old = room // 2, 0, {}, {}

    def put(self, key, value):
        self.used += self.ENTRY + 2 * (len(key) + len(value))
        if self.used > self.half:
            self.old, self.new, self.used = self.new, {}, 0
        self.new[key] = value
        return value


def chunks(batch: pa.RecordBatch, rows: int = 512, most: int = 4 << 20) -> Iterator[pa.RecordBatch]:
    """Slices of a batch of at most so many rows and about so many bytes; a row that is larger is a slice of its own."""
    step = max(1, min(rows, batch.num_rows * most // max(1, batch.nbytes)))
    for k in range(0, batch.num_rows, step):
        yield batch.slice(k, step)
