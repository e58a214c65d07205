"""Placement of keys on shards by a permutation-filled lookup table.

Every shard has a preference order over the slots of a table of prime size, a full permutation given by two hashes of its
name.  The shards take turns; on its turn a shard claims the first slot of its order that is still free.  A key then finds
its shard by one lookup, shards get equal shares to within one slot, and removing a shard moves few other keys.

The table has a fixed size that does not depend on the data, so broadcasting it is bounded.  Defined results: a null key is
placed like the empty text; equal keys share a shard; a key that may hold a large part of all rows is spread by
``spread_by`` over ``spread`` slots.  An empty table gives an empty result.  Existing columns ``slot`` and ``shard`` are replaced.
"""

from __future__ import annotations

import hashlib

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

TABLE_SIZE = 65537  # prime
SHARDS = tuple(f"shard{i:03d}" for i in range(64))


def _number(name: str, salt: str) -> int:
    return int(hashlib.md5(f"{salt}|{name}".encode()).hexdigest()[:12], 16)


def is_prime(n: int) -> bool:
    return n > 1 and all(n % k for k in range(2, int(n**0.5) + 1))


def slot_owners(shards: tuple[str, ...] = SHARDS, size: int = TABLE_SIZE, weights: dict[str, int] | None = None) -> list[int]:
    """For each slot the index of its shard.  A shard of weight w takes w turns a round (1 if not given)."""
    if not is_prime(size) or not 0 < len(shards) <= size or len(set(shards)) != len(shards):
        raise ValueError("the size must be prime, and the shards distinct and no more than slots")
    turns = [i for i, s in enumerate(shards) for _ in range((weights or {}).get(s, 1))]
    if not turns:
        raise ValueError("all weights are 0")
    at = [_number(s, "offset") % size for s in shards]
    step = [_number(s, "skip") % (size - 1) + 1 if size > 2 else 1 for s in shards]
    owner, free = [-1] * size, size
    while free:
        for i in turns:
            while owner[at[i]] >= 0:
                at[i] = (at[i] + step[i]) % size
            owner[at[i]] = i
            free -= 1
            if not free:
                break
    return owner


def lookup_table(spark: SparkSession, shards: tuple[str, ...] = SHARDS, size: int = TABLE_SIZE, weights: dict[str, int] | None = None) -> DataFrame:
    owners = F.split(F.lit(",".join(map(str, slot_owners(shards, size, weights)))), ",")
    names = F.array(*[F.lit(s) for s in shards])
    return spark.range(size).select(F.col("id").alias("slot"), F.element_at(names, F.element_at(owners, F.col("id").cast("int") + 1).cast("int") + 1).alias("shard"))


def slot_of(key: Column, size: int = TABLE_SIZE) -> Column:
    return F.conv(F.substring(F.md5(F.coalesce(key.cast("string"), F.lit(""))), 1, 12), 16, 10).cast("long") % size


def place(df: DataFrame, key: str, shards: tuple[str, ...] = SHARDS, size: int = TABLE_SIZE, spread: int = 1, spread_by: str | None = None, weights: dict[str, int] | None = None) -> DataFrame:
    """Adds ``slot`` and ``shard``; rows are neither moved nor dropped."""
    value = F.coalesce(F.col(key).cast("string"), F.lit(""))
    if spread > 1:
        value = F.concat(value, F.lit("#"), F.pmod(F.crc32(F.coalesce(F.col(spread_by).cast("string"), F.lit("")).cast("binary")), F.lit(spread)).cast("string"))
    rows = df.drop("slot", "shard").withColumn("slot", slot_of(value, size))
    return rows.join(F.broadcast(lookup_table(df.sparkSession, shards, size, weights)), "slot")


def balance(placed: DataFrame) -> DataFrame:
    """Rows of each shard."""
    return placed.groupBy("shard").agg(F.count(F.lit(1)).alias("n_rows"))


def moved_slots(spark: SparkSession, before: tuple[str, ...], after: tuple[str, ...], size: int = TABLE_SIZE) -> DataFrame:
    """Slots whose shard changes between two sets of shards, and how many of those changed though their shard stayed."""
    a, b = lookup_table(spark, before, size), lookup_table(spark, after, size).withColumnRenamed("shard", "new_shard")
    moved = F.col("shard") != F.col("new_shard")
    return a.join(b, "slot").agg(F.sum(moved.cast("long")).alias("moved"), F.sum((moved & F.col("shard").isin(*after)).cast("long")).alias("moved_needlessly"))


def oracle(shards: tuple[str, ...] = SHARDS, size: int = TABLE_SIZE) -> str:
    table = ",".join(map(str, slot_owners(shards, size)))
    return f"""
    WITH t AS (SELECT string_split('{table}', ',') AS owners)
    SELECT doc_id, slot, printf('shard%03d', owners[slot + 1]::INT) AS shard
    FROM (SELECT doc_id, ('0x' || substr(md5(coalesce(doc_id::VARCHAR, '')), 1, 12))::BIGINT % {size} AS slot FROM documents), t"""
