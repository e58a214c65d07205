"""Exact duplicates by an extendible-hash index on shared files.

1. Rows are reduced to id, key (64-bit hash of the normalised text: A-Z lower-cased, null as empty) and digest, which are
   written once.  Whole texts are not shuffled for this.
2. Rows of one key and digest are folded to an entry before and after a shuffle, so that a text which fills a third of the table is
   one entry per task.
3. The directory starts with one bucket and doubles while any bucket holds more than ``capacity`` entries.  It is a list of
   buckets (depth and leading bits), at most about twice entries / capacity of them; ``capacity`` grows with the table so that
   the list stays within ``MAX_BUCKETS`` and can be broadcast.
4. Where keys meet - two rows or more - the texts themselves are fetched and compared byte by byte; they are folded
   within tasks before they are sent.  The keys that meet are broadcast if they are at most ``MET_ROWS``; beyond, the texts are
   joined with them by shuffle.
5. Owner tasks each get a range of buckets and write it, in order of key, to the shared folder; the different texts of one key are
   its chain.  A row finds its group there by its key, and within the chain by its digest.

Defined results: one row out for each row in; of equal texts the largest doc_id stays, null ids being smallest; of rows that
repeat this id and text one stays; an empty table gives an empty result; other columns are not looked at.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import ascii_lower, drop_saved, saved

CAPACITY, MAX_BUCKETS, MET_ROWS = 4096, 1 << 16, 1_000_000
KEY_BITS, STEP = 64, 4


def _prefix(key: Column, depth: int) -> Column:
    """The first ``depth`` bits of a 64-bit key as a number."""
    return F.shiftrightunsigned(key, KEY_BITS - depth) if depth else F.lit(0).cast("long")


def _normal(docs: DataFrame) -> DataFrame:
    return docs.select("doc_id", ascii_lower(F.col("text")).alias("norm")).withColumn("key", F.xxhash64("norm"))


def fingerprints(docs: DataFrame) -> DataFrame:
    """Per row: doc_id, key and digest of the normalised text, as written to the shared folder."""
    return saved(_normal(docs).select("doc_id", "key", F.sha2("norm", 256).alias("text_sha256")), "fingerprints")


def entries(rows: DataFrame) -> DataFrame:
    """One row per key and digest: the id that stays and the number of rows."""
    return rows.groupBy("key", "text_sha256").agg(F.max("doc_id").alias("keep_id"), F.count(F.lit(1)).alias("group_size"))


def directory(found: DataFrame, capacity: int = CAPACITY) -> DataFrame:
    """(depth, head): the buckets.  A bucket holds ``capacity`` entries at most, or all of one key, and what it was split from held more."""
    total = found.count()
    capacity = max(capacity, math.ceil(total / MAX_BUCKETS))
    deepest = min(KEY_BITS, max(0, math.ceil(math.log2(max(1, total / capacity)))) + STEP)
    cells = lambda depth: found.groupBy(_prefix(F.col("key"), depth).alias("cell")).agg(F.count(F.lit(1)).alias("n"))
    while deepest < KEY_BITS and cells(deepest).filter(F.col("n") > capacity).take(1):
        deepest = min(KEY_BITS, 2 * deepest)
    at = cells(deepest).withColumn("depth", F.explode(F.sequence(F.lit(0), F.lit(deepest))))
    load = at.groupBy("depth", F.expr(f"CASE WHEN depth = 0 THEN 0L ELSE shiftrightunsigned(cell, {deepest} - depth) END").alias("head")).agg(F.sum("n").alias("load"))
    over = load.filter(F.col("load") > capacity).select((F.col("depth") + 1).alias("depth"), F.col("head").alias("above"))
    fits = load.filter((F.col("load") <= capacity) | (F.col("depth") == deepest)).withColumn("above", F.expr("shiftrightunsigned(head, 1)"))
    root = fits.filter("depth = 0").select("depth", "head")
    return saved(fits.filter("depth > 0").join(over, ["depth", "above"], "left_semi").select("depth", "head").unionByName(root), "directory")


def in_buckets(rows: DataFrame, buckets: DataFrame) -> DataFrame:
    """Adds ``depth`` and ``head`` of the bucket of each row's key; exactly one bucket of the list holds it."""
    depths = sorted(r["depth"] for r in buckets.select("depth").distinct().collect())  # 65 at most
    places = F.array(*[F.struct(F.lit(d).alias("depth"), _prefix(F.col("key"), d).alias("head")) for d in depths]) if depths else F.expr("array(struct(0 AS depth, 0L AS head))")
    return rows.withColumn("at", F.explode(places)).select(*rows.columns, "at.depth", "at.head").join(F.broadcast(buckets), ["depth", "head"])


def compared(docs: DataFrame, found: DataFrame) -> DataFrame:
    """Entries whose keys meet, from the texts themselves: rows are one entry only if their bytes are the same."""
    met = saved(found.groupBy("key").agg(F.sum("group_size").alias("n")).filter("n > 1").select("key"), "met")
    known = F.broadcast(met) if met.count() <= MET_ROWS else met
    one = _normal(docs).join(known, "key", "left_semi").groupBy("key", "norm").agg(F.max("doc_id").alias("keep_id"), F.count(F.lit(1)).alias("group_size"))
    out = one.select("key", F.sha2("norm", 256).alias("text_sha256"), "keep_id", "group_size")
    return out.unionByName(found.join(known, "key", "left_anti"))


def build_index(docs: DataFrame, rows: DataFrame, capacity: int = CAPACITY) -> DataFrame:
    """The index as read back from the shared folder: depth, head, key, and the key's chain of (text_sha256, keep_id, group_size)."""
    found = saved(entries(rows), "entries")
    buckets = directory(found, capacity)
    link = F.struct("text_sha256", "keep_id", "group_size")
    chains = compared(docs, found).groupBy("key").agg(F.array_sort(F.collect_list(link)).alias("chain"))  # different texts of one 64-bit hash
    owned = in_buckets(chains, buckets).withColumn("start", F.expr(f"shiftleft(head, {KEY_BITS} - depth)")).repartitionByRange("start", "key")
    index = saved(owned.sortWithinPartitions("start", "key").select("depth", "head", "key", "chain"), "index")
    for t in (found, buckets):
        drop_saved(t)
    return index


def find_copies(docs: DataFrame, capacity: int = CAPACITY) -> DataFrame:
    """Per row: doc_id, keep_id, group_size, kept, text_sha256."""
    rows = fingerprints(docs)
    index = build_index(docs, rows, capacity)
    # rows of equal id and text are one until the end; the first of them may stay
    asked = rows.groupBy("doc_id", "key", "text_sha256").agg(F.count(F.lit(1)).alias("times"))
    met = asked.join(index.select("key", "chain"), "key")
    link = F.get(F.filter("chain", lambda x: x["text_sha256"] == F.col("text_sha256")), F.lit(0))
    met = met.withColumn("link", link).withColumn("copy", F.explode(F.expr("sequence(1L, times)")))
    stays = (F.col("copy") == 1) & F.col("doc_id").eqNullSafe(F.col("link.keep_id"))
    return met.select("doc_id", "link.keep_id", "link.group_size", stays.alias("kept"), "text_sha256")


ORACLE = """
SELECT doc_id, max(doc_id) OVER w AS keep_id, count(*) OVER w AS group_size, row_number() OVER (PARTITION BY norm ORDER BY doc_id DESC NULLS LAST) = 1 AS kept, sha256(norm) AS text_sha256
FROM (SELECT doc_id, translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS norm FROM documents) WINDOW w AS (PARTITION BY norm)"""
