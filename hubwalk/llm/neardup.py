"""Near-duplicate documents by MinHash with tensored banding.

A document's set holds the hashes of its different ``words``-word shingles.  Instead of one row of minhashes for each table, two
small collections of ``bands`` bands are computed; a table's key is the pair of one band from either collection, so that
``bands`` squared tables cost ``2 * bands * rows`` minhashes.  Two documents of similarity s meet in some table with probability
(1 - (1 - s^rows)^bands)^2: 0.99998 at s = 0.8 with 16 bands of 3 rows.

1. Sketch: set size, digest of the whole set and bands.  Equal sets form a class; only its smallest
   id goes on.
2. Bands that only one class has are left out before pairs of bands are formed, which loses no pair of documents.
3. In every table row each class is compared with two members of it, the smallest and the largest by a hash (stars).  Links
   are confirmed on whole sets.  After components are known, what shares a table but not a component is joined again on
   the rarest shingles of its whole sets, so that every link the stars missed is found without pairing all with all.
   Every pair is compared on whole sets unless the sizes alone rule the similarity out.
4. Components over all links; the smallest id of a component stays.

Defined results: null and empty texts have no shingle and are linked with nothing; a text of fewer words is one shingle;
rows that repeat an id are one document, which has the links of
each of them and the size of its largest set; a null id is kept and linked with
nothing; an empty table gives an empty result; other columns are not looked at.
"""

from __future__ import annotations

import hashlib
import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import chunks, drop_saved, saved
from .components import components

BANDS, ROWS, THRESHOLD = 16, 3, 80
_MASK = (1 << 64) - 1
_BASE = 0x9E3779B97F4A7C15 | 1  # odd: has an inverse modulo 2^64
_SPAN = 1 << 16


def _powers(base: int, n: int) -> np.ndarray:
    out, x = np.empty(n, np.uint64), 1
    for i in range(n):
        out[i] = x
        x = x * base & _MASK
    return out


_UP, _DOWN = _powers(_BASE, _SPAN + 64), _powers(pow(_BASE, -1, 1 << 64), _SPAN + 64)
_STEP = _powers(0xD6E8FEB86659FD93, 64)
_BREAK = np.zeros(256, bool)
_BREAK[[9, 10, 11, 12, 13, 32]] = True
_FOLD = np.arange(256, dtype=np.uint8)
_FOLD[65:91] += 32


def _mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def word_hashes(text: bytes) -> np.ndarray:
    """One 64-bit hash per word of a UTF-8 text, A-Z in lower case."""
    raw = _FOLD[np.frombuffer(text, np.uint8)]
    inside = ~_BREAK[raw]
    edge = np.flatnonzero(np.diff(np.concatenate([[False], inside, [False]])))
    starts, ends = edge[0::2], edge[1::2]
    if not len(starts):
        return np.empty(0, np.uint64)
    out = np.empty(len(starts), np.uint64)
    k = 0
    while k < len(starts):  # spans of bounded length; a word longer than one is hashed by itself
        low = starts[k]
        stop = int(np.searchsorted(ends, low + _SPAN, "right"))
        if stop <= k:
            out[k] = int.from_bytes(hashlib.blake2b(raw[low : ends[k]].tobytes(), digest_size=8).digest(), "little")
            k += 1
            continue
        part = raw[low : ends[stop - 1]].astype(np.uint64) + np.uint64(1)
        sums = np.concatenate([np.zeros(1, np.uint64), np.cumsum(part * _UP[: len(part)], dtype=np.uint64)])
        a, b = starts[k:stop] - low, ends[k:stop] - low
        out[k:stop] = _mix((sums[b] - sums[a]) * _DOWN[a] + (b - a).astype(np.uint64))
        k = stop
    return out


def shingle_set(text: str | None, words: int) -> np.ndarray:
    """Sorted different shingle hashes."""
    if not text:
        return np.empty(0, np.uint64)
    w = word_hashes(text.encode("utf-8", "surrogatepass"))
    if not len(w):
        return w
    k = min(words, len(w))
    total = np.full(len(w) - k + 1, k, np.uint64)
    for i in range(k):
        total += w[i : len(w) - k + 1 + i] * _STEP[i + 1]
    return np.unique(_mix(total))


def _coefficients(n: int) -> tuple[np.ndarray, np.ndarray]:
    a = _mix(np.arange(1, n + 1, dtype=np.uint64) * np.uint64(_BASE)).astype(np.uint32) | np.uint32(1)
    b = (_mix(np.arange(1, n + 1, dtype=np.uint64) * np.uint64(0xC2B2AE3D27D4EB4F)) >> np.uint64(7)).astype(np.uint32)
    return a[:, None], b[:, None]


def minhashes(shingles: np.ndarray, n: int, step: int = 4096) -> np.ndarray:
    a, b = _coefficients(n)
    x = (shingles ^ (shingles >> np.uint64(32))).astype(np.uint32)
    out = np.full(n, 0xFFFFFFFF, np.uint32)
    for k in range(0, len(x), step):
        np.minimum(out, (a * x[None, k : k + step] + b).min(axis=1), out=out)
    return out


def sketches(docs: DataFrame, words: int, bands: int = BANDS, rows: int = ROWS) -> DataFrame:
    """Per row with an id: doc_id, n (set size), digest of the set and band keys."""
    fields = "doc_id long, n long, digest binary, bands array<long>"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in chunks(batch, 1024):
                n, digests, keys = [], [], []
                for x in part.column(1):
                    s = shingle_set(x.as_py(), words)
                    n.append(len(s))
                    digests.append(hashlib.blake2b(s.tobytes(), digest_size=16).digest())
                    if len(s):
                        m = minhashes(s, 2 * bands * rows)
                        own = np.full(2 * bands, 7, np.uint64)
                        for r, col in enumerate(m.reshape(2 * bands, rows).T):
                            own += (col.astype(np.uint64) + np.uint64(1)) * _STEP[r + 9]
                        keys.append(_mix(_mix(own) + np.arange(2 * bands, dtype=np.uint64) * np.uint64(_BASE)).view(np.int64))
                    else:
                        keys.append([])
                ends = np.concatenate([[0], np.cumsum([len(x) for x in keys])]).astype(np.int32)
                lists = pa.ListArray.from_arrays(pa.array(ends), pa.array(np.concatenate([*map(np.asarray, keys), np.empty(0, np.int64)]).astype(np.int64)))
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array(n, pa.int64()), pa.array(digests, pa.binary()), lists], names=["doc_id", "n", "digest", "bands"])

    return docs.filter("doc_id IS NOT NULL").select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(run, fields)


def whole_sets(docs: DataFrame, wanted: DataFrame, words: int) -> DataFrame:
    """Set of each wanted id, packed."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in chunks(batch):
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array([shingle_set(x.as_py(), words).tobytes() for x in part.column(1)], pa.binary())], names=["doc_id", "packed"])

    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").join(wanted.select(F.col("doc_id").alias("__id")), F.col("doc_id") == F.col("__id"), "left_semi")
    return rows.mapInArrow(run, "doc_id long, packed binary")


def possible(a: str, b: str, threshold: int) -> str:
    """SQL: sizes allow the similarity."""
    return f"100 * least({a}, {b}) >= {threshold} * greatest({a}, {b})"


def confirmed(pairs: DataFrame, sets: DataFrame, threshold: int) -> DataFrame:
    """Pairs (a, b) whose whole sets are similar enough."""
    left = sets.select(F.col("doc_id").alias("a"), F.col("packed").alias("pa"))
    right = sets.select(F.col("doc_id").alias("b"), F.col("packed").alias("pb"))
    rows = pairs.select("a", "b").join(left, "a").join(right, "b").select("a", "b", "pa", "pb")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            keep = []
            for x, y in zip(batch.column(2), batch.column(3), strict=True):
                p, q = np.frombuffer(x.as_py(), np.uint64), np.frombuffer(y.as_py(), np.uint64)
                both = np.concatenate([p, q])
                both.sort(kind="stable")
                inter = int((both[1:] == both[:-1]).sum())
                keep.append(100 * inter >= threshold * (len(p) + len(q) - inter))
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1)], names=["a", "b"]).filter(pa.array(keep, pa.bool_()))

    return rows.mapInArrow(run, "a long, b long")


def across(sets: DataFrame, own: DataFrame, threshold: int) -> DataFrame:
    """Pairs (a, b) of different components that could be similar, for the ids of ``own`` (doc_id, component).

    Shingles are ordered by how many of these sets have them.  Two sets as similar as the threshold share one of their first
    n - ceil(n * threshold) + 1 shingles, so that only those are joined; this leaves out no pair.  A set with many shingles of its
    own is compared with nothing, and within a shingle's list only members outside its largest component are paired."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for doc_id, component, packed in zip(*batch.columns, strict=True):
                one = np.frombuffer(packed.as_py(), np.int64)
                same = lambda v: pa.array(np.full(len(one), v), pa.int64())
                key = int.from_bytes(hashlib.blake2b(one.tobytes(), digest_size=8).digest(), "little", signed=True)
                yield pa.RecordBatch.from_arrays([same(doc_id.as_py()), same(component.as_py()), same(key), same(len(one)), pa.array(one)], names=["doc_id", "component", "whole", "n", "s"])

    every = own.join(sets, "doc_id").select("doc_id", "component", "packed").mapInArrow(run, "doc_id long, component long, whole long, n long, s long")
    every = saved(every, "shingles")
    shared = every.join(every.groupBy("s").agg(F.count(F.lit(1)).alias("m")).filter("m > 1"), "s")
    whole = Window.partitionBy("doc_id", "whole")
    place = F.col("n") - F.count(F.lit(1)).over(whole) + F.row_number().over(whole.orderBy("m", "s"))
    first = shared.withColumn("place", place).filter(f"place <= n - (n * {threshold} + 99) div 100 + 1").select("s", "doc_id", "component", "n", "place")
    first = saved(first, "prefix")
    # each join reads its sides from files, so that both are dealt out anew and a shingle with very many sets is split
    lists = first.groupBy("s", "component").agg(F.count(F.lit(1)).alias("m")).groupBy("s").agg(F.max_by("component", F.struct("m", "component")).alias("main"), F.count(F.lit(1)).alias("k"))
    lists = saved(lists.filter("k > 1").select("s", "main"), "lists")
    # sets as similar as that are of the same class of sizes or of neighbouring ones
    kind = lambda n: F.floor(F.log(n.cast("double")) / math.log(100.0 / threshold * 1.001)).cast("int")
    side = lambda k: (F.col("doc_id").alias(k), F.col("n").alias(f"n{k}"), F.col("component").alias(f"c{k}"), F.col("place").alias(f"p{k}"))
    near_kinds = F.explode(F.sequence(kind(F.col("n")) - 1, kind(F.col("n")) + 1)).alias("kind")
    x = saved(first.join(lists, "s").filter("component <> main").select("s", near_kinds, *side("x")), "prefixes")
    y = first.select("s", kind(F.col("n")).alias("kind"), *side("y"))
    # the common shingles that a pair of these sizes needs; the first of them stands no later than this leaves room for
    need = f"((nx + ny) * {threshold} + {99 + threshold}) div {100 + threshold}"
    near = f"px + {need} <= nx + 1 AND py + {need} <= ny + 1 AND least(px, py) + least(nx - px, ny - py) >= {need}"
    pairs = x.join(y, ["s", "kind"]).filter(f"cx <> cy AND {near}").select(F.least("x", "y").alias("a"), F.greatest("x", "y").alias("b")).distinct()
    out = saved(pairs, "across")
    for t in (every, first, lists, x):
        drop_saved(t)
    return out


def link(docs: DataFrame, words: int = 5, threshold: int = THRESHOLD, bands: int = BANDS, rows: int = ROWS) -> tuple[DataFrame, DataFrame]:
    """(sketch table, links between class representatives and from a class's members to it as (node, component))."""
    base = saved(sketches(docs, words, bands, rows), "sketch")
    full = base.filter("n > 0")
    least = [F.min_by(c, "doc_id").alias(c) for c in ("n", "bands")]
    classes = saved(full.groupBy("digest").agg(F.min("doc_id").alias("rep"), *least).select(F.col("rep").alias("doc_id"), "digest", "n", "bands"), "classes")
    single = classes.select("doc_id", "n", F.posexplode("bands").alias("at", "band"))
    common = single.groupBy("at", "band").agg(F.count(F.lit(1)).alias("m")).filter("m > 1").select("at", "band")
    met = single.join(common, ["at", "band"]).groupBy("doc_id", "n").agg(F.collect_list(F.when(F.col("at") < bands, F.col("band"))).alias("left"), F.collect_list(F.when(F.col("at") >= bands, F.col("band"))).alias("right"))
    keyed = met.filter("size(left) > 0 AND size(right) > 0").select("doc_id", "n", F.explode("left").alias("l"), "right").select("doc_id", "n", "l", F.explode("right").alias("r")).select(F.xxhash64("l", "r").alias("key"), "doc_id", "n")
    heads = keyed.groupBy("key").agg(F.count(F.lit(1)).alias("m"), F.min("doc_id").alias("first"), F.max_by("doc_id", F.xxhash64("doc_id")).alias("other"), F.min_by("n", "doc_id").alias("first_n"), F.max_by("n", F.xxhash64("doc_id")).alias("other_n")).filter("m > 1").drop("m")
    tables = saved(keyed.join(heads, "key"), "tables")
    star = tables.filter(f"doc_id <> first AND {possible('n', 'first_n', threshold)}").select(F.col("first").alias("a"), F.col("doc_id").alias("b"))
    star = star.union(tables.filter(f"doc_id <> other AND {possible('n', 'other_n', threshold)}").select(F.least("other", "doc_id").alias("a"), F.greatest("other", "doc_id").alias("b")))
    tried = saved(star.distinct(), "tried")
    sets = saved(whole_sets(docs, tables.select("doc_id").distinct(), words), "sets")
    links = saved(confirmed(tried, sets, threshold), "links")
    known = saved(components(links), "known")
    # tables whose members are not all in one component yet
    own = tables.select("key", "doc_id").join(known.withColumnRenamed("node", "doc_id"), "doc_id", "left").withColumn("component", F.coalesce("component", "doc_id"))
    torn = own.groupBy("key").agg(F.min("component").alias("x"), F.max("component").alias("y")).filter("x <> y").select("key")
    own = saved(own.join(torn, "key", "left_semi").select("doc_id", "component").distinct(), "torn")
    more = saved(confirmed(across(sets, own, threshold).join(tried, ["a", "b"], "left_anti"), sets, threshold), "links")
    members = full.select("digest", F.col("doc_id").alias("b")).join(classes.select("digest", F.col("doc_id").alias("a")), "digest").filter("a <> b").select("a", "b")
    done = saved(components(known.select(F.col("component").alias("a"), F.col("node").alias("b")).union(more).union(members)), "members")
    for t in (classes, tables, tried, sets, links, known, own, more):
        drop_saved(t)
    return base.select("doc_id", "n"), done


def find_groups(docs: DataFrame, words: int = 5, threshold: int = THRESHOLD) -> DataFrame:
    """Per document: doc_id, n_shingles, component_id, kept."""
    base, done = link(docs, words, threshold)
    rows = base.groupBy("doc_id").agg(F.max("n").alias("n_shingles")).join(done.withColumnRenamed("node", "doc_id"), "doc_id", "left")
    out = rows.select("doc_id", "n_shingles", F.coalesce("component", "doc_id").alias("component_id")).withColumn("kept", F.col("doc_id") == F.col("component_id"))
    nobody = docs.filter("doc_id IS NULL").select(F.lit(None).cast("long").alias("doc_id"), F.lit(None).cast("long").alias("n_shingles"), F.lit(None).cast("long").alias("component_id"), F.lit(True).alias("kept"))
    return out.unionByName(nobody)


def representatives(docs: DataFrame, words: int = 5, threshold: int = THRESHOLD) -> DataFrame:
    """``docs`` with one document of each group; of rows that repeat an id one row, the least by hashes of text and row."""
    gone = find_groups(docs, words, threshold).filter("NOT kept").select(F.col("doc_id").alias("__id"))
    rows = docs.join(gone, F.col("doc_id") == F.col("__id"), "left_anti")
    repeated = saved(docs.filter("doc_id IS NOT NULL").groupBy(F.col("doc_id").alias("__id")).agg(F.count(F.lit(1)).alias("n")).filter("n > 1").select("__id"), "repeated")
    if not repeated.take(1):
        return rows
    plain = [c for c, kind in docs.dtypes if "map<" not in kind]
    best = F.min_by(F.struct(*docs.columns), F.struct(F.xxhash64("text"), F.xxhash64(*plain))).alias("row")
    again = rows.join(repeated, F.col("doc_id") == F.col("__id"), "left_semi").groupBy("doc_id").agg(best).select("row.*")
    return rows.join(repeated, F.col("doc_id") == F.col("__id"), "left_anti").unionByName(again)


ORACLE = """
WITH RECURSIVE w AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\\x20\\x09-\\x0D]+') AS ws FROM documents),
s AS (SELECT DISTINCT doc_id, list_slice(ws, i, i + 3) AS sh FROM (SELECT doc_id, ws, unnest(range(1, greatest(1, len(ws) - 3) + 1)) AS i FROM w WHERE len(ws) > 0)),
z AS (SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id),
f AS (SELECT sh FROM s GROUP BY sh HAVING count(*) > 1),
t AS MATERIALIZED (SELECT s.* FROM s SEMI JOIN f USING (sh)),
p AS (SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS m FROM t a JOIN t b ON a.sh = b.sh AND a.doc_id < b.doc_id GROUP BY ALL),
e AS MATERIALIZED (SELECT a, b FROM p JOIN z x ON x.doc_id = a JOIN z y ON y.doc_id = b WHERE 100 * m >= 80 * (x.n + y.n - m)),
u AS MATERIALIZED (SELECT a, b FROM e UNION ALL SELECT b, a FROM e),
c AS (SELECT doc_id AS v, doc_id AS r FROM documents UNION SELECT u.b, c.r FROM c JOIN u ON u.a = c.v)
SELECT w.doc_id, coalesce(z.n, 0)::BIGINT AS n_shingles, min(c.r) AS component_id, w.doc_id = min(c.r) AS kept
FROM w LEFT JOIN z USING (doc_id) JOIN c ON c.v = w.doc_id GROUP BY w.doc_id, z.n"""
