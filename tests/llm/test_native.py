import pytest
from pyspark.sql import functions as F

from hubwalk.llm import exactdedup, linededup, mixing, queries, sharding


@pytest.mark.parametrize("name", sorted(queries.ORACLE_SQL))
def test_query_says_what_sql_says(spark, data, duck, same, name):
    ours, theirs = same(queries.QUERIES[name](spark, data), duck, queries.ORACLE_SQL[name])
    assert ours == theirs and ours


def test_no_python_in_native_plans(odd_rows):
    for df in (mixing.select(odd_rows), linededup.clean(odd_rows), exactdedup.find_copies(odd_rows), sharding.place(odd_rows, "doc_id")):
        plan = df._jdf.queryExecution().toString()
        assert not any(x in plan for x in ("Python", "Pandas", "Arrow"))


def test_budgets_go_to_siblings_first(spark):
    rows = [(k, "w " * 9 + "w", "en", s) for s, n in (("src0", 2), ("src4", 50), ("src1", 50)) for k in range(hash(s) % 7 * 1000, hash(s) % 7 * 1000 + n)]
    docs = spark.createDataFrame(rows, "doc_id bigint, text string, lang string, source string")
    measured = docs.select("doc_id", mixing.source_domain(F.col("source")).alias("mix_domain"), F.col("lang").alias("mix_lang"), F.col("source").alias("mix_source"), F.lit(10).cast("bigint").alias("tokens"))
    got = {r["mix_source"]: r["budget"] for r in mixing.leaf_budgets(measured, ({}, {}, {}), (1, 1), 1, total=400).collect()}
    assert got == {"src0": 20, "src4": 180, "src1": 200}  # src0 is short by 80: its sibling takes it, the other domain keeps its half
    got = {r["mix_source"]: r["budget"] for r in mixing.leaf_budgets(measured, ({"d0": 3}, {}, {}), (1, 1), 1, total=800).collect()}
    assert got == {"src0": 20, "src4": 500, "src1": 280}  # the whole domain is short by 80
    assert {r["budget"] for r in mixing.leaf_budgets(measured, ({"d0": 0}, {}, {}), (1, 1), 2, total=100).collect()} == {0, 100}


@pytest.mark.parametrize("weights", [({}, {"en": 0}, {}), ({"d1": 7}, {"de": 5}, {"src1": 0, "src5": 3}), ({"d0": 0, "d1": 2}, {}, {}), ({}, {}, {"src0": 11})])
def test_no_budget_is_lost(spark, weights):
    """Against a water level found by halving, and by adding up."""
    held = [(f"d{i % 2}", lang, f"src{i}", 37 * (i + 1) + 100 * (lang == "en")) for i in range(6) for lang in ("en", "de", "fr")]
    measured = spark.createDataFrame([(k, *h) for k, h in enumerate(held)], "doc_id bigint, mix_domain string, mix_lang string, mix_source string, tokens bigint")
    w = [lambda name, given=given: given.get(name, 1) for given in weights]
    live = [h for h in held if all(f(n) > 0 for f, n in zip(w, h, strict=False))]

    def shares(budget, nodes, depth):
        """(leaf, real share) of a node's children."""
        if depth == 3:
            return {nodes[0][:3]: budget}
        kids = {n: [h for h in nodes if h[depth] == n] for n in {h[depth] for h in nodes}}
        room = {n: sum(h[3] for h in k) * 2 for n, k in kids.items()}
        low, high = 0.0, 1e6
        for _ in range(200):
            mid = (low + high) / 2
            low, high = (mid, high) if sum(min(room[n], mid * w[depth](n)) for n in kids) <= budget else (low, mid)
        return {leaf: x for n, k in kids.items() for leaf, x in shares(min(room[n], low * w[depth](n)), k, depth + 1).items()}

    for total in (0, 1, 97, 1500, 2501, 10**6):
        got = {tuple(r[:3]): r["budget"] for r in mixing.leaf_budgets(measured, weights, (1, 1), 2, total=total).collect()}
        want = shares(min(total, sum(h[3] for h in live) * 2), live, 0)
        assert sum(got.values()) == min(total, sum(h[3] for h in live) * 2)
        assert all(abs(b - want.get(leaf, 0)) <= 4 for leaf, b in got.items())


def test_weight_zero_gives_to_siblings(spark):
    rows = [(0, "d0", "en", "a", 500), (1, "d1", "de", "b", 500)]
    measured = spark.createDataFrame(rows, "doc_id bigint, mix_domain string, mix_lang string, mix_source string, tokens bigint")
    got = {r["mix_domain"]: r["budget"] for r in mixing.leaf_budgets(measured, ({}, {"en": 0}, {}), (1, 1), 1, total=400).collect()}
    assert got == {"d0": 0, "d1": 400}


def test_mix_takes_prefixes_and_epochs(spark, odd_rows, no_rows):
    docs = spark.range(500).select(F.col("id").alias("doc_id"), F.lit("a b c d").alias("text"), F.lit("en").alias("lang"), F.lit("src1").alias("source"))
    total = lambda t, **kw: mixing.select(docs, total=t, **kw).agg(F.sum(F.col("copies") * F.col("tokens"))).first()[0]
    assert total(1000) == 1000 and total(1003) == 1000 and total(2600) == 2600 and total(99999) == 4000 and total(0) == 0
    a = {r["doc_id"] for r in mixing.select(docs, total=400).filter("copies > 0").collect()}
    b = {r["doc_id"] for r in mixing.select(docs, total=800).filter("copies > 0").collect()}
    c = {r["doc_id"] for r in mixing.select(docs, total=400, seed=5).filter("copies > 0").collect()}
    assert a < b and len(a) == 100 and a != c
    assert mixing.select(odd_rows).count() == odd_rows.count() and mixing.select(no_rows).count() == 0
    assert mixing.mixed(odd_rows, share=(1, 1), max_epochs=1).columns == odd_rows.columns
    assert mixing.mixed(no_rows).count() == 0


def test_lines_recur(spark):
    fill = lambda a: "\n".join(f"{w} {a} stands {a}{w} in a line of its own {a}" for w in ("alpha", "beta", "gamma", "delta"))
    rows = [(k, f"{fill(chr(96 + k) * 3)}\nposted by user {k * 7} from some place far away\nshort line\n") for k in range(1, 13)]
    docs = spark.createDataFrame(rows, "doc_id bigint, text string")
    got = {r["doc_id"]: r for r in linededup.clean(docs, min_docs=5).collect()}
    assert "posted by" in got[1]["text"] and all("posted by" not in got[k]["text"] for k in range(2, 13))
    assert all("short line\n" in r["text"] for r in got.values())
    words = [("red", "one"), ("blue", "two"), ("green", "six"), ("pink", "ten"), ("grey", "nil"), ("teal", "few")]
    own = lambda a: "\n".join(f"{a} {x} {a}{x} stands in {x}{a} alone {a}" for x in ("pear", "plum", "fig", "kiwi"))
    docs = spark.createDataFrame([(k, f"{own(a)}\nthis fine page was sent by {a} on a sunny day") for k, (a, _) in enumerate(words)], "doc_id bigint, text string")
    got = {r["doc_id"]: r["__n_dropped"] for r in linededup.clean(docs, min_docs=5).collect()}
    assert got == {0: 0, 1: 1, 2: 1, 3: 1, 4: 1, 5: 1}


def test_exact_rows(odd_rows, no_rows):
    got = {(r["doc_id"], r["keep_id"], r["group_size"], r["kept"]) for r in exactdedup.find_copies(odd_rows).collect()}
    assert {(1, 2, 2, False), (2, 2, 2, True), (4, 5, 3, False), (5, 5, 3, True), (7, 8, 2, False), (8, 8, 2, True), (None, None, 1, True)} <= got
    assert exactdedup.find_copies(odd_rows).count() == odd_rows.count() and exactdedup.find_copies(no_rows).count() == 0


def test_directory_splits_overfull_buckets(spark):
    docs = spark.range(3000).select(F.col("id").alias("doc_id"), F.concat(F.lit("t"), F.col("id").cast("string")).alias("text"))
    rows = exactdedup.fingerprints(docs)
    index = exactdedup.build_index(docs, rows, 100)
    loads = index.groupBy("depth", "head").count().collect()
    assert max(r["count"] for r in loads) <= 100 and index.count() == 3000 and len(loads) < 100
    assert exactdedup.build_index(docs, rows, 5000).select("depth", "head").distinct().collect() == [(0, 0)]
    assert exactdedup.find_copies(docs, 100).filter("NOT kept").count() == 0


def test_directory_doubles_without_end(spark):
    keys = spark.range(64).select((F.col("id") % 8).alias("low"), F.col("id")).select(F.when(F.col("id") < 40, F.col("id")).otherwise(-F.col("id")).alias("key"))
    buckets = exactdedup.directory(keys, 2)  # forty keys differ in their last six bits only
    placed = exactdedup.in_buckets(keys, buckets)
    assert placed.count() == 64 and placed.groupBy("depth", "head").count().agg(F.max("count")).first()[0] <= 2
    assert buckets.agg(F.max("depth")).first()[0] > 60


def test_chain_tells_texts_of_one_key_apart(spark, monkeypatch):
    hashed = exactdedup.F.xxhash64
    monkeypatch.setattr(exactdedup.F, "xxhash64", lambda c: F.pmod(hashed(c), F.lit(3)).cast("long"))
    docs = spark.range(60).select(F.col("id").alias("doc_id"), F.concat(F.lit("T"), (F.col("id") % 20).cast("string")).alias("text"))
    for most in (exactdedup.MET_ROWS, 0):
        monkeypatch.setattr(exactdedup, "MET_ROWS", most)
        got = exactdedup.find_copies(docs, 4).collect()
        assert len(got) == 60 and all(r["keep_id"] == 40 + r["doc_id"] % 20 and r["group_size"] == 3 and r["kept"] == (r["doc_id"] >= 40) for r in got)


def test_one_of_repeated_rows_stays(spark):
    docs = spark.createDataFrame([(1, "a"), (1, "A"), (1, "a"), (0, "a"), (None, "b"), (None, "b"), (None, "a")], "doc_id bigint, text string")
    got = sorted(((r["doc_id"], r["keep_id"], r["group_size"], r["kept"]) for r in exactdedup.find_copies(docs).collect()), key=str)
    assert got == sorted([(1, 1, 5, True), (1, 1, 5, False), (1, 1, 5, False), (0, 1, 5, False), (None, 1, 5, False), (None, None, 2, True), (None, None, 2, False)], key=str)


def test_shards(spark, odd_rows, no_rows):
    owners = sharding.slot_owners()
    counts = [owners.count(i) for i in range(len(sharding.SHARDS))]
    assert max(counts) - min(counts) <= 1 and -1 not in owners
    one = sharding.moved_slots(spark, sharding.SHARDS, sharding.SHARDS[:-1]).first()
    assert one["moved"] < 2.5 * sharding.TABLE_SIZE / 64
    with pytest.raises(ValueError):
        sharding.slot_owners(size=100)
    assert sharding.slot_owners(("a", "b"), 7, {"b": 2}).count(1) > sharding.slot_owners(("a", "b"), 7, {"b": 2}).count(0)
    placed = sharding.place(odd_rows, "doc_id")
    assert placed.count() == odd_rows.count() and dict(placed.dtypes)["shard"] == "string"
    assert sharding.place(no_rows, "doc_id").count() == 0
    hot = spark.range(3000).select(F.col("id").alias("doc_id"), F.lit("src0").alias("source"))
    assert sharding.place(hot, "source").select("shard").distinct().count() == 1
    assert sharding.place(hot, "source", spread=64, spread_by="doc_id").select("shard").distinct().count() > 20
