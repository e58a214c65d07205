from pyspark.sql import functions as F

from hubwalk.llm import linededup


def own(k, n=4):
    """Lines that stand in text k only."""
    return "\n".join(" ".join(f"{w}{chr(97 + k // 26)}{chr(97 + k % 26)}" for w in ("ka", "lo", "mi", "nu", "pe")) + " " + chr(97 + i // 26) + chr(97 + i % 26) for i in range(n))


def dropped(spark, texts, **kw):
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id bigint, text string")
    return {r["doc_id"]: (r["__n_dropped"], r["text"]) for r in linededup.clean(docs, **kw).collect()}


def test_short_lines_recur(spark):
    got = dropped(spark, [f"{own(k)}\nAll rights reserved.\nrare line" if k < 8 else f"{own(k)}\nAll rights reserved." for k in range(12)])
    assert "reserved" in got[0][1] and all(n == 1 and "reserved" not in t for k, (n, t) in got.items() if k)
    assert all("rare line" in got[k][1] for k in range(8))


def test_fields_by_any_white_space(spark):
    gaps = [" ", "\t", "\u00a0", "  ", "\u2003"]
    got = dropped(spark, [f"{own(k)}\n" + gaps[k].join("one notice that stands in all of them".split()) + "\r" * (k % 2) for k in range(5)])
    assert [got[k][0] for k in range(5)] == [0, 1, 1, 1, 1]


def test_rows(odd_rows, no_rows):
    got = linededup.clean(odd_rows).collect()
    assert len(got) == odd_rows.count() and set(odd_rows.columns) <= set(linededup.clean(odd_rows).columns)
    assert {(r["doc_id"], r["text"]) for r in got} == {(r["doc_id"], r["text"]) for r in odd_rows.collect()}
    assert linededup.clean(no_rows).count() == 0 and linededup.report(no_rows).count() == 0
    plan = linededup.clean(odd_rows)._jdf.queryExecution().toString()
    assert not any(x in plan for x in ("Python", "Pandas", "Arrow"))


def test_first_document_keeps_a_line(spark):
    got = dropped(spark, [f"{own(k)}\nposted by user {k * 7} from some place far away" for k in range(6)])
    assert [got[k][0] for k in range(6)] == [0, 1, 1, 1, 1, 1]


def test_long_lines_recur_at_two_texts(spark):
    long, short = (" ".join(f"{w}{i}" for i in map(chr, range(97, 97 + n))) for w, n in (("big", 26), ("few", 20)))
    long = f"{long} {long.upper()}"
    got = dropped(spark, [f"{own(k, 120)}\n{long}\n{short}" if k < 2 else own(k) for k in range(4)])
    assert [got[k][0] for k in range(4)] == [0, 1, 0, 0] and long not in got[1][1] and short in got[1][1]


def test_hosts_of_shared_lines_lose_them(spark):
    shared = [f"the {w} notice of this place stands everywhere {w}" for w in ("first", "second", "third")]
    got = dropped(spark, ["\n".join([*shared, f"own words {chr(97 + k)} only"]) for k in range(5)])
    assert [got[k][0] for k in range(5)] == [0, 3, 3, 3, 3]


def test_copies_count_once(spark):
    text = "\n".join(f"line {w} of a text that is copied often {w}{w}" for w in "abcdefgh")
    assert not any(n for n, _ in dropped(spark, [text] * 20).values())
    got = dropped(spark, [text, *[f"{text}\nend {w}" for w in "bcd"]])  # four texts share eight lines
    assert [got[k] for k in range(4)] == [(0, text), (8, "end b"), (8, "end c"), (8, "end d")]


def test_rows_without_ids(spark):
    docs = spark.createDataFrame([(None, f"{own(k)}\nsent by user {k * 7} from a place far away", 9) for k in range(6)], "doc_id bigint, text string, n_lines int")
    out = linededup.clean(docs)
    assert sorted(r["__n_dropped"] for r in out.collect()) == [0, 1, 1, 1, 1, 1]
    assert set(docs.columns) <= set(out.columns) and {r["n_lines"] for r in out.collect()} == {9}
    both = linededup.clean(docs.union(docs))
    assert sorted(r["__n_dropped"] for r in both.collect()) == [0, 0] + [1] * 10
    kept = linededup.clean(docs.unionByName(docs.limit(1).withColumn("doc_id", F.lit(3).cast("bigint"))))
    assert {r["doc_id"] for r in kept.filter("__n_dropped = 0").collect()} == {3}


def test_repeats_within_a_document(spark):
    line = "a notice that stands in every one of these"
    got = dropped(spark, [f"{line}\n{own(k)}\n{line}\n" for k in range(3)])
    assert [got[k][0] for k in range(3)] == [0, 2, 2] and got[1][1] == f"{own(1)}\n"


def test_variable_at_every_size(spark):
    name = lambda k: "".join(chr(97 + k // 5**i % 5) for i in range(3))
    texts = [f"{own(k, 1)}\nthis fine page was sent by u{name(k * 7 % 40)} on a sunny day to v{name(k // 40)} as asked" for k in range(600)]
    got = dropped(spark, texts)
    assert sum(n for n, _ in got.values()) == 599


def test_few_fixed_fields(spark):
    names = ["alice", "bob", "carol", "dave", "erin"]
    log = lambda k: f"Error 2026-01-0{k + 1} 10:00:0{k} from 10.0.0.{k} user {k * 3} code 40{k}"
    for line in (log, lambda k: f"posted by {names[k]} on Monday", lambda k: f"they all saw how {names[k]} left"):
        got = dropped(spark, [f"{own(k)}\n{line(k)}" for k in range(5)])
        assert [got[k][0] for k in range(5)] == [0, 1, 1, 1, 1]


def test_prose_and_numbers_stay(spark):
    words = ["pear", "plum", "fig", "kiwi", "lime", "date", "sloe", "okra", "leek", "kale"]
    prose = lambda k: "it is the " + " ".join(words[(k * j + j) % 10] + chr(97 + (k + j) % 26) for j in range(1, 8))
    got = dropped(spark, [f"{own(k)}\n{prose(k)}\n{k} {k * 3} x {k + 5} {k * k} {k * 7}" for k in range(12)])
    assert not any(n for n, _ in got.values())


def test_only_templates_of_several_texts_are_counted(spark, monkeypatch):
    rows, plans = {}, {}

    def saved(df, tag, f=linededup.saved):
        out = f(df, tag)
        rows[tag], plans[tag] = out.count(), df._jdf.queryExecution().executedPlan().toString()
        return out

    monkeypatch.setattr(linededup, "saved", saved)
    got = dropped(spark, [f"{own(k)}\na line of nine fields that stands in four" if k < 4 else own(k) for k in range(30)])
    assert [got[k][0] for k in range(5)] == [0, 1, 1, 1, 0]
    assert rows["linekeys"] == 30 * 4 + 4 and rows["found"] == 4 and rows["templates"] == 1
    assert "SortAggregate" not in plans["several"] and "ObjectHashAggregate" not in plans["lineways"]


def test_white_space_beside_characters_of_any_plane(spark):
    words = "one notice with a \U0001f600 that stands here".split()
    gaps = [" ", "　", "\u0085", " ", "\x1f", "\n"]
    got = dropped(spark, [f"{own(k)}\n" + gaps[k].join(words) for k in range(6)])
    assert [got[k][0] for k in range(6)] == [0, 1, 1, 1, 1, 0]
