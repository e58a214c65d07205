import random
import re

import numpy as np
import pytest

from hubwalk.llm import neardup
from hubwalk.llm.components import components


def brute(rows, words, threshold=80):
    """Component of each id by comparing all with all."""
    sets = {}
    for k, t in rows:
        w = re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))
        sets.setdefault(k, []).append({tuple(w[i : i + words]) for i in range(max(1, len(w) - words + 1))} if w else set())
    head = {k: k for k in sets}

    def find(x):
        while head[x] != x:
            x = head[x]
        return x

    for a in sets:
        for b in sets:
            if a < b and any(x and y and 100 * len(x & y) >= threshold * len(x | y) for x in sets[a] for y in sets[b]):
                x, y = find(a), find(b)
                head[max(x, y)] = min(x, y)
    return {k: find(k) for k in sets}


def texts(seed, groups=12, copies=14, words=90, least=0, most=14):
    r, rows, k = random.Random(seed), [], 0
    for _ in range(groups):
        base = ["".join(r.choice("abcdefghij") for _ in range(5)) for _ in range(words)]
        for _ in range(copies):
            own = list(base)
            for _ in range(r.randrange(least, most)):
                own[r.randrange(len(own))] = "".join(r.choice("klmnop") for _ in range(5))
            rows.append((k, " ".join(own)))
            k += 1
    r.shuffle(rows)
    return rows


@pytest.mark.parametrize("seed", [1, 2])
def test_components_equal_brute_force(spark, seed):
    rows = texts(seed)
    docs = spark.createDataFrame(rows, "doc_id bigint, text string").repartition(5)
    got = {r["doc_id"]: r["component_id"] for r in neardup.find_groups(docs, words=4).collect()}
    assert got == brute(rows, 4)


def test_hot_group_far_from_its_stars(spark):
    rows = texts(7, groups=1, copies=150, words=120, least=2, most=16) + [(1000 + k, t) for k, t in texts(8, groups=3, copies=2)]
    docs = spark.createDataFrame(rows, "doc_id bigint, text string")
    got = {r["doc_id"]: r["component_id"] for r in neardup.find_groups(docs, words=5).collect()}
    assert got == brute(rows, 5)


def test_links_just_over_the_threshold(spark):
    """Planted pairs at 0.80 to 0.82 are found, pairs at 0.76 to 0.79 are not linked, and none is lost to an estimate."""
    r, rows, want = random.Random(11), [], {}
    word = lambda a: "".join(r.choice(a) for _ in range(6))
    for k in range(150):
        base = [word("abcdefgh") for _ in range(400)]
        own = list(base)
        while True:  # more words are changed until the similarity of 5-word sets is just over or just under 0.8
            a, b = ({tuple(x[i : i + 5]) for i in range(396)} for x in (base, own))
            near = len(a & b) / len(a | b)
            if near <= (0.82 if k % 3 else 0.79):
                break
            own[r.randrange(400)] = word("mnopq")
        rows += [(2 * k, " ".join(base)), (2 * k + 1, " ".join(own))]
        want[2 * k + 1] = 2 * k if 100 * len(a & b) >= 80 * len(a | b) else 2 * k + 1
    got = {r["doc_id"]: r["component_id"] for r in neardup.find_groups(spark.createDataFrame(rows, "doc_id bigint, text string")).collect()}
    assert sum(v % 2 == 0 for v in want.values()) >= 80 and {k: got[k] for k in want} == want


def test_one_row_of_a_repeated_id(spark):
    rows = [(1, "some words that are here"), (1, "some words that are here"), (1, "quite another text"), (2, None), (2, None), (None, "x"), (None, "x")]
    docs = spark.createDataFrame(rows, "doc_id bigint, text string")
    left = neardup.representatives(docs).collect()
    assert sorted((r["doc_id"] or 0) for r in left) == [0, 0, 1, 2]


def test_defined_results(spark, odd_rows, no_rows):
    got = {r["doc_id"]: r for r in neardup.find_groups(odd_rows).collect()}
    assert len(got) == 9 and got[None]["kept"] and got[None]["component_id"] is None
    assert [got[k]["n_shingles"] for k in (1, 2, 6, 7)] == [0, 0, 0, 1]
    assert got[5]["component_id"] == 4 and not got[5]["kept"] and got[8]["component_id"] == 7 and got[1]["kept"] and got[2]["kept"]
    left = neardup.representatives(odd_rows)
    assert left.columns == odd_rows.columns and left.filter("doc_id = 5").count() == 0
    assert neardup.find_groups(no_rows).count() == 0 and neardup.representatives(no_rows).count() == 0


def test_hashes_see_words_only():
    a, b = (neardup.word_hashes(t.encode()) for t in ("Der  Hund\tläuft\nweg", "der hund läuft weg"))
    assert (a == b).all() and len(a) == 4
    assert (neardup.word_hashes(b"abc abd") != neardup.word_hashes(b"abd abc")).all()
    long = ("x" * 70_000 + " y " + "z" * 65_536 + " ab " * 20_000).encode()
    assert len(neardup.word_hashes(long)) == 20_003 and len(np.unique(neardup.word_hashes(long))) == 4
    one = neardup.shingle_set("a b c", 5)
    assert len(one) == 1 and len(neardup.shingle_set("", 5)) == 0 and len(neardup.shingle_set(None, 5)) == 0


def test_minhash_estimates_similarity():
    x = np.unique(neardup._mix(np.arange(2000, dtype=np.uint64)))
    y = np.unique(neardup._mix(np.arange(400, 2400, dtype=np.uint64)))
    agree = (neardup.minhashes(x, 2000) == neardup.minhashes(y, 2000)).mean()
    assert abs(agree - 1600 / 2400) < 0.05


def test_components_of_paths_and_stars(spark):
    links = [(k, k + 1) for k in range(60)] + [(100, k) for k in range(101, 140)] + [(500, 500), (701, 700)]
    df = spark.createDataFrame(links, "a bigint, b bigint")
    got = {r["node"]: r["component"] for r in components(df).collect()}
    assert got == {**{k: 0 for k in range(61)}, **{k: 100 for k in range(100, 140)}, 700: 700, 701: 700}
    assert components(df.limit(0)).count() == 0
