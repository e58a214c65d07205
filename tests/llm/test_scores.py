import math
import random

import numpy as np
import pytest

from hubwalk.llm import langid, toxicity


@pytest.fixture(scope="module")
def pieces_file():
    return pytest.importorskip("hubwalk._tokenizer_assets").path("piece_bpe_32k.model")


def test_forward_pass_sums_all_cuts(pieces_file):
    own = langid.pieces(pieces_file)
    probs = np.random.default_rng(1).random((len(own.number), 2))
    probs /= probs.sum(axis=0)
    model = langid.Model(pieces_file, ["x", "y"], np.zeros(2), probs).ready()

    def total(text, j):
        if not text:
            return 1.0
        return sum((probs[k, j] if (k := own.number.get(text[:i])) is not None else langid.UNKNOWN if i == 1 else 0.0) * total(text[i:], j) for i in range(1, len(text) + 1))

    words = ["the", "nation", "übung", "q日x", "a"]
    for word, got in zip(words, model.words(words), strict=True):
        for j in range(2):
            assert got[j] == pytest.approx(math.log(total(langid.START + word, j)), rel=1e-6)


def test_small_table_gives_the_same(pieces_file):
    own = langid.pieces(pieces_file)
    probs = np.random.default_rng(2).random((len(own.number), 3))
    model = langid.Model(pieces_file, ["x", "y", "z"], np.log([0.2, 0.3, 0.5]), probs / probs.sum(axis=0)).ready()
    texts = [None, "", "12 _", *(" ".join(f"w{chr(97 + k % 26)}{chr(97 + k * j % 26)}nd" for k in range(40)) for j in range(1, 9)), "x" * 500]
    want = [(model.langs[int(np.argmax(s))], s) for s in (model.prior + sum(model.words([w[i : i + 64]])[0] for w in langid.WORDS.findall(t or "") for i in range(0, len(w), 64)) for t in texts)]
    for room in (model.room, 7):
        model.room, model.row_of = room, {}
        got = model.predict(texts)
        assert [g[0] for g in got[:3]] == ["und"] * 3
        for (lang, score), (best, logs) in zip(got[3:], want[3:], strict=True):
            assert lang == best and score == pytest.approx(float(1 / np.exp(logs - logs.max()).sum()), rel=1e-6)


def test_expected_counts_fill_the_word(pieces_file):
    own = langid.pieces(pieces_file)
    counts = np.zeros(len(own.number))
    langid.expected(own, None, "nation", 3.0, counts)
    sizes = np.array([len(p) for p in own.number])
    assert (counts * sizes).sum() == pytest.approx(3.0 * len("nation") + 3.0)


def test_language_held_out(spark, data, pieces_file, odd_rows, no_rows):
    docs = spark.read.parquet(f"{data}/documents.parquet")
    out = langid.held_out_report(docs, pieces_file).join(docs.select("doc_id", "lang"), "doc_id").collect()
    held = [r for r in out if r["held_out"]]
    assert held and sum(r["lang"] == r["lang_pred"] for r in held) >= 0.95 * len(held)
    assert all(0 <= r["score"] <= 1 for r in out)
    odd = langid.held_out_report(odd_rows, pieces_file).collect()
    assert len(odd) == odd_rows.count() and all(r["lang_pred"] == "und" for r in odd if r["doc_id"] in (1, 2, 6))
    assert langid.held_out_report(no_rows, pieces_file).count() == 0


def test_folding():
    assert toxicity.fold("Stupіd! 1D10T, ｃlοwn wor​th1ess.") == toxicity.fold("stupid idiot clown worthless")
    assert toxicity.fold("") == " " and toxicity.fold_word("été") == "ete"


def test_matches_and_exceptions():
    lex = toxicity.Lexicon({toxicity.fold_word("trash"): 2.0, toxicity.fold_word("lowei") + "*": 3.0}, ("trash can",), 5.0, -1.0).ready()
    assert lex.load("put it in the trash can")[0] == 0 and lex.load("trash talk, TR4SH")[0] == 4.0
    assert lex.load("trashy")[0] == 0 and lex.load("loweischaft")[0] == 3.0 and lex.load(None) == (0.0, 0)
    assert lex.score("") < 0.5 < lex.score("you trash")
    assert lex.measure("trash " + "a " * 4000) < lex.measure("trash a")


def test_automaton_finds_what_a_plain_scan_finds():
    r = random.Random(4)
    words = ["".join(r.choice("abco") for _ in range(r.randrange(1, 5))) for _ in range(60)]
    for _ in range(40):
        terms = {w + r.choice(["", "*"]): r.random() + 0.1 for w in r.sample(words, 12)}
        exceptions = tuple(" ".join(r.sample(words, 2)) for _ in range(6))
        lex = toxicity.Lexicon(terms, exceptions).ready()
        text = " ".join(r.choice(words) for _ in range(80))
        said, safe, total = text.split(), set(), 0.0
        for e in exceptions:
            e = e.split()
            safe |= {i + j for i in range(len(said)) if said[i : i + len(e)] == e for j in range(len(e))}
        for i, w in enumerate(said):
            fits = [x for t, x in terms.items() if (w.startswith(t[:-1]) if t.endswith("*") else w == t)]
            total += max(fits, default=0.0) * (i not in safe)
        got, n = lex.load(text)
        assert got == pytest.approx(total) and n == 80


def test_learns_exception_phrases(spark):
    rows = [(k, f"you are a rotter number{k % 9} and more", 1) for k in range(200)] + [(k, f"the brave rotter of thing{k % 9} here", 0) for k in range(500, 520)]
    rows += [(k, f"plain words about thing{k % 9} here", 0) for k in range(1000, 1800)]
    lex = toxicity.learn(spark.createDataFrame(rows, "doc_id bigint, text string, toxic int")).ready()
    assert toxicity.fold("brave rotter").strip() in lex.exceptions and toxicity.fold("a rotter").strip() not in lex.exceptions
    assert lex.score("the brave rotter of old") < 0.5 < lex.score("you are a rotter")


def test_learns_words_of_either_label(spark):
    rows = [(k, f"some words about thing{k % 7} and {'nasty word' if k % 3 == 0 else 'nice word'} number {k}", int(k % 3 == 0)) for k in range(600)]
    lex = toxicity.learn(spark.createDataFrame(rows, "doc_id bigint, text string, toxic int"))
    assert toxicity.fold_word("nasty") in lex.terms and toxicity.fold_word("nice") not in lex.terms and toxicity.fold_word("number") not in lex.terms
    docs = spark.createDataFrame([(1, "a n4sty thing", 1), (2, "a nice thing", 2), (3, None, 3), (3, None, 3)], "doc_id bigint, text string, score int")
    got = toxicity.rate(docs, lex).collect()
    assert [r["predicted"] for r in got] == [1, 0, 0, 0] and all(0 <= r["score"] <= 1 for r in got)
    assert [tuple(r) for r in toxicity.accepted(docs, lex).collect()] == [(2, "a nice thing", 2), (3, None, 3), (3, None, 3)]


def test_without_labels_nothing_is_toxic(spark, odd_rows, no_rows):
    none = spark.createDataFrame([], "doc_id bigint, quality int, toxic int")
    out = toxicity.held_out_report(odd_rows, none).collect()
    assert len(out) == odd_rows.count() and {r["predicted"] for r in out} == {0}
    assert toxicity.held_out_report(no_rows, none).count() == 0
    odd = spark.createDataFrame([(1, 1, None), (None, 0, 1), (3, 1, 1), (4, 0, 0), (4, 0, 0)], "doc_id bigint, quality int, toxic int")
    assert toxicity.held_out_report(odd_rows, odd).count() == odd_rows.count()


def test_toxicity_held_out(spark):
    docs, labels = (spark.read.parquet(f"/root/testdata/sf0.01/{t}.parquet") for t in ("documents", "labels"))
    out = toxicity.held_out_report(docs, labels).join(labels, "doc_id").filter("held_out").collect()
    clean = [r["predicted"] for r in out if r["toxic"] == 0]
    toxic = [r["predicted"] for r in out if r["toxic"] == 1]
    assert sum(clean) <= 0.02 * len(clean) and sum(toxic) >= 0.6 * len(toxic)
