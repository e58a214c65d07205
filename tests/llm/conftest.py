import pytest


@pytest.fixture(scope="session")
def vocab():
    return pytest.importorskip("hubwalk._tokenizer_assets").path("byte_bpe_50k.json")


@pytest.fixture(scope="session")
def odd_rows(spark):
    """Nulls in every column, empty and long texts, ties, repeated rows, and extra columns with names that operators use."""
    long = " ".join(f"w{k % 977}" for k in range(30_000))
    rows = [
        (1, None, "en", "src1"), (2, "", "en", "src1"), (3, "plain text of a few words\nand a line", None, "src2"), (4, long, "en", None), (5, long, "de", "src3"),
        (5, long, "de", "src3"), (None, "no id here at all", "fr", "src4"), (6, "   \n\t ", "fr", "src4"), (7, "word", "en", "src1"), (8, "WORD", "en", "src1"),
    ]
    rows = [(*r, len(r[1]) if r[1] is not None else None, 0.5, "x", 7, 1.5, [1], True) for r in rows]
    return spark.createDataFrame(rows, "doc_id bigint, text string, lang string, source string, n_chars bigint, score double, kept string, n_tokens int, key double, ids array<int>, shard boolean")


@pytest.fixture(scope="session")
def no_rows(spark):
    return spark.createDataFrame([], "doc_id bigint, text string, lang string, source string, n_chars bigint")
