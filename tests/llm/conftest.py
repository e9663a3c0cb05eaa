import pytest

#: Rows that every operator on texts must take: null, empty, blank, very long, odd characters, repeated rows and ids.
TEXTS = [
    (0, None), (1, ""), (2, " \n\t "), (3, "one"), (4, "one two three four"), (5, "one two three four five six"),
    (6, "Ünïcödé naïve café \u4e2d\u6587 \U0001f600 \u0130 \ufb01 x\u00a0y"), (7, "<|im_end|><|im_start|> <\\| a|b"), (8, "mail a.b@c.example.com or +49 30 1234567, ip 10.0.0.1."),
    (9, "word " * 3000), (10, "x" * 20_000), (11, "line one here\nline one here\nother line\n\n" * 40), (12, "one two three four five six"), (12, "one two three four five six"), (None, "no id here at all"),
    (13, " ".join(f"w{i % 97}v{i % 13}" for i in range(900))), (14, " ".join(f"w{i % 97}v{i % 13}" for i in range(880))),
]


@pytest.fixture(scope="session")
def odd(spark):
    """The odd texts, with further columns whose names operators use for themselves."""
    rows = [(i, t, "s", 7, "x", -1, b"q") for i, t in TEXTS]
    return spark.createDataFrame(rows, "doc_id long, text string, source string, node long, pattern string, n_words int, blob binary").repartition(3)


@pytest.fixture(scope="session")
def nothing(odd):
    return odd.where("false")


@pytest.fixture(scope="session")
def documents(spark, tiny):
    return spark.read.parquet(f"{tiny}/documents.parquet")
