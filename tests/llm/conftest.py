import pytest

#: Nulls, empty and long texts, repeated rows, one text under two ids, and columns named as operators name their own.
LONG = "z" * 30_000
PASSAGE = " ".join(f"word{i}" for i in range(70))
ROWS = [
    (1, None), (2, ""), (3, "   \n\t "), (4, LONG), (5, PASSAGE), (6, "before it\n" + PASSAGE + "\nafter it"), (7, PASSAGE), (7, PASSAGE),
    (None, PASSAGE + " x"), (8, "one"), (9, "one"), (10, "It's 12 <|endoftext|> ünïcödé 日本 \U0001f600"), (11, "a b c d e f g h i j\na b c d e f g h i j\na b c d e f g h i k"), (None, None),
]


@pytest.fixture(scope="session")
def edge(spark):
    rows = [(i, t, "en", "src0", len(t) if t else 0, 1.5, "k", [1]) for i, t in ROWS]
    return spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long, n_tokens double, word string, removed array<int>")


@pytest.fixture(scope="session")
def nothing(edge):
    return edge.limit(0)


@pytest.fixture(scope="session")
def small(spark):
    return spark.read.parquet("/root/testdata/sf0.001/documents.parquet").cache()


@pytest.fixture(scope="session")
def plain(small):
    return sorted((r["doc_id"], r["text"]) for r in small.select("doc_id", "text").collect())
