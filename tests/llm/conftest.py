import pytest


@pytest.fixture(scope="session")
def odd_docs(spark):
    """Nulls, empty and long texts, ties, repeated rows, and columns named like those that operators add."""
    long = " ".join(f"mot{i % 977} la" for i in range(12_000))
    rows = [
        (1, "The cat sat on the mat and then it ran away from the dog that came in.", "en"),
        (2, "The cat sat on the mat and then it ran away from the dog that came in.", "en"),
        (2, "The cat sat on the mat and then it ran away from the dog that came in.", "en"),
        (None, "A text without a number, which nobody asked for but which has to stay.", "en"),
        (3, None, None), (4, "", "en"), (5, " \n\t ", None), (6, "12 34 !!", "de"), (7, long, "fr"), (8, "one", "en"), (9, "日本語 été naïve 'tis <|endoftext|> x", "fr"), (-4, "negative  double  blanks", "en"),
    ]
    df = spark.createDataFrame(rows, "doc_id long, text string, lang string")
    for c in ("shard", "slot", "n_words", "n_hit", "_size", "offset", "score", "kept", "component_id", "_row", "spans"):
        df = df.selectExpr("*", f"'x' as {c}")
    return df


@pytest.fixture(scope="session")
def no_docs(odd_docs):
    return odd_docs.limit(0)
