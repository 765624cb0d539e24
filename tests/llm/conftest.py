import pytest
from pyspark.sql import types as T

#: Columns that clash with names the operators use inside.
SCHEMA = T.StructType(
    [
        T.StructField("doc_id", T.LongType()),
        T.StructField("text", T.StringType()),
        T.StructField("source", T.StringType()),
        T.StructField("lang", T.StringType()),
        T.StructField("id", T.StringType()),
        T.StructField("digest", T.StringType()),
        T.StructField("size", T.StringType()),
        T.StructField("kept", T.StringType()),
    ]
)


@pytest.fixture(scope="session")
def make_docs(spark):
    def make(rows):
        """rows: (doc_id, text[, source[, lang]])"""
        full = [(r[0], r[1], r[2] if len(r) > 2 else "s", r[3] if len(r) > 3 else "en", "x", "y", "z", None) for r in rows]
        return spark.createDataFrame(full, SCHEMA)

    return make


WORDS = "alpha beta gamma delta epsilon zeta eta theta iota kappa lambda mu nu xi omicron pi rho sigma tau upsilon phi chi psi omega".split()


def prose(seed: int, n: int) -> str:
    import random

    r = random.Random(seed)
    return " ".join(r.choice(WORDS) + r.choice(["", "s", "ed", "ing", "a", "o"]) for _ in range(n))


@pytest.fixture(scope="session")
def odd_docs(make_docs):
    """Nulls, empty, white space only, one very long text, ties, repeated rows, a null id and a null source."""
    return make_docs(
        [
            (1, prose(1, 60), "a"), (2, prose(1, 60), "b"), (3, prose(2, 40), None), (4, None, "a"), (5, "", "b"), (6, " \t\n ", "a"),
            (7, prose(3, 30_000), "a"), (8, "Größe 東京 é\n\nwort", "c"), (9, prose(4, 50), "a"), (9, prose(4, 50), "a"), (None, prose(5, 45), "b"),
        ]
    )
