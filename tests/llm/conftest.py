import pytest

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"
WORDS = "alpha beta gamma delta epsilon zeta eta theta iota kappa lambda mu nu xi omicron pi rho sigma tau upsilon".split()


def prose(seed: int, n: int) -> str:
    import random

    r = random.Random(seed)
    return " ".join(r.choice(WORDS) + str(r.randrange(50)) for _ in range(n))


@pytest.fixture(scope="session")
def edge_rows():
    """Nulls in every column, empty, blank and very long texts, ties, repeated rows."""
    base, long = prose(1, 120), prose(2, 60_000)
    return [
        (1, base, "en", "a", len(base)),
        (2, base, "en", "a", len(base)),
        (2, base, "en", "a", len(base)),
        (3, None, "en", None, None),
        (4, "", None, "b", 0),
        (5, " \n\t ", "fr", "b", 4),
        (6, long, "fr", "b", len(long)),
        (7, prose(3, 200) + " " + base, None, None, 0),
        (8, "ünï cödé ßß▁x  y " * 30, "de", "c", 1),
        (9, "one two", "de", "c", 7),
        (10, "ONE  two", "de", "c", 8),
        (None, prose(4, 50), "en", "a", 1),
        (-5, prose(3, 200), "en", "a", 2),
        (11, base + " extra1", "en", "a", 3),
    ]


@pytest.fixture(scope="session")
def edge(spark, edge_rows):
    return spark.createDataFrame(edge_rows, SCHEMA).repartition(3)


@pytest.fixture(scope="session")
def clashing(spark, edge):
    """Extra columns whose names the operators use themselves."""
    from pyspark.sql import functions as F

    names = ("id", "label", "key", "block", "bucket", "size", "target", "task", "turn", "score", "held_out", "rung", "whole", "tid", "sig", "center", "lines", "ghost", "pattern", "kept", "lang_pred")
    return edge.select("*", *(F.lit("x").alias(n) for n in names))


@pytest.fixture(scope="session")
def empty(spark):
    return spark.createDataFrame([], SCHEMA)
