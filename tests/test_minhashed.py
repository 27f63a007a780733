"""Pairs of MLlib's MinHash tables against all pairs of its own vectors."""

import random

import pytest
from pyspark.ml.feature import HashingTF, MinHashLSH, MinHashLSHModel
from pyspark.sql import functions as F

from rulediv.operators import blocking, minhashed


def texts(n):
    """Words from few to many, in other case and spacing, with near and exact copies, an id of two texts, and texts without a shingle."""
    draw, out = random.Random(5), []
    for i in range(n):
        words = [draw.choice(["Ünder", "ß", "a", f"w{draw.randrange(400)}", f"w{draw.randrange(9)}"]) for _ in range(draw.choice([3, 4, 9, 40, 300]))]
        if i % 3 and out:
            words = draw.choice(out)[1].lower().split()
            for _ in range(draw.randrange(1 + len(words) // 6)):
                words[draw.randrange(len(words))] = f"v{draw.randrange(99)}"
        out.append((i, draw.choice([" ", "\t ", "\n\x0b"]).join(words) + draw.choice(["", "  "])))
    return [*out, (0, out[1][1]), (0, out[0][1]), (n, None), (n + 1, ""), (n + 2, "one two"), (None, out[0][1])]


def brute(spark, rows, least, features):
    """From the vectors and the tables' values that MLlib itself gives."""
    split = [(i, t.lower().split()) for i, t in rows if i is not None and t is not None]
    sets = spark.createDataFrame([(i, [" ".join(w[k : k + 3]) for k in range(len(w) - 2)]) for i, w in split if len(w) > 2], "id long, s array<string>")
    vectors = HashingTF(inputCol="s", outputCol="v", numFeatures=features, binary=True).transform(sets)
    hashed = MinHashLSH(inputCol="v", outputCol="h", numHashTables=5, seed=1).fit(vectors).transform(vectors).collect()
    known = sorted({(r["id"], frozenset(r["v"].indices.tolist()), tuple(h[0] for h in r["h"])) for r in hashed}, key=lambda x: x[0])
    out = []
    for a, x, g in known:
        for b, y, h in known:
            if a < b and any(p == q for p, q in zip(g, h)) and len(x & y) / len(x | y) >= least - 1e-9:
                out.append((a, b, len(x & y) / len(x | y)))
    return sorted(out)


@pytest.mark.parametrize("least, block, features", [(0.5, 1024, 1 << 18), (0.5, 7, 1 << 18), (0.2, 30, 1 << 10), (0.9, 1024, 1 << 18)])
def test_pairs_equal_those_of_all_vectors(spark, monkeypatch, least, block, features):
    rows = texts(240)
    want = brute(spark, rows, least, features)
    monkeypatch.setattr(MinHashLSHModel, "approxSimilarityJoin", None)  # no pair carries vectors
    monkeypatch.setattr(minhashed, "BLOCK", block)
    monkeypatch.setattr(minhashed, "BROADCAST_BYTES", 0 if block == 7 else 64 << 20)
    got = blocking.minhash_pairs(spark.createDataFrame(rows, "k long, t string").repartition(3), "k", F.col("t"), least, features=features).collect()
    got = sorted((r["tid_t"], r["tid_s"], r["score"]) for r in got)
    assert len(want) > 50 and [x[:2] for x in got] == [x[:2] for x in want]
    assert [x[2] for x in got] == pytest.approx([x[2] for x in want], abs=1e-6)


def test_no_rows_give_no_pairs(spark):
    assert blocking.minhash_pairs(spark.createDataFrame([], "k long, t string"), "k", F.col("t"), 0.5).collect() == []


def test_hashes_are_those_of_hashingtf(spark):
    terms = ["a", "ab", "abc", "abcd", "abcde", "ünï ß 漢字", "x" * 1001, "a b c"]
    places = [HashingTF(inputCol="s", outputCol="v", numFeatures=1 << 18).transform(spark.createDataFrame([([t],)], "s array<string>")).first()["v"].indices[0] for t in terms]
    assert [int(minhashed._features([t.encode()], len(t.split()), 1 << 18)[0][0]) for t in terms] == places
