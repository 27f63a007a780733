"""Joins of similar pairs against brute force."""

import numpy as np

from rulediv.operators import blocking


def vectors(n, seed=0):
    """Some directions with rows scattered around them: cosines on both sides of 0.3."""
    rng = np.random.default_rng(seed)
    return (rng.normal(size=(20, 64))[rng.integers(0, 20, n)] + 1.3 * rng.normal(size=(n, 64))).round(3)


def brute_cosines(m):
    unit = m / np.linalg.norm(m, axis=1, keepdims=True)
    return unit @ unit.T


def test_no_cosine_pair_is_lost_in_a_larger_table(spark):
    m = vectors(5200)
    want = brute_cosines(m) >= 0.3
    np.fill_diagonal(want, False)
    df = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(m)], "id long, v array<double>").repartition(4)
    got = blocking.cosine_pairs(df, "id", "v", 0.3).toPandas()
    seen = np.zeros_like(want)
    seen[got["tid_t"], got["tid_s"]] = True
    assert len(got) == want.sum() and (seen == want).all()


def test_cosine_pairs_of_edge_rows(spark):
    rows = [(1, [1.0, 0.0]), (2, [0.0, 0.0]), (3, None), (None, [1.0, 0.0]), (5, [2.0, 0.0]), (6, [0.0, 1.0])]
    got = blocking.cosine_pairs(spark.createDataFrame(rows, "id long, v array<double>"), "id", "v", 0.3).collect()
    assert sorted(tuple(r) for r in got) == [(1, 5), (5, 1)]
    assert blocking.cosine_pairs(spark.createDataFrame([], "id long, v array<double>"), "id", "v", 0.3).collect() == []


def test_vector_query_joins_all_ids(spark, tmp_path, monkeypatch):
    from rulediv import registry

    monkeypatch.setattr(blocking, "BLOCK", 40)
    m, labels = vectors(300, 1), np.arange(300) % 3
    spark.createDataFrame([(i, v.tolist(), int(x)) for i, (v, x) in enumerate(zip(m, labels))], "vec_id long, embedding array<float>, label int").write.parquet(str(tmp_path / "embeddings.parquet"))
    got = {(r["a"], r["b"]): r["c"] for r in registry.queries()["q_vector_cosine"](spark, str(tmp_path)).collect()}
    want = brute_cosines(m.astype(np.float32).astype(float))
    assert set(got) == {(i, j) for i in range(300) for j in range(i + 1, 300) if labels[i] == labels[j]}
    assert all(abs(c - want[p]) < 5.1e-5 for p, c in got.items())


def test_text_query_joins_texts_of_any_beginning(spark, tmp_path):
    from rulediv import registry

    rng = np.random.default_rng(2)
    words = np.array([f"w{i}" for i in range(400)])
    texts = [" ".join(rng.choice(words, 80)) for _ in range(40)]
    for i in range(40):
        own = texts[i].split()
        texts.append("A new headline over the text " + texts[i])
        own[:: 5 + i % 30] = ["edited"] * len(own[:: 5 + i % 30])
        texts.append(" ".join(own).upper())
    texts += ["", None, "one two", " \n", texts[0], "w1 w2 w3", "W1  w2\tw3"]
    spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").write.parquet(str(tmp_path / "documents.parquet"))

    def sets(t):
        w = (t or "").lower().split()
        return {tuple(w[i : i + 3]) for i in range(len(w) - 2)}

    s = [sets(t) for t in texts]
    want = {(i, j, round(len(s[i] & s[j]) / len(s[i] | s[j]), 6)) for i in range(len(s)) for j in range(i + 1, len(s)) if s[i] & s[j]}
    want = {x for x in want if x[2] >= 0.5}
    got = registry.queries()["q_text_jaccard"](spark, str(tmp_path)).collect()
    assert len(want) > 80 and {tuple(r) for r in got} == want and len(got) == len(want)
