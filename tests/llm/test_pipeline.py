"""The pipeline's stages on the small tables, each against brute force over what it was given."""

import zlib

import numpy as np

import corpus_pipeline
from rulediv.llm import registry
from tests.llm.test_operators import brute_cuts, rows


def test_stages(spark, sf_dir, tmp_path):
    docs, seen = spark.read.parquet(f"{sf_dir}/documents.parquet"), {}
    columns = docs.columns
    for name, stage in corpus_pipeline.STAGES:
        before = rows(docs)
        out = stage(spark, docs, sf_dir)
        out.write.parquet(str(tmp_path / name))
        docs = spark.read.parquet(str(tmp_path / name))
        seen[name] = (before, rows(docs))
        if name != "packing":
            assert docs.columns == columns
    before, after = seen["language_id"]
    assert len(after) >= 0.97 * len(before)
    before, after = seen["near_dedup"]
    from rulediv.llm.minhash import _shingle_set

    sets = {r["doc_id"]: _shingle_set(r["text"]) for r in before}
    label = {i: i for i in sets}
    links = [(a, b) for a in sets for b in sets if a < b and 100 * len(sets[a] & sets[b]) >= 80 * len(sets[a] | sets[b])]
    for _ in range(len(sets)):
        for a, b in links:
            label[a] = label[b] = min(label[a], label[b])
    assert {r["doc_id"] for r in after} == {i for i in sets if label[i] == i}
    before, after = seen["suffix_dedup"]
    left = {i: (len(b), bytes(x for x, k in zip(b, m) if not k).decode(errors="ignore"), any(m)) for i, b, m in brute_cuts([(r["doc_id"], r["text"]) for r in before])}
    assert any(cut for _, _, cut in left.values())
    assert {r["doc_id"]: r["text"] or "" for r in after} == {i: text for i, (size, text, _) in left.items() if text or not size}
    assert all(r["n_chars"] == len(r["text"]) for r in after)
    before, after = seen["mixing"]
    sizes = sum(len(r["text"].split()) for r in before)
    assert abs(sum(len(r["text"].split()) for r in after) - 1.5 * sizes) < 0.1 * sizes
    before, after = seen["packing"]
    assert {r["doc_id"] for r in after} == {r["doc_id"] for r in before} and sorted(r["sequence_id"] for r in after) == list(range(len(after)))
    assert all(len(r["ids"]) == r["length"] and zlib.crc32(np.array(r["ids"], "<u4").tobytes()) == r["ids_crc32"] for r in after)


def test_every_operator_has_a_query():
    names = registry.queries()
    assert "pipeline" in names and {int(n[2:].split("_")[0]) for n in names if n.startswith("op")} == set(range(1, 11))
