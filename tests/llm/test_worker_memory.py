"""What a Python worker keeps from one task to another."""

import gc
import weakref

from rulediv import _tokenizer_assets
import pyarrow as pa

from rulediv.llm import minhash, packing, shared


def test_other_operators_end_what_is_kept():
    class Model:
        pass

    first = shared.kept("a", Model)
    assert shared.kept("a", Model) is first
    gone = weakref.ref(first)
    del first
    second = weakref.ref(shared.kept("b", Model))
    gc.collect()
    assert gone() is None and second() is not None
    shared.begin_lean()
    gc.collect()
    assert second() is None


def test_near_duplicates_run_without_the_packing_encoder(spark):
    docs = spark.createDataFrame([(i, f"one two three four five six {i}") for i in range(8)], "doc_id long, text string").coalesce(1)
    packing.cut_pieces(docs, _tokenizer_assets.path("word_bpe_49k.json")).count()

    def left(batches):
        for batch in batches:
            yield pa.RecordBatch.from_pydict({"n": [len(shared._kept)]})

    look = lambda: max(r.n for r in docs.mapInArrow(left, "n long").collect())
    look()
    minhash.sketch(docs, minhash.Scheme.of(80)).write.format("noop").mode("overwrite").save()
    assert look() == 0


def test_pieces_in_parts_are_those_of_the_whole():
    encoder = packing.WordIds(_tokenizer_assets.path("word_bpe_49k.json"))
    batch = pa.RecordBatch.from_pydict({"doc_id": pa.array(range(40)), "text": pa.array(["some words, and more. " * (i % 7) + str(i) for i in range(40)])})
    turns, parts = {}, []
    whole = packing._cut(batch, encoder, 3, {}, 16, 1, True)
    for part in shared.parts_by_bytes(batch, 200):
        parts.append(packing._cut(part, encoder, 3, turns, 16, 1, True))
    assert len(parts) > 5 and pa.Table.from_batches(parts).to_pylist() == whole.to_pylist()
