"""Operator 5, token counts: lengths only, from batches balanced by bytes, with long texts split where no token can cross."""

from __future__ import annotations

import heapq
import re

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from rulediv.llm.shared import parts_by_bytes, text_buffers

#: Bytes of texts that are in memory as Python strings at once, and of a batch that is encoded.
PART_BYTES = 8 << 20
BATCH_BYTES = 1 << 20
PART_CHARS = 1 << 14
# A lone space between two characters that are neither spaces nor the vocabulary's space mark U+2581.
_BOUNDARY = re.compile("(?<=[^ ▁]) (?=[^ ▁])")
_models: dict[str, object] = {}


def _model(path: str):
    """The tokenizer, loaded once a worker. Raises if the vocabulary has a piece that spans a word's start, as parts would then not be independent."""
    if path not in _models:
        import sentencepiece

        model = sentencepiece.SentencePieceProcessor(model_file=path)
        if any("▁" in model.id_to_piece(i).lstrip("▁") for i in range(model.get_piece_size())):
            raise ValueError("a piece of this vocabulary crosses a word's start; its texts cannot be split")
        _models[path] = model
    return _models[path]


def split_safely(text: str, limit: int = PART_CHARS) -> list[str]:
    """Parts of about `limit` characters, cut at single spaces between words (the space goes: the tokenizer puts it before each part). A text without such a space stays whole."""
    parts, start = [], 0
    while len(text) - start > limit:
        cut = _BOUNDARY.search(text, start + limit)
        if cut is None:
            break
        parts.append(text[start : cut.start()])
        start = cut.end()
    parts.append(text[start:])
    return parts


def batch_lengths(texts, model, batch_bytes: int = BATCH_BYTES) -> list[int]:
    """Token counts of texts, encoded in batches balanced by bytes: the parts, longest first, each go to the batch with the fewest bytes so far, of as many batches as hold `batch_bytes` each."""
    counts, parts, owners = [0] * len(texts), [], []
    for i, text in enumerate(texts):
        for part in split_safely(text or ""):
            parts.append(part)
            owners.append(i)
    sizes = [len(p.encode()) for p in parts]
    batches = [(0, i, []) for i in range(max(1, -(-sum(sizes) // batch_bytes)))]
    for k in sorted(range(len(parts)), key=lambda k: -sizes[k]):
        size, i, members = batches[0]
        members.append(k)
        heapq.heapreplace(batches, (size + sizes[k], i, members))
    for _, _, members in batches:
        for k, ids in zip(members, model.encode([parts[k] for k in members], num_threads=1) if members else ()):
            counts[owners[k]] += len(ids)
    return counts


def count_tokens(docs: DataFrame, model_path: str, limit: int = 4096) -> DataFrame:
    """doc_id, n_bytes, n_tokens, over_limit for every row.

    Nulls: a null text counts as empty (0 tokens); a null doc_id stays null. Repeated rows give repeated results. Other columns of `docs` are not read.
    Narrow: one pass, no exchange; memory is bounded by `PART_BYTES` of texts, or the longest text."""

    def run(batches):
        model = _model(model_path)
        for whole in batches:
            for batch in parts_by_bytes(whole, PART_BYTES):
                texts = batch.column("text").to_pylist()
                counts = batch_lengths(texts, model)
                sizes = np.diff(text_buffers(batch.column("text"))[1])
                yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(sizes, pa.int64()), pa.array(counts, pa.int64()), pa.array([n > limit for n in counts], pa.bool_())], ["doc_id", "n_bytes", "n_tokens", "over_limit"])

    return docs.select("doc_id", "text").mapInArrow(run, "doc_id long, n_bytes long, n_tokens long, over_limit boolean")
