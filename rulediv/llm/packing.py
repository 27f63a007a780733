"""Operator 6, packing: documents cut into power-of-two pieces, equal lengths bucketed, no sequence across documents."""

from __future__ import annotations

import zlib
from itertools import chain, compress, repeat

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from rulediv.llm.shared import give_back, kept, parts_by_bytes, text_buffers, written

MAX_TOKENS = 2048
END_ID = 1
#: Distinct words whose ids a worker remembers.
REMEMBERED = 1_100_000
BATCH_BYTES = 1 << 20
#: Texts whose pieces are held at once.
PART_BYTES = 8 << 20


class WordIds:
    """Token ids by word. The vocabulary's rules drop white space and never join across it, nor across a letter and a following full stop or comma that ends its white-space word; so a text's ids are its words' ids in order, and each distinct word is encoded once."""

    def __init__(self, path: str):
        from tokenizers import Tokenizer

        self.model = Tokenizer.from_file(path)
        ends = np.zeros(self.model.get_vocab_size(), bool)
        ends[[i for t, i in self.model.get_vocab().items() if t.endswith("</w>")]] = True
        self.ends_word = ends
        self.stops = {ord(c): self.model.encode(c, add_special_tokens=False).ids[0] for c in ".,"}
        self.forget()

    def forget(self):
        self.index: dict[bytes, int] = {}
        self.flat = np.zeros(1 << 16, np.uint32)
        self.starts = np.zeros(1 << 16, np.int64)
        self.sizes = np.zeros(1 << 16, np.int64)
        self.used = 0

    def _add(self, words: list[bytes], ids: np.ndarray, sizes: np.ndarray) -> None:
        n, total = len(self.index), len(ids)
        while n + len(words) > len(self.starts):
            self.starts, self.sizes = np.concatenate([self.starts] * 2), np.concatenate([self.sizes] * 2)
        while self.used + total > len(self.flat):
            self.flat = np.concatenate([self.flat] * 2)
        self.sizes[n : n + len(words)] = sizes
        self.starts[n : n + len(words)] = self.used + np.cumsum(sizes) - sizes
        self.flat[self.used : self.used + total] = ids
        self.used += total
        self.index.update(zip(words, range(n, n + len(words))))

    def _learn(self, words: list[bytes]) -> None:
        """Words that end in a stop after a letter get the ids of what precedes it, then the stop's."""
        stopped = [w for w in words if len(w) > 1 and w[-1] in b".," and 97 <= w[-2] <= 122]
        if not stopped:
            return self._learn_whole(words)
        apart = set(stopped)
        stems = [w[:-1] for w in stopped]
        self._learn_whole(list(dict.fromkeys([*(w for w in words if w not in apart), *(s for s in stems if s not in self.index)])))
        stems, stopped = zip(*((s, w) for s, w in zip(stems, stopped) if w not in self.index))
        which = np.fromiter(map(self.index.__getitem__, stems), np.int64, len(stems))
        sizes = self.sizes[which] + 1
        ends = np.cumsum(sizes)
        # One place too many is read for each word, and then overwritten with its stop.
        ids = self.flat[np.minimum(np.repeat(self.starts[which] - ends + sizes, sizes) + np.arange(ends[-1]), len(self.flat) - 1)]
        ids[ends - 1] = [self.stops[w[-1]] for w in stopped]
        self._add(stopped, ids, sizes)

    def _learn_whole(self, words: list[bytes]) -> None:
        """Words of letters alone are one token group each, whose last token says that it ends a word: they are encoded as one text. Others are encoded one by one."""
        texts = [w.decode() for w in words]
        alone = [t.isalpha() for t in texts]
        if any(alone):
            # The fast form of encoding keeps no places in the text.
            ids = np.array(self.model.encode_batch_fast([" ".join(compress(texts, alone))], add_special_tokens=False)[0].ids, np.uint32)
            last = np.flatnonzero(self.ends_word[ids])
            if len(last) == sum(alone) and last[-1] == len(ids) - 1:
                self._add(list(compress(words, alone)), ids, np.diff(last, prepend=-1))
            else:
                alone = [False] * len(words)
        rest = [(w, t) for w, t, a in zip(words, texts, alone) if not a]
        if rest:
            ids = [e.ids for e in self.model.encode_batch_fast([t for _, t in rest], add_special_tokens=False)]
            self._add([w for w, _ in rest], np.fromiter(chain.from_iterable(ids), np.uint32), np.fromiter(map(len, ids), np.int64, len(ids)))

    def encode(self, texts: list[bytes]) -> list[np.ndarray]:
        """Ids of each text."""
        words, counts = [], []
        for text in texts:
            # Lower case of A-Z early lets more words share an entry; not where a special token's string may stand, which is matched in its own case.
            if b"<|" in text:
                own = text.split()
            else:
                own = text.lower().split()
            words += own
            counts.append(len(own))
        look = lambda some: np.fromiter(map(self.index.get, some, repeat(-1)), np.int64, len(some))
        which = look(words)
        unknown = np.flatnonzero(which < 0)
        if len(unknown):
            new = [words[i] for i in unknown]
            distinct = list(dict.fromkeys(new))
            if len(self.index) + len(distinct) > REMEMBERED:
                self.forget()
                new, unknown, distinct = words, slice(None), list(dict.fromkeys(words))
            self._learn(distinct)
            which[unknown] = look(new)
        sizes = self.sizes[which]
        ends = np.concatenate([[0], np.cumsum(sizes)])
        flat = self.flat[np.repeat(self.starts[which] - ends[:-1], sizes) + np.arange(ends[-1])]
        bounds = ends[np.concatenate([[0], np.cumsum(counts, dtype=np.int64)])]
        return [flat[a:b] for a, b in zip(bounds[:-1], bounds[1:])]


def _groups(sizes: np.ndarray, limit: int):
    """Runs of rows of about `limit` bytes."""
    start, total = 0, 0
    for i, n in enumerate(sizes):
        total += int(n)
        if total >= limit or i == len(sizes) - 1:
            yield start, i + 1
            start, total = i + 1, 0


def binary_lengths(total: int, limit: int = MAX_TOKENS) -> list[int]:
    """Lengths of a document's pieces: as many of `limit` as fit, then the binary digits of the rest, largest first."""
    rest = total % limit
    return [limit] * (total // limit) + [1 << b for b in range(rest.bit_length() - 1, -1, -1) if rest >> b & 1]


def _cut(batch: pa.RecordBatch, encoder: WordIds, task: int, turns: dict[int, int], limit: int, end_id: int, with_ids: bool) -> pa.RecordBatch:
    """The pieces of a batch's texts; `turns` goes on from batch to batch."""
    raw, offsets = text_buffers(batch.column("text"))
    raw, rows, owners, encoded = raw.tobytes(), [], [], []
    for first, last in _groups(np.diff(offsets), BATCH_BYTES):
        for i, ids in enumerate(encoder.encode([raw[offsets[j] : offsets[j + 1]] for j in range(first, last)]), first):
            ids = np.append(ids, np.uint32(end_id)).astype("<u4", copy=False)
            raw_ids, start = ids.tobytes(), 0
            if with_ids:
                encoded.append(ids)
            for n in binary_lengths(len(ids), limit):
                turn = turns[n] = turns.get(n, -1) + 1
                rows.append((start, n, zlib.crc32(raw_ids[4 * start : 4 * (start + n)]), len(ids), turn))
                owners.append(i)
                start += n
    cols = list(zip(*rows)) if rows else [()] * 5
    out = [batch.column("doc_id").take(pa.array(owners, pa.int64())), *(pa.array(c, pa.int64()) for c in cols), pa.array([task] * len(rows), pa.int32())]
    names = ["doc_id", "start", "length", "ids_crc32", "doc_tokens", "turn", "task"]
    if with_ids:
        # Pieces follow one another, so their lengths alone cut the ids of all texts into lists.
        ends = np.concatenate([[0], np.cumsum(cols[1], dtype=np.int64)]).astype(np.int32)
        out.append(pa.ListArray.from_arrays(pa.array(ends), pa.array(np.concatenate([np.zeros(0, "<u4"), *encoded]).view(np.int32))))
        names.append("ids")
    return pa.RecordBatch.from_arrays(out, names)


def cut_pieces(docs: DataFrame, tokenizer_path: str, limit: int = MAX_TOKENS, end_id: int = END_ID, with_ids: bool = False) -> DataFrame:
    """A row a piece with its place in its document and, by task and length, its turn in that length's bucket."""
    if limit & (limit - 1):
        raise ValueError("the limit must be a power of two")

    def run(batches):
        encoder, task, turns = kept(f"packing {tokenizer_path}", lambda: WordIds(tokenizer_path)), TaskContext.get().partitionId(), {}
        for whole in batches:
            for batch in parts_by_bytes(whole, PART_BYTES):
                yield _cut(batch, encoder, task, turns, limit, end_id, with_ids)
        give_back()

    return docs.select("doc_id", "text").mapInArrow(run, "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, turn long, task int" + ", ids array<int>" * with_ids)


def pack(docs: DataFrame, tokenizer_path: str, limit: int = MAX_TOKENS, end_id: int = END_ID, with_ids: bool = False) -> DataFrame:
    """Sequences of one piece each, numbered through the buckets from the longest length to the shortest.

    Every piece is as long as a power of two, so no sequence is padded and none crosses documents. Returns doc_id, start, length, ids_crc32, doc_tokens, sequence_id, offset (0) and, on request, the ids.
    Nulls: a null text is empty and gives one piece, the end id alone; a null doc_id stays null. Repeated rows are packed each for itself. Other columns of `docs` are not read. An empty table gives no piece.
    Pieces are written before they are numbered; the numbering needs only the counts by task and length, at most twelve rows a task. These are written too: the planner then sees their size and broadcasts them where it allows, so that pieces with their ids are not exchanged."""
    pieces = written(cut_pieces(docs, tokenizer_path, limit, end_id, with_ids), "pieces")
    counts = pieces.groupBy("length", "task").agg(F.count(F.lit(1)).alias("n"))
    bases = written(counts.select("length", "task", (F.sum("n").over(Window.orderBy(F.desc("length"), "task")) - F.col("n")).alias("base")), "bases")
    numbered = pieces.join(bases, ["length", "task"]).select("doc_id", "start", "length", "ids_crc32", "doc_tokens", (F.col("base") + F.col("turn")).alias("sequence_id"), F.lit(0).cast("long").alias("offset"), *(["ids"] if with_ids else []))
    return numbered
