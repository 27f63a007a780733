"""Operator 2, suffix-array dedup: repeats across documents by the common-prefix interval tree of an enhanced suffix array.

A suffix array of every byte would be many times the corpus. The array here is sparse: it holds the suffixes that start at anchors, the places whose 20-byte hash is the least of some 50-byte string's. Equal strings have equal anchors at equal offsets, so two documents that share a string of 50 bytes share an anchor in it.

1. Documents fall into blocks of some megabytes. A block sends 32 bits of each anchor's hash to the bucket that the hash names, and hears which of them other documents have. A 50-byte string over an anchor has 35 bytes from its start or 16 bytes before it; for shared anchors these two longer strings are asked for in the same way, as 20 bytes are often equal by chance.
2. For each anchor with a shared longer string a block sends a record once: the 30 bytes before it and the 50 from it, with the least and greatest id of the block's documents that have it. An anchor that very many blocks have, such as one in a passage of a third of all documents, has no bounded set of records; there the block sends every 50-byte string over it as a record of its own, to the bucket of that string's hash, where equal strings meet as one record a block.
3. A bucket sorts its records by what follows the anchor (suffix array with longest common prefixes) and by what precedes it, read backwards. A stack scan of the common prefixes gives the interval tree: each interval is a repeat with all its occurrences. An interval whose occurrences all have the same 30 bytes before the anchor is not left-diverse and is one repeat at every offset; others are divided by their left classes, offset by offset. The least id of a class is compared with those of its records, and the block hears where it is smaller.
4. Blocks mark the bytes and cut them out.

Strings are compared byte by byte; hashes only bring them together. What a task holds is a block, or a bucket's records; both are sized by bytes, and their numbers grow with the input."""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from rulediv.llm.shared import begin_lean, own_names, plain_names, text_buffers, text_bytes

LENGTH = 50
ANCHOR = 20
LEFT = LENGTH - ANCHOR
RECORD = LEFT + LENGTH
RIGHT_LONG, LEFT_LONG = 35, 16  # a string with less than 16 bytes before the anchor has 35 from it
BLOCK_BYTES = 4 << 20
BUCKET_BYTES = 8 << 20
#: An anchor in this many blocks is sent string by string. Below it, a bucket holds at most the records of so many blocks for an anchor; string by string costs up to 31 records in place of one.
HOT_BLOCKS = 512
_CHUNK = 1 << 19
_NO_LEFT, _NO_RIGHT = 0xFF, 0xFE  # never in UTF-8
_EMPTY = np.zeros(0, np.int64)


def _mixed(x):
    x = (x ^ (x >> np.uint64(31))) * np.uint64(0x7FB5D329728EA185)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x81DADEF4BC2DD44D)
    return x ^ (x >> np.uint64(33))


def _eights(data: np.ndarray) -> np.ndarray:
    """The eight bytes from every place, as numbers; zeros follow the last byte."""
    padded = np.concatenate([data, np.zeros(8, np.uint8)])
    return np.ascontiguousarray(np.lib.stride_tricks.as_strided(padded[:8].view("<u8"), (len(data),), (1,)))


def _hash_at(eights: np.ndarray, n: int) -> np.ndarray:
    """Hashes of the 20 bytes from each of the first n places."""
    return _mixed(_mixed(_mixed(eights[:n]) + eights[8 : 8 + n]) + eights[12 : 12 + n])


def _sliding(x: np.ndarray, f, width: int) -> np.ndarray:
    """f over every run of `width` values."""
    span = 1
    while 2 * span <= width:
        x = f(x[:-span], x[span:])
        span *= 2
    return f(x[: len(x) - (width - span)], x[width - span :]) if width > span else x


def find_anchors(data: np.ndarray, offsets: np.ndarray, usable: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """Places and hashes of the anchors of texts that lie one after another. Works through pieces of half a megabyte that overlap by what an anchor depends on, so memory does not follow the longest text."""
    n = len(data)
    if n < LENGTH:
        return _EMPTY, np.zeros(0, np.uint64)
    sizes = np.diff(offsets)
    left = np.repeat(offsets[1:], sizes) - np.arange(n)
    if usable is not None:
        left[~np.repeat(usable, sizes)] = 0
    places, hashes = [], []
    for a in range(0, n - ANCHOR + 1, _CHUNK):
        b = min(a + _CHUNK, n - ANCHOR + 1)
        lo, hi = max(0, a - LEFT), min(n, b + LENGTH)
        starts = hi - lo - ANCHOR + 1
        h = _hash_at(np.concatenate([_eights(data[lo:hi]), np.zeros(ANCHOR, np.uint64)]), starts)
        least = _sliding(np.concatenate([h, np.full(LEFT, np.uint64(2**64 - 1))]), np.minimum, LEFT + 1)
        least[left[lo : lo + starts] < LENGTH] = 0
        most = _sliding(np.concatenate([np.zeros(LEFT, np.uint64), least]), np.maximum, LEFT + 1)
        found = np.flatnonzero((most == h) & (h > 0))
        found = found[(found >= a - lo) & (found < b - lo)]
        places.append(found + lo)
        hashes.append(h[found])
    return np.concatenate(places), np.concatenate(hashes)


def _bucket_and_value(hashes: np.ndarray, buckets: int) -> np.ndarray:
    """The bucket above, 32 bits of the hash below."""
    return (hashes >> np.uint64(32)) % np.uint64(buckets) << np.uint64(32) | (hashes & np.uint64(0xFFFFFFFF))


class Block:
    """A block's documents, its anchors and, once it knows which are shared, its records. Everything follows from the documents and what buckets said, so each phase makes it anew."""

    def __init__(self, table: pa.Table, buckets: int):
        # Any fixed order does; rows of an exchange come in none.
        order = np.argsort(table.column("doc_id").fill_null(-1).to_numpy(), kind="stable")
        self.table = table.take(pa.array(order))
        self.buckets = buckets
        self.data, self.offsets = text_buffers(self.table.column("text"))
        column = self.table.column("doc_id")
        self.known = ~np.asarray(column.is_null())
        self.ids = column.fill_null(0).to_numpy()
        self.places, self.hashes = find_anchors(self.data, self.offsets, self.known)
        self.owner = np.searchsorted(self.offsets, self.places, "right") - 1
        self.names = _bucket_and_value(self.hashes, buckets)

    def anchor_messages(self):
        """(bucket, values, whether two documents of the block have it)."""
        return self._name_messages(self.names, self.owner)

    def longer_messages(self, shared: np.ndarray):
        """The same for the two longer strings of shared anchors."""
        at = self._found_in(shared)
        which, names = self._longer(at)
        return self._name_messages(names, self.owner[which])

    def _found_in(self, shared: np.ndarray) -> np.ndarray:
        """Anchors whose names are in a sorted array."""
        if not len(shared):
            return _EMPTY
        at = np.searchsorted(shared, self.names)
        at[at == len(shared)] = 0
        return np.flatnonzero(shared[at] == self.names)

    def _longer(self, anchors: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Names of the anchors' longer strings, where the document has room for them: (anchor, name) arrays, right ones first."""
        padded = np.concatenate([self.data, np.zeros(16, np.uint8)])
        eights = np.lib.stride_tricks.as_strided(padded[:8].view("<u8"), (len(self.data) + 8,), (1,))
        place, owner = self.places[anchors], self.owner[anchors]
        right = np.flatnonzero(self.offsets[owner + 1] - place >= RIGHT_LONG)
        left = np.flatnonzero(place - self.offsets[owner] >= LEFT_LONG)
        hashes = []
        for salt, begin, size in ((1, place[right], RIGHT_LONG), (2, place[left] - LEFT_LONG, LEFT_LONG + ANCHOR)):
            h = np.full(len(begin), np.uint64(salt))
            for i in (*range(0, size - 8, 8), size - 8):
                h = _mixed(h + eights[begin + i])
            hashes.append(h)
        return np.concatenate([anchors[right], anchors[left]]), _bucket_and_value(np.concatenate(hashes), self.buckets)

    def _name_messages(self, all_names: np.ndarray, owner: np.ndarray):
        names, first = np.unique(all_names, return_inverse=True)
        low, high = np.full(len(names), np.iinfo(np.int64).max), np.full(len(names), np.iinfo(np.int64).min)
        np.minimum.at(low, first, self.ids[owner])
        np.maximum.at(high, first, self.ids[owner])
        for bucket, part in _runs(names >> np.uint64(32)):
            yield bucket, (names[part] & np.uint64(0xFFFFFFFF)).astype(np.uint32), (low != high)[part].astype(np.uint8)

    def make_records(self, shared: np.ndarray, hot: np.ndarray, longer: np.ndarray) -> None:
        """shared: names of shared anchors, sorted; hot: whether each goes string by string; longer: sorted names of shared longer strings. Sets record bytes, and for each occurrence of a record its place and owner."""
        found = self._found_in(shared)
        which, names = self._longer(found)
        if len(longer):
            at = np.searchsorted(longer, names)
            at[at == len(longer)] = 0
            found = np.unique(which[longer[at] == names])
        else:
            found = _EMPTY
        at = np.searchsorted(shared, self.names) if len(found) else _EMPTY
        cold = found[~hot[at[found]]] if len(found) else _EMPTY
        warm = found[hot[at[found]]] if len(found) else _EMPTY
        # Hot anchors: every 50-byte string of the document over them.
        starts = self.offsets[self.owner[warm]]
        ends = self.offsets[self.owner[warm] + 1]
        strings = (self.places[warm][:, None] - np.arange(LEFT + 1)).ravel()
        fits = (strings >= np.repeat(starts, LEFT + 1)) & (strings + LENGTH <= np.repeat(ends, LEFT + 1))
        strings, which = np.unique(strings[fits], return_index=True)
        string_owner = np.repeat(self.owner[warm], LEFT + 1)[fits][which]
        place = np.concatenate([self.places[cold], strings])
        owner = np.concatenate([self.owner[cold], string_owner])
        whole = np.concatenate([np.zeros(len(cold), bool), np.ones(len(strings), bool)])
        pad = np.concatenate([np.zeros(LEFT, np.uint8), self.data, np.zeros(LENGTH, np.uint8)])
        bytes_at = np.lib.stride_tricks.sliding_window_view(pad, RECORD)[place] if len(place) else np.zeros((0, RECORD), np.uint8)
        records = np.ascontiguousarray(bytes_at)
        # No bytes of neighbouring documents.
        before, after = place - self.offsets[owner], self.offsets[owner + 1] - place
        records[:, :LEFT][np.arange(LEFT) < LEFT - np.where(whole, 0, before)[:, None]] = _NO_LEFT
        records[:, LEFT:][np.arange(LENGTH) >= after[:, None]] = _NO_RIGHT
        right = np.ascontiguousarray(records[:, LEFT:])
        eights = np.ascontiguousarray(right[:, :48]).view("<u8")
        key = _mixed(_mixed(_mixed(eights[:, 0]) + eights[:, 1]) + np.ascontiguousarray(right[:, 12:20]).view("<u8")[:, 0]) if len(right) else np.zeros(0, np.uint64)
        if len(strings):
            full = key.copy()
            for i in range(2, 6):
                full = _mixed(full + eights[:, i])
            full = _mixed(full + np.ascontiguousarray(right[:, 42:50]).view("<u8")[:, 0])
            key = np.where(whole, full, key)
        bucket = ((key >> np.uint64(32)) % np.uint64(self.buckets)).astype(np.int64)
        named = np.empty((len(records), RECORD + 8), np.uint8)
        named[:, :8] = bucket.astype(">u8").view(np.uint8).reshape(-1, 8)
        named[:, 8:] = records
        distinct, self.record_of = np.unique(named.view(f"S{RECORD + 8}").ravel() if len(named) else np.zeros(0, f"S{RECORD + 8}"), return_inverse=True)
        rows = np.frombuffer(distinct.tobytes(), np.uint8).reshape(-1, RECORD + 8)
        self.record_bucket = np.ascontiguousarray(rows[:, :8]).view(">u8").ravel().astype(np.int64)
        self.records = rows[:, 8:]
        self.occurrence_place, self.occurrence_owner = place, owner
        self.low, self.high = np.full(len(rows), np.iinfo(np.int64).max), np.full(len(rows), np.iinfo(np.int64).min)
        np.minimum.at(self.low, self.record_of, self.ids[owner])
        np.maximum.at(self.high, self.record_of, self.ids[owner])

    def record_messages(self):
        """(bucket, records, least ids, greatest ids)."""
        for bucket, part in _runs(self.record_bucket):
            yield bucket, self.records[part], self.low[part], self.high[part]

    def removed(self, replies) -> np.ndarray:
        """Which bytes go. replies: (bucket, record within the block's message to it, offsets from and to, least id) arrays."""
        begin = {b: p.start for b, p in _runs(self.record_bucket)}
        marks = np.zeros(len(self.data) + 1, np.int32)
        if replies:
            record = np.concatenate([r + begin[b] for b, r, _, _, _ in replies])
            o1, o2, least = (np.concatenate([x[i] for x in replies]) for i in (2, 3, 4))
            order = np.argsort(record, kind="stable")
            record, o1, o2, least = record[order], o1[order].astype(np.int64), o2[order].astype(np.int64), least[order]
            first, last = np.searchsorted(record, self.record_of), np.searchsorted(record, self.record_of, "right")
            n = last - first
            run = np.repeat(first - np.cumsum(n) + n, n) + np.arange(n.sum())
            place, owner = np.repeat(self.occurrence_place, n), np.repeat(self.occurrence_owner, n)
            later = least[run] < self.ids[owner]
            np.add.at(marks, (place - o2[run])[later], 1)
            np.add.at(marks, (place - o1[run] + LENGTH)[later], -1)
        return np.cumsum(marks[:-1]) > 0


def _runs(values: np.ndarray):
    """(value, slice) for every run of a sorted array."""
    if len(values):
        edges = np.concatenate([[0], np.flatnonzero(values[1:] != values[:-1]) + 1, [len(values)]])
        for a, b in zip(edges[:-1], edges[1:]):
            yield int(values[a]), slice(int(a), int(b))


def common_prefixes(rows: np.ndarray, lengths: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Order of the rows and, for each in that order, the length of the prefix it shares with the one before (0 for the first)."""
    if not len(rows):
        return _EMPTY, _EMPTY
    width = rows.shape[1]
    order = np.argsort(np.ascontiguousarray(rows).view(f"S{width}").ravel(), kind="stable")
    ordered, own = rows[order], lengths[order]
    same = ordered[1:] == ordered[:-1]
    shared = np.where(same.all(axis=1), width, same.argmin(axis=1))
    return order, np.concatenate([[0], np.minimum(shared, np.minimum(own[1:], own[:-1]))])


def interval_tree(prefixes: np.ndarray, least: int) -> tuple[np.ndarray, ...]:
    """Intervals of an enhanced suffix array whose common prefix has at least `least` bytes: first, last, depth and the parent's depth (less than `least` for roots). A scan with a stack of open intervals."""
    firsts, lasts, depths, parents, open_ = [], [], [], [], []
    values = prefixes.tolist()
    values.append(0)
    for i, p in enumerate(values):
        first = i - 1
        while open_ and open_[-1][1] > p:
            first, depth = open_.pop()
            firsts.append(first)
            lasts.append(i - 1)
            depths.append(depth)
            parents.append(max(p, open_[-1][1] if open_ else 0))
        if p >= least and (not open_ or open_[-1][1] < p):
            open_.append((first, p))
    return tuple(np.array(x, np.int64) for x in (firsts, lasts, depths, parents))


def least_ids(records: np.ndarray, low: np.ndarray, high: np.ndarray) -> tuple[np.ndarray, ...]:
    """For each record the offsets, from and to, at which a 50-byte string over its anchor is in a document with an id below its greatest, and the least such id: (record, from, to, id) arrays. An offset is the number of the string's bytes before the anchor."""
    n = len(records)
    if n == 0:
        return _EMPTY, _EMPTY, _EMPTY, _EMPTY
    left, right = np.ascontiguousarray(records[:, LEFT - 1 :: -1]), np.ascontiguousarray(records[:, LEFT:])
    left_size = LEFT - (left == _NO_LEFT).sum(axis=1)
    right_size = LENGTH - (right == _NO_RIGHT).sum(axis=1)
    order, prefixes = common_prefixes(right, right_size)
    back, suffixes = common_prefixes(left, left_size)
    rank = np.empty(n, np.int64)
    rank[back] = np.arange(n)
    rank = rank[order]  # in the suffix array's order from here on
    low, high, left_size = low[order], high[order], left_size[order]
    first, last, depth, parent = interval_tree(prefixes, ANCHOR)
    # A record alone with its whole right side is an interval of its own: other documents may have the record itself.
    size = last - first + 1
    deep = np.zeros(n, np.int64)
    member_of = np.repeat(np.arange(len(first)), size)
    members = np.repeat(first - np.cumsum(size) + size, size) + np.arange(size.sum())
    np.maximum.at(deep, members, depth[member_of])
    own = right_size[order]
    alone = np.flatnonzero((own > deep) & (low != high))
    first, last = np.concatenate([first, alone]), np.concatenate([last, alone])
    depth, parent = np.concatenate([depth, own[alone]]), np.concatenate([parent, np.maximum(deep[alone], ANCHOR - 1)])
    parent = np.maximum(parent, ANCHOR - 1)
    size = last - first + 1
    out = []

    def told(record, o1, o2, least):
        smaller = least < high[record]
        out.append((order[record[smaller]], o1[smaller], o2[smaller], least[smaller]))

    # Left classes at full width: the same for all occurrences of an interval that is not left-diverse.
    full = np.cumsum(suffixes < LEFT)[rank]
    heads = np.cumsum(size) - size
    members = np.repeat(first - heads, size) + np.arange(size.sum())
    classes = full[members]
    plain = (np.minimum.reduceat(classes, heads) == np.maximum.reduceat(classes, heads)) & (np.minimum.reduceat(left_size[members], heads) == LEFT) if len(heads) else np.zeros(0, bool)
    if plain.any():
        # One repeat at every offset of the interval's depths.
        least = np.minimum.reduceat(low[members], heads)
        which = np.repeat(np.arange(len(first)), size)
        mine = plain[which]
        which = which[mine]
        told(members[mine], LENGTH - depth[which], np.minimum(LENGTH - 1 - parent[which], LEFT), least[which])
    diverse = np.flatnonzero(~plain)
    for offset in range(LEFT + 1):
        cut = diverse[(depth[diverse] >= LENGTH - offset) & (parent[diverse] < LENGTH - offset)]
        if not len(cut):
            continue
        n_own = size[cut]
        which = np.repeat(np.arange(len(cut)), n_own)
        own = np.repeat(first[cut] - np.cumsum(n_own) + n_own, n_own) + np.arange(n_own.sum())
        enough = left_size[own] >= offset
        which, own = which[enough], own[enough]
        key = which * np.int64(n + 1) + (np.cumsum(suffixes < offset)[rank[own]] if offset else 0)
        turn = np.argsort(key, kind="stable")
        edges = np.flatnonzero(np.diff(key[turn], prepend=-1))
        if not len(edges):
            continue
        least = np.repeat(np.minimum.reduceat(low[own[turn]], edges), np.diff(np.append(edges, len(turn))))
        o = np.full(len(turn), offset)
        told(own[turn], o, o, least)
    return tuple(np.concatenate(x) for x in zip(*out)) if out else (_EMPTY,) * 4


def _merged(record, o1, o2, least):
    """Runs of neighbouring offsets with one least id, joined."""
    order = np.lexsort((o1, least, record))
    record, o1, o2, least = record[order], o1[order], o2[order], least[order]
    new = np.ones(len(record), bool)
    new[1:] = (record[1:] != record[:-1]) | (least[1:] != least[:-1]) | (o1[1:] != o2[:-1] + 1)
    heads = np.flatnonzero(new)
    return record[heads], o1[heads], o2[np.append(heads[1:], len(record)) - 1] if len(heads) else o2, least[heads]


_MESSAGE = "bucket int, block int, a binary, b binary, c binary"
_REPLY = "block int, kind int, bucket int, a binary, b binary, c binary, d binary"


def _messages(rows, names=("bucket", "block", "a", "b", "c")) -> pa.Table:
    kinds = {"bucket": pa.int32(), "block": pa.int32(), "kind": pa.int32()}
    cols = list(zip(*rows)) if rows else [[] for _ in names]
    return pa.table({k: pa.array(c, kinds.get(k, pa.binary())) for k, c in zip(names, cols)})


def _packed(x: np.ndarray) -> bytes:
    import zstandard

    return zstandard.ZstdCompressor(level=3).compress(np.ascontiguousarray(x).tobytes())


def _unpacked(x: bytes, dtype) -> np.ndarray:
    import zstandard

    return np.frombuffer(zstandard.ZstdDecompressor().decompress(x), dtype)


def _replies(kind: int, names: list) -> list:
    return [(block, kind, *rest) for block, *rest in names]


def _heard(table: pa.Table, kind: int):
    for row in table.filter(pc.equal(table.column("kind"), kind)).to_pylist():
        yield row


def _shared_names(table: pa.Table, kind: int = 0) -> tuple[np.ndarray, np.ndarray]:
    names, hot = [np.zeros(0, np.uint64)], [np.zeros(0, bool)]
    for row in _heard(table, kind):
        values = np.frombuffer(row["a"], np.uint32)
        names.append(values.astype(np.uint64) | np.uint64(row["bucket"]) << np.uint64(32))
        hot.append(np.frombuffer(row["b"], np.uint8).astype(bool))
    names, hot = np.concatenate(names), np.concatenate(hot)
    order = np.argsort(names)
    return names[order], hot[order]


def cut_repeats(docs: DataFrame, with_text: bool = False) -> DataFrame:
    """Every row with its columns as they are and n_bytes, n_removed, n_spans, kept_sha256; with `with_text`, its text is what is left (bytes of a code point that was cut through go too).

    A byte goes if a 50-byte string over it also starts in a document with a smaller doc_id, judged on the input.
    Nulls: a null text is empty. A row without a doc_id loses nothing and takes nothing from others. Rows that repeat an id take nothing from each other. Texts of less than 50 bytes stay. An empty table gives no row. Other columns must not be named like the results or `block`; `keep_rest` takes any."""
    _, size = text_bytes(docs)
    n_blocks, n_buckets = max(1, -(-size // BLOCK_BYTES)), max(1, -(-size // BUCKET_BYTES))
    names = docs.columns
    keyed = docs.withColumn("block", F.pmod(F.xxhash64("doc_id"), F.lit(n_blocks)).cast("int"))

    def anchors(key, table):
        begin_lean()
        block = Block(table, n_buckets)
        return _messages([(b, key[0].as_py(), v.tobytes(), two.tobytes(), None) for b, v, two in block.anchor_messages()])

    def longer(key, table, heard):
        begin_lean()
        if not table.num_rows or not heard.num_rows:
            return _messages([])
        block = Block(table, n_buckets)
        return _messages([(b, key[0].as_py(), v.tobytes(), two.tobytes(), None) for b, v, two in block.longer_messages(_shared_names(heard)[0])])

    def share(key, table, kind=0):
        begin_lean()
        blocks = table.column("block").to_pylist()
        values = [np.frombuffer(x, np.uint32) for x in table.column("a").to_pylist()]
        two = np.concatenate([np.frombuffer(x, np.uint8) for x in table.column("b").to_pylist()]).astype(bool)
        distinct, which, count = np.unique(np.concatenate(values), return_inverse=True, return_counts=True)
        several = count > 1
        several[which[two]] = True
        rows, at = [], 0
        for block, own in zip(blocks, values):
            mine = which[at : at + len(own)]
            at += len(own)
            keep = several[mine]
            if keep.any():
                rows.append((block, kind, key[0].as_py(), own[keep].tobytes(), (count[mine[keep]] >= HOT_BLOCKS).astype(np.uint8).tobytes(), None, None))
        return _messages(rows, ("block", "kind", "bucket", "a", "b", "c", "d"))

    def share_longer(key, table):
        return share(key, table, 2)

    def share_anchors(key, table):
        return share(key, table, 0)

    def records(key, table, heard):
        begin_lean()
        if not table.num_rows or not heard.num_rows:
            return _messages([])
        block = Block(table, n_buckets)
        block.make_records(*_shared_names(heard), _shared_names(heard, 2)[0])
        return _messages([(b, key[0].as_py(), _packed(r), _packed(low), _packed(high)) for b, r, low, high in block.record_messages()])

    def compare(key, table):
        begin_lean()
        blocks = table.column("block").to_pylist()
        parts = [_unpacked(x, np.uint8).reshape(-1, RECORD) for x in table.column("a").to_pylist()]
        low = np.concatenate([_unpacked(x, np.int64) for x in table.column("b").to_pylist()])
        high = np.concatenate([_unpacked(x, np.int64) for x in table.column("c").to_pylist()])
        record, o1, o2, least = _merged(*least_ids(np.concatenate(parts), low, high))
        starts = np.concatenate([[0], np.cumsum([len(p) for p in parts])])
        edges = np.searchsorted(record, starts)
        rows = []
        for i, block in enumerate(blocks):
            part = slice(edges[i], edges[i + 1])
            if edges[i + 1] > edges[i]:
                rows.append((block, 1, key[0].as_py(), _packed((record[part] - starts[i]).astype(np.uint32)), o1[part].astype(np.uint8).tobytes(), o2[part].astype(np.uint8).tobytes(), _packed(least[part])))
        return _messages(rows, ("block", "kind", "bucket", "a", "b", "c", "d"))

    result = T.StructType([*(f for f in docs.schema.fields), T.StructField("n_bytes", T.LongType()), T.StructField("n_removed", T.LongType()), T.StructField("n_spans", T.LongType()), T.StructField("kept_sha256", T.StringType())])

    def cut(key, table, heard):
        begin_lean()
        block = Block(table, n_buckets)
        gone = np.zeros(len(block.data), bool)
        if heard.num_rows:
            block.make_records(*_shared_names(heard), _shared_names(heard, 2)[0])
            gone = block.removed([(r["bucket"], _unpacked(r["a"], np.uint32).astype(np.int64), np.frombuffer(r["b"], np.uint8), np.frombuffer(r["c"], np.uint8), _unpacked(r["d"], np.int64)) for r in _heard(heard, 1)])
        sizes, removed, spans, digests, texts = [], [], [], [], []
        for a, b in zip(block.offsets[:-1], block.offsets[1:]):
            own, mark = block.data[a:b], gone[a:b]
            left = own[~mark].tobytes()
            sizes.append(int(b - a))
            removed.append(int(mark.sum()))
            spans.append(int(mark[:1].sum() + (mark[1:] & ~mark[:-1]).sum()))
            digests.append(hashlib.sha256(left).hexdigest())
            if with_text:
                texts.append(left.decode(errors="ignore"))
        out = block.table.select(names)
        if with_text:
            missing = np.asarray(out.column("text").is_null())
            out = out.set_column(names.index("text"), "text", pa.array(texts, pa.string(), mask=missing))
        for name, values, kind in (("n_bytes", sizes, pa.int64()), ("n_removed", removed, pa.int64()), ("n_spans", spans, pa.int64()), ("kept_sha256", digests, pa.string())):
            out = out.append_column(name, pa.array(values, kind))
        return out

    # One plan: the exchange of the texts by block is made once and read by four steps.
    by_block = keyed.groupBy("block")
    shared = by_block.applyInArrow(anchors, _MESSAGE).groupBy("bucket").applyInArrow(share_anchors, _REPLY)
    shared = shared.unionByName(by_block.cogroup(shared.groupBy("block")).applyInArrow(longer, _MESSAGE).groupBy("bucket").applyInArrow(share_longer, _REPLY))
    found = by_block.cogroup(shared.groupBy("block")).applyInArrow(records, _MESSAGE).groupBy("bucket").applyInArrow(compare, _REPLY)
    return by_block.cogroup(shared.unionByName(found).groupBy("block")).applyInArrow(cut, result)


def dedup_repeats(docs: DataFrame) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, kept_sha256 of every row; see `cut_repeats`."""
    return cut_repeats(docs.select("doc_id", "text")).select("doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256")


def keep_rest(docs: DataFrame) -> DataFrame:
    """The rows with what is left of their texts, and n_chars counted anew where there is such a column. A row of whose text nothing is left goes; null and empty texts stay as they came."""
    plain, names = plain_names(docs, ("doc_id", "text"))
    left = cut_repeats(plain, with_text=True)
    rest = left.where((F.col("n_removed") < F.col("n_bytes")) | (F.col("n_bytes") == 0))
    if "n_chars" in names:
        rest = rest.withColumn(names["n_chars"], F.length("text").cast(docs.schema["n_chars"].dataType))
    return own_names(rest, names)


def maximal_repeats(texts: list[bytes], least: int = LENGTH) -> list[tuple[bytes, list[tuple[int, int]]]]:
    """All maximal repeats of at least `least` bytes of a few texts, each with all its occurrences (text, start): the intervals of the full suffix array's tree that are left-diverse. For texts that fit a task; the corpus goes through `cut_repeats`."""
    suffixes = [(t[i:], k, i) for k, t in enumerate(texts) for i in range(len(t))]
    suffixes.sort()
    prefixes = np.zeros(len(suffixes), np.int64)
    for j in range(1, len(suffixes)):
        x, y = suffixes[j - 1][0], suffixes[j][0]
        n = 0
        while n < min(len(x), len(y)) and x[n] == y[n]:
            n += 1
        prefixes[j] = n
    out = []
    for first, last, depth, _ in zip(*interval_tree(prefixes, least)):
        where = [(k, i) for _, k, i in suffixes[first : last + 1]]
        before = {texts[k][i - 1] if i else (k,) for k, i in where}
        if len(before) > 1:
            out.append((suffixes[first][0][:depth], sorted(where)))
    return out


#: What `dedup_repeats` returns, as DuckDB says it: all 50-byte strings, each with the least id of a document that has it. Texts are hexadecimal, two digits a byte, and taken in parts of 256 starts, as a substring costs what lies before it.
REPEATS_SQL = """
WITH docs AS (SELECT row_number() OVER () AS r, doc_id, hex(encode(coalesce(text, ''))) AS h FROM documents),
starts AS (SELECT r, doc_id, h, unnest(range(0, length(h) // 2 - 49, 256)) AS c FROM docs),
parts AS (SELECT r, doc_id, c, substr(h, 2 * c + 1, 610) AS p FROM starts),
strings AS (SELECT r, doc_id, c, p, unnest(range(0, least(256, length(p) // 2 - 49))) AS j FROM parts),
windows AS (SELECT r, doc_id, c + j AS i, substr(p, 2 * j + 1, 100) AS s FROM strings),
firsts AS (SELECT s, min(doc_id) AS least_id FROM windows GROUP BY s),
marks AS (
  SELECT r, i, CASE WHEN i - lag(i) OVER (PARTITION BY r ORDER BY i) <= 50 THEN 0 ELSE 1 END AS fresh
  FROM windows JOIN firsts USING (s) WHERE least_id < doc_id),
numbered AS (SELECT r, i, sum(fresh) OVER (PARTITION BY r ORDER BY i) AS run FROM marks),
runs AS (SELECT r, run, min(i) AS a, max(i) + 50 AS b FROM numbered GROUP BY r, run),
gaps AS (SELECT r, a, b, lag(b, 1, 0) OVER (PARTITION BY r ORDER BY a) AS before FROM runs),
cut AS (
  SELECT r, count(*) AS n_spans, sum(b - a) AS n_removed, max(b) AS last,
    string_agg(substr(h, 2 * before + 1, 2 * (a - before)), '' ORDER BY a) AS head
  FROM gaps JOIN docs USING (r) GROUP BY r)
SELECT doc_id, CAST(length(h) // 2 AS BIGINT) AS n_bytes, CAST(coalesce(n_removed, 0) AS BIGINT) AS n_removed,
  CAST(coalesce(n_spans, 0) AS BIGINT) AS n_spans, sha256(unhex(coalesce(head, '') || substr(h, 2 * coalesce(last, 0) + 1))) AS kept_sha256
FROM docs LEFT JOIN cut USING (r)
"""
