"""Pairs of texts that share a value in one of MLlib's MinHash tables, with their distance on hashed shingles; the same rows as the model's similarity join gives, without vectors in its pairs.

Texts of equal vectors are one class, compared once. A table's value deals classes by bitmaps of at least two bits a feature, whose common bits bound how many features two classes share; a pair is looked at in the first table that brings it together. Only the pairs that the bound leaves get the features themselves. Values of many classes are compared in blocks, each pair of blocks in one task."""

from __future__ import annotations

import hashlib
import tempfile
import uuid

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Classes of one side of a block of pairs. Bytes of texts, and words of bitmaps, that are worked on at once.
BLOCK, PART_BYTES, PART_WORDS = 1024, 1 << 21, 1 << 20
#: Ids that go to the features of all classes, instead of these being exchanged for them.
BROADCAST_BYTES = 64 << 20
PRIME = 2038074743  # of MLlib's tables
_BLANK = np.zeros(256, bool)
_BLANK[[9, 10, 11, 12, 13, 32]] = True
_KEYS = ["table", "value", "low", "high"]


def kept(df: DataFrame, name: str) -> DataFrame:
    """Written once to the shared folder and read from then on."""
    from rulediv.operators.blocking import precomputed

    conf = df.sparkSession.sparkContext.getConf()
    folder = conf.get("spark.checkpoint.dir")
    if not folder:
        if not conf.get("spark.master").startswith("local"):
            raise ValueError("spark.checkpoint.dir must name a folder that driver and executors share")
        folder = tempfile.mkdtemp(prefix="rulediv-")
    return precomputed(df, f"{folder}/{name}-{uuid.uuid4().hex}")


def _murmur(data: np.ndarray, starts: np.ndarray, sizes: np.ndarray, seed: int = 42) -> np.ndarray:
    """MurmurHash3 (32 bits) of pieces of bytes, as HashingTF takes it of terms."""
    c1, c2 = np.uint32(0xCC9E2D51), np.uint32(0x1B873593)
    turn = lambda x, r: (x << np.uint32(r)) | (x >> np.uint32(32 - r))
    mixed = lambda k: turn(k * c1, 15) * c2
    padded = np.concatenate([data, np.zeros(4, np.uint8)]).astype(np.uint32)
    words = padded[:-3] | padded[1:-2] << np.uint32(8) | padded[2:-1] << np.uint32(16) | padded[3:] << np.uint32(24)
    order = np.argsort(-(sizes // 4), kind="stable")
    at, many = starts[order], (sizes // 4)[order]
    h = np.full(len(at), seed, np.uint32)
    for b in range(int(many[0]) if len(many) else 0):
        own = slice(0, int(np.searchsorted(-many, -b, "left")))
        h[own] = turn(h[own] ^ mixed(words[at[own] + 4 * b]), 13) * np.uint32(5) + np.uint32(0xE6546B64)
    rest = (sizes[order] % 4).astype(np.uint32)
    h ^= mixed(words[at + 4 * many] & ((np.uint32(1) << (rest * np.uint32(8))) - np.uint32(1)))
    h ^= sizes[order].astype(np.uint32)
    for shift, times in ((16, 0x85EBCA6B), (13, 0xC2B2AE35)):
        h = (h ^ (h >> np.uint32(shift))) * np.uint32(times)
    out = np.empty_like(h)
    out[order] = h ^ (h >> np.uint32(16))
    return out


def _features(texts: list[bytes], n: int, features: int) -> list[np.ndarray]:
    """Each text's distinct features in order: HashingTF's places of its shingles of n words, joined by one blank each."""
    data = np.frombuffer(b" ".join(texts) + b" ", np.uint8)
    ends = np.cumsum([len(t) + 1 for t in texts])
    word = ~_BLANK[data]
    # Of each run of blanks after a word one is left.
    left = word | np.concatenate([[False], word[:-1]])
    place = np.cumsum(left) - left
    edges = np.flatnonzero(np.diff(np.concatenate([[False], word, [False]]).astype(np.int8)))
    first, last = edges[::2], edges[1::2]
    owner = np.searchsorted(ends, first, "right")
    tight = np.where(word, data, np.uint8(32))[left]
    head = np.arange(max(0, len(first) - n + 1))
    head = head[owner[head] == owner[head + n - 1]]
    starts = place[first[head]]
    hashed = _murmur(tight, starts, place[last[head + n - 1]] - starts).view(np.int32).astype(np.int64) % features
    both = np.unique(owner[head] * features + hashed)
    bounds = np.searchsorted(both, np.arange(len(texts) + 1) * features)
    return [both[a:b] % features for a, b in zip(bounds[:-1], bounds[1:])]


def _packed(found: np.ndarray, features: int) -> bytes:
    """Two bytes a feature: numbers of features by their upper bits, then the lower 16 bits."""
    upper = np.bincount(found >> 16, minlength=((features - 1) >> 16) + 1).astype(np.uint32)
    return upper.tobytes() + (found & 0xFFFF).astype(np.uint16).tobytes()


def _unpacked(raw: bytes, features: int) -> np.ndarray:
    groups = ((features - 1) >> 16) + 1
    upper = np.frombuffer(raw, np.uint32, groups)
    return np.frombuffer(raw, np.uint16, offset=4 * groups).astype(np.int64) + (np.repeat(np.arange(groups), upper) << 16)


def _bitmap(found: np.ndarray) -> bytes:
    """Of as many bits as the least power of two, 64 or more, that is at least twice the features."""
    size = max(64, 1 << (2 * len(found) - 1).bit_length())
    bits = np.zeros(size, bool)
    bits[found & (size - 1)] = True
    return np.packbits(bits, bitorder="little").tobytes()


def sketches(docs: DataFrame, n: int, features: int, coefficients: list[tuple[int, int]]) -> DataFrame:
    """id, set (a digest of the features), n (how many), mins (the tables' values), bits (a bitmap), f (the features), of texts (id, text in lower case) of n words or more."""

    def run(batches):
        every = np.arange(1, features + 1, dtype=np.int64)
        tables = [(every * a + b) % PRIME for a, b in coefficients]
        for batch in batches:
            ids, texts = batch.column("id").to_pylist(), batch.column("text").cast(pa.large_binary())
            sizes = np.cumsum(pc.binary_length(texts).to_numpy(zero_copy_only=False))
            at = 0
            while at < len(ids):
                to = max(at + 1, int(np.searchsorted(sizes, (sizes[at - 1] if at else 0) + PART_BYTES, "right")))
                found = [(i, x) for i, x in zip(ids[at:to], _features(texts[at:to].to_pylist(), n, features)) if len(x)]
                packed = [_packed(x, features) for _, x in found]
                yield pa.RecordBatch.from_arrays(
                    [
                        pa.array([i for i, _ in found], pa.int64()),
                        pa.array([hashlib.blake2b(p, digest_size=16).digest() for p in packed], pa.binary()),
                        pa.array([len(x) for _, x in found], pa.int32()),
                        pa.array([[int(t[x].min()) for t in tables] for _, x in found], pa.list_(pa.int32())),
                        pa.array([_bitmap(x) for _, x in found], pa.binary()),
                        pa.array(packed, pa.binary()),
                    ],
                    ["id", "set", "n", "mins", "bits", "f"],
                )
                at = to

    return docs.mapInArrow(run, "id long, set binary, n int, mins array<int>, bits binary, f binary")


def _groups(batches):
    """Tables of all rows of some keys each, with the bounds of the keys' rows, from batches in the order of keys."""
    rest = None
    for batch in batches:
        table = pa.Table.from_batches([batch])
        table = table if rest is None else pa.concat_tables([rest, table])
        bounds = _bounds(table)
        if len(bounds) > 2:
            yield table.slice(0, bounds[-2]).combine_chunks(), bounds[:-1]
        rest = table.slice(bounds[-2]) if len(bounds) > 1 else table
    if rest is not None and rest.num_rows:
        yield rest.combine_chunks(), [0, rest.num_rows]


def _bounds(table: pa.Table) -> list[int]:
    if not table.num_rows:
        return [0]
    new = np.zeros(table.num_rows, bool)
    new[0] = True
    for key in _KEYS:
        x = table.column(key).to_numpy()
        new[1:] |= x[1:] != x[:-1]
    return [*np.flatnonzero(new).tolist(), table.num_rows]


def _dealt(df: DataFrame) -> DataFrame:
    return df.repartition(*_KEYS).sortWithinPartitions(*_KEYS)


def _bounded(n: np.ndarray, mins: np.ndarray, bits: list[bytes], table: int, block: np.ndarray, same: bool, low: float) -> tuple[np.ndarray, np.ndarray]:
    """Pairs of places whose sizes and bitmaps let them reach the similarity `low`, of those that no earlier table has; both of a block if `same`, else of two."""
    sizes, a, b = np.array([len(x) for x in bits]), [], []
    maps = {}
    for size in np.unique(sizes):
        at = np.flatnonzero(sizes == size)
        maps[int(size)] = at, np.frombuffer(b"".join(bits[i] for i in at), np.uint64).reshape(len(at), -1)
    for size, (x, own) in maps.items():
        reach = size
        # Larger sets' bitmaps are folded to this size.
        while reach in maps or reach < max(maps):
            if reach in maps and low * reach <= 4 * size:
                y, other = maps[reach]
                while other.shape[1] > own.shape[1]:
                    other = other[:, : other.shape[1] // 2] | other[:, other.shape[1] // 2 :]
                ones, others = (np.bitwise_count(m).sum(axis=1, dtype=np.int64) for m in (own, other))
                rows = max(1, PART_WORDS // len(y))
                for at in range(0, len(x), rows):
                    some = x[at : at + rows, None]
                    fit = np.minimum(n[some], n[y]) >= low * np.maximum(n[some], n[y]) - 1e-6
                    fit &= (some < y if reach == size else some != y) if same else block[some] != block[y]
                    if not same and reach == size:
                        fit &= some < y
                    for t in range(table):
                        fit &= mins[some, t] != mins[y, t]
                    i, j = np.nonzero(fit)
                    i += at
                    step = max(1, PART_WORDS // own.shape[1])
                    for k in range(0, len(i), step):
                        p, q = i[k : k + step], j[k : k + step]
                        both = np.bitwise_count(own[p] & other[q]).sum(axis=1, dtype=np.int64)
                        most = both + np.minimum(n[x[p]] - ones[p], n[y[q]] - others[q])
                        near = most * (1 + low) >= low * (n[x[p]] + n[y[q]]) - 1e-6
                        a.append(x[p[near]])
                        b.append(y[q[near]])
            reach *= 2
    return (np.concatenate(a), np.concatenate(b)) if a else (np.zeros(0, np.int64),) * 2


def bounded_pairs(classes: DataFrame, low: float) -> DataFrame:
    """The keys, a and b: lists of rows a < b of pairs that share a table's value and may be `low` alike; of classes (row, n, mins, bits)."""
    entries = classes.select("row", "n", "mins", "bits", F.posexplode("mins").alias("table", "value"))
    large = entries.groupBy("table", "value").agg(F.ceil(F.count(F.lit(1)) / BLOCK).cast("int").alias("blocks")).where("blocks > 1")
    # As many values as rows by a block's size at most.
    placed = entries.join(F.broadcast(large), ["table", "value"], "left").withColumn("blocks", F.coalesce("blocks", F.lit(1))).withColumn("block", F.pmod(F.xxhash64("row"), F.col("blocks")).cast("int"))
    met = placed.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
    sides = met.select("table", "value", F.least("block", "other").alias("low"), F.greatest("block", "other").alias("high"), "block", "row", "n", "mins", "bits")

    def run(batches):
        for table, bounds in _groups(batches):
            keys = [table.column(k).to_numpy() for k in _KEYS]
            row, block, n = (table.column(c).to_numpy() for c in ("row", "block", "n"))
            mins, bits = pc.list_flatten(table.column("mins")).to_numpy().reshape(len(row), -1), table.column("bits")
            out = {c: [] for c in (*_KEYS, "a", "b")}
            for lo, hi in zip(bounds[:-1], bounds[1:]):
                if hi - lo > 1:
                    i, j = _bounded(n[lo:hi].astype(np.int64), mins[lo:hi], bits.slice(lo, hi - lo).to_pylist(), int(keys[0][lo]), block[lo:hi], bool(keys[2][lo] == keys[3][lo]), low)
                    if len(i):
                        for k, x in zip(_KEYS, keys):
                            out[k].append(x[lo])
                        x, y = row[lo + i], row[lo + j]
                        out["a"].append(np.minimum(x, y))
                        out["b"].append(np.maximum(x, y))
            yield pa.RecordBatch.from_arrays([*(pa.array(out[k], pa.int32()) for k in _KEYS), *(pa.array(out[k], pa.list_(pa.int64())) for k in "ab")], [*_KEYS, "a", "b"])

    return _dealt(sides).mapInArrow(run, "table int, value int, low int, high int, a array<long>, b array<long>")


def distances(pairs: DataFrame, sets: DataFrame, features: int, most: float) -> DataFrame:
    """(a, b, d) of `bounded_pairs` whose Jaccard distance on the features (row, f) is below `most`; features come once for all pairs of a key."""
    wanted, known = pairs.select(*_KEYS, F.explode(F.array_distinct(F.concat("a", "b"))).alias("row")), sets.select("row", "f")
    rows = wanted.select("row").distinct()
    if rows.count() * 16 <= BROADCAST_BYTES:
        known = known.join(F.broadcast(rows), "row", "left_semi")
    wanted = wanted.join(known, "row")
    none = F.lit(None)
    both = wanted.select(*_KEYS, "row", "f", none.cast("array<long>").alias("a"), none.cast("array<long>").alias("b")).unionByName(pairs.select(*_KEYS, none.cast("long").alias("row"), none.cast("binary").alias("f"), "a", "b"))

    def run(batches):
        mark = np.zeros(features, np.int64)
        for table, bounds in _groups(batches):
            out = {c: [] for c in "abd"}
            for lo, hi in zip(bounds[:-1], bounds[1:]):
                part = table.slice(lo, hi - lo)
                is_set = pc.is_valid(part.column("row"))
                known, listed = part.filter(is_set), part.filter(pc.invert(is_set))
                own = {r: _unpacked(f, features) for r, f in zip(known.column("row").to_pylist(), known.column("f").to_pylist())}
                a, b = (pc.list_flatten(listed.column(c)).to_numpy() for c in "ab")
                order = np.argsort(a, kind="stable")
                a, b = a[order], b[order]
                at = 0
                while at < len(a):
                    to = min(int(np.searchsorted(a, a[at], "right")), at + BLOCK)
                    one, others = own[int(a[at])], [own[int(y)] for y in b[at:to]]
                    sizes = np.array([len(x) for x in others])
                    mark[one] = 1
                    shared = np.add.reduceat(mark[np.concatenate(others)], np.cumsum(sizes) - sizes)
                    mark[one] = 0
                    d = 1 - shared / (len(one) + sizes - shared)
                    near = d < most
                    for c, x in zip("abd", (a[at:to], b[at:to], d)):
                        out[c].append(x[near])
                    at = to
            if out["a"]:
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(out[c])) for c in "abd"], ["a", "b", "d"])

    return _dealt(both).mapInArrow(run, "a long, b long, d double")


def minhash_distances(docs: DataFrame, most: float, n: int, features: int, coefficients: list[tuple[int, int]]) -> DataFrame:
    """(tid_t, tid_s, d) of texts (id, text in lower case), tid_t < tid_s, that share a table's value and whose distance is below `most`."""
    sets = kept(sketches(docs, n, features, coefficients).withColumn("row", F.monotonically_increasing_id()), "sets")
    classes = sets.groupBy("set").agg(F.min(F.struct("row", "n", "mins", "bits")).alias("x")).select("x.*")
    pairs = kept(bounded_pairs(classes, 1 - most), "bounded")
    near = distances(pairs, sets, features, most)
    members = sets.select("set", "id").distinct().join(sets.groupBy("set").agg(F.min("row").alias("row")), "set")
    side = lambda row, name: members.select(F.col("row").alias(row), F.col("id").alias(name))
    across = near.join(side("a", "x"), "a").join(side("b", "y"), "b").where("x <> y").select(F.least("x", "y").alias("tid_t"), F.greatest("x", "y").alias("tid_s"), "d")
    equal = side("a", "tid_t").join(side("a", "tid_s"), "a").where("tid_t < tid_s").select("tid_t", "tid_s", F.lit(0.0).alias("d"))
    return across.unionByName(equal)
