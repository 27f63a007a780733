"""Operator 4, MinHash near-dedup: a multi-index Hamming join of b-bit signatures.

A set of shingles has a signature of minhashes of 16 bits each; a `Scheme` derives their number from the threshold (48 for 80 % and 85 %, 112 for 70 %) such that of two sets whose similarity just reaches it more than `errors` places differ with a probability below 1e-5. The places are split into chunks of four such that, by the pigeonhole principle, a pair within `errors` differs in at most one place of some chunk. Every chunk is therefore a key once for each of its places left out: the join on such keys finds all pairs within the distance. Pairs within it are confirmed on their full sets of shingles; components of confirmed links follow.

Equal sets are one class and compared once. Keys shared by many classes are not turned into pairs of all with all. First every class is compared with the center, the least class, of each of its keys; after components of those links, only centers whose members lie in several components are looked at again, and there only pairs across components, in blocks of bounded size, of which only links leave a task. A center with so many members that its blocks would copy texts again and again (a template that many texts have in common) goes another way to the same links: by its members' shingles, rare ones first, as two sets that are alike enough share one among the first of each. Only members that meet many others even so are compared in blocks."""

from __future__ import annotations

from dataclasses import dataclass
from math import comb

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rulediv.llm.shared import begin_lean, give_back, parts_by_bytes, text_buffers, written

WORDS = 5
THRESHOLD = 85  # percent, of the query's contract
STAGE_THRESHOLD = 80  # percent, of a pipeline's stage
MOST_PLACES = 256
LEAST_PLACES = 48
DOUBT = 1e-5


@dataclass(frozen=True)
class Scheme:
    """How signatures are made and met for a threshold in percent."""

    threshold: int
    places: int
    errors: int
    chunks: int

    @classmethod
    def of(cls, threshold: int) -> "Scheme":
        """48 places, or 16 more until half or more of them differ, at the threshold, with a probability below `DOUBT` (at 85 % it is 1.3e-8, at 80 % 3.3e-6). With chunks of four, fewer than half leave some chunk with one error at most."""
        miss = 1 - threshold / 100
        for places in range(LEAST_PLACES, MOST_PLACES + 1, 16):
            if sum(comb(places, i) * miss**i * (1 - miss) ** (places - i) for i in range(places // 2, places + 1)) < DOUBT:
                return cls(threshold, places, places // 2 - 1, places // 4)
        raise ValueError(f"no signature of up to {MOST_PLACES} places finds all pairs of {threshold} %")


#: Pairs of blocks of a center beyond which its members meet by rare shingles instead.
MOST_BLOCKS = 8
#: Members of a shingle from which on they are compared in blocks instead of as pairs.
HOT = 64
#: Rows of one side of a block of pairs.
BLOCK = 1024
BROADCAST_BYTES = 64 << 20
PART_BYTES = 2 << 20
_BLANK = np.zeros(256, bool)
_BLANK[[0x20, 9, 10, 11, 12, 13]] = True
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32


def _random(n: int, seed: int) -> np.ndarray:
    return np.random.Generator(np.random.PCG64(seed)).integers(1, 2**63, n, np.uint64) * np.uint64(2) + np.uint64(1)


_BYTE = _random(256, 1)
_BASE = int(_random(1, 2)[0])
_INVERSE = pow(_BASE, -1, 1 << 64)
_WORD = _random(WORDS, 3)
_TIMES, _PLUS = _random(MOST_PLACES, 4), _random(MOST_PLACES, 5)


def _mixed(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def _powers(base: int, n: int) -> np.ndarray:
    out = np.full(n, np.uint64(base & (2**64 - 1)))
    if n:
        out[0] = 1
    return np.cumprod(out)


def shingle_hashes(data: np.ndarray, offsets: np.ndarray) -> list[np.ndarray]:
    """Sorted distinct 64-bit hashes of each text's shingles: of five words, or of all words where there are fewer."""
    n = len(offsets) - 1
    # A blank after each text ends its last word.
    spaced = np.full(len(data) + n, 32, np.uint8)
    place = np.arange(len(data)) + np.repeat(np.arange(n), np.diff(offsets))
    spaced[place] = _LOWER[data]
    word_char = ~_BLANK[spaced]
    edges = np.flatnonzero(np.diff(np.concatenate([[False], word_char, [False]]).astype(np.int8)))
    starts, ends = edges[::2], edges[1::2]
    power, inverse = _powers(_BASE, len(spaced)), _powers(_INVERSE, len(spaced))
    sums = np.concatenate([np.zeros(1, np.uint64), np.cumsum(_BYTE[spaced] * power)])
    words = _mixed((sums[ends] - sums[starts]) * inverse[starts] + (ends - starts).astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)) if len(starts) else np.zeros(0, np.uint64)
    bounds = np.searchsorted(starts, offsets + np.arange(n + 1))
    padded = np.concatenate([words, np.zeros(WORDS, np.uint64)])
    rolled = np.zeros(len(words), np.uint64)
    for j in range(WORDS):
        rolled += padded[j : j + len(words)] * _WORD[j]
    rolled = _mixed(rolled)
    out = []
    for a, b in zip(bounds[:-1], bounds[1:]):
        if b - a >= WORDS:
            out.append(np.unique(rolled[a : b - WORDS + 1]))
        elif b > a:
            out.append(_mixed(np.array([(words[a:b] * _WORD[: b - a]).sum(dtype=np.uint64) + np.uint64(b - a)], np.uint64)))
        else:
            out.append(np.zeros(0, np.uint64))
    return out


def signature(hashes: np.ndarray, places: int) -> np.ndarray:
    """So many minhashes, 16 bits each."""
    least = np.full(places, np.uint64(2**64 - 1))
    for at in range(0, len(hashes), 512):
        least = np.minimum(least, (hashes[at : at + 512, None] * _TIMES[:places] + _PLUS[:places]).min(axis=0))
    return (_mixed(least) >> np.uint64(48)).astype(np.uint16)


def chunk_keys(signatures: np.ndarray, scheme: Scheme) -> np.ndarray:
    """Keys of each signature: every chunk once for each of its places left out."""
    keys = []
    for chunk, places in enumerate(np.array_split(np.arange(scheme.places), scheme.chunks)):
        for out in places:
            key = np.full(len(signatures), np.uint64(chunk * scheme.places + int(out) + 1))
            for p in places:
                if p != out:
                    key = _mixed(key * np.uint64(0x9E3779B97F4A7C15) + signatures[:, p].astype(np.uint64) + np.uint64(1))
            keys.append(key)
    return np.stack(keys, axis=1).view(np.int64) if len(signatures) else np.zeros((0, scheme.places), np.int64)


def sketch(docs: DataFrame, scheme: Scheme) -> DataFrame:
    """doc_id, n_shingles, set_hash (16 bytes over the sorted shingle hashes; null for an empty set) and sig (two bytes a place)."""
    import hashlib

    def run(batches):
        begin_lean()
        for whole in batches:
            for batch in parts_by_bytes(whole, PART_BYTES):
                sets = shingle_hashes(*text_buffers(batch.column("text")))
                yield pa.RecordBatch.from_arrays(
                    [
                        batch.column("doc_id"),
                        pa.array([len(s) for s in sets], pa.int64()),
                        pa.array([hashlib.blake2b(s.tobytes(), digest_size=16).digest() if len(s) else None for s in sets], pa.binary()),
                        pa.array([signature(s, scheme.places).tobytes() if len(s) else None for s in sets], pa.binary()),
                    ],
                    ["doc_id", "n_shingles", "set_hash", "sig"],
                )
        give_back()

    return docs.select("doc_id", "text").mapInArrow(run, "doc_id long, n_shingles long, set_hash binary, sig binary")


def _keys(classes: DataFrame, scheme: Scheme) -> DataFrame:
    """(key, id) rows of the classes."""

    def run(batches):
        begin_lean()
        for batch in batches:
            sigs = np.frombuffer(b"".join(batch.column("sig").to_pylist()), np.uint16).reshape(-1, scheme.places)
            keys = chunk_keys(sigs, scheme)
            ids = np.repeat(batch.column("id").to_numpy(zero_copy_only=False), scheme.places)
            yield pa.RecordBatch.from_arrays([pa.array(keys.ravel(), pa.int64()), pa.array(ids, pa.int64())], ["key", "id"])

    return classes.select("id", "sig").mapInArrow(run, "key long, id long")


def _shingle_set(text: str) -> frozenset:
    words = text.encode().lower().split()
    if len(words) < WORDS:
        return frozenset([tuple(words)] if words else [])
    return frozenset(zip(*(words[j:] for j in range(WORDS))))


def confirmed(pairs: DataFrame, texts: DataFrame, threshold: int) -> DataFrame:
    """The pairs (a, b) of ids of `texts` (id, text) whose full sets of shingles, compared as words, reach the threshold.

    Texts come by two joins on unique ids; a class that is in many pairs meets them in a join whose large partitions Spark splits."""
    first = pairs.join(texts.select(F.col("id").alias("a"), F.col("text").alias("text_a")), "a")
    both = first.join(texts.select(F.col("id").alias("b"), F.col("text").alias("text_b")), "b").select("a", "b", "text_a", "text_b")

    def run(batches):
        begin_lean()
        last, known = None, frozenset()
        for batch in batches:
            a, b = batch.column("a").to_pylist(), batch.column("b").to_pylist()
            keep = []
            for i, (y, s, t) in enumerate(zip(b, batch.column("text_a"), batch.column("text_b"))):
                if y != last:
                    last, known = y, _shingle_set(t.as_py() or "")
                own = _shingle_set(s.as_py() or "")
                shared = len(own & known)
                if 100 * shared >= threshold * (len(own) + len(known) - shared):
                    keep.append(i)
            yield pa.RecordBatch.from_arrays([pa.array([a[i] for i in keep], pa.int64()), pa.array([b[i] for i in keep], pa.int64())], ["a", "b"])
        give_back()

    return both.mapInArrow(run, "a long, b long")


def components(edges: DataFrame, name: str = "labels") -> DataFrame:
    """(id, label): the least id that is reachable, for every id that has an edge.

    Every round gives each id the least label of its neighbours and itself and then its label's label, until no label changes. Sums by id are combined before they are exchanged; nothing is collected but a count a round."""
    both = written(edges.select(F.col("a").alias("id"), F.col("b").alias("other")).union(edges.select(F.col("b"), F.col("a"))).distinct(), f"{name}-edges")
    labels = written(both.groupBy("id").agg(F.least(F.col("id"), F.min("other")).alias("label")), name)
    while True:
        heard = both.join(labels.select(F.col("id").alias("other"), "label"), "other").groupBy("id").agg(F.min("label").alias("heard"))
        told = written(labels.join(heard, "id").select("id", "label", F.least("label", "heard").alias("new")), name)
        jumped = told.alias("t").join(told.select(F.col("id").alias("root"), F.col("new").alias("root_label")), F.col("new") == F.col("root")).select("id", "label", F.least("new", "root_label").alias("new"))
        after = written(jumped, name)
        if after.where(F.col("new") != F.col("label")).isEmpty():
            return after.select("id", F.col("new").alias("label"))
        labels = after.select("id", F.col("new").alias("label"))


def _rare_first(members: DataFrame, threshold: int) -> DataFrame:
    """(h, id, label, n, left) of distinct members (id, label, text): the first of each one's n shingles in an order of all, as many as it can lack at the threshold and one more; `left` counts the shingles from there on.

    Shingles that no two components share come first, as they can link none across them: they take a place only. The others follow by the number of members that have them."""

    def run(batches):
        begin_lean()
        for whole in batches:
            for batch in parts_by_bytes(whole, PART_BYTES):
                sets = shingle_hashes(*text_buffers(batch.column("text")))
                sizes = np.array([len(x) for x in sets], np.int64)
                ids, labels = (batch.column(c).to_numpy(zero_copy_only=False) for c in ("id", "label"))
                flat = np.concatenate([np.zeros(0, np.uint64), *sets]).view(np.int64)
                yield pa.RecordBatch.from_arrays([pa.array(flat), pa.array(np.repeat(ids, sizes)), pa.array(np.repeat(labels, sizes)), pa.array(np.repeat(sizes, sizes))], ["h", "id", "label", "n"])

    hashed = members.select("id", "label", "text").mapInArrow(run, "h long, id long, label long, n long")
    across = hashed.groupBy("h").agg(F.count(F.lit(1)).alias("have"), F.min("label").alias("x"), F.max("label").alias("y")).where("x <> y").select("h", "have")
    ordered = hashed.join(across, "h").groupBy("id", "label", "n").agg(F.array_sort(F.collect_list(F.struct("have", "h"))).alias("hs"))
    alone = F.col("n") - F.size("hs")
    room = ordered.withColumn("alone", alone).withColumn("room", (F.col("n") - F.ceil(F.col("n") * threshold / 100) + 1 - F.col("alone")).cast("int")).where("room > 0")
    first = room.select("id", "label", "n", "alone", F.posexplode(F.slice("hs", F.lit(1), F.col("room"))).alias("at", "x"))
    return first.select(F.col("x.h").alias("h"), "id", "label", "n", (F.col("n") - F.col("alone") - F.col("at")).alias("left"))


def _near_across(first: DataFrame, threshold: int) -> DataFrame:
    """(a, b) of members of different components that share one of their first shingles, by which and by their sizes the threshold can be reached."""
    left, right = (first.select("h", *(F.col(c).alias(f"{c}_{side}") for c in ("id", "label", "n", "left"))) for side in "ab")
    allowed = (100 + threshold) * F.least("left_a", "left_b") >= threshold * (F.col("n_a") + F.col("n_b"))
    return left.join(right, "h").where((F.col("id_a") > F.col("id_b")) & (F.col("label_a") != F.col("label_b")) & allowed).select(F.col("id_a").alias("a"), F.col("id_b").alias("b")).distinct()


def _cross_links(members: DataFrame, threshold: int) -> DataFrame:
    """Links across components within each center's members (center, id, label, main, minor_blocks, blocks, text).

    Members outside a center's largest component probe all its members. Both sides come in blocks, each pair of blocks in one task: memory is bounded by two blocks, and a large component is not copied more often than there are blocks of others. A probe meets a block's members through an index from shingles to members, so only links leave the task."""
    pick = lambda name, n: F.pmod(F.xxhash64(F.lit(name), "id"), n).cast("int")
    probes = members.where("label <> main").select("center", pick("probe", F.col("minor_blocks")).alias("low"), F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)).alias("high"), F.lit(True).alias("probe"), "id", "label", "text")
    others = members.select("center", F.explode(F.sequence(F.lit(0), F.col("minor_blocks") - 1)).alias("low"), pick("member", F.col("blocks")).alias("high"), F.lit(False).alias("probe"), "id", "label", "text")

    def run(table: pa.Table) -> pa.Table:
        begin_lean()
        ids, labels, probe = (table.column(c).to_numpy() for c in ("id", "label", "probe"))
        sets = shingle_hashes(*text_buffers(table.column("text")))
        rows, cols = np.flatnonzero(probe), np.flatnonzero(~probe)
        sizes = np.array([len(sets[j]) for j in cols], np.int64)
        a, b = [], []
        if len(cols):
            shingles, owners = np.concatenate([sets[j] for j in cols]), np.repeat(np.arange(len(cols)), sizes)
            order = np.argsort(shingles, kind="stable")
            shingles, owners = shingles[order], owners[order]
        for i in rows if len(cols) else ():
            first, last = np.searchsorted(shingles, sets[i]), np.searchsorted(shingles, sets[i], "right")
            n = last - first
            at = np.repeat(first - np.cumsum(n) + n, n) + np.arange(n.sum())
            both = np.bincount(owners[at], minlength=len(cols))
            near = cols[(100 * both >= threshold * (sizes + len(sets[i]) - both)) & (labels[cols] != labels[i])]
            a += np.maximum(ids[near], ids[i]).tolist()
            b += np.minimum(ids[near], ids[i]).tolist()
        return pa.table({"a": pa.array(a, pa.int64()), "b": pa.array(b, pa.int64())})

    return probes.unionByName(others).groupBy("center", "low", "high").applyInArrow(run, "a long, b long").distinct()


def near_duplicates(docs: DataFrame, threshold: int = THRESHOLD) -> DataFrame:
    """doc_id, n_shingles, component_id, kept of every row; texts with a similarity of at least `threshold` percent are linked.

    Nulls: a text that is null or has no word has 0 shingles and is linked with nothing: it is its own component and kept. A null doc_id has a null component and kept true. Rows that repeat an id are one document, the union of whose links counts. An empty table gives no row. Other columns are not read."""
    scheme = Scheme.of(threshold)
    sketches = written(sketch(docs, scheme), "sketches")
    known = sketches.where(F.col("set_hash").isNotNull() & F.col("doc_id").isNotNull())
    # Equal sets: the least id stands for all. A set's rows are combined before they are exchanged.
    least = known.groupBy("set_hash").agg(F.min(F.struct("doc_id", "sig")).alias("first"))
    classes = written(least.select(F.col("first.doc_id").alias("id"), "set_hash", F.col("first.sig").alias("sig")), "classes")
    keys = _keys(classes, scheme)
    shared_keys = written(keys.groupBy("key").agg(F.min("id").alias("center"), F.max("id").alias("last")).where("center < last").select("key", "center"), "shared-keys")
    used = written(keys.join(shared_keys, "key").select("key", "id", "center"), "used-keys")
    signatures = classes.select("id", "sig")
    stars = written(used.where("id <> center").select("id", "center").distinct(), "stars")
    in_stars = written(stars.select("id").union(stars.select("center")).distinct(), "star-ids")
    # Ids of up to BROADCAST_BYTES go to the texts; more meet them in an exchange.
    wanted = F.broadcast(in_stars) if in_stars.count() * 16 <= BROADCAST_BYTES else in_stars
    texts = written(docs.select(F.col("doc_id").alias("id"), "text").join(wanted, "id"), "star-texts")
    near = _within(stars.join(signatures, "id").join(signatures.select(F.col("id").alias("center"), F.col("sig").alias("center_sig")), "center"), scheme)
    links = written(confirmed(near, texts, threshold), "links")
    # Rows of one id with several sets link these.
    several = known.groupBy("doc_id").agg(F.min("set_hash").alias("x"), F.max("set_hash").alias("y")).where("x <> y").select("doc_id")
    tied = written(known.join(several, "doc_id").join(classes.select("set_hash", F.col("id").alias("b")), "set_hash").select(F.col("doc_id").alias("a"), "b").where("a <> b").distinct(), "tied")
    first = components(links.unionByName(tied), "first-labels")
    # A link of two classes shares a key, and so both are its center's members or the center.
    grouped = stars.select("center", "id").union(stars.select("center", F.col("center")).distinct())
    labelled = written(grouped.join(first, "id", "left").select("center", "id", F.coalesce("label", "id").alias("label")), "star-labels")
    by_label = labelled.groupBy("center", "label").agg(F.count(F.lit(1)).alias("n"))
    split = by_label.groupBy("center").agg(F.max(F.struct("n", "label")).alias("most"), F.sum("n").alias("n"), F.count(F.lit(1)).alias("labels")).where("labels > 1")
    blocks = lambda n: F.ceil(n / BLOCK).cast("int")
    split = written(split.select("center", F.col("most.label").alias("main"), blocks(F.col("n") - F.col("most.n")).alias("minor_blocks"), blocks(F.col("n")).alias("blocks")), "split-centers")
    wide = F.col("minor_blocks") * F.col("blocks") > MOST_BLOCKS
    crossing = labelled.join(split.where(wide).select("center"), "center").select("id", "label").distinct().join(texts, "id")
    first = written(_rare_first(crossing, threshold), "first-shingles")
    met = written(first.groupBy("h").agg(F.count(F.lit(1)).alias("have")).where(F.col("have") > HOT).select("h"), "hot-shingles")
    pairs = written(_near_across(first.join(met, "h", "left_anti"), threshold), "cross-pairs")
    hot = first.join(met, "h", "left_semi").select("id").distinct()
    few, many = (labelled.join(split.where(x), "center") for x in (~wide, wide))
    members = few.unionByName(many.join(hot, "id", "left_semi").select(*few.columns)).join(texts, "id")
    cross = pairs.unionByName(written(_cross_links(members, threshold), "cross-links")).distinct()
    more = written(confirmed(cross, texts, threshold), "more-links")
    final = components(links.unionByName(tied).unionByName(more), "last-labels")
    sets = written(classes.join(final, "id", "left").select("set_hash", F.coalesce("label", "id").alias("label")), "set-labels")
    numbered = sketches.select("doc_id", "n_shingles", "set_hash").join(sets, "set_hash", "left")
    component = F.when(F.col("doc_id").isNotNull(), F.coalesce("label", "doc_id"))
    return numbered.select("doc_id", "n_shingles", component.alias("component_id"), F.coalesce(F.col("doc_id") == component, F.lit(True)).alias("kept"))


def _within(pairs: DataFrame, scheme: Scheme) -> DataFrame:
    """(a, b) of pairs (id, center, sig, center_sig) whose signatures differ in at most `scheme.errors` places."""

    def run(batches):
        begin_lean()
        for batch in batches:
            x, y = (np.frombuffer(b"".join(batch.column(c).to_pylist()), np.uint16).reshape(-1, scheme.places) for c in ("sig", "center_sig"))
            near = np.flatnonzero((x != y).sum(axis=1) <= scheme.errors)
            yield pa.RecordBatch.from_arrays([batch.column("id").take(pa.array(near)), batch.column("center").take(pa.array(near))], ["a", "b"])

    return pairs.select("id", "center", "sig", "center_sig").mapInArrow(run, "a long, b long")


def keep_one_of_each(docs: DataFrame, threshold: int = STAGE_THRESHOLD) -> DataFrame:
    """The rows of documents that are kept, with their columns as they are; documents with a similarity of at least `threshold` percent are one group. Rows that repeat a kept id all stay, as do rows without an id."""
    dropped = near_duplicates(docs, threshold).where(~F.col("kept")).select("doc_id").distinct()
    return docs.join(dropped, "doc_id", "left_anti").select(*docs.columns)


#: The same for DuckDB: all pairs that share a shingle are compared. `documents` is the input.
NEAR_SQL = r"""
WITH RECURSIVE w AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS words FROM documents),
sh AS (SELECT DISTINCT doc_id, unnest(CASE WHEN len(words) >= 5 THEN list_transform(range(1, len(words) - 3), lambda i: array_to_string(words[i:i+4], ' ')) WHEN len(words) > 0 THEN [array_to_string(words, ' ')] ELSE [] END) AS s, least(len(words), 5) AS k FROM w),
n AS (SELECT doc_id, count(*) AS n FROM sh GROUP BY doc_id),
pairs AS (SELECT x.doc_id AS a, y.doc_id AS b, count(*) AS both_have FROM sh x JOIN sh y ON x.s = y.s AND x.k = y.k AND x.doc_id < y.doc_id GROUP BY ALL),
links AS (SELECT a, b FROM pairs JOIN n na ON na.doc_id = a JOIN n nb ON nb.doc_id = b WHERE 100 * both_have >= 85 * (na.n + nb.n - both_have)),
edges AS (SELECT a, b FROM links UNION ALL SELECT b, a FROM links),
reach(doc_id, other) AS (SELECT a, b FROM edges UNION SELECT r.doc_id, e.b FROM reach r JOIN edges e ON r.other = e.a),
comp AS (SELECT doc_id, min(other) AS other FROM reach GROUP BY doc_id)
SELECT d.doc_id, CAST(coalesce(n.n, 0) AS BIGINT) AS n_shingles, least(d.doc_id, coalesce(c.other, d.doc_id)) AS component_id, d.doc_id = least(d.doc_id, coalesce(c.other, d.doc_id)) AS kept
FROM documents d LEFT JOIN n USING (doc_id) LEFT JOIN comp c USING (doc_id)
"""
