"""Operator 3, toxicity: compression distance to dictionaries of toxic and of ordinary text.

Two zstandard dictionaries are trained on labelled texts. The ordinary one is trained on ordinary texts. The toxic one begins with it, so that what both classes write compresses alike, and ends in a dictionary trained on what toxic texts have and ordinary ones lack: for each of them the bytes that fragments typical of its class cover. A text is cut into windows of eight words; a window's distance is how many bytes shorter it gets with the toxic dictionary. Shares of windows beyond thresholds give the score; their weights are calibrated on rows that no dictionary has seen."""

from __future__ import annotations

import math
from collections import Counter
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rulediv.llm.shared import crc32_of_id, parts_by_bytes, sampled_texts

WINDOW_WORDS = 8
THRESHOLDS = (1, 2, 3, 4, 5, 6, 8, 10)
#: Thresholds of windows that the ordinary dictionary shortens more.
ORDINARY_THRESHOLDS = (1, 2, 3, 4)
FEATURES = 3 * len(THRESHOLDS) + len(ORDINARY_THRESHOLDS) + 4
PRIMER_BYTES = 96
ORDINARY_BYTES = 64_000
TOXIC_BYTES = 4_000
#: Shares of toxic texts in which a fragment must be to count as theirs (ordinary text has many rare ones). Which one, is decided by cross-validation within the rows to learn from.
SUPPORTS = (0.02, 0.035, 0.05)
ODDS = 64
#: Labelled rows of each class that are fetched for training, the first by a hash of their id; the only bound on what is learned from.
TRAINING_ROWS = (4_000, 2_000)
_GRAMS = (5, 6, 7)
PART_BYTES = 8 << 20


def _words(text: str) -> list[bytes]:
    return text.lower().encode().split()


def _grams(word: bytes) -> set[bytes]:
    word = b" " + word
    return {word[i : i + n] for n in _GRAMS for i in range(len(word) - n + 1)}


def _segment(word: bytes, marked: set[bytes]) -> bytes:
    """The bytes of a word that its marked fragments cover."""
    word = b" " + word
    covered = bytearray(len(word))
    for n in _GRAMS:
        for i in range(len(word) - n + 1):
            if word[i : i + n] in marked:
                covered[i : i + n] = b"\1" * n
    return bytes(c for c, k in zip(word, covered) if k)


def windows(text: str) -> list[bytes]:
    """All of a text in windows of eight words; one empty window for a text without words."""
    words = _words(text)
    return [b" " + b" ".join(words[i : i + WINDOW_WORDS]) + b" " for i in range(0, max(1, len(words)), WINDOW_WORDS)]


@dataclass
class ToxicityModel:
    toxic: bytes
    ordinary: bytes
    center: np.ndarray
    scale: np.ndarray
    weights: np.ndarray

    def __post_init__(self):
        self._compressors = None

    def __getstate__(self):
        return {**self.__dict__, "_compressors": None}

    def distances(self, text: str) -> np.ndarray:
        if self._compressors is None:
            import zstandard as z

            # Level 6 indexes every position of a dictionary; lower levels index one in three.
            params = z.ZstdCompressionParameters.from_level(6, format=z.FORMAT_ZSTD1_MAGICLESS, write_content_size=False, write_checksum=False, write_dict_id=False, min_match=5)
            dicts = [z.ZstdCompressionDict(d, dict_type=z.DICT_TYPE_RAWCONTENT) for d in (self.ordinary, self.toxic)]
            for d in dicts:
                d.precompute_compress(compression_params=params)
            self._compressors = [z.ZstdCompressor(dict_data=d, compression_params=params) for d in dicts]
        ordinary, toxic = self._compressors
        # Both dictionaries begin with the primer; without it a short window would be stored as it is, and its distance be 0.
        primed = [self.ordinary[:PRIMER_BYTES] + w for w in windows(text)]
        return np.array([len(ordinary.compress(w)) - len(toxic.compress(w)) for w in primed])

    def features(self, text: str) -> np.ndarray:
        far = self.distances(text)
        counts = np.array([(far >= t).sum() for t in THRESHOLDS])
        shares, others = counts / len(far), np.array([(far <= -t).sum() for t in ORDINARY_THRESHOLDS]) / len(far)
        return np.concatenate([shares, np.sqrt(shares), np.log1p(counts), others, [math.log1p(len(far)), far.max(initial=0), far.mean(), far.sum() / math.sqrt(len(far))]])

    def score(self, texts: list[str]) -> np.ndarray:
        if not texts:
            return np.zeros(0)
        x = (np.array([self.features(t) for t in texts]) - self.center) / self.scale
        return 1 / (1 + np.exp(-np.clip(np.c_[x, np.ones(len(x))] @ self.weights, -30, 30)))


def logistic(x: np.ndarray, y: np.ndarray, ridge: float = 0.3, rounds: int = 60) -> np.ndarray:
    """Weights of a logistic regression, the last for the constant; Newton steps."""
    x = np.c_[x, np.ones(len(x))]
    w = np.zeros(x.shape[1])
    for _ in range(rounds):
        p = 1 / (1 + np.exp(-np.clip(x @ w, -30, 30)))
        step = np.linalg.solve((x * (p * (1 - p))[:, None]).T @ x + ridge * np.eye(len(w)), x.T @ (p - y) + ridge * w)
        w -= step
        if np.abs(step).max() < 1e-8:
            break
    return w


def dictionary(samples: list[bytes], size: int, segment: int) -> bytes:
    """A zstandard dictionary of up to `size` bytes trained on samples, in segments of so many bytes. Samples too few to train on are the dictionary themselves, each distinct one once."""
    import zstandard as z

    samples = [x for x in samples if x]
    try:
        return z.train_dictionary(size, samples, k=segment, d=6).as_bytes()
    except z.ZstdError:
        return b"".join(sorted(set(samples)))[-size:]


def _constant(y: np.ndarray) -> ToxicityModel:
    """The share of toxic rows as everyone's score."""
    share = float(y.mean()) if len(y) else 0.0
    weights = np.zeros(FEATURES + 1)
    weights[-1] = math.log((share * 100 + 0.5) / ((1 - share) * 100 + 0.5))
    return ToxicityModel(b" ", b" ", np.zeros(FEATURES), np.ones(FEATURES), weights)


def _calibrated(model: ToxicityModel, x: np.ndarray, y: np.ndarray) -> ToxicityModel:
    model.center, model.scale = x.mean(0), x.std(0) + 1e-6
    model.weights = logistic((x - model.center) / model.scale, y)
    return model


def _loss(x: np.ndarray, y: np.ndarray, folds: int = 4) -> float:
    """Cross-validated log loss of the calibration."""
    total = 0.0
    for k in range(folds):
        test = np.arange(len(y)) % folds == k
        own = _calibrated(ToxicityModel(b"", b"", None, None, None), x[~test], y[~test])
        p = 1 / (1 + np.exp(-np.clip(np.c_[(x[test] - own.center) / own.scale, np.ones(test.sum())] @ own.weights, -30, 30)))
        total -= np.log(np.clip(np.where(y[test] > 0.5, p, 1 - p), 1e-9, 1)).sum()
    return total / len(y)


def train(texts: list[str], labels: list[int], supports: tuple[float, ...] = SUPPORTS) -> ToxicityModel:
    """Dictionaries from two of three rows of each class, thresholds' weights from the third, as distances of rows that a dictionary has seen are too good. Of `supports` the one with the least cross-validated loss on that rest stays. Without both classes the score is the share of toxic rows."""
    y = np.array(labels, float)
    if not len(y) or y.min() == y.max():
        return _constant(y)
    grams, words, rest, turns = (Counter(), Counter()), ([], []), [], [0, 0]
    for i, (text, label) in enumerate(zip(texts, labels)):
        turns[label] += 1
        if turns[label] % 3 == 0:
            rest.append(i)
        else:
            own = list(dict.fromkeys(_words(text)))
            words[label].append(own)
            grams[label].update(set().union(*map(_grams, own)) if own else ())
    if not words[0] or not words[1]:
        return _constant(y)
    sizes = [len(words[0]), len(words[1])]
    ordinary = dictionary([b" ".join(own) for own in words[0]], ORDINARY_BYTES, 32)
    if min(turns) < 15:  # too few for a rest of their own
        rest = list(range(len(texts)))
    best = None
    for support in supports:
        least = max(3, round(support * sizes[1]))
        marked = {g for g, n in grams[1].items() if n >= least and grams[0][g] * ODDS * sizes[1] <= n * sizes[0]}
        toxic = dictionary([b"".join(_segment(w, marked) for w in own) for own in words[1]], TOXIC_BYTES, 16)
        # Equal lengths keep the ordinary part equally far away in both.
        model = ToxicityModel(ordinary + toxic + b" ", ordinary + b"\0" * len(toxic) + b" ", None, None, None)
        x = np.array([model.features(texts[i]) for i in rest])
        loss = _loss(x, y[rest])
        if best is None or loss < best[0] - 1e-9:
            best = (loss, _calibrated(model, x, y[rest]))
    return best[1]


def fit(docs: DataFrame, labels: DataFrame, rows: tuple[int, int] = TRAINING_ROWS) -> ToxicityModel:
    """A model from labelled rows whose crc32(doc_id) mod 5 is not 0; `rows` of each class at most, by a hash of the id, and of them those with texts of up to TRAINING_TEXT_BYTES."""
    usable = labels.where(F.col("toxic").isNotNull() & F.col("doc_id").isNotNull() & (crc32_of_id() % 5 != 0)).groupBy("doc_id").agg(F.max("toxic").cast("int").alias("toxic"))
    sizes = {r.toxic: r["count"] for r in usable.groupBy("toxic").count().collect()}
    first = lambda label: usable.where(F.col("toxic") == label).orderBy(F.xxhash64("doc_id"), "doc_id").limit(rows[label])
    chosen = first(0).unionByName(first(1))
    found = sampled_texts(docs, chosen, sum(rows))
    found.sort(key=lambda r: (r.doc_id % 1009, r.doc_id, r.text))
    model = train([r.text for r in found], [r.toxic for r in found])
    if min(sizes.get(k, 0) for k in (0, 1)) > 0:
        # The classes' shares in the sample are not those of the labels: move the constant by the difference of their log odds.
        taken = [min(sizes[k], rows[k]) for k in (0, 1)]
        model.weights[-1] += math.log(sizes[1] * taken[0] / (sizes[0] * taken[1]))
    return model


def score_toxicity(docs: DataFrame, labels: DataFrame, model: ToxicityModel | None = None) -> DataFrame:
    """doc_id, held_out, score, predicted for every row, from its whole text alone.

    Nulls: a null text scores as an empty one; a null doc_id counts as not held out. Repeated rows get equal scores. Labels of an id that has several count as toxic if one of them is. Other columns are not read. An empty `labels` gives score 0 or so to all.
    Narrow after training: no exchange; what is broadcast is two dictionaries of 68 KB at most."""
    model = model or fit(docs, labels)
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches):
        own = shared.value
        for whole in batches:
            for batch in parts_by_bytes(whole, PART_BYTES):
                scores = own.score([t or "" for t in batch.column("text").to_pylist()])
                yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("held_out"), pa.array(scores, pa.float64()), pa.array((scores >= 0.5).astype(np.int32), pa.int32())], ["doc_id", "held_out", "score", "predicted"])

    rows = docs.select("doc_id", F.coalesce(crc32_of_id() % 5 == 0, F.lit(False)).alias("held_out"), "text")
    return rows.mapInArrow(run, "doc_id long, held_out boolean, score double, predicted int")
