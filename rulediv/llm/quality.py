"""Operator 8, quality classifier: a weak-label model whose posterior labels train a hashed linear scorer.

Heuristic labellers vote 1 (fit to train on), 0 (unfit) or abstain. Expectation-maximisation over the counts of all vote patterns estimates how each labeller votes on either class, without any given label, and from that the probability that a document of a pattern is fit. These posteriors are the targets of a logistic model of hashed byte trigrams and binned statistics, which scores every document."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rulediv.llm.shared import sampled_texts, text_buffers, written

ABSTAIN = 2
TRIGRAMS = 1 << 14
BINS = 8
LABELLERS = 9
#: Rows that the scorer is fitted on, the first by a hash of their id; the label model counts all rows.
TRAINING_ROWS = 5_000
STATISTICS = ("repeats", "distinct", "capitals", "symbols", "bars", "word_length", "stops", "digits", "runs")
_SYMBOL = np.zeros(256, bool)
_SYMBOL[list(b"#$%&*!|<>{}[]=~^\\@_+")] = True
_EDGES = {
    "repeats": (0.001, 0.02, 0.05, 0.1, 0.2, 0.4, 0.8),
    "distinct": (0.05, 0.1, 0.2, 0.3, 0.45, 0.6, 0.8),
    "capitals": (0.01, 0.03, 0.06, 0.1, 0.2, 0.4, 0.7),
    "symbols": (0.001, 0.004, 0.01, 0.03, 0.06, 0.12, 0.2),
    "bars": (0.001, 0.005, 0.01, 0.05, 0.1, 0.2, 0.4),
    "word_length": (2, 3, 4, 5, 7, 9, 14),
    "stops": (0.001, 0.02, 0.04, 0.08, 0.12, 0.2, 0.4),
    "digits": (0.001, 0.005, 0.01, 0.03, 0.06, 0.12, 0.25),
    "runs": (0.0005, 0.002, 0.005, 0.01, 0.03, 0.06, 0.12),
}


def statistics(text: bytes) -> np.ndarray:
    """Shares of: words equal to the one before; distinct words; capitals among ASCII letters; symbols among bytes; bars among words; then bytes a word, words that end in a stop, digits among bytes, symbols that repeat the byte before. A text without words has zeros."""
    words = text.split()
    if not words:
        return np.zeros(len(STATISTICS))
    raw = np.frombuffer(text, np.uint8)
    counts = np.bincount(raw, minlength=256)
    n, capitals, small = len(words), counts[65:91].sum(), counts[97:123].sum()
    repeats = sum(map(bytes.__eq__, words, words[1:]))
    return np.array([repeats / n, len(set(words)) / n, capitals / max(1, capitals + small), counts[_SYMBOL].sum() / len(raw), words.count(b"|") / n, len(raw) / n - 1, (counts[46] + counts[63]) / n, counts[48:58].sum() / len(raw), (_SYMBOL[raw[1:]] & (raw[1:] == raw[:-1])).sum() / len(raw)])


def votes(stats: np.ndarray, words_known: bool) -> list[int]:
    """One vote of each labeller. Bounds leave a gap in which a labeller abstains."""
    if not words_known:
        return [ABSTAIN] * (LABELLERS - 1) + [0]
    repeats, distinct, capitals, symbols, bars, length, stops, digits, runs = stats
    between = lambda x, good, bad: 1 if x <= good else 0 if x >= bad else ABSTAIN
    return [
        between(repeats, 0.03, 0.15),
        0 if distinct < 0.12 else 1 if distinct > 0.35 else ABSTAIN,
        between(capitals, 0.2, 0.5),
        between(symbols, 0.015, 0.05),
        between(bars, 0.01, 0.1),
        1 if 2.5 <= length <= 12 else 0 if length > 25 or length < 1.5 else ABSTAIN,
        1 if 0.02 <= stops <= 0.5 else ABSTAIN,
        between(digits, 0.05, 0.4),
        between(runs, 0.003, 0.02),
    ]


@dataclass
class LabelModel:
    """Class share and, for each labeller, vote and class, the probability of the vote."""

    prior: float
    tables: np.ndarray  # labellers x 3 votes x 2 classes

    def posterior(self, patterns: np.ndarray) -> np.ndarray:
        """Probability of class 1 for rows of votes."""
        logs = np.log(np.array([1 - self.prior, self.prior]))[None] + sum(np.log(self.tables[j][patterns[:, j]]) for j in range(patterns.shape[1]))
        return 1 / (1 + np.exp(np.clip(logs[:, 0] - logs[:, 1], -500, 500)))

    def accuracies(self) -> np.ndarray:
        """Probability that a labeller that votes is right."""
        right = self.tables[:, 0, 0] * (1 - self.prior) + self.tables[:, 1, 1] * self.prior
        cast = right + self.tables[:, 1, 0] * (1 - self.prior) + self.tables[:, 0, 1] * self.prior
        return right / cast


def estimate(patterns: np.ndarray, counts: np.ndarray, rounds: int = 100, smooth: float = 1.0) -> LabelModel:
    """Expectation-maximisation from majority votes, in which a vote against weighs more as labellers look for different faults. The classes keep their names as long as labellers are better than chance."""
    against, for_ = (patterns == 0).sum(axis=1), (patterns == 1).sum(axis=1)
    q = 1 / (1 + np.exp(4.0 * against - 0.7 * for_ + 0.5))
    counts = counts.astype(float)
    for _ in range(rounds):
        mass = np.stack([counts * (1 - q), counts * q], axis=1)
        tables = np.stack([[[mass[patterns[:, j] == v, k].sum() + smooth for k in (0, 1)] for v in (0, 1, 2)] for j in range(patterns.shape[1])])
        tables /= tables.sum(axis=1, keepdims=True)
        model = LabelModel(float((mass[:, 1].sum() + smooth) / (counts.sum() + 2 * smooth)), tables)
        new = model.posterior(patterns)
        if np.abs(new - q).max() < 1e-9:
            break
        q = new
    return model


def features(text: bytes, stats: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Indexes and values: trigrams by the root of their share, and a place for each statistic's bin."""
    bins = TRIGRAMS + np.arange(len(STATISTICS)) * BINS + [np.searchsorted(_EDGES[k], s, "right") for k, s in zip(STATISTICS, stats)]
    raw = np.frombuffer(text, np.uint8).astype(np.uint32)
    if len(raw) < 3:
        return bins, np.ones(len(bins))
    hashed = (raw[:-2] << 16 | raw[1:-1] << 8 | raw[2:]) * np.uint32(2654435761) >> np.uint32(18)
    counts = np.bincount(hashed, minlength=TRIGRAMS)
    found = np.flatnonzero(counts)
    return np.concatenate([found, bins]), np.concatenate([np.sqrt(counts[found] / len(hashed)), np.ones(len(bins))])


def fit_scorer(rows: list[tuple[bytes, float]], epochs: int = 12, rate: float = 0.15) -> np.ndarray:
    """Weights of the logistic model, the last for the constant; gradient steps over the rows in their order with soft targets."""
    w = np.zeros(TRIGRAMS + BINS * len(STATISTICS) + 1)
    prepared = [(*features(t, statistics(t)), q) for t, q in rows]
    for epoch in range(epochs):
        step = rate / (1 + 0.3 * epoch)
        for at, value, q in prepared:
            p = 1 / (1 + np.exp(-np.clip(w[at] @ value + w[-1], -30, 30)))
            w[at] += step * (q - p) * value
            w[-1] += step * (q - p)
    return w


def _voted(docs: DataFrame) -> DataFrame:
    def run(batches):
        for batch in batches:
            raw, offsets = text_buffers(batch.column("text"))
            raw = raw.tobytes()
            texts = [raw[a:b] for a, b in zip(offsets[:-1], offsets[1:])]
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(["".join(map(str, votes(statistics(t), bool(t.split())))) for t in texts], pa.string())], ["doc_id", "pattern"])

    return docs.select("doc_id", "text").mapInArrow(run, "doc_id long, pattern string")


def classify_quality(docs: DataFrame, training_rows: int = TRAINING_ROWS) -> DataFrame:
    """doc_id, pattern (votes), posterior, score, kept of every row.

    Nulls: a null text is an empty one, on which the last labeller votes 0 and the others abstain; a null doc_id stays null. Repeated rows get equal results. An empty table gives no row. Other columns, labels among them, are not read.
    Patterns are counted over all rows, at most 3^9 of them; texts are read twice, and no text is exchanged."""
    voted = written(_voted(docs), "votes")
    counted = voted.groupBy("pattern").count().collect()  # at most 19,683 rows
    patterns = np.array([[int(c) for c in r.pattern] for r in counted]).reshape(-1, LABELLERS)
    model = estimate(patterns, np.array([r["count"] for r in counted])) if len(counted) else LabelModel(0.5, np.full((LABELLERS, 3, 2), 1 / 3))
    believed = {r.pattern: float(p) for r, p in zip(counted, model.posterior(patterns) if len(counted) else [])}
    chosen = voted.where(F.col("doc_id").isNotNull()).select("doc_id", "pattern", F.xxhash64("doc_id").alias("turn")).orderBy("turn", "doc_id", "pattern").limit(training_rows)
    found = sampled_texts(docs, chosen.groupBy("doc_id").agg(F.min("pattern").alias("pattern")), training_rows)
    found.sort(key=lambda r: (r.doc_id % 1013, r.doc_id, r.pattern, r.text))
    shared = docs.sparkSession.sparkContext.broadcast((believed, fit_scorer([(r.text.encode(), believed[r.pattern]) for r in found])))

    def run(batches):
        known, w = shared.value
        for batch in batches:
            raw, offsets = text_buffers(batch.column("text"))
            raw, names, posteriors, scores = raw.tobytes(), [], [], []
            for a, b in zip(offsets[:-1], offsets[1:]):
                text = raw[a:b]
                stats = statistics(text)
                names.append("".join(map(str, votes(stats, bool(text.split())))))
                posteriors.append(known[names[-1]])
                at, value = features(text, stats)
                scores.append(float(1 / (1 + np.exp(-np.clip(w[at] @ value + w[-1], -30, 30)))))
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(names, pa.string()), pa.array(posteriors, pa.float64()), pa.array(scores, pa.float64()), pa.array([s >= 0.5 for s in scores], pa.bool_())], ["doc_id", "pattern", "posterior", "score", "kept"])

    return docs.select("doc_id", "text").mapInArrow(run, "doc_id long, pattern string, posterior double, score double, kept boolean")
