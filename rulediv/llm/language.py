"""Operator 10, language ID: blended-spectrum n-gram presence kernels, Nystroem landmarks, one-versus-rest kernel ridge regression.

The kernel of two texts is the number of byte n-grams (n = 1 to 3) that both have, divided by the root of the product of their numbers of n-grams. Landmark texts map a text to features; ridge regression on them gives a weight to each landmark and language. As the kernel is a scalar product of presence vectors, landmarks and weights fold into one matrix of n-grams by languages, and a batch is scored by one product with it."""

from __future__ import annotations

import re
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from rulediv.llm.shared import begin_lean, crc32_of_id, give_back, own_names, plain_names, sampled_texts

DIMENSIONS = 1 << 16
LANDMARKS = 256
RIDGE = 1e-2
#: Rows that are fetched for training, the first by a hash of their id; the only bound on what is learned from.
TRAINING_ROWS = 4_000
UNDETERMINED = "und"
_LETTER = re.compile(r"[^\W\d_]")


def presence(text: str) -> np.ndarray:
    """Indexes of the n-grams that a text has. Case, white space and digits don't count: letters are lowered, all else is one space. Trigrams share the upper part of the table by a hash, single bytes and pairs have their own or hashed places below."""
    raw = np.frombuffer((" " + " ".join("".join(c if c.isalpha() else " " for c in text.lower()).split()) + " ").encode(), np.uint8).astype(np.uint32)
    pairs = raw[:-1] << 8 | raw[1:]
    triples = pairs[:-1] << 8 | raw[2:]
    half = DIMENSIONS // 2
    places = np.concatenate([raw, 256 + (pairs * np.uint32(2654435761) >> np.uint32(18)), half + (triples * np.uint32(2246822519) >> np.uint32(17))])
    marks = np.zeros(DIMENSIONS, bool)
    marks[places] = True
    return np.flatnonzero(marks)


def _rows(texts: list[str]) -> np.ndarray:
    """Presence vectors of unit length."""
    out = np.zeros((len(texts), DIMENSIONS), np.float32)
    for row, text in zip(out, texts):
        found = presence(text)
        row[found] = 1 / np.sqrt(len(found))
    return out


@dataclass
class LanguageModel:
    languages: list[str]
    weights: np.ndarray  # n-grams x languages
    sharpness: float = 8.0

    def predict(self, texts: list[str | None], block: int = 256) -> tuple[list[str], np.ndarray]:
        """Language and score of each text. The score is a softmax of the regressions' values; 0 for `und`."""
        names, scores = [], np.zeros(len(texts))
        for at in range(0, len(texts), block):
            part = texts[at : at + block]
            found = [presence(t) if t and self.languages and _LETTER.search(t) else None for t in part]
            sizes = np.array([0 if f is None else len(f) for f in found])
            if not sizes.any():
                names += [UNDETERMINED] * len(part)
                continue
            flat = np.concatenate([f for f in found if f is not None])
            sums = np.zeros((len(part), len(self.languages)))
            live = np.flatnonzero(sizes)
            starts = (np.cumsum(sizes) - sizes)[live]
            sums[live] = np.add.reduceat(self.weights[flat], starts, axis=0) / np.sqrt(sizes[live])[:, None]
            sharp = np.exp(self.sharpness * (sums - sums.max(axis=1, keepdims=True)))
            best = sums.argmax(axis=1)
            for i in range(len(part)):
                names.append(self.languages[best[i]] if sizes[i] else UNDETERMINED)
                scores[at + i] = sharp[i, best[i]] / sharp[i].sum() if sizes[i] else 0.0
        return names, scores


def train(texts: list[str], langs: list[str], landmarks: int = LANDMARKS, ridge: float = RIDGE) -> LanguageModel:
    rows = [(t, l) for t, l in zip(texts, langs) if t and _LETTER.search(t)]
    languages = sorted({l for _, l in rows})
    if not languages:
        return LanguageModel([], np.zeros((DIMENSIONS, 0)))
    # Landmarks: as many of each language, the longest-known first in the hash order that the rows have.
    quota, taken, chosen = max(1, landmarks // len(languages)), dict.fromkeys(languages, 0), []
    for t, l in rows:
        if taken[l] < quota:
            taken[l] += 1
            chosen.append(t)
    z = _rows(chosen)
    values, vectors = np.linalg.eigh((z @ z.T).astype(np.float64))
    keep = values > 1e-6 * values[-1]
    to_features = (vectors[:, keep] / np.sqrt(values[keep])).astype(np.float64)
    gram, target = np.zeros((keep.sum(), keep.sum())), np.zeros((keep.sum(), len(languages)))
    where = {l: i for i, l in enumerate(languages)}
    for at in range(0, len(rows), 256):
        part = rows[at : at + 256]
        phi = (_rows([t for t, _ in part]) @ z.T).astype(np.float64) @ to_features
        y = -np.ones((len(part), len(languages)))
        y[np.arange(len(part)), [where[l] for _, l in part]] = 1
        gram += phi.T @ phi
        target += phi.T @ y
    alpha = to_features @ np.linalg.solve(gram + ridge * len(rows) / 100 * np.eye(len(gram)), target)
    return LanguageModel(languages, z.T.astype(np.float64) @ alpha)


def fit(docs: DataFrame, rows: int = TRAINING_ROWS) -> LanguageModel:
    """A model from rows with a language whose crc32(doc_id) mod 4 is not 2; `rows` of them at most, by a hash of the id."""
    known = docs.where(F.col("lang").isNotNull() & F.col("doc_id").isNotNull() & (crc32_of_id() % 4 != 2))
    chosen = known.groupBy("doc_id").agg(F.min("lang").alias("lang")).orderBy(F.xxhash64("doc_id"), "doc_id").limit(rows)
    texts = sampled_texts(known, chosen, rows)
    return train([r.text for r in texts], [r.lang for r in texts])


def _predicted(rows: DataFrame, model: LanguageModel) -> DataFrame:
    """The rows with lang_pred and score; other columns pass as they are."""
    shared = rows.sparkSession.sparkContext.broadcast(model)
    schema = T.StructType([*rows.schema.fields, T.StructField("lang_pred", T.StringType()), T.StructField("score", T.DoubleType())])

    def run(batches):
        begin_lean()
        own = shared.value
        for batch in batches:
            names, scores = own.predict(batch.column("text").to_pylist())
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(names, pa.string()), pa.array(scores, pa.float64())], [*batch.schema.names, "lang_pred", "score"])
        give_back()

    return rows.mapInArrow(run, schema)


def predict_language(docs: DataFrame, model: LanguageModel | None = None) -> DataFrame:
    """doc_id, held_out, lang_pred and score of every row, from its whole text alone.

    Nulls: a null text, and any without a letter, is `und` with score 0; rows without a language are predicted but not learned from; a null doc_id counts as not held out. Ties go to the first language by code point. Repeated rows get equal results. Other columns are not read. A table without a language to learn gives `und` for all.
    Narrow after training: no exchange; what is broadcast is the matrix of n-grams by languages."""
    model = model or fit(docs)
    rows = docs.select("doc_id", F.coalesce(crc32_of_id() % 4 == 2, F.lit(False)).alias("held_out"), "text")
    return _predicted(rows, model).select("doc_id", "held_out", "lang_pred", "score")


def keep_identified(docs: DataFrame, least_score: float = 0.3, model: LanguageModel | None = None) -> DataFrame:
    """The rows whose language is determined with a score of at least `least_score`; their columns as they are."""
    model = model or fit(docs)
    plain, names = plain_names(docs, ("text",))
    return own_names(_predicted(plain, model).where((F.col("lang_pred") != UNDETERMINED) & (F.col("score") >= least_score)), names)
