"""Language identification: averaged hashed subword embeddings with a linear softmax, trained by SGD in numpy.

A text is the mean of the embeddings of its words' byte n-grams; a linear layer and softmax give the language. The model
is fitted on the driver from at most `per_language` labelled rows of each language, each as a few word segments spread
over its whole text. A part of them is kept back to fit one temperature (calibration) and the rejection threshold.
Prediction reads whole texts: the linear layer is folded into the embeddings, so a word is a remembered sum of logits.

Defined results: null texts and texts without letters are `und` with score 0; rows with a null lang are never learned
from but are predicted; without any labelled row everything is `und`; doc_id, lang and source never enter a prediction.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import documents, raw, slices

BUCKETS = 1 << 16
GRAMS = (1, 2, 3, 4, 5)
_MULTIPLIER = 0x100000001B3


def held_out(doc_id: Column) -> Column:
    """Rows that are never learned from."""
    return F.coalesce(F.crc32(doc_id.cast("string")) % 5 == 0, F.lit(False))


def has_letters(word: bytes) -> bool:
    return word.isalpha() if word.isascii() and word.isalnum() and not word.isdigit() and word.isalpha() else any(c.isalpha() for c in word.decode())


def subwords(words: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """Buckets of all byte n-grams of the lower-cased words with end marks, and the word of each."""
    marked = [b"<" + w.decode().lower().encode() + b">" for w in words]
    data = np.frombuffer(b"".join(marked), np.uint8).astype(np.uint64)
    sizes = np.array([len(m) for m in marked], np.int64)
    owner = np.repeat(np.arange(len(marked)), sizes)
    left = np.repeat(np.cumsum(sizes), sizes) - np.arange(len(data))  # bytes from here to the word's end
    buckets, owners = [], []
    h = np.zeros(len(data), np.uint64)
    for n in range(1, max(GRAMS) + 1):
        h = h[: len(data) - n + 1] * np.uint64(_MULTIPLIER) + data[n - 1 :]
        if n in GRAMS:
            inside = left[: len(h)] >= n
            x = h[inside] + np.uint64(n * 0x9E3779B97F4A7C15 % 2**64)
            x = (x ^ (x >> np.uint64(31))) * np.uint64(0xC4CEB9FE1A85EC53)
            buckets.append((x >> np.uint64(48)).astype(np.int64) % BUCKETS)
            owners.append(owner[: len(h)][inside])
    return np.concatenate(buckets), np.concatenate(owners)


@dataclass
class LanguageModel:
    """Folded logits of each bucket, bias, labels, temperature and the least score that isn't rejected."""

    labels: list[str]
    table: np.ndarray
    bias: np.ndarray
    temperature: float = 1.0
    threshold: float = 0.0
    most: int = 300_000
    known: dict = field(default_factory=dict, repr=False)
    sums: np.ndarray | None = field(default=None, repr=False)

    def _learn(self, words: set[bytes]) -> None:
        if self.sums is None:
            self.sums = np.zeros((1 << 12, len(self.labels) + 1), np.float32)
        if len(self.known) > self.most:
            self.known.clear()
        new = [w for w in words - self.known.keys()]
        lettered = [w for w in new if has_letters(w)]
        at = len(self.known)
        while at + len(new) > len(self.sums):
            self.sums = np.concatenate([self.sums, np.zeros_like(self.sums)])
        self.sums[at : at + len(new)] = 0
        for i, w in enumerate(lettered + [w for w in new if not has_letters(w)]):
            self.known[w] = at + i
        if lettered:
            buckets, owner = subwords(lettered)
            order = np.argsort(owner, kind="stable")
            begin = np.searchsorted(owner[order], np.arange(len(lettered)))
            self.sums[at : at + len(lettered), :-1] = np.add.reduceat(self.table[buckets[order]], begin, axis=0)
            self.sums[at : at + len(lettered), -1] = np.bincount(owner, minlength=len(lettered))

    def scores(self, texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        """Calibrated probabilities by text and label, and which texts have letters."""
        split = [t.split() for t in texts]
        self._learn(set().union(*split))
        total = np.zeros((len(texts), len(self.labels) + 1))
        for i, words in enumerate(split):
            if words:
                total[i] = self.sums[np.fromiter(map(self.known.__getitem__, words), np.int64, len(words))].sum(axis=0, dtype=np.float64)
        lettered = total[:, -1] > 0
        logits = (total[:, :-1] / np.maximum(total[:, -1:], 1) + self.bias) / self.temperature
        return _softmax(logits), lettered


def _softmax(z: np.ndarray) -> np.ndarray:
    e = np.exp(z - z.max(axis=1, keepdims=True))
    return e / e.sum(axis=1, keepdims=True)


def training_segments(docs: DataFrame, per_language: int, segments: int = 4, words: int = 30) -> list[tuple[str, list[bytes]]]:
    """(lang, words) of at most about `per_language` rows for each language, chosen by a hash of doc_id."""
    labelled = documents(docs, "lang").where(F.col("lang").isNotNull() & F.col("doc_id").isNotNull() & ~held_out(F.col("doc_id")))
    counts = labelled.groupBy("lang").count()
    shares = F.broadcast(counts.withColumn("share", per_language / F.col("count")).drop("count"))  # a row for each language
    chosen = labelled.join(shares, "lang").where(F.pmod(F.xxhash64(F.lit("learn"), "doc_id"), F.lit(1 << 30)) < F.col("share") * (1 << 30))

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches):
            langs, parts = [], []
            for lang, text in zip(batch.column("lang").to_pylist(), raw(batch), strict=True):
                w = text.split()
                for at in np.unique(np.linspace(0, max(0, len(w) - words), segments).astype(int)).tolist():
                    if part := w[at : at + words]:
                        langs.append(lang)
                        parts.append(b" ".join(part))
            yield pa.RecordBatch.from_arrays([pa.array(langs, pa.string()), pa.array(parts, pa.binary())], names=["lang", "words"])

    rows = chosen.select("lang", "text").mapInArrow(cut, "lang string, words binary").toArrow()
    return sorted(zip(rows.column("lang").to_pylist(), (w.split() for w in rows.column("words").to_pylist()), strict=True), key=lambda x: (x[0], x[1]))


def train(segments: list[tuple[str, list[bytes]]], dim: int = 16, epochs: int = 3, rate: float = 0.5, seed: int = 7, precision: float = 0.99) -> LanguageModel | None:
    """Mini-batch SGD on embeddings and softmax; the last tenth calibrates. Classes weigh alike whatever their counts."""
    segments = [(lang, w) for lang, w in segments if any(has_letters(x) for x in w)]
    labels = sorted({lang for lang, _ in segments})
    if not labels:
        return None
    rng = np.random.default_rng(seed)
    y = np.array([labels.index(lang) for lang, _ in segments])
    bags = []
    for _, words in segments:
        bags.append(subwords([w for w in words if has_letters(w)])[0].astype(np.uint16))  # BUCKETS fit
    order = rng.permutation(len(bags))
    cut = max(1, len(bags) // 10) if len(bags) >= 20 else 0
    kept, fit = order[:cut], order[cut:]
    embedding = rng.normal(0, 0.1, (BUCKETS, dim))
    weight, bias = np.zeros((dim, len(labels))), np.zeros(len(labels))
    share = len(fit) / (len(labels) * np.maximum(1, np.bincount(y[fit], minlength=len(labels))))
    steps, done = epochs * -(-len(fit) // 64), 0
    for _ in range(epochs):
        for part in np.array_split(rng.permutation(fit), -(-len(fit) // 64)):
            grams = np.concatenate([bags[i] for i in part])
            sizes = np.array([len(bags[i]) for i in part])
            mean = np.add.reduceat(embedding[grams], np.cumsum(sizes) - sizes, axis=0) / sizes[:, None]
            p = _softmax(mean @ weight + bias)
            p[np.arange(len(part)), y[part]] -= 1
            p *= np.minimum(5, share[y[part]])[:, None]
            step = rate * (1 - done / steps)
            back = p @ weight.T / sizes[:, None]
            weight -= step * mean.T @ p / len(part) * 4
            bias -= step * p.mean(axis=0)
            np.subtract.at(embedding, grams, step * 4 * np.repeat(back, sizes, axis=0))
            done += 1
    model = LanguageModel(labels, (embedding @ weight).astype(np.float32), bias)
    if cut:
        raw_logits = np.array([model.table[bags[i]].mean(axis=0) + bias for i in kept], np.float64)
        nll = lambda t: -np.log(np.maximum(_softmax(raw_logits / t)[np.arange(cut), y[kept]], 1e-12)).mean()
        model.temperature = float(min(np.geomspace(0.05, 20, 121), key=nll))
        p = _softmax(raw_logits / model.temperature)
        score, right = p.max(axis=1), p.argmax(axis=1) == y[kept]
        by = np.argsort(-score, kind="stable")
        good = np.cumsum(right[by]) / np.arange(1, cut + 1) >= precision
        model.threshold = float(score[by][np.flatnonzero(good)[-1]]) if good.any() else 1.0
    return model


def identify(docs: DataFrame, per_language: int = 1500) -> DataFrame:
    """doc_id, held_out, lang_pred, score, rejected (score below the calibrated threshold)."""
    d = documents(docs)
    model = train(training_segments(docs, per_language))
    shared = d.sparkSession.sparkContext.broadcast(model)  # BUCKETS x languages floats

    def predict(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = shared.value
        for batch in slices(batches):
            texts = raw(batch)
            if m is None:
                p, lettered = np.zeros((len(texts), 1)), np.zeros(len(texts), bool)
            else:
                p, lettered = m.scores(texts)
            best, score = p.argmax(axis=1), np.where(lettered, p.max(axis=1), 0.0)
            names = [m.labels[b] if x else "und" for b, x in zip(best.tolist(), lettered.tolist(), strict=True)]
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("held_out"), pa.array(names, pa.string()), pa.array(score), pa.array(score < (m.threshold if m else 1.0))], names=["doc_id", "held_out", "lang_pred", "score", "rejected"])

    return d.select("doc_id", "text", held_out(F.col("doc_id")).alias("held_out")).mapInArrow(predict, "doc_id long, held_out boolean, lang_pred string, score double, rejected boolean")
