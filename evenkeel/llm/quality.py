"""Quality rules: fixed base rules, and tokenizer fertility judged by bands for each language or script.

Each word is segmented once by a public subword vocabulary with byte fallback and then remembered. A text's measures
are characters per token, the share of byte-fallback tokens and the entropy of its tokens. For each group (the row's
lang, or the main script where that is null) the quartiles of each measure over all rows that pass the base rules give a
band of quartile -/+ `width` interquartile ranges, at least a floor wide; texts outside any band are rejected.

Defined results: null and empty texts have no words and fail the base rules; groups with few rows use the bands of all
rows; rows that share a doc_id are judged apart.
"""

from __future__ import annotations

import math
from collections import Counter
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import ROW, documents, raw, slices, whole_rows, with_rows, written

SYMBOLS = b"#*$%&|<>"
MEASURES = ("chars_per_token", "byte_share", "token_entropy")
#: What bands are made of: entropy counts as if short texts had 256 tokens, since it can't pass the log of their number.
COMPARED = ("chars_per_token", "byte_share", "compared_entropy")
#: Least distance of a band's edge from the quartile, by measure: characters, share and bits. Groups of much alike texts
#: have quartiles so near each other that a multiple of their distance alone would reject ordinary texts.
FLOORS = (0.45, 0.02, 0.85)
#: Groups whose bands are broadcast; more are joined by a shuffle, whose hot groups Spark may split.
MOST_BROADCAST = 10_000
COUNTS = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")
MEASURED = "doc_id long, row_a long, row_b long, " + ", ".join(f"{c} long" for c in COUNTS) + ", script string, " + ", ".join(f"{m} double" for m in (*MEASURES, "compared_entropy"))


class Segmenter:
    """Word -> packed token ids, of which byte-fallback ones are known."""

    def __init__(self, path: str):
        import sentencepiece

        self.model = sentencepiece.SentencePieceProcessor(model_file=path)
        self.fallback = np.array([self.model.is_byte(i) for i in range(self.model.get_piece_size())])
        self.known: dict[bytes, bytes] = {}

    def learn(self, words: set[bytes], most: int = 300_000) -> None:
        if len(self.known) > most:
            self.known.clear()
        new = list(words.difference(self.known))
        for i in range(0, len(new), 10_000):
            part = new[i : i + 10_000]
            for w, ids in zip(part, self.model.encode([w.decode() for w in part], num_threads=1), strict=True):
                self.known[w] = np.array(ids, "<u2" if len(self.fallback) <= 1 << 16 else "<u4").tobytes()

    def tokens(self, words: list[bytes]) -> np.ndarray:
        return np.frombuffer(b"".join(map(self.known.__getitem__, words)), "<u2" if len(self.fallback) <= 1 << 16 else "<u4")


@lru_cache(maxsize=2)
def segmenter(path: str) -> Segmenter:
    return Segmenter(path)


def repeated_words(words: list[bytes]) -> int:
    """Words inside a 3-word window that is found twice or more in the text."""
    windows = list(zip(words, words[1:], words[2:]))  # noqa: B905
    counts = Counter(windows)
    if len(counts) == len(windows):
        return 0
    step = np.zeros(len(words) + 1, np.int64)
    at = np.flatnonzero(np.array([counts[w] > 1 for w in windows]))
    np.add.at(step, at, 1)
    np.add.at(step, at + 3, -1)
    return int((np.cumsum(step[:-1]) > 0).sum())


def duplicate_lines(text: bytes) -> int:
    lines = [x for x in text.split(b"\n") if x.strip()]
    return len(lines) - len(set(lines))


def script(text: bytes) -> str:
    """The main script, by the lead bytes of UTF-8 sequences."""
    if text.isascii():
        return "latin"
    lead = np.bincount(np.frombuffer(text, np.uint8), minlength=256)
    counts = {
        "latin": lead[65:91].sum() + lead[97:123].sum() + lead[0xC3:0xCA].sum(),
        "greek": lead[0xCD:0xD0].sum(),
        "cyrillic": lead[0xD0:0xD4].sum(),
        "rtl": lead[0xD6:0xDC].sum(),
        "indic": lead[0xE0],
        "cjk": lead[0xE3:0xEE].sum(),
        "other": lead[0xE1:0xE3].sum() + lead[0xEE:].sum(),
    }
    return max(counts, key=counts.get)


def measured(docs: DataFrame, vocabulary_path: str, *more: str) -> DataFrame:
    """doc_id, row keys, the base counts, script and the three measures; columns in `more` pass through."""

    def measure(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model = segmenter(vocabulary_path)
        for batch in slices(batches):
            texts = raw(batch)
            split = [t.split() for t in texts]
            model.learn(set().union(*split))
            rows = []
            for text, words in zip(texts, split, strict=True):
                joined = b"".join(words)
                chars = len(joined) if joined.isascii() else len(joined.decode())
                symbols = len(text) - len(text.translate(None, SYMBOLS))
                ids = model.tokens(words)
                n = len(ids)
                _, counts = np.unique(ids, return_counts=True)
                entropy = math.log2(n) - float((counts * np.log2(counts)).sum()) / n if n else 0.0
                # entropy can't pass log2 of the tokens; texts of fewer than 256 are compared as if they had as many
                compared = entropy + max(0.0, 8 - math.log2(n)) if n else 0.0
                rows.append((len(words), chars, symbols, duplicate_lines(text), repeated_words(words), script(text), chars / n if n else 0.0, float(model.fallback[ids].mean()) if n else 0.0, entropy, compared))
            columns = list(zip(*rows, strict=True)) if rows else [()] * 10
            types = [pa.int64()] * 5 + [pa.string()] + [pa.float64()] * 4
            kept = ["doc_id", "row_a", "row_b"]
            yield pa.RecordBatch.from_arrays([batch.column(c) for c in kept] + [pa.array(c, t) for c, t in zip(columns, types, strict=True)] + [batch.column(m) for m in more], names=kept + list(COUNTS) + ["script", *MEASURES, "compared_entropy", *more])

    d = documents(docs, *more)
    extra = "".join(f", `{m}` {t}" for m, t in d.select(*more).dtypes) if more else ""
    return d.mapInArrow(measure, MEASURED + extra)


def base_failed(least_words: int = 50, repeat_percent: int = 50):
    return (F.col("n_words") < least_words) | (100 * F.col("n_repeat_words") > repeat_percent * F.col("n_words"))


def bands(rows: DataFrame, width: float) -> DataFrame:
    """One row for each group: low and high of each measure. Sketched quartiles, aggregated before the shuffle."""
    edges = []
    for m, floor in zip(COMPARED, FLOORS, strict=True):
        q = F.percentile_approx(m, [0.25, 0.75], 1000)
        reach = F.greatest(F.lit(floor), width * (q[1] - q[0]))
        edges += [(q[0] - reach).alias(f"{m}_low"), (q[1] + reach).alias(f"{m}_high")]
    return rows.where(~F.col("base_failed")).groupBy("band").agg(F.count("*").alias("band_rows"), *edges)


def judged(docs: DataFrame, vocabulary_path: str, width: float = 2.5, least_rows: int = 50) -> DataFrame:
    """measured() with base_failed, band (the group) and kept."""
    lang = "lang" in docs.columns
    rows = measured(docs, vocabulary_path, *(["lang"] if lang else []))
    named = F.concat(F.lit("lang:"), F.col("lang").cast("string")) if lang else F.lit(None).cast("string")
    rows = written(rows.withColumn("base_failed", base_failed()).withColumn("band", F.coalesce(named, F.concat(F.lit("script:"), "script"))))
    own = written(bands(rows, width))
    if own.count() <= MOST_BROADCAST:
        own = F.broadcast(own)
    # the bands of all rows, for small groups: one row of six numbers
    whole = bands(rows.withColumn("band", F.lit("all")), width).first()
    found = rows.join(own, "band", "left")
    inside = F.lit(True)
    for m in COMPARED:
        low, high = (F.when(F.col("band_rows") >= least_rows, F.col(f"{m}_{e}")).otherwise(F.lit(whole and whole[f"{m}_{e}"]).cast("double")) for e in ("low", "high"))
        inside = inside & F.coalesce(F.col(m).between(low, high), F.lit(True))
    return found.withColumn("kept", ~F.col("base_failed") & inside).select("doc_id", "row_a", "row_b", *COUNTS, "base_failed", "kept", "band", *MEASURES)


@whole_rows
def kept_documents(docs: DataFrame, vocabulary_path: str) -> DataFrame:
    """docs' own columns for the rows that are kept."""
    stay = judged(docs, vocabulary_path).where("kept").select("row_a", "row_b").distinct()
    return with_rows(docs).join(stay.toDF(*ROW), [*ROW], "left_semi").select(docs.columns)
