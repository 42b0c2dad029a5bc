"""Substring deduplication: words covered by a window that occurs twice are removed.

A window's anchor is its rarest-hashing inner word run (leftmost on ties), which depends on the window's words alone;
equal windows at two places thus have equal anchors at two places. One text has about 2/29 as many anchors as words.

1. Each task counts its anchors in a count-min sketch; the sketches are merged by cell range. A merged count never falls
   below an anchor's, nor below that of any window with that anchor, so cells under two rule windows out safely. The
   sketch grows with the input up to `SKETCH_CELLS` a row (32 MB of bits broadcast); beyond that it only rules out less.
2. Anchors that it leaves are grouped exactly, so what is sent stays a small share of the words at any size.
3. Windows whose anchor repeats are grouped exactly by 128-bit hashes, and each text removes what they cover.

Defined results: null and empty texts have no words; texts shorter than a window lose nothing; rows with one doc_id are
separate documents; removal is judged on the input.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from .common import documents, input_bytes, raw, shards, slices
from .windows import PACKED, RepeatSender, leftmost_minima, mixed, packed, repeated_places, rolling, text_of, window_starts, word_hashes

WINDOW = 35
ANCHOR = 8
SKETCH_ROWS = 2
SKETCH_CELLS = 1 << 27
#: Cells of the sketch that one task merges.
CELL_RANGE = 1 << 20
#: Anchors are sent to the merge when a task holds so many.
HELD = 1 << 20
#: Bytes of text whose words' hashes a task holds at once: some twenty times as many.
SLICE = 1 << 20


def anchored(texts: list[bytes], window: int, anchor: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Word hashes, words per text, window starts, each window's anchor position, and hashes of all anchor-sized runs."""
    split = [t.split() for t in texts]
    lengths = np.array([len(s) for s in split], np.int64)
    hashes = word_hashes([w for s in split for w in s])
    starts, runs = window_starts(lengths, window), rolling(hashes, anchor)
    places = leftmost_minima(runs[:, 0], window - anchor + 1)[starts] if len(starts) else starts
    return hashes, lengths, starts, places, runs


def _cells(anchors: np.ndarray, cells: int) -> list[np.ndarray]:
    a = mixed(anchors[:, 0])
    return [(a & np.uint64(cells - 1)).astype(np.int64), ((mixed(a ^ anchors[:, 1])) & np.uint64(cells - 1)).astype(np.int64)]


def sketch(d: DataFrame, window: int, anchor: int, cells: int) -> np.ndarray:
    """Bits (rows, cells / 8) of the merged sketch: whether a cell counts two or more."""
    step = min(CELL_RANGE, cells)

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def flush():
            rows = []
            for row, c in enumerate(_cells(np.concatenate(held), cells)):
                at, n = np.unique(c, return_counts=True)
                for part in np.split(np.arange(len(at)), np.flatnonzero(np.diff(at // step)) + 1):
                    if len(part):
                        rows.append((row * (cells // step) + int(at[part[0]] // step), None, (at[part] % step).astype("<u4").tobytes(), (n[part] > 1).tobytes()))
            held.clear()
            return packed(rows)

        held: list[np.ndarray] = []
        for batch in slices(batches, most=SLICE):
            _, _, _, places, runs = anchored(raw(batch), window, anchor)
            held.append(runs[np.unique(places)])
            if sum(map(len, held)) > HELD:
                yield flush()
        if held:
            yield flush()

    def merge(key: tuple, group: pa.Table) -> pa.Table:
        total = np.zeros(step, np.uint8)
        for at, many in zip(group.column("rows").to_pylist(), group.column("places").to_pylist(), strict=True):
            at = np.frombuffer(at, "<u4")
            total[at] = np.minimum(2, total[at] + 1 + np.frombuffer(many, bool))
        return pa.table({"shard": [key[0].as_py()], "bits": [np.packbits(total > 1).tobytes()]}, schema=pa.schema([("shard", pa.int32()), ("bits", pa.binary())]))

    bits = np.zeros(SKETCH_ROWS * cells // 8, np.uint8)
    # at most SKETCH_ROWS * SKETCH_CELLS / 8 bytes, whatever the input
    for shard, part in d.select("text").mapInArrow(count, PACKED).groupBy("shard").applyInArrow(merge, "shard int, bits binary").toLocalIterator():
        bits[shard * step // 8 : (shard + 1) * step // 8] = np.frombuffer(bytes(part), np.uint8)
    return bits.reshape(SKETCH_ROWS, -1)


def _row_keys(batch: pa.RecordBatch) -> np.ndarray:
    return np.stack([batch.column(c).to_numpy().view("<u8") for c in ("row_a", "row_b")], axis=1)


def repeated_windows(docs: DataFrame, window: int = WINDOW, anchor: int = ANCHOR) -> tuple[DataFrame, DataFrame]:
    """The prepared documents, and row_a, row_b, places (packed uint32 window starts)."""
    d = documents(docs)
    spark = d.sparkSession
    size = input_bytes(docs)
    cells = 1 << min(SKETCH_CELLS.bit_length() - 1, max(16, (size // 4).bit_length()))
    bits = spark.sparkContext.broadcast(sketch(d, window, anchor, cells))
    parts = shards(docs, 4 << 20)

    def send_anchors(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sender, table = RepeatSender(parts), bits.value
        for batch in slices(batches, most=SLICE):
            _, lengths, _, places, runs = anchored(raw(batch), window, anchor)
            places = np.unique(places)
            begins, owner = text_of(lengths)
            found = runs[places]
            hit = np.ones(len(found), bool)
            for row, c in enumerate(_cells(found, cells)):
                hit &= (table[row, c >> 3] >> (7 - (c & 7)).astype(np.uint8) & 1) > 0
            places, found = places[hit], found[hit]
            own = owner[places]
            yield sender.batch(found, _row_keys(batch), own, places - begins[own])

    def send_windows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sender = RepeatSender(parts)
        for batch in slices(batches, most=SLICE):
            hashes, lengths, starts, places, _ = anchored(raw(batch), window, anchor)
            begins, owner = text_of(lengths)
            repeats = np.zeros(len(owner) + 1, bool)
            for begin, at in zip(begins.tolist(), batch.column("anchors").to_pylist(), strict=True):
                repeats[begin + np.frombuffer(at, "<u4")] = True
            starts = starts[repeats[places]]
            whole = rolling(hashes, window)
            own = owner[starts]
            yield sender.batch(whole[starts] if len(starts) else np.empty((0, 2), np.uint64), _row_keys(batch), own, starts - begins[own])

    anchors = repeated_places(d.select("row_a", "row_b", "text").mapInArrow(send_anchors, PACKED), parts).withColumnRenamed("places", "anchors")
    sent = d.select("row_a", "row_b", "text", "doc_id").join(anchors, ["row_a", "row_b"]).mapInArrow(send_windows, PACKED)
    return d, repeated_places(sent, parts)


def _covered(n: int, starts: bytes, window: int) -> np.ndarray:
    step = np.zeros(n + 1, np.int64)
    at = np.frombuffer(starts, "<u4")
    step[at] += 1
    step[at + window] -= 1
    return np.cumsum(step[:n]) > 0


def dedup_substrings(docs: DataFrame, window: int = WINDOW, with_text: bool = True) -> DataFrame:
    """doc_id, n_words, n_removed, kept_sha256 and, if asked for, kept_text (kept words joined by one space)."""
    d, found = repeated_windows(docs, window)
    schema = "doc_id long, n_words long, n_removed long, kept_sha256 string" + ", kept_text string" * with_text

    def remove(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches, most=SLICE):
            n, gone, sha, texts = [], [], [], []
            for text, starts in zip(raw(batch), batch.column("places").to_pylist(), strict=True):
                words = text.split()
                n.append(len(words))
                drop = _covered(len(words), starts, window).tolist() if starts else ()
                words = [w for w, x in zip(words, drop, strict=True) if not x] if starts else words
                gone.append(n[-1] - len(words))
                kept = b" ".join(words)
                sha.append(hashlib.sha256(kept).hexdigest())
                texts.append(kept.decode() if with_text else None)
            columns = [batch.column("doc_id"), pa.array(n, pa.int64()), pa.array(gone, pa.int64()), pa.array(sha, pa.string())]
            names = ["doc_id", "n_words", "n_removed", "kept_sha256"]
            yield pa.RecordBatch.from_arrays(columns + [pa.array(texts, pa.string())] * with_text, names=names + ["kept_text"] * with_text)

    return d.select("row_a", "row_b", "text", "doc_id").join(found, ["row_a", "row_b"], "left").select("doc_id", "text", "places").mapInArrow(remove, schema)
