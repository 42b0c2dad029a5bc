"""Line deduplication over a range-partitioned, secondarily sorted stream of line hashes.

Each text gives one row per distinct line key: a 128-bit hash, the document and the positions of its lines. Rows are
range-partitioned and sorted by (hash, document), so a hot line is cut over as many tasks as its rows need. Each task
streams its run: after the first document of a hash all others lose the line. Only a partition's first hash can have
begun in an earlier partition; those few openings are settled against one marker for each partition's last hash.
What comes out is a deflated keep bitmap for each document that loses lines, never text.

Defined results: a null or empty text is one empty line; keys shorter than `min_chars` code points stay; rows with the
same doc_id count as one document; a null doc_id sorts before all others.
"""

from __future__ import annotations

import hashlib
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import documents, raw, shards, slices, whole_rows, written

LINES = "h1 long, h2 long, doc_id long, row_a long, row_b long, places binary"
LOST = "h1 long, h2 long, doc_id long, row_a long, row_b long, places binary, kind int"
_DROP, _OPEN, _LAST = 0, 1, 2


def line_key(line: bytes) -> bytes:
    """The line without outer white space, A-Z in lower case."""
    return line.strip().lower()


def code_points(text: bytes) -> int:
    return len(text) if text.isascii() else len(text.decode())


def _line_rows(min_chars: int):
    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches):
            h, doc_ids, a, b, places = [], [], [], [], []
            for doc, row_a, row_b, text in zip(*(batch.column(c).to_pylist() for c in ("doc_id", "row_a", "row_b")), raw(batch), strict=True):
                found: dict[bytes, list[int]] = {}
                for i, line in enumerate(text.split(b"\n")):
                    key = line_key(line)
                    if len(key) >= min_chars and (len(key) >= 4 * min_chars or code_points(key) >= min_chars):
                        found.setdefault(key, []).append(i)
                for key, at in found.items():
                    h.append(xxhash.xxh3_128_digest(key))
                    doc_ids.append(doc)
                    a.append(row_a)
                    b.append(row_b)
                    places.append(np.array(at, "<u4").tobytes())
            halves = np.frombuffer(b"".join(h), "<i8").reshape(-1, 2)
            yield pa.RecordBatch.from_arrays(
                [pa.array(halves[:, 0].copy()), pa.array(halves[:, 1].copy()), pa.array(doc_ids, pa.int64()), pa.array(a, pa.int64()), pa.array(b, pa.int64()), pa.array(places, pa.binary())],
                names=["h1", "h2", "doc_id", "row_a", "row_b", "places"],
            )

    return rows


def _stream_first(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Over one sorted partition; keeps the current hash and its first document only."""
    current, first, opening = None, None, True
    names = ["h1", "h2", "doc_id", "row_a", "row_b", "places", "kind"]
    types = [pa.int64()] * 5 + [pa.binary(), pa.int32()]

    def batch_of(rows: list[tuple]) -> pa.RecordBatch:
        columns = list(zip(*rows, strict=True)) if rows else [()] * 7
        return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, types, strict=True)], names=names)

    for batch in batches:
        out = []
        for h1, h2, doc, a, b, places in zip(*(batch.column(c).to_pylist() for c in names[:6]), strict=True):
            if (h1, h2) != current:
                opening = current is None
                current, first = (h1, h2), doc
            if doc != first:
                out.append((h1, h2, doc, a, b, places, _DROP))
            elif opening:
                out.append((h1, h2, doc, a, b, places, _OPEN))
        yield batch_of(out)
    if current is not None:
        yield batch_of([(*current, first, None, None, None, _LAST)])


def lost_lines(docs: DataFrame, min_chars: int = 10) -> DataFrame:
    """row_a, row_b, places (packed uint32 positions): lines that an earlier document already has."""
    d = documents(docs)
    parts = max(shards(d, 32 << 20), int(d.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    order = ["h1", "h2", "doc_id", "row_a", "row_b"]
    streamed = written(d.mapInArrow(_line_rows(min_chars), LINES).repartitionByRange(parts, *order).sortWithinPartitions(*order).mapInArrow(_stream_first, LOST))
    least = F.coalesce(F.col("doc_id"), F.lit(-(2**63)))
    # at most a few rows for each partition: the first hash of one may be the last hash of those before
    begun = streamed.where(F.col("kind") != _DROP).groupBy("h1", "h2").agg(F.min(least).alias("least"))
    settled = streamed.where(F.col("kind") == _OPEN).join(begun, ["h1", "h2"]).where(least > F.col("least"))
    columns = ["row_a", "row_b", "places"]
    return streamed.where(F.col("kind") == _DROP).select(columns).unionByName(settled.select(columns))


def _pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        maps = []
        for places in batch.column("places").to_pylist():
            at = np.frombuffer(b"".join(places), "<u4")
            keep = np.ones((int(at.max()) // 8 + 1) * 8, bool)  # whole bytes, so that none is padded with drops
            keep[at] = False
            maps.append(zlib.compress(np.packbits(keep).tobytes()))
        yield pa.RecordBatch.from_arrays([batch.column("row_a"), batch.column("row_b"), pa.array(maps, pa.binary())], names=["row_a", "row_b", "keep_bitmap"])


def keep_bitmaps(docs: DataFrame, min_chars: int = 10) -> DataFrame:
    """row_a, row_b, keep_bitmap for each document that loses lines; lines past the bitmap's end stay."""
    lost = lost_lines(docs, min_chars).groupBy("row_a", "row_b").agg(F.collect_list("places").alias("places"))
    return lost.mapInArrow(_pack, "row_a long, row_b long, keep_bitmap binary")


def kept_lines(text: bytes, bitmap: bytes | None) -> tuple[int, list[bytes]]:
    """The number of lines, and those that the bitmap keeps."""
    lines = text.split(b"\n")
    if bitmap is None:
        return len(lines), lines
    keep = np.unpackbits(np.frombuffer(zlib.decompress(bitmap), np.uint8))[: len(lines)].tolist()
    return len(lines), [x for x, k in zip(lines, keep, strict=False) if k] + lines[len(keep) :]


def with_bitmaps(docs: DataFrame, *more: str, min_chars: int = 10) -> DataFrame:
    """Every row of docs (doc_id, text, more) with its keep_bitmap, null where all lines stay."""
    return documents(docs, *more).join(keep_bitmaps(docs, min_chars), ["row_a", "row_b"], "left")


@whole_rows
def dedup_lines(docs: DataFrame, min_chars: int = 10) -> DataFrame:
    """docs' own columns with the kept text in place of text; other columns are as they were."""
    more = [c for c in docs.columns if c not in ("doc_id", "text")]

    def apply(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches):
            texts = [b"\n".join(kept_lines(t, m)[1]).decode() for t, m in zip(raw(batch), batch.column("keep_bitmap").to_pylist(), strict=True)]
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(texts, pa.string()), *(batch.column(c) for c in more)], names=["doc_id", "text", *more])

    rows = with_bitmaps(docs, *more, min_chars=min_chars)
    schema = rows.select("doc_id", "text", *more).schema
    return rows.select("doc_id", "text", "keep_bitmap", *more).mapInArrow(apply, schema)


def line_digests(docs: DataFrame, min_chars: int = 10) -> DataFrame:
    """doc_id, n_lines, n_dropped, kept_sha256, keep_bitmap."""

    def digest(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches):
            out = [kept_lines(t, m) for t, m in zip(raw(batch), batch.column("keep_bitmap").to_pylist(), strict=True)]
            yield pa.RecordBatch.from_arrays(
                [batch.column("doc_id"), pa.array([n for n, _ in out], pa.int64()), pa.array([n - len(k) for n, k in out], pa.int64()), pa.array([hashlib.sha256(b"\n".join(k)).hexdigest() for _, k in out], pa.string()), batch.column("keep_bitmap")],
                names=["doc_id", "n_lines", "n_dropped", "kept_sha256", "keep_bitmap"],
            )

    return with_bitmaps(docs, min_chars=min_chars).select("doc_id", "text", "keep_bitmap").mapInArrow(digest, "doc_id long, n_lines long, n_dropped long, kept_sha256 string, keep_bitmap binary")
