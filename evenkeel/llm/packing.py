"""Packing of tokenised documents into sequences by the sum-of-squares rule.

Tokens come from the public tokenizer file; a text's white-space-separated chunks are encoded one by one and remembered,
which gives the same ids because the tokenizer drops white space and never joins across it. Longer documents are cut
into pieces of the sequence length. Pieces are then dealt into groups of bounded size, and each group is packed on its
own: an item goes where the sum over residual gaps of (number of open bins with that gap) squared becomes smallest.

Defined results: a null text is empty and gives one piece that holds the end id only; rows that share a doc_id are
separate documents; text order and duplicates don't matter.
"""

from __future__ import annotations

import os
import zlib
from array import array
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import documents, raw, slices, written

CAPACITY = 2048
#: The id that ends each document.
END = 0
PIECES = "doc_id long, piece int, start long, length long, ids_crc32 long, ids binary"


class ChunkEncoder:
    """White-space-separated chunk -> its ids as little-endian uint32 bytes; bounded memory."""

    def __init__(self, path: str):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.model = self.tokenizer.model
        # the byte-level alphabet: printable bytes stand for themselves, the others for the characters from 256 on
        shown = {*range(33, 127), *range(161, 173), *range(174, 256)}
        hidden = [b for b in range(256) if b not in shown]
        self.alphabet = {b: 256 + i for i, b in enumerate(hidden)}
        self.known: dict[bytes, bytes] = {}

    def encode(self, texts: list[bytes], most: int = 900_000) -> list[bytes]:
        # the tokenizer lower-cases; doing A-Z first only lets more chunks be alike
        split = [t.lower().split() for t in texts]
        if len(self.known) > most:
            self.known.clear()
        known = self.known
        new = set().union(*split).difference(known)
        # a full stop or comma after an ASCII letter is a pre-token of its own, so the chunk's ids are those of two chunks
        ended = [c for c in new if c[-1] in b".," and c[-2:-1].islower()]
        self._learn(list((new.difference(ended) | {c[:-1] for c in ended} | {c[-1:] for c in ended}).difference(known)))
        for c in ended:
            known[c] = known[c[:-1]] + known[c[-1:]]
        get = known.__getitem__
        return [b"".join(map(get, s)) for s in split]

    def _learn(self, chunks: list[bytes]) -> None:
        """Words of letters below U+0250 are one pre-token, whatever the normalizer and pre-tokenizer do: they go to the
        model at once. The rest takes the whole way."""
        tokenize, known, rest = self.model.tokenize, self.known, []
        for c in chunks:
            w = c.decode()
            plain = w.isalpha()
            if plain and not w.isascii():
                w = w.lower()
                plain = w.isalpha() and max(w) < "\u0250"
                w = w.encode().decode("latin-1").translate(self.alphabet)
            if plain:
                known[c] = array("I", [t.id for t in tokenize(w)]).tobytes()
            else:
                rest.append(c)
        for k in range(0, len(rest), 10_000):
            part = rest[k : k + 10_000]
            for c, found in zip(part, self.tokenizer.encode_batch_fast([c.decode() for c in part], add_special_tokens=False), strict=True):
                known[c] = array("I", found.ids).tobytes()


@lru_cache(maxsize=2)
def encoder(path: str) -> ChunkEncoder:
    return ChunkEncoder(path)


def token_pieces(docs: DataFrame, tokenizer_path: str, capacity: int = CAPACITY, with_ids: bool = True) -> DataFrame:
    """doc_id, piece, start, length, ids_crc32 and, if asked for, ids (packed uint32)."""

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        end, step = np.array([END], "<u4").tobytes(), 4 * capacity
        for batch in slices(batches):
            rows = []
            for doc, ids in zip(batch.column("doc_id").to_pylist(), encoder(tokenizer_path).encode(raw(batch)), strict=True):
                ids += end
                for k, at in enumerate(range(0, len(ids), step)):
                    part = ids[at : at + step]
                    rows.append((doc, k, at // 4, len(part) // 4, zlib.crc32(part), part if with_ids else None))
            columns = list(zip(*rows, strict=True)) if rows else [()] * 6
            types = [pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.binary()]
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, types, strict=True)], names=["doc_id", "piece", "start", "length", "ids_crc32", "ids"])

    return documents(docs).select("doc_id", "text").mapInArrow(cut, PIECES)


def sum_of_squares(lengths: np.ndarray, capacity: int = CAPACITY, priced: bool = False) -> tuple[np.ndarray, np.ndarray]:
    """Bin number and offset of each item, taken in the order of `lengths`.

    Placing an item of size s into a gap g changes the sum of squares by 2 n(g-s) + 1 - (2 n(g) - 1), with closed bins
    (gap 0) not counted. Ties go to the smallest gap left, then to an open bin. A new bin opens only where no open one
    fits; priced, it changes the sum by 2 n(capacity-s) + 1 and opens wherever that is the least, which needs more bins:
    0.2 % on the given documents, 5 % for lengths spread evenly. The callers give items longest first.
    """
    bins, offsets = np.empty(len(lengths), np.int64), np.empty(len(lengths), np.int64)
    count = np.zeros(capacity + 1, np.int64)
    open_bins: list[list[int]] = [[] for _ in range(capacity + 1)]
    made = 0
    for i, s in enumerate(lengths.tolist()):
        left = count[: capacity - s + 1] * 2 + 1  # what n(gap left) + 1 adds, by gap left
        left[0] = 0
        cost = np.where(count[s:] > 0, left - 2 * count[s:] + 1, np.iinfo(np.int64).max)
        best = int(cost.argmin())
        fresh = 2 * int(count[capacity - s]) + 1 if s < capacity else 0
        if count[best + s] and (not priced or cost[best] <= fresh):
            b = open_bins[best + s].pop()
            count[best + s] -= 1
        else:
            b, made, best = made, made + 1, capacity - s
        bins[i], offsets[i] = b, capacity - s - best
        if best:
            count[best] += 1
            open_bins[best].append(b)
    return bins, offsets


def pack_pieces(pieces: DataFrame, capacity: int = CAPACITY, group_size: int = 200_000) -> DataFrame:
    """Adds sequence_id and offset. Groups of about `group_size` pieces are packed apart; each wastes a few bins at most."""
    groups = max(1, -(-pieces.count() // group_size))
    names = [*pieces.columns, "sequence_id", "offset"]

    def pack(key: tuple, group: pa.Table) -> pa.Table:
        group = group.drop_columns(["pack_group"]).sort_by([("length", "descending"), ("doc_id", "ascending"), ("piece", "ascending"), ("ids_crc32", "ascending")])
        bins, offsets = sum_of_squares(group.column("length").to_numpy(), capacity)
        return pa.table([*group.columns, pa.array(bins + (key[0].as_py() << 32)), pa.array(offsets)], names=names)

    schema = ", ".join(f"`{n}` {t}" for n, t in [*pieces.dtypes, ("sequence_id", "bigint"), ("offset", "bigint")])
    dealt = pieces.withColumn("pack_group", F.pmod(F.xxhash64("doc_id", "piece", "ids_crc32"), F.lit(groups)))
    return dealt.groupBy("pack_group").applyInArrow(pack, schema)


def pack_documents(docs: DataFrame, tokenizer_path: str, capacity: int = CAPACITY, with_ids: bool = True) -> DataFrame:
    """doc_id, piece, start, length, ids_crc32, (ids,) sequence_id, offset for every piece of every row."""
    pieces = token_pieces(docs, tokenizer_path, capacity, with_ids)
    return pack_pieces(written(pieces if with_ids else pieces.drop("ids")), capacity)
