"""Byte-level BPE encoding with a hierarchical-bitmap rank queue, and decoding.

A pre-token's bytes are a linked list of symbols. Every adjacent pair that has a merge rank puts its left position into
that rank's bucket; a bitmap over the ranks with a summary word above it gives the next rank by find-first-set. Entries whose
pair has changed since are skipped when they come up. One merge costs a few word operations however long the pre-token is, so
very long ones stay near linear. Pre-tokens that a worker meets for the first time share one list and one queue: merges of
one don't touch another, and lists, buckets and bits are set up once for all of them.

Defined results: a null text is empty and has no ids; pre-tokens are encoded apart; special tokens are ordinary text.
"""

from __future__ import annotations

import base64
import hashlib
from collections.abc import Iterable, Iterator
from functools import lru_cache, partial
from heapq import heappop, heappush
from itertools import chain, pairwise

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame

from .common import documents, raw, slices


class RankQueue:
    """A queue of positions by rank: push, and pop the least rank with all its positions.

    Two levels: a word of 256 bits says which of 256 ranks have a bucket, and a summary word which of those are not 0.
    """

    BIT = [1 << i for i in range(256)]

    def __init__(self, ranks: int):
        self.words = [0] * (ranks // 256 + 1)
        self.summary = 0
        self.buckets: dict[int, list[int]] = {}

    def push(self, rank: int, position: int) -> None:
        bucket = self.buckets.get(rank)
        if bucket is None:
            self.buckets[rank] = [position]
            word = rank >> 8
            if not self.words[word]:
                self.summary |= 1 << word
            self.words[word] |= self.BIT[rank & 255]
        else:
            bucket.append(position)

    def pop(self) -> tuple[int, list[int]] | None:
        """The least rank and its positions, which leave the queue; find-first-set on either level."""
        summary = self.summary
        if not summary:
            return None
        word = (summary & -summary).bit_length() - 1
        bits = self.words[word]
        first = bits & -bits
        self.words[word] = bits = bits ^ first
        if not bits:
            self.summary = summary & (summary - 1)
        rank = (word << 8) + first.bit_length() - 1
        return rank, self.buckets.pop(rank)


class Learned(dict):
    """Words and their ids. A word that it lacks gets an empty list, which stands in `new` until it is filled."""

    def __init__(self):
        super().__init__()
        self.new: dict[str, list[int]] = {}

    def __missing__(self, word: str) -> list[int]:
        self[word] = self.new[word] = ids = []
        return ids


def _least(heap: list[int]) -> int:
    return heappop(heap) if heap else -1


class BytePairCodec:
    """Encodes and decodes by the ranks of a tiktoken file."""

    #: Words that encode_all looks up at once, bytes of new ones that share a queue, and words remembered.
    RUN, TOGETHER, MOST = 250_000, 1 << 18, 1_000_000

    def __init__(self, path: str, pattern: str):
        with open(path, "rb") as f:
            self.ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, filter(None, f.read().splitlines()))}
        self.tokens = {i: t for t, i in self.ranks.items()}
        self.find = regex.compile(pattern).findall
        n = max(self.tokens) + 1
        self.queue = RankQueue(n)
        self.bytes = np.array([self.ranks[bytes([i])] for i in range(256)] + [n])
        # two neighbours merge if their bytes together are a token, however they came about; symbol n divides words
        nothing: dict[int, int] = {}
        self.following, self.preceding = [nothing] * (n + 1), [nothing] * (n + 1)
        self.first_pairs = np.full((257, 257), -1)
        for token, rank in self.ranks.items():
            for i in range(1, len(token)):
                left, right = self.ranks.get(token[:i]), self.ranks.get(token[i:])
                if left is not None and right is not None:
                    for rows, own, other in ((self.following, left, right), (self.preceding, right, left)):
                        if rows[own] is nothing:
                            rows[own] = {}
                        rows[own][other] = rank
                    if len(token) == 2:
                        self.first_pairs[token[0], token[1]] = rank
        self.remembered = Learned()

    def encode_word(self, word: bytes) -> list[int]:
        return self.encode_words([word])[0]

    def encode_words(self, words: list[bytes]) -> list[list[int]]:
        """The ids of each word; all lie in one linked list, divided by symbols without pairs, and share the queue."""
        found: list[list[int]] = [[]] * len(words)
        rest = []
        for w, word in enumerate(words):
            whole = self.ranks.get(word)
            if whole is None:
                rest.append(w)
            else:
                found[w] = [whole]
        if not rest:
            return found
        # 256 stands between words and at both ends
        ends = np.cumsum([len(words[w]) + 1 for w in rest])
        codes = np.full(int(ends[-1]) + 1, 256)
        inside = np.ones(len(codes), bool)
        inside[0] = inside[ends] = False
        codes[inside] = np.frombuffer(b"".join([words[w] for w in rest]), "u1")
        symbols = self.bytes[codes].tolist()
        self._merge(symbols, self.first_pairs[codes[:-1], codes[1:]])
        left = [s for s in symbols if s >= 0]
        start = 1
        for w, end in zip(rest, (np.cumsum(np.array(symbols) >= 0)[ends] - 1).tolist(), strict=True):
            found[w] = left[start:end]
            start = end + 1
        return found

    def _merge(self, symbols: list[int], first: np.ndarray) -> None:
        """Merges in place; first has the ranks of the pairs at each position, -1 for none. Merged-away symbols become -1."""
        queue, following, preceding = self.queue, self.following, self.preceding
        buckets, push = queue.buckets, queue.push
        at = np.flatnonzero(first >= 0)
        at = at[np.argsort(first[at], kind="stable")]
        cuts = np.flatnonzero(np.diff(first[at])) + 1
        for positions in np.split(at, cuts) if len(at) else ():
            rank = int(first[positions[0]])
            push(rank, -1)
            buckets[rank] = positions.tolist()
        pair = first.tolist()  # the rank of the pair that starts at a position; an entry that differs is stale
        pair.append(-1)
        n = len(symbols)
        after, before = list(range(1, n + 1)), list(range(-1, n - 1))
        put_back: dict[int, tuple[Iterator[int], int]] = {}
        while (popped := queue.pop()) is not None:
            rank, positions = popped
            lefts, rights = preceding[rank], following[rank]
            steps, known = put_back.pop(rank, (None, 0))
            if steps is None:
                positions.sort()  # equal ranks merge from left to right
                steps = iter(positions)
            elif len(positions) > known:  # more have come since it was put back
                later = positions[known:]
                del positions[known:]
                if type(steps) is type(iter([])):
                    positions = list(steps)
                    steps = iter(partial(_least, positions), -1)
                for i in later:
                    heappush(positions, i)
            for i in steps:
                if pair[i] != rank:
                    continue
                j = after[i]
                k = after[j]
                symbols[i], symbols[j], pair[j] = rank, -1, -1
                after[i] = k
                before[k] = i
                pair[i] = new = rights.get(symbols[k], -1)
                lower = False
                if new >= 0:
                    if (bucket := buckets.get(new)) is None:
                        push(new, i)
                    else:
                        bucket.append(i)
                    lower = new < rank
                h = before[i]
                pair[h] = new = lefts.get(symbols[h], -1)
                if new >= 0:
                    if (bucket := buckets.get(new)) is None:
                        push(new, h)
                    else:
                        bucket.append(h)
                    lower |= new < rank
                if lower:  # a lower rank has come up and goes first
                    push(rank, i)
                    buckets[rank], put_back[rank] = positions, (steps, len(positions))
                    break

    def _learn(self) -> None:
        """Fills in the words that were lacking."""
        names, lists = list(self.remembered.new), list(self.remembered.new.values())
        words = list(map(str.encode, names))
        sizes = np.cumsum(np.fromiter(map(len, words), "int64", len(words)))
        cuts = [0, *(np.flatnonzero(np.diff(sizes // self.TOGETHER)) + 1).tolist(), len(words)]
        for start, end in pairwise(cuts):
            for ids, own in zip(lists[start:end], self.encode_words(words[start:end]), strict=True):
                ids.extend(own)
        self.remembered.new = {}
        if len(self.remembered) > self.MOST:
            self.remembered.clear()
        else:
            self.remembered.update(zip(names, map(tuple, lists), strict=True))
            for name in names:
                if len(name) > 64:
                    del self.remembered[name]

    def encode_all(self, texts: Iterable[str]) -> list[list[int]]:
        """The ids of each text."""
        found: list[list[int]] = []
        run: list[tuple[list[int], list]] = []
        size = 0

        def close() -> None:
            self._learn()
            for ids, parts in run:
                ids.extend(chain.from_iterable(parts))
            run.clear()

        get = self.remembered.__getitem__
        for text in texts:
            found.append(ids := [])
            words = self.find(text)
            for start in range(0, len(words), self.RUN):
                run.append((ids, list(map(get, words[start : start + self.RUN] if len(words) > self.RUN else words))))
                size += len(run[-1][1])
                if size >= self.RUN:
                    close()
                    size = 0
        close()
        return found

    def encode(self, text: str) -> list[int]:
        return self.encode_all([text])[0]

    def decode(self, ids: list[int]) -> bytes:
        return b"".join(map(self.tokens.__getitem__, ids))


@lru_cache(maxsize=2)
def codec(path: str, pattern: str) -> BytePairCodec:
    return BytePairCodec(path, pattern)


def encode_documents(docs: DataFrame, ranks_path: str, pattern: str) -> DataFrame:
    """doc_id, ids."""

    def encode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        c = codec(ranks_path, pattern)
        for batch in slices(batches):
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(c.encode_all(map(bytes.decode, raw(batch))), pa.list_(pa.int32()))], names=["doc_id", "ids"])

    return documents(docs).select("doc_id", "text").mapInArrow(encode, "doc_id long, ids array<int>")


def decode_documents(encoded: DataFrame, ranks_path: str, pattern: str) -> DataFrame:
    """doc_id, decoded (bytes)."""

    def decode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        c = codec(ranks_path, pattern)
        for batch in batches:
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array([c.decode(i or ()) for i in batch.column("ids").to_pylist()], pa.binary())], names=["doc_id", "decoded"])

    return encoded.select("doc_id", "ids").mapInArrow(decode, "doc_id long, decoded binary")


def round_trip_digests(docs: DataFrame, ranks_path: str, pattern: str) -> DataFrame:
    """doc_id, n_tokens, ids_sha256, decoded_sha256, round_trip (whether decoding gives the text back)."""

    def digest(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        c = codec(ranks_path, pattern)
        decimal = [str(i) for i in range(max(c.tokens) + 1)]
        for batch in slices(batches):
            rows = []
            texts = raw(batch)
            for text, ids in zip(texts, c.encode_all(map(bytes.decode, texts)), strict=True):
                decoded = c.decode(ids)
                rows.append((len(ids), hashlib.sha256(",".join(map(decimal.__getitem__, ids)).encode()).hexdigest(), hashlib.sha256(decoded).hexdigest(), decoded == text))
            columns = list(zip(*rows, strict=True)) if rows else [()] * 4
            yield pa.RecordBatch.from_arrays(
                [batch.column("doc_id"), *(pa.array(x, t) for x, t in zip(columns, [pa.int64(), pa.string(), pa.string(), pa.bool_()], strict=True))],
                names=["doc_id", "n_tokens", "ids_sha256", "decoded_sha256", "round_trip"],
            )

    return documents(docs).select("doc_id", "text").mapInArrow(digest, "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string, round_trip boolean")
