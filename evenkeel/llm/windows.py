"""Vectorised hashes of word windows over many texts at once, and an exchange that finds hashes that occur twice."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame

_ODD = (0x9E3779B97F4A7C15, 0xD6E8FEB86659FD93)


def _inverse(odd: int) -> int:
    x = odd
    for _ in range(6):
        x = x * (2 - odd * x) % 2**64
    return x


class _Powers:
    """Powers of the odd multipliers and their inverses modulo 2**64, as long as asked for."""

    def __init__(self):
        self.have = 0

    def upto(self, n: int) -> tuple[np.ndarray, np.ndarray]:
        if n > self.have:
            self.have = max(n, 2 * self.have, 1 << 16)
            table = np.empty((2, self.have, 2), np.uint64)
            table[:, 0] = 1
            table[0, 1:], table[1, 1:] = _ODD, [_inverse(b) for b in _ODD]
            self.up, self.down = np.cumprod(table, axis=1, dtype=np.uint64)
        return self.up[:n], self.down[:n]


_POWERS = _Powers()


def mixed(x: np.ndarray) -> np.ndarray:
    """A bijection of 64-bit values that spreads them evenly."""
    x = x ^ (x >> np.uint64(33))
    x = x * np.uint64(0xFF51AFD7ED558CCD)
    x = x ^ (x >> np.uint64(29))
    x = x * np.uint64(0xC4CEB9FE1A85EC53)
    return x ^ (x >> np.uint64(32))


def word_hashes(words: list[bytes]) -> np.ndarray:
    """An (n, 2) array of 64-bit halves of each word's hash; hashing again is as fast as remembering."""
    return np.frombuffer(b"".join(map(xxhash.xxh3_128_digest, words)), "<u8").reshape(-1, 2)


def rolling(hashes: np.ndarray, width: int) -> np.ndarray:
    """(n - width + 1, 2) hashes of `width` neighbours: polynomial sums by prefix differences, then mixed."""
    n = len(hashes)
    if n < width:
        return np.empty((0, 2), np.uint64)
    up, down = _POWERS.upto(n + 1)
    sums = np.zeros((n + 1, 2), np.uint64)
    np.cumsum(hashes * up[:n], axis=0, out=sums[1:])
    return mixed((sums[width:] - sums[:-width]) * down[: n - width + 1])


def leftmost_minima(x: np.ndarray, width: int) -> np.ndarray:
    """For each run of `width` neighbours the position of its least value, the first of equal ones."""
    if len(x) < width:
        return np.empty(0, np.int64)
    place, have = np.arange(len(x)), 1
    while have < width:
        step = min(have, width - have)
        a, b = place[: len(place) - step], place[step:]
        place = np.where(x[b] < x[a], b, a)
        have += step
    return place


def text_of(lengths: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """For texts of so many words laid end to end: where each begins, and each word's text."""
    return np.cumsum(lengths) - lengths, np.repeat(np.arange(len(lengths)), lengths)


def window_starts(lengths: np.ndarray, width: int) -> np.ndarray:
    """Positions, over all words laid end to end, at which a window inside one text begins."""
    begins, owner = text_of(lengths)
    at = np.arange(len(owner))
    return at[at + width <= (begins + lengths)[owner]]


# What goes between tasks: one row for each shard of the hash space and slice of texts. `rows` holds the keys of the texts,
# `places` pairs of (index into rows, position), `hashes` the hash of each pair; without hashes the pairs are answers.
PACKED = "shard int, hashes binary, rows binary, places binary"
FOUND = "row_a long, row_b long, places binary"
#: 96 bits of each hash are sent: of 10**13 windows, two differing ones agree with a probability under one in 1,000.
_SENT = np.dtype([("a", "<u8"), ("b", "<u4")])
_PACKED_NAMES = ["shard", "hashes", "rows", "places"]


def packed(rows: list[tuple]) -> pa.RecordBatch:
    columns = list(zip(*rows, strict=True)) if rows else [()] * 4
    return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, [pa.int32()] + [pa.binary()] * 3, strict=True)], names=_PACKED_NAMES)


def _shard_rows(shard: np.ndarray, hashes: np.ndarray | None, keys: np.ndarray, owner: np.ndarray, places: np.ndarray) -> list[tuple]:
    """A packed row for each shard; `shard` is ascending."""
    rows = []
    for part in np.split(np.arange(len(shard)), np.flatnonzero(np.diff(shard)) + 1):
        if len(part):
            used, index = np.unique(owner[part], return_inverse=True)
            pairs = np.stack([index.astype("<u4"), places[part].astype("<u4")], axis=1)
            rows.append((int(shard[part[0]]), None if hashes is None else _sent(hashes[part]), keys[used].tobytes(), pairs.tobytes()))
    return rows


def _sent(hashes: np.ndarray) -> bytes:
    out = np.empty(len(hashes), _SENT)
    out["a"], out["b"] = hashes[:, 0], hashes[:, 1] >> np.uint64(32)
    return out.tobytes()


def _shard_of(x: np.ndarray, shards: int) -> np.ndarray:
    """By ranges of the upper half, so that shards ascend with x."""
    return ((x >> np.uint64(32)) * np.uint64(shards) >> np.uint64(32)).astype(np.int64)


class RepeatSender:
    """Sends what may occur elsewhere too.

    A hash met twice in a slice is known to repeat: all its occurrences there are answered on the spot and only two of
    them are sent, so a passage that a third of all texts hold sends a few entries from each task and not one per text.
    """

    def __init__(self, shards: int, most: int = 1 << 20):
        self.shards, self.most, self.settled = shards, most, np.empty((0, 2), np.uint64)

    def _known(self, h: np.ndarray) -> np.ndarray:
        if not len(self.settled):
            return np.zeros(len(h), bool)
        at = np.minimum(np.searchsorted(self.settled[:, 0], h[:, 0]), len(self.settled) - 1)
        return (self.settled[at] == h).all(axis=1)

    def _settle(self, h: np.ndarray) -> None:
        both = np.concatenate([self.settled, h])
        self.settled = both[np.argsort(both[:, 0], kind="stable")] if len(both) <= self.most else np.empty((0, 2), np.uint64)

    def batch(self, hashes: np.ndarray, keys: np.ndarray, owner: np.ndarray, places: np.ndarray) -> pa.RecordBatch:
        """hashes (n, 2); keys (texts, 2); owner: each hash's text; places: its position there."""
        order = np.lexsort((hashes[:, 1], hashes[:, 0]))
        h, owner, places = hashes[order], owner[order], places[order]
        fresh = np.ones(len(h), bool)
        fresh[1:] = (h[1:] != h[:-1]).any(axis=1)
        begin = np.flatnonzero(fresh)
        run = np.cumsum(fresh) - 1
        known = self._known(h)
        here = (np.diff(np.append(begin, len(h)))[run] > 1) | known
        send = ~known & (np.arange(len(h)) - begin[run] < 2)
        self._settle(h[here & fresh & ~known])
        rows = _shard_rows(_shard_of(h[send, 0], self.shards), h[send], keys, owner[send], places[send])
        if here.any():
            anywhere = int(keys[owner[here][0], 0] % np.uint64(self.shards))
            rows += _shard_rows(np.full(int(here.sum()), anywhere), None, keys, owner[here], places[here])
        return packed(rows)


def _unpacked(group: pa.Table) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Row keys; index and place of each entry that has a hash; those hashes; index and place of each answer."""
    keys, pairs, hashes, seen = [np.empty((0, 2), np.uint64)], [np.empty((0, 2), np.int64)], [], 0
    answered = [np.empty((0, 2), np.int64)]
    for h, r, p in zip(*(group.column(c).to_pylist() for c in _PACKED_NAMES[1:]), strict=True):
        k = np.frombuffer(r, "<u8").reshape(-1, 2)
        q = np.frombuffer(p, "<u4").reshape(-1, 2).astype(np.int64) + [seen, 0]
        (answered if h is None else pairs).append(q)
        if h is not None:
            hashes.append(np.frombuffer(h, _SENT))
        keys.append(k)
        seen += len(k)
    return np.concatenate(keys), np.concatenate(pairs), np.concatenate([np.empty(0, _SENT), *hashes]), np.concatenate(answered)


def _answer(shards: int):
    def answer(group: pa.Table) -> pa.Table:
        """Of one shard: the entries whose hash occurs at least twice, packed by the texts' shard; answers are passed on."""
        keys, pairs, h, answered = _unpacked(group)
        order = np.lexsort((h["b"], h["a"]))
        same = h[order][1:] == h[order][:-1]
        twice = np.zeros(len(h), bool)
        twice[1:] |= same
        twice[:-1] |= same
        found = np.concatenate([pairs[order[twice]], answered])
        to = _shard_of(keys[found[:, 0], 0], shards)
        by = np.argsort(to, kind="stable")
        return pa.Table.from_batches([packed(_shard_rows(to[by], None, keys, found[by, 0], found[by, 1]))])

    return answer


def _gather(group: pa.Table) -> pa.Table:
    """One row for each text: its distinct places, ascending."""
    keys, _, _, answered = _unpacked(group)
    texts, index = np.unique(np.ascontiguousarray(keys).view([("a", "<i8"), ("b", "<i8")]).ravel(), return_inverse=True)
    entries = np.unique(index.ravel()[answered[:, 0]] << 32 | answered[:, 1])
    cut = np.flatnonzero(np.diff(entries >> 32)) + 1
    parts = [x.astype("<u4").tobytes() for x in np.split(entries & 0xFFFFFFFF, cut)] if len(entries) else []
    at = (entries >> 32)[np.concatenate([[0], cut])] if len(entries) else np.empty(0, np.int64)
    return pa.table([pa.array(texts["a"][at]), pa.array(texts["b"][at]), pa.array(parts, pa.binary())], names=["row_a", "row_b", "places"])


def repeated_places(sent: DataFrame, shards: int) -> DataFrame:
    """row_a, row_b, places: for each text that has any, the places whose hash occurs at least twice anywhere.

    Shards of the hash space decide, shards of the texts collect; each is bounded by how many of them there are.
    """
    return sent.groupBy("shard").applyInArrow(_answer(shards), PACKED).groupBy("shard").applyInArrow(_gather, FOUND)
