"""Exact Jaccard self-join of documents by word n-grams, and the components of its links.

1. Rows with one shingle set become one class, which stands for them from then on.
2. Candidates: a set's shingles, in hash order, are cut into m parts by hash range. Sets of a linked pair differ in at
   most D shingles, so with m = D + 1 + e at least e + 1 parts are alike. A class sends a hash of each part; classes
   with a common part hash go into one cluster (connected components), so no link crosses clusters. Parts with very few
   shingles say little: they are left out where a set has at most e of them, which still leaves one part of every link.
   m follows from the sizes: a set takes part for the size band of its own and for the one below.
3. In each cluster, T-occurrence search finds the links: of a set's inverted lists the longest are set aside, the short
   ones merged, and what could still reach the overlap is looked up in the long ones by binary search.

Clusters of more than `block` shingles are cut into blocks, and each pair of blocks is searched by a task of its own.
Inside a task sets that are linked through others already aren't searched for again, so a large family of near copies
costs about its size times the few sets that it is first compared with.

Defined results: A-Z count as a-z; fewer words than n give one shingle, the whole sequence; null, empty and blank texts
have no shingles and are linked with nothing, not even with each other; rows that share a doc_id are separate rows with
one id; a null doc_id never names a component unless all its rows have none.
"""

from __future__ import annotations

import heapq
import math
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import ROW, documents, raw, shards, slices, whole_rows, with_rows, written
from .components import components
from .windows import mixed, rolling, text_of, word_hashes

#: Shingles that one task's search may hold.
BLOCK = 4_000_000
#: Lists set aside as long: T / (SHARE * log2(longest list) + 1) of them.
SHARE = 0.0085
#: Entries of short lists that are merged on a heap; more are merged as sorted runs.
MOST_ON_HEAP = 4096
#: Sets after which a cluster's largest component gets leaders.
LEAST_FAMILY = 32


def shingle_sets(texts: list[bytes], n: int) -> list[np.ndarray]:
    """Each text's distinct shingle hashes, ascending."""
    split = [t.lower().split() for t in texts]
    lengths = np.array([len(s) for s in split], np.int64)
    hashes = word_hashes([w for s in split for w in s])
    runs = rolling(hashes, n)[:, 0]
    sets = []
    for begin, size in zip(text_of(lengths)[0].tolist(), lengths.tolist(), strict=True):
        if size >= n:
            sets.append(np.unique(runs[begin : begin + size - n + 1]))
        else:
            sets.append(rolling(hashes[begin : begin + size], size)[:, 0] if size else np.empty(0, np.uint64))
    return sets


# Part hashes -----------------------------------------------------------------------------------------------------


@lru_cache(maxsize=8)
def bands(percent: int, most: int = 1 << 24) -> list[int]:
    """Least set size of each band, the last at least `most`; sets that may be linked are in one band or in neighbours."""
    least = [1]
    while least[-1] < most:
        least.append(100 * least[-1] // percent + 1)
    return least


@lru_cache(maxsize=4096)
def parts_of(band: int, percent: int, most: int = 1 << 24) -> tuple[int, int, int]:
    """(parts, spare, small) for pairs whose smaller set is in `band`; 0 parts: such sets are linked only if equal."""
    least, after = bands(percent, most)[band : band + 2]
    differ = (100 - percent) * (after - 1) // percent
    if not differ:
        return 0, 0, 0
    for small in (3, 2, 1):
        spare = 0
        for _ in range(50):
            parts = differ + 1 + spare
            mean = least / parts
            share = math.exp(-mean) * sum(mean**k / math.factorial(k) for k in range(small))
            needed = math.ceil(parts * share + 4 * math.sqrt(parts * share))
            if needed <= spare:
                break
            spare = needed
        if needed <= spare <= 0.3 * differ + 4:
            return differ + 1 + spare, spare, small
    return differ + 1, 0, 0


def part_hashes(s: np.ndarray, percent: int) -> np.ndarray:
    """What a set sends: part hashes for its band and for the one below."""
    if not len(s):
        return np.empty(0, np.uint64)
    most = 1 << max(24, len(s).bit_length())  # above the size, so the set's band isn't the last
    own = int(np.searchsorted(bands(percent, most), len(s), side="right")) - 1
    out = []
    for band in (own - 1, own):
        parts, spare, small = parts_of(band, percent, most) if band >= 0 else (0, 0, 0)
        if parts:
            part = ((s >> np.uint64(32)) * np.uint64(parts)) >> np.uint64(32)  # ascending, as s is
            begin = np.flatnonzero(np.diff(part, prepend=np.uint64(parts)))
            size = np.diff(np.append(begin, len(s)))
            name, total = part[begin], np.add.reduceat(mixed(s), begin)
            few = parts - int((size >= small).sum())
            if small and few <= spare:
                name, total = name[size >= small], total[size >= small]
            elif len(begin) < parts:
                empty = np.setdiff1d(np.arange(parts, dtype=np.uint64), name)
                name, total = np.append(name, empty), np.append(total, np.zeros(len(empty), np.uint64))
            out.append(mixed(total + name * np.uint64(0x9E3779B97F4A7C15) + np.uint64((band + 1) * 0xD6E8FEB86659FD93 % 2**64)))
    return np.concatenate(out) if out else np.empty(0, np.uint64)


def set_class(s: np.ndarray) -> tuple[int, int]:
    h = xxhash.xxh3_128_intdigest(s.tobytes())
    return h >> 64, h & (2**64 - 1)


def forest(u: np.ndarray, v: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(node, root) for each node that isn't its component's least."""
    nodes, index = np.unique(np.concatenate([u, v]), return_inverse=True)
    parent = list(range(len(nodes)))

    def find(x: int) -> int:
        while parent[x] != x:
            parent[x] = x = parent[parent[x]]
        return x

    for a, b in zip(index[: len(u)].tolist(), index[len(u) :].tolist(), strict=True):
        a, b = find(a), find(b)
        if a != b:
            parent[max(a, b)] = min(a, b)
    root = np.array([find(x) for x in range(len(nodes))], np.int64)
    other = root != np.arange(len(nodes))
    return nodes[other], nodes[root[other]]


def parity_sketch(s: np.ndarray) -> bytes:
    """A bit for each bucket of the hashes' lower bits: whether an odd number of shingles is in it.

    Two sets differ in at least as many shingles as their sketches differ in bits, also after folding both in half.
    """
    bits = max(64, 1 << max(0, len(s) - 1).bit_length())
    return np.packbits((np.bincount((s & np.uint64(bits - 1)).astype(np.int64), minlength=bits) & 1).astype(np.uint8)).tobytes()


def may_link(sizes: np.ndarray, sketches: list[bytes], percent: int) -> tuple[np.ndarray, np.ndarray]:
    """Index pairs whose sketches don't rule a link out."""
    width = min(map(len, sketches))
    rows = []
    for x in sketches:
        bits = np.frombuffer(x, "<u8")
        while 8 * len(bits) > width:
            bits = bits[: len(bits) // 2] ^ bits[len(bits) // 2 :]
        rows.append(bits)
    rows = np.stack(rows)
    us, vs = [], []
    for i in range(len(rows) - 1):
        differ = np.bitwise_count(rows[i + 1 :] ^ rows[i]).sum(axis=1, dtype=np.int64)
        at = np.flatnonzero((100 + percent) * differ <= (100 - percent) * (sizes[i + 1 :] + sizes[i]))
        us.append(np.full(len(at), i))
        vs.append(at + i + 1)
    return np.concatenate(us), np.concatenate(vs)


#: A part that more classes of one slice, or more in all, share links them all without a look at their sketches.
MOST_LOCAL, MOST_COMPARED = 256, 1000
_SENT = "shard int, hashes binary, nodes binary, many boolean"
_MET = "u long, v long, nodes array<bigint>"


def _sent(rows: list[tuple]) -> pa.RecordBatch:
    columns = list(zip(*rows, strict=True)) if rows else [()] * 4
    types = [pa.int32(), pa.binary(), pa.binary(), pa.bool_()]
    return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, types, strict=True)], names=["shard", "hashes", "nodes", "many"])


def _runs(hashes: np.ndarray, nodes: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Distinct (hash, node) in order, where each hash begins, and how many nodes it has."""
    order = np.lexsort((nodes, hashes))
    h, n = hashes[order], nodes[order]
    keep = np.ones(len(h), bool)
    keep[1:] = (h[1:] != h[:-1]) | (n[1:] != n[:-1])
    h, n = h[keep], n[keep]
    begin = np.flatnonzero(np.append(True, h[1:] != h[:-1])) if len(h) else np.empty(0, np.int64)
    return h, n, begin, np.diff(np.append(begin, len(h)))


def candidate_groups(d: DataFrame, n: int, percent: int, parts: int) -> DataFrame:
    """u, v: classes linked for further search; or nodes: few classes that have a part in common."""

    def send(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        done: set[tuple[int, int]] = set()
        for batch in slices(batches):
            found = []
            for s in shingle_sets(raw(batch), n):
                name = set_class(s)
                if len(s) and name not in done:
                    if len(done) > 200_000:
                        done.clear()
                    done.add(name)
                    found.append((part_hashes(s, percent), name[0]))
            if not found:
                continue
            h, x, begin, size = _runs(np.concatenate([f for f, _ in found]), np.repeat(np.array([y for _, y in found], np.uint64), [len(f) for f, _ in found]))
            # a part that many texts of the slice share is sent once; the slice links those texts itself
            many = np.repeat(size > MOST_LOCAL, size)
            first = np.zeros(len(h), bool)
            first[begin] = True
            u, v = forest(x[many & ~first], x[np.repeat(begin, size)][many & ~first])
            rows = []
            for flag, chosen in ((False, ~many), (True, many & first)):
                hs, xs = h[chosen], x[chosen]
                shard = ((hs >> np.uint64(32)) * np.uint64(parts) >> np.uint64(32)).astype(np.int64)
                rows += [(int(shard[p[0]]), hs[p].tobytes(), xs[p].tobytes(), flag) for p in np.split(np.arange(len(shard)), np.flatnonzero(np.diff(shard)) + 1) if len(p)]
            if len(u):
                rows.append((int(u[0] % np.uint64(parts)), None, np.stack([u, v]).tobytes(), True))
            yield _sent(rows)

    def meet(group: pa.Table) -> pa.Table:
        hashes, nodes, flags, us, vs = [np.empty(0, np.uint64)], [np.empty(0, np.uint64)], [np.empty(0, bool)], [], []
        for h, x, many in zip(*(group.column(c).to_pylist() for c in ("hashes", "nodes", "many")), strict=True):
            x = np.frombuffer(x, "<u8")
            if h is None:
                us.append(x[: len(x) // 2])
                vs.append(x[len(x) // 2 :])
            else:
                hashes.append(np.frombuffer(h, "<u8"))
                nodes.append(x)
                flags.append(np.full(len(x), many))
        hashes, flags = np.concatenate(hashes), np.concatenate(flags)
        hot = np.unique(hashes[flags])
        h, x, begin, size = _runs(hashes, np.concatenate(nodes))
        whole = np.isin(h[begin], hot) | (size > MOST_COMPARED)
        star = np.repeat(whole, size)
        u, v = forest(np.concatenate([x[star], *us]), np.concatenate([x[np.repeat(begin, size)][star], *vs]))
        pair = begin[~whole & (size == 2)]
        lists = {p.tobytes() for p in np.unique(np.stack([x[pair], x[pair + 1]], axis=1), axis=0)} if len(pair) else set()
        lists |= {x[b : b + k].tobytes() for b, k in zip(begin[~whole & (size > 2)].tolist(), size[~whole & (size > 2)].tolist(), strict=True)}
        few = pa.array([np.frombuffer(b, "<i8") for b in lists], pa.list_(pa.int64()))
        none = pa.nulls(len(few), pa.int64())
        edges = pa.table([pa.array(u.view("<i8")), pa.array(v.view("<i8")), pa.nulls(len(u), pa.list_(pa.int64()))], names=["u", "v", "nodes"])
        return pa.concat_tables([edges, pa.table([none, none, few], names=["u", "v", "nodes"])])

    return d.select("text").mapInArrow(send, _SENT).groupBy("shard").applyInArrow(meet, _MET)


def compared(groups: DataFrame, sketches: DataFrame, percent: int, buckets: int) -> DataFrame:
    """u, v: of classes that share a part, those whose sketches don't rule a link out, as forests."""

    def compare(group: pa.Table) -> pa.Table:
        order = np.argsort(group.column("group").to_numpy(), kind="stable")
        names, sizes, sketch = group.column("node").to_numpy()[order], group.column("n_shingles").to_numpy()[order], group.column("sketch").take(pa.array(order)).to_pylist()
        us, vs = [np.empty(0, np.int64)], [np.empty(0, np.int64)]
        for part in np.split(np.arange(len(order)), np.flatnonzero(np.diff(group.column("group").to_numpy()[order])) + 1):
            if len(part) > 1:
                mine = sketch[part[0] : part[-1] + 1]
                # two classes of one name have no sketch: all that meet them may be linked
                i, j = may_link(sizes[part], mine, percent) if None not in mine else (np.zeros(len(part) - 1, np.int64), np.arange(1, len(part)))
                us.append(names[part[i]])
                vs.append(names[part[j]])
        u, v = forest(np.concatenate(us), np.concatenate(vs))
        return pa.table({"u": u, "v": v})

    few = groups.where("nodes is not null").select("nodes").distinct().select(F.xxhash64("nodes").alias("group"), F.explode("nodes").alias("node"))
    known = few.join(sketches, "node").select("group", "node", "n_shingles", "sketch")
    return known.groupBy(F.pmod("group", F.lit(buckets)).alias("bucket")).applyInArrow(lambda g: compare(g), "u long, v long")


# Search in a cluster -----------------------------------------------------------------------------------------------


class Search:
    """T-occurrence search over the sets of one cluster, ordered by size, with components kept as labels."""

    def __init__(self, sets: list[np.ndarray], percent: int, leaders: int = 16):
        order = sorted(range(len(sets)), key=lambda i: (len(sets[i]), i))
        self.order, self.percent = order, percent
        sizes = np.array([len(sets[i]) for i in order], np.int64)
        _, tokens = np.unique(np.concatenate([sets[i] for i in order]), return_inverse=True)
        self.sizes, self.ends = sizes, np.cumsum(sizes)
        self.tokens = tokens
        by_token = np.argsort(tokens, kind="stable")
        self.lists = np.repeat(np.arange(len(order)), sizes)[by_token]  # every token's sets, ascending, end to end
        self.list_at = np.searchsorted(tokens[by_token], np.arange(tokens.max() + 2))
        self.mark = np.zeros(tokens.max() + 1, bool)
        self.labels = np.arange(len(order))
        self.most_leaders, self.leaders, self.main = leaders, [], -1
        self.searches = 0

    def set_of(self, i: int) -> np.ndarray:
        return self.tokens[self.ends[i] - self.sizes[i] : self.ends[i]]

    def needed(self, n: int, other):
        """The least overlap that links sets of sizes n and other."""
        return -(-self.percent * (n + other) // (100 + self.percent))

    def linked(self, i: int, j: int) -> bool:
        """Direct count; self.mark holds set i."""
        return int(self.mark[self.set_of(j)].sum()) >= self.needed(int(self.sizes[i]), int(self.sizes[j]))

    def join(self, i: int, j: int) -> None:
        a, b = int(self.labels[i]), int(self.labels[j])
        if a != b:
            keep, gone = (b, a) if b == self.main else (a, b)
            self.labels[self.labels == gone] = keep

    def occurrences(self, i: int, low: int, wanted: np.ndarray) -> np.ndarray:
        """Sets low..i-1, of those wanted, with enough of set i's tokens: DivideSkip.

        Of set i's inverted lists the longest are set aside, as many as the least overlap allows; the short ones are
        merged on a heap, and what could still reach the overlap is looked up in each long one by binary search.
        """
        self.searches += 1
        mine, n = self.set_of(i), int(self.sizes[i])
        begin, size = self.list_at[mine], self.list_at[mine + 1] - self.list_at[mine]
        begin, size = begin[size > 1], size[size > 1]  # the others hold set i alone
        least = int(self.needed(n, int(self.sizes[low])))
        if len(size) < least:
            return np.empty(0, np.int64)
        by_size = np.argsort(size, kind="stable")
        begin, size = begin[by_size], size[by_size]
        aside = min(least - 1, int(least / (SHARE * math.log2(int(size[-1]) + 1) + 1)))
        found, count = self._merged(begin[: len(begin) - aside], size[: len(begin) - aside], wanted)
        need = self.needed(n, self.sizes[found])
        may = count + aside >= need
        found, count, need = found[may], count[may], need[may]
        if aside and len(found):
            count = count + self._probed(found, begin[-aside:], begin[-aside:] + size[-aside:])
        return found[count >= need]

    def _merged(self, begin: np.ndarray, size: np.ndarray, wanted: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The wanted sets on the lists, ascending, and on how many each is.

        Few entries go through a heap; many are merged by a stable sort, which finds the lists' runs and merges those.
        """
        ends = np.cumsum(size)
        at = np.repeat(begin - (ends - size), size) + np.arange(ends[-1])
        sets = self.lists[at]
        inside = wanted[sets]
        sets, of = sets[inside], np.repeat(np.arange(len(size)), size)[inside]
        if len(sets) > MOST_ON_HEAP:
            merged = np.sort(sets, kind="stable")
        else:
            runs = np.split(sets, np.flatnonzero(np.diff(of)) + 1)
            merged = np.fromiter(heapq.merge(*(r.tolist() for r in runs)), np.int64, len(sets))
        first = np.flatnonzero(np.diff(merged, prepend=-1))
        return merged[first], np.diff(np.append(first, len(merged)))

    def _probed(self, found: np.ndarray, begin: np.ndarray, end: np.ndarray) -> np.ndarray:
        """On how many of the lists begin..end each found set is: one binary search for each, all at once."""
        out = np.zeros(len(found), np.int64)
        step = max(1, (1 << 18) // len(begin))
        for k in range(0, len(found), step):
            part = found[k : k + step, None]
            low, high = np.repeat(begin[None], len(part), 0), np.repeat(end[None], len(part), 0)
            for _ in range(int((end - begin).max()).bit_length()):
                middle = (low + high) >> 1
                below = (self.lists[np.minimum(middle, len(self.lists) - 1)] < part) & (low < high)
                low, high = np.where(below, middle + 1, low), np.where(below, high, middle)
            out[k : k + step] = ((low < end) & (self.lists[np.minimum(low, len(self.lists) - 1)] == part)).sum(axis=1)
        return out

    def run(self) -> np.ndarray:
        """A component label for each set, in the order given.

        A set is first held against a few leaders of the largest component, by direct counts; all sets of its size
        window that aren't linked to it by then go through the T-occurrence search.
        """
        lows = np.searchsorted(self.sizes, -(-self.percent * self.sizes // 100))
        wanted = np.zeros(len(self.order), bool)
        for i, low in enumerate(lows.tolist()):
            if low >= i:
                continue
            mine = self.set_of(i)
            self.mark[mine] = True
            if any(low <= j and self.linked(i, j) for j in self.leaders):
                self.labels[i] = self.main
            self.mark[mine] = False
            wanted[low:i] = self.labels[low:i] != self.labels[i]
            if wanted[low:i].any():
                for j in self.occurrences(i, low, wanted).tolist():
                    self.join(i, j)
                if self.labels[i] == self.main and len(self.leaders) < self.most_leaders:
                    self.leaders.append(i)
            wanted[low:i] = False
            if i & (i - 1) == 0 or i % 512 == 0:
                self._choose_leaders(i)
        out = np.empty(len(self.order), np.int64)
        out[self.order] = self.labels
        return out

    def _choose_leaders(self, i: int) -> None:
        if i < LEAST_FAMILY:
            return
        main = int(np.bincount(self.labels[: i + 1]).argmax())
        if main != self.main or not self.leaders:
            self.main, members = main, np.flatnonzero(self.labels[: i + 1] == main)
            self.leaders = members[:: max(1, len(members) // 4)].tolist()[:4]
        elif len(self.leaders) >= self.most_leaders:
            self.leaders = self.leaders[::2]


def _search(percent: int):
    def search(group: pa.Table) -> pa.Table:
        clusters: dict[int, dict[tuple, np.ndarray]] = {}
        for c, a, b, s in zip(*(group.column(x).to_pylist() for x in ("cluster", "class_a", "class_b", "shingles")), strict=True):
            clusters.setdefault(c, {})[a, b] = np.frombuffer(s, "<u8")
        rows: list[tuple] = []
        for members in clusters.values():
            names = list(members)
            labels = Search(list(members.values()), percent).run().tolist()
            least: dict[int, tuple] = {}
            for name, label in zip(names, labels, strict=True):
                least[label] = min(least.get(label, name), name)
            rows += [(*name, *least[label]) for name, label in zip(names, labels, strict=True)]
        return pa.table([pa.array(x, pa.int64()) for x in (zip(*rows, strict=True) if rows else [()] * 4)], names=["u_a", "u_b", "v_a", "v_b"])

    return search


def linked_documents(docs: DataFrame, n: int = 5, percent: int = 80, block: int = BLOCK) -> DataFrame:
    """doc_id, row_a, row_b, n_shingles, component_id for every row."""
    d = documents(docs)

    def digest(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches):
            sets = shingle_sets(raw(batch), n)
            names = np.array([set_class(s) for s in sets], np.uint64).reshape(-1, 2).view("<i8")
            columns = [batch.column("doc_id"), batch.column("row_a"), batch.column("row_b"), pa.array([len(s) for s in sets], pa.int64()), pa.array(names[:, 0].copy()), pa.array(names[:, 1].copy()), pa.array([parity_sketch(s) for s in sets], pa.binary())]
            yield pa.RecordBatch.from_arrays(columns, names=["doc_id", "row_a", "row_b", "n_shingles", "class_a", "class_b", "sketch"])

    def shingles(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches):
            sets = [s.tobytes() for s in shingle_sets(raw(batch), n)]
            yield pa.RecordBatch.from_arrays([batch.column(c) for c in ("cluster", "class_a", "class_b", "blocks")] + [pa.array(sets, pa.binary())], names=["cluster", "class_a", "class_b", "blocks", "shingles"])

    digests = written(d.mapInArrow(digest, "doc_id long, row_a long, row_b long, n_shingles long, class_a long, class_b long, sketch binary"))
    first = F.min(F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", "row_a", "row_b")).alias("first")
    classes = digests.where("n_shingles > 0").groupBy("class_a", "class_b").agg(first, F.max("n_shingles").alias("n_shingles"))
    parts = shards(docs, 4 << 20)
    groups = written(candidate_groups(d, n, percent, parts))
    # clusters name a class by half of its hash, which costs a search more where two halves agree; links use all of it
    alone = F.min("class_b") == F.max("class_b")
    sketches = digests.where("n_shingles > 0").groupBy(F.col("class_a").alias("node")).agg(F.first("n_shingles").alias("n_shingles"), F.when(alone, F.first("sketch")).alias("sketch"))
    edges = groups.where("nodes is null").select("u", "v").unionByName(compared(groups, sketches, percent, parts))
    clusters = written(components(edges).withColumnRenamed("component", "cluster"))
    members = written(classes.join(clusters, F.col("class_a") == F.col("node")).select("cluster", "class_a", "class_b", "n_shingles", "first.row_a", "first.row_b"))
    sizes = members.groupBy("cluster").agg(F.sum("n_shingles").alias("total"))
    total, largest = members.join(sizes, "cluster").agg(F.sum("n_shingles"), F.max("total")).first()
    buckets = max(8, -(-(total or 0) // (block // 4)))
    sized = members.join(sizes, "cluster").withColumn("blocks", F.ceil(F.col("total") / block).cast("int")).drop("total", "n_shingles")
    # always by a merge join: the members grow with the input, so they are never broadcast
    found = d.join(sized.hint("merge"), ["row_a", "row_b"]).select("cluster", "class_a", "class_b", "blocks", "text")
    sets = found.mapInArrow(shingles, "cluster long, class_a long, class_b long, blocks int, shingles binary")
    # a cluster of one block shares a task with others; one of more has a task for each pair of its blocks
    split = F.col("blocks") > 1
    mine = F.pmod(F.xxhash64("class_a", "class_b"), F.col("blocks")).cast("int")
    pairs = F.transform(F.sequence(F.lit(0), F.col("blocks") - 1), lambda j: F.struct(F.least(mine, j).alias("i"), F.greatest(mine, j).alias("j")))
    pairs = F.when(split, F.filter(pairs, lambda p: p["i"] < p["j"])).otherwise(F.array(F.struct(F.lit(0).alias("i"), F.lit(0).alias("j"))))
    task = F.when(split, F.col("cluster")).otherwise(F.pmod(F.xxhash64("cluster"), F.lit(buckets)))
    dealt = sets.select("cluster", "class_a", "class_b", "shingles", task.alias("task"), split.alias("split"), F.explode(pairs).alias("pair"))
    search = _search(percent)
    links = dealt.groupBy("split", "task", "pair").applyInArrow(lambda g: search(g), "u_a long, u_b long, v_a long, v_b long")
    links = links.select(F.struct(F.col("u_a").alias("class_a"), F.col("u_b").alias("class_b")).alias("u"), F.struct(F.col("v_a").alias("class_a"), F.col("v_b").alias("class_b")).alias("v"))
    labels = components(links) if (largest or 0) > block else links.select(F.col("u").alias("node"), F.col("v").alias("component"))
    labels = labels.select("node.class_a", "node.class_b", "component")
    # the least document of each component, through its classes
    named = classes.join(labels, ["class_a", "class_b"], "left").select("class_a", "class_b", F.coalesce("component", F.struct("class_a", "class_b")).alias("component"), F.col("first.doc_id").alias("least"))
    named = written(named)
    least = named.groupBy("component").agg(F.min("least").alias("component_id"))
    by_class = named.join(least, "component").select("class_a", "class_b", "component_id")
    out = digests.where("n_shingles > 0").join(by_class, ["class_a", "class_b"])
    columns = ["doc_id", "row_a", "row_b", "n_shingles", "component_id"]
    return out.select(columns).unionByName(digests.where("n_shingles = 0").withColumn("component_id", F.col("doc_id")).select(columns))


@whole_rows
def one_of_each(docs: DataFrame, n: int = 5, percent: int = 80) -> DataFrame:
    """docs' own columns for one row of each component: the least doc_id; rows alike in doc_id and text stay once."""
    found = linked_documents(docs, n, percent)
    empty = F.col("n_shingles") == 0
    group = F.struct(empty, F.when(~empty, F.col("component_id")), F.when(empty, F.col("row_a")), F.when(empty, F.col("row_b")))
    stay = found.groupBy(group.alias("group")).agg(F.min(F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", "row_a", "row_b")).alias("first"))
    stay = stay.select("first.row_a", "first.row_b")
    return with_rows(docs).join(stay.toDF(*ROW), [*ROW]).dropDuplicates([*ROW]).select(docs.columns)


def join_rows(docs: DataFrame, n: int, percent: int) -> DataFrame:
    """doc_id, n_shingles, component_id."""
    return linked_documents(docs, n, percent).select("doc_id", "n_shingles", "component_id")
