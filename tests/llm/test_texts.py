"""Small fixtures with nulls, empty and long texts, ties, repeated rows, empty tables and clashing columns."""

import base64
import hashlib
import random
import re
import zlib
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

P = pytest.importorskip("evenkeel._tokenizer_assets")
from evenkeel.llm import bpe, fingerprints, jaccard_join, language_id, line_dedup, packing, private_data, quality, substring_dedup  # noqa: E402

SPACES = re.compile("[\x20\x09-\x0d]+")
SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, row_a string, places int, keep_bitmap string, terms string"


def words(text):
    return [w for w in SPACES.split(text or "") if w]


def texts():
    rng = random.Random(5)
    vocabulary = ["".join(rng.choice("abcdeinrst") for _ in range(rng.randint(1, 9))) for _ in range(400)]
    prose = lambda n: " ".join(rng.choice(vocabulary) for _ in range(n))
    passage, line, base = prose(60), "A line that many documents share.", prose(120).split()
    out = [None, "", " \t\n ", "one", "two words", "Ünïcödé ß 日本語   x\x85y\x1cz 😀"]
    for i in range(12):
        near = list(base)
        near[i * 7 % 120] = f"changed{i}"
        out.append(" ".join(near))
    out += [prose(90) + "\n" + line + "\n" + passage + " " + prose(20) for _ in range(5)]
    out += [prose(40)] * 4 + [line.upper() + "\n  " + line + "\t\n" + prose(10)] + [prose(30) + " " + passage + " " + prose(3) + " " + passage]
    out += [prose(9000), "x" * 30000, "ab " * 5000, "\n".join([line] * 3 + ["short"] * 5)]
    return out


@pytest.fixture(scope="module")
def rows():
    found = [(i, t) for i, t in enumerate(texts())]
    return found + [(40, "repeated row of one two three four five words"), (40, "repeated row of one two three four five words"), (41, "tie a\nA line that many documents share."), (41, "tie b")]


def frame(spark, rows):
    return spark.createDataFrame([(i, t, None if i is None or i % 7 == 3 else "en", None, None, "clash", 1, "clash", "clash") for i, t in rows], SCHEMA).repartition(3)


@pytest.fixture(scope="module")
def docs(spark, rows):
    return frame(spark, rows).cache()


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], SCHEMA)


def keyed(df):
    return Counter(tuple(r) for r in df.collect())


def test_line_dedup(docs, rows):
    key = lambda x: x.strip(" \t\n\r\x0b\x0c").translate({c: c + 32 for c in range(65, 91)})
    held = {}
    for i, t in rows:
        for x in (t or "").split("\n"):
            if len(key(x)) >= 10:
                held.setdefault(key(x), set()).add(i)
    want = Counter()
    for i, t in rows:
        lines = (t or "").split("\n")
        kept = [x for x in lines if not (len(held.get(key(x), ())) > 1 and min(held[key(x)]) != i)]
        want[(i, len(lines), len(lines) - len(kept), hashlib.sha256("\n".join(kept).encode()).hexdigest())] += 1
    assert keyed(line_dedup.line_digests(docs).drop("keep_bitmap")) == want
    out = line_dedup.dedup_lines(docs)
    assert out.columns == docs.columns and out.count() == len(rows)
    assert {(r["row_a"], r["places"], r["keep_bitmap"], r["terms"]) for r in out.collect()} == {("clash", 1, "clash", "clash")}


def test_line_dedup_across_partitions(spark):
    """A hot line whose rows fill several ranges."""
    rows = [(i, "the very same long line\nown " + str(i)) for i in range(3000)]
    out = line_dedup.line_digests(spark.createDataFrame(rows, "doc_id long, text string").repartition(7))
    assert out.where("n_dropped = 0").select("doc_id").collect()[0][0] == 0 and out.where("n_dropped = 1").count() == 2999


def test_substring_dedup(docs, rows):
    count = Counter()
    for _, t in rows:
        w = words(t)
        count.update(tuple(w[i : i + 35]) for i in range(len(w) - 34))
    want = Counter()
    for i, t in rows:
        w = words(t)
        gone = [False] * len(w)
        for j in range(len(w) - 34):
            if count[tuple(w[j : j + 35])] > 1:
                gone[j : j + 35] = [True] * 35
        kept = " ".join(x for x, g in zip(w, gone, strict=True) if not g)
        want[(i, len(w), sum(gone), hashlib.sha256(kept.encode()).hexdigest())] += 1
    assert keyed(substring_dedup.dedup_substrings(docs, with_text=False)) == want
    assert substring_dedup.dedup_substrings(docs).where("kept_text is null").count() == 0


@pytest.mark.parametrize("n,percent,block", [(3, 90, 4_000_000), (5, 80, 500), (2, 50, 500)])
def test_jaccard_components(docs, rows, n, percent, block):
    sets = []
    for i, t in rows:
        w = words((t or "").translate({c: c + 32 for c in range(65, 91)}))
        sets.append((i, frozenset(tuple(w[j : j + n]) for j in range(len(w) - n + 1)) if len(w) >= n else frozenset([tuple(w)] if w else [])))
    parent = list(range(len(sets)))

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for a in range(len(sets)):
        for b in range(a):
            x, y = sets[a][1], sets[b][1]
            if x and y and 100 * len(x & y) >= percent * len(x | y):
                parent[find(a)] = find(b)
    least = {}
    for a, (i, _) in enumerate(sets):
        least[find(a)] = min(i, least.get(find(a), i))
    want = Counter((i, len(s), least[find(a)]) for a, (i, s) in enumerate(sets))
    found = jaccard_join.linked_documents(docs, n, percent, block).select("doc_id", "n_shingles", "component_id")
    assert keyed(found) == want


def test_one_of_each(docs, rows):
    out = jaccard_join.one_of_each(docs)
    kept = [r["doc_id"] for r in out.select("doc_id").collect()]
    assert out.columns == docs.columns
    assert 6 in kept and not {7, 8, 9} & set(kept) and kept.count(40) == 1
    assert {0, 1, 2} <= set(kept)


def test_columns_that_clash_with_working_ones_come_back(spark):
    text = "the quick brown fox jumps over the lazy dog while seven wise owls watch from an old tall tree near our quiet river bank and every other animal sleeps " * 3
    rows = [(i, f"{text} number {i} " + " ".join(f"w{i * 7 + j}" for j in range(60)), f"a{i}", f"b{i}", f"t{i}", f"k{i}") for i in range(12)] + [(99, None, "a", "b", "t", "k")]
    docs = spark.createDataFrame(rows, "doc_id long, text string, row_a string, row_b string, terms string, keep_bitmap string")
    for run in (jaccard_join.one_of_each, line_dedup.dedup_lines, private_data.sanitised, lambda d: quality.kept_documents(d, P.path("piece_bpe_32k.model"))):
        out = run(docs)
        assert out.columns == docs.columns
        for r in out.collect():
            i = "" if r["doc_id"] == 99 else r["doc_id"]
            assert tuple(r)[2:] == (f"a{i}", f"b{i}", f"t{i}", f"k{i}")
    assert [r["text"] for r in jaccard_join.one_of_each(docs).where("doc_id = 99").collect()] == [None]


def test_given_documents_go_through_the_search(sf):
    """Clusters by common part hashes, as the operator sends them; every pair in a size window is searched or linked."""
    import pyarrow.parquet as pq

    sets = jaccard_join.shingle_sets([(t or "").encode() for t in pq.read_table(f"{sf}/documents.parquet", columns=["text"]).column(0).to_pylist()], 3)
    sets = list({s.tobytes(): s for s in sets if len(s)}.values())
    by_part: dict[int, list[int]] = {}
    for i, s in enumerate(sets):
        for h in jaccard_join.part_hashes(s, 90).tolist():
            by_part.setdefault(h, []).append(i)
    u, v = jaccard_join.forest(np.array([m[0] for m in by_part.values() for _ in m]), np.array([x for m in by_part.values() for x in m]))
    clusters: dict[int, list[int]] = {}
    for i in range(len(sets)):
        clusters.setdefault(dict(zip(u.tolist(), v.tolist(), strict=True)).get(i, i), []).append(i)
    runs = 0
    for members in clusters.values():
        if len(members) > 1:
            search = jaccard_join.Search([sets[i] for i in members], 90)
            search.run()
            runs += search.searches
    assert runs >= sum(len(m) > 1 for m in clusters.values()) > 0


def test_occurrences_equal_direct_counts():
    rng = np.random.default_rng(5)
    for percent, heap in ((90, 4096), (60, 4096), (60, 0)):
        base = [np.unique(rng.integers(0, 3000, 120)) for _ in range(4)]
        sets = []
        for k in range(90):
            s = base[k % 4].copy()
            s[rng.integers(0, len(s), rng.integers(0, 50))] = rng.integers(3000, 9000)
            sets.append(np.unique(s).astype(np.uint64))
        search = jaccard_join.Search(sets, percent)
        before, jaccard_join.MOST_ON_HEAP = jaccard_join.MOST_ON_HEAP, heap
        try:
            for i in range(1, len(sets)):
                low = int(np.searchsorted(search.sizes, -(-percent * search.sizes[i] // 100)))
                wanted = np.zeros(len(sets), bool)
                wanted[low:i] = rng.random(i - low) < 0.8
                if wanted.any():
                    mine = search.set_of(i)
                    want = [j for j in np.flatnonzero(wanted) if len(np.intersect1d(mine, search.set_of(j))) >= search.needed(len(mine), len(search.set_of(j)))]
                    assert search.occurrences(i, low, wanted).tolist() == want
        finally:
            jaccard_join.MOST_ON_HEAP = before


def test_bands_reach_each_linked_pair():
    rng = np.random.default_rng(2)
    for percent in (90, 80, 60):
        for size in (5, 9, 10, 11, 40, 200, 999):
            a = np.unique(rng.integers(0, 2**64, size, dtype=np.uint64))
            differ = (100 - percent) * len(a) // 100
            b = np.unique(np.concatenate([a[differ:], rng.integers(0, 2**64, max(0, differ // 4), dtype=np.uint64)]))
            i, u = len(np.intersect1d(a, b)), len(np.union1d(a, b))
            if 100 * i >= percent * u and i < u:
                assert len(np.intersect1d(jaccard_join.part_hashes(a, percent), jaccard_join.part_hashes(b, percent)))


def test_sketches_never_rule_a_link_out():
    rng = np.random.default_rng(6)
    for percent in (50, 80, 90):
        for size in (1, 3, 60, 64, 65, 500, 3000):
            a = np.unique(rng.integers(0, 2**64, size, dtype=np.uint64))
            for differ in range(0, size, max(1, size // 7)):
                b = np.unique(np.concatenate([a[differ // 2 :], rng.integers(0, 2**64, differ - differ // 2, dtype=np.uint64)]))
                i = len(np.intersect1d(a, b))
                u, _ = jaccard_join.may_link(np.array([len(a), len(b)]), [jaccard_join.parity_sketch(a), jaccard_join.parity_sketch(b)], percent)
                if 100 * i >= percent * (len(a) + len(b) - i):
                    assert len(u) == 1
    far = [np.unique(rng.integers(0, 2**64, 500, dtype=np.uint64)) for _ in range(2)]
    assert len(jaccard_join.may_link(np.array([500, 500]), [jaccard_join.parity_sketch(x) for x in far], 80)[0]) == 0


def test_search_with_long_lists():
    rng = np.random.default_rng(4)
    base = rng.permutation(5000)[:150].astype(np.uint64)
    sets = []
    for i in range(220):
        s = base.copy()
        s[rng.integers(0, 150, i % 9)] = rng.integers(10_000, 20_000, i % 9)
        sets.append(np.unique(s))
    labels = jaccard_join.Search(sets, 90).run()
    want = list(range(len(sets)))
    for a in range(len(sets)):
        for b in range(a):
            i = len(np.intersect1d(sets[a], sets[b]))
            if 100 * i >= 90 * (len(sets[a]) + len(sets[b]) - i) and want[a] != want[b]:
                old, new = want[a], want[b]
                want = [new if x == old else x for x in want]
    assert len(set(zip(labels.tolist(), want, strict=True))) == len(set(want)) == len(set(labels.tolist()))


def test_byte_bpe(docs, rows):
    tiktoken = pytest.importorskip("tiktoken")
    path = P.path("byte_bpe_multi_50k.tiktoken")
    with open(path, "rb") as f:
        ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
    encoding = tiktoken.Encoding("own", pat_str=P.PATTERN, mergeable_ranks=ranks, special_tokens={})
    want = Counter()
    for i, t in rows:
        ids = encoding.encode_ordinary(t or "")
        want[(i, len(ids), hashlib.sha256(",".join(map(str, ids)).encode()).hexdigest(), hashlib.sha256((t or "").encode()).hexdigest(), True)] += 1
    assert keyed(bpe.round_trip_digests(docs, path, P.PATTERN)) == want
    codec = bpe.codec(path, P.PATTERN)
    rng = random.Random(1)
    for _ in range(200):
        word = "".join(rng.choice("aethrnoi") for _ in range(rng.randint(1, 300)))
        assert codec.encode_word(word.encode()) == encoding.encode_ordinary(word)
    assert keyed(bpe.decode_documents(bpe.encode_documents(docs, path, P.PATTERN), path, P.PATTERN)) == Counter((i, (t or "").encode()) for i, t in rows)


def test_byte_bpe_encodes_new_words_together():
    tiktoken = pytest.importorskip("tiktoken")
    path = P.path("byte_bpe_multi_50k.tiktoken")
    with open(path, "rb") as f:
        ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
    encoding = tiktoken.Encoding("own", pat_str=P.PATTERN, mergeable_ranks=ranks, special_tokens={})
    rng, tokens = random.Random(7), [t.decode("utf8", "ignore") for t in list(ranks)[:3000]]
    made = [" " + "".join(rng.choice(tokens) for _ in range(rng.randint(1, 6))) for _ in range(4000)]
    texts = ["".join(rng.choices(made, k=300)) for _ in range(40)] + ["", "x" * 500 + " " + "aethrnoi" * 200, "x" * 500, "日本語" * 100]
    want = [encoding.encode_ordinary(t) for t in texts]
    codec, popped = bpe.BytePairCodec(path, P.PATTERN), Counter()
    pop = codec.queue.pop

    def counted():
        popped["times"] += 1
        return pop()

    codec.queue.pop = counted
    assert codec.encode_all(texts) == want
    new = {w for t in texts for w in codec.find(t)}
    assert popped["times"] < 2 * len(new)  # one word at a time takes several for each
    assert codec.encode_all(texts) == want and max(map(len, codec.remembered)) <= 64
    codec.RUN, codec.TOGETHER, codec.MOST = 70, 100, 500  # runs that end inside texts, words that are forgotten
    assert codec.encode_all(texts) == want and len(codec.remembered) <= 500
    assert codec.queue.pop() is None


def test_rank_queue_pops_in_order():
    q, rng = bpe.RankQueue(50_000), random.Random(3)
    ranks = [rng.randrange(50_000) for _ in range(500)]
    for i, r in enumerate(ranks):
        q.push(r, i)
    got = []
    while (x := q.pop()) is not None:
        got.append(x[0])
    assert got == sorted(set(ranks))


def test_packing(docs, rows):
    path = P.path("word_bpe_49k.json")
    from tokenizers import Tokenizer

    tokenizer = Tokenizer.from_file(path)
    out = packing.pack_documents(docs, path).collect()
    by_doc = {}
    for r in out:
        by_doc.setdefault(r["doc_id"], []).append(r)
    for i, t in rows:
        ids = tokenizer.encode(t or "", add_special_tokens=False).ids + [0]
        if sum(x == i for x, _ in rows) == 1:
            pieces = sorted(by_doc[i], key=lambda r: r["piece"])
            assert np.concatenate([np.frombuffer(r["ids"], "<u4") for r in pieces]).tolist() == ids
            assert [r["start"] for r in pieces] == list(range(0, len(ids), 2048))
            assert all(r["ids_crc32"] == zlib.crc32(bytes(r["ids"])) and r["length"] == len(r["ids"]) // 4 for r in pieces)
    bins = {}
    for r in out:
        bins.setdefault(r["sequence_id"], []).append((r["offset"], r["length"]))
    for parts in bins.values():
        at = 0
        for offset, length in sorted(parts):
            assert offset == at
            at += length
        assert at <= 2048
    total = sum(r["length"] for r in out)
    assert len(bins) <= -(-total // 2048) + 1


@pytest.mark.parametrize("priced", [False, True])
def test_sum_of_squares_places_by_its_rule(priced):
    """Against all ways to place each item, with the sum of squares counted anew for each."""
    from collections import Counter

    rng, capacity = np.random.default_rng(4), 40
    lengths = np.sort(rng.integers(1, capacity + 1, 300))[::-1]
    bins, offsets = packing.sum_of_squares(lengths, capacity, priced)
    total = lambda gaps: sum(n * n for g, n in Counter(gaps).items() if g)
    gaps: dict[int, int] = {}
    for s, b, at in zip(lengths.tolist(), bins.tolist(), offsets.tolist(), strict=True):
        ways = {g: total([*gaps.values()][:k] + [g - s] + [*gaps.values()][k + 1 :]) for k, g in enumerate(gaps.values()) if g >= s}
        fresh = total([*gaps.values(), capacity - s])
        before = gaps.get(b, capacity)
        assert at == capacity - before
        gaps[b] = before - s
        assert total(gaps.values()) == min([*ways.values(), fresh] if priced or not ways else ways.values())
    assert sum(gaps.values()) == len(gaps) * capacity - lengths.sum()


def test_sum_of_squares_needs_few_bins():
    rng = np.random.default_rng(1)
    lengths = np.sort(rng.integers(1, 2049, 3000))[::-1]
    bins, offsets = packing.sum_of_squares(lengths)
    assert np.bincount(bins, lengths).max() <= 2048
    assert bins.max() + 1 <= 1.02 * lengths.sum() / 2048 + 1


def test_base_spans_equal_plain_patterns():
    rng = random.Random(7)
    pieces = ["a", "b.c", "@", ".", "1", "23", "4", "-", " ", "+", "(", "255", "256", "_", "4111 1111 1111 1111", "x@y.z", "10.0.0.1", "+1 (555) 555-0100", "é"]

    def plain(t):
        out = [(m.start(), 0, m.end()) for m in re.finditer(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", t)]
        out += [(m.start(), 1, m.end()) for m in re.finditer(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", t) if all(int(x) <= 255 for x in m[0].split("."))]
        for kind, pattern, low, high in ((2, r"[0-9]([\x20-]?[0-9])+", 14, 19), (3, r"\+[0-9][\x20().0-9-]+[0-9]", 10, 15)):
            for m in re.finditer(pattern, t):
                d = re.sub("[^0-9]", "", m[0])
                if low <= len(d) <= high and (kind == 3 or private_data.luhn(d)):
                    out.append((m.start(), kind, m.end()))
        return sorted(out)

    for _ in range(3000):
        t = "".join(rng.choice(pieces) for _ in range(rng.randint(0, 30)))
        assert private_data.base_spans(t) == plain(t)
    assert private_data.base_spans("1" * 200_000) == [] and private_data.base_spans("a" * 200_000 + "@") == []


def test_terms_that_disclose(spark):
    rng = random.Random(9)
    word = lambda: "".join(rng.choice("abcdefgh") for _ in range(3))
    rows = [(i, " ".join(word() for _ in range(30))) for i in range(200)]
    rows += [(1000 + i, f"{' '.join(word() for _ in range(4))} Winterbottom asked {' '.join(word() for _ in range(3))} mail ann.w@example.org today") for i in range(6)]
    out = {r["doc_id"]: r for r in private_data.private_spans(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    text = dict(rows)[1000]
    spans = out[1000]["spans"].split(",")
    at = text.index("Winterbottom")
    assert f"term:{at}:{at + 12}" in spans and any(s.startswith("email:") for s in spans)
    assert [int(s.split(":")[1]) for s in spans] == sorted(int(s.split(":")[1]) for s in spans)
    assert out[5]["spans"] == "" and out[1000]["n_email"] == 1
    clean = {r["doc_id"]: r["text"] for r in private_data.sanitised(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert "Winterbottom" not in clean[1000] and "[EMAIL]" in clean[1000] and clean[5] == dict(rows)[5]


def test_private_spans_on_odd_rows(docs, rows):
    out = private_data.private_spans(docs)
    assert out.count() == len(rows) and out.where("n_email + n_ip + n_card + n_phone > 0").count() == 0


def test_quality_counts(docs, rows):
    want = Counter()
    for i, t in rows:
        w = words(t)
        three = Counter(zip(w, w[1:], w[2:], strict=False))
        inside = [False] * len(w)
        for j in range(len(w) - 2):
            if three[tuple(w[j : j + 3])] > 1:
                inside[j : j + 3] = [True] * 3
        lines = [x for x in (t or "").split("\n") if words(x)]
        failed = len(w) < 50 or 100 * sum(inside) > 50 * len(w)
        want[(i, len(w), sum(map(len, w)), sum(c in "#*$%&|<>" for c in t or ""), len(lines) - len(set(lines)), sum(inside), failed)] += 1
    out = quality.judged(docs, P.path("piece_bpe_32k.model"))
    assert keyed(out.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed")) == want
    assert out.where("base_failed and kept").count() == 0


def test_quality_rejects_byte_soup_and_keeps_prose(spark):
    rng = random.Random(2)
    prose = ["the", "house", "and", "river", "with", "people", "under", "morning", "light", "walked", "slowly", "because", "winter"]
    rows = [(i, " ".join(rng.choice(prose) for _ in range(120)), "en") for i in range(80)]
    rows += [(100 + i, " ".join("".join(chr(rng.randrange(0x10300, 0x10320)) for _ in range(6)) for _ in range(120)), "en") for i in range(3)]
    out = {r["doc_id"]: r["kept"] for r in quality.judged(spark.createDataFrame(rows, "doc_id long, text string, lang string"), P.path("piece_bpe_32k.model")).collect()}
    failed = [i for i in range(80) if not out[i]]
    assert len(failed) <= 4 and not any(out[100 + i] for i in range(3))


def test_language_id(spark):
    df = spark.read.parquet("/root/testdata/sf0.01/documents.parquet").select("doc_id", "text", "lang", F.lit("x").alias("score"))
    extra = spark.createDataFrame([(90_000, None, "en", ""), (90_001, "123 !? --", "en", ""), (None, "und sie nicht", None, "")], "doc_id long, text string, lang string, score string")
    out = language_id.identify(df.unionByName(extra))
    both = out.join(df.select("doc_id", "lang"), "doc_id").where("held_out")
    assert both.where("lang_pred = lang").count() >= 0.98 * both.count()
    assert {r["doc_id"]: r["lang_pred"] for r in out.where("doc_id >= 90000").collect()} == {90_000: "und", 90_001: "und"}
    assert out.count() == df.count() + 3 and out.where("score < 0 or score > 1").count() == 0
    assert all(r["held_out"] == (zlib.crc32(str(r["doc_id"]).encode()) % 5 == 0) for r in out.where("doc_id is not null").collect())


def test_fingerprints(docs, rows):
    ordered = sorted(rows, key=lambda r: (r[0], (r[1] or "").encode()))
    want = Counter()
    for k, (i, t) in enumerate(ordered):
        t, after = t or "", ordered[(k + 1) % len(ordered)][1] or ""
        h = len(t) // 2
        want[(i, len(t), hashlib.sha256((t[: len(t) - h] + after[:h]).encode()).hexdigest())] += 1
    out = fingerprints.edited_fingerprints(docs)
    assert keyed(out.select("doc_id", "n_chars", "edited_sha256")) == want
    got = out.collect()
    assert all(0 <= r["near_edited"] <= 1 and 0 <= r["near_next"] <= 1 for r in got)
    by_text = {}
    for r in fingerprints.fingerprints(docs).join(docs.select("doc_id", F.coalesce("text", F.lit("")).alias("t")), "doc_id").where("doc_id < 40").collect():
        by_text.setdefault(r["t"], set()).add(r["fingerprint"])
    assert all(len(x) == 1 for x in by_text.values())


@pytest.mark.parametrize("size", [1 << 30, 400])
def test_edited_fingerprints_equal_those_of_edited_texts(spark, docs, rows, size, monkeypatch):
    """Next documents, edited texts and likenesses against plain Python, in one range and in many."""
    monkeypatch.setattr(fingerprints, "RANGE_BYTES", size)
    ordered = sorted(((i, t or "") for i, t in rows), key=lambda r: (r[0] is not None, r[0] or 0, r[1]))
    edited = []
    for k, (_, t) in enumerate(ordered):
        half = len(t) // 2
        edited.append(t[: len(t) - half] + ordered[(k + 1) % len(ordered)][1][:half])
    both = spark.createDataFrame(list(enumerate([t for _, t in ordered] + edited)), "doc_id long, text string")
    prints = [r["fingerprint"] for r in fingerprints.fingerprints(both).orderBy("doc_id").collect()]

    def near(a: str, b: str) -> float:
        a, b = ({x[k : k + 6] for k in range(0, len(x), 6)} for x in (a, b))
        bins = {x[:2] for x in a | b}
        return len(a & b) / len(bins) if bins else 1.0

    n = len(ordered)
    want = Counter((i, hashlib.sha256(edited[k].encode()).hexdigest(), prints[k], prints[n + k], round(near(prints[k], prints[n + k]), 9), round(near(prints[k], prints[(k + 1) % n]), 9)) for k, (i, _) in enumerate(ordered))
    got = Counter((r["doc_id"], r["edited_sha256"], r["fingerprint"], r["edited_fingerprint"], round(r["near_edited"], 9), round(r["near_next"], 9)) for r in fingerprints.edited_fingerprints(docs).collect())
    assert got == want


def test_fingerprint_likeness_estimates_generalised_jaccard(spark):
    rng = random.Random(3)
    vocabulary = [f"w{i}" for i in range(3000)]
    pairs, true = [], []
    for i in range(60):
        a = [rng.choice(vocabulary) for _ in range(500)] + ["again and again and again and again"] * (i % 4)
        b = a[: 500 * (i % 6 + 2) // 8] + [rng.choice(vocabulary) for _ in range(100)] + ["again and again and again and again"] * (i % 3)
        pairs.append((i, " ".join(a), " ".join(b)))
        grams = lambda x: Counter(tuple(w[j : j + 5]) for w in [" ".join(x).split()] for j in range(len(w) - 4))
        x, y = grams(a), grams(b)
        true.append(sum(min(x[k], y[k]) for k in x) / sum(max(x[k], y[k]) for k in {*x, *y}))
    df = spark.createDataFrame(pairs, "i int, a string, b string").select("i", fingerprints.samples(F.col("a")).alias("x"), fingerprints.samples(F.col("b")).alias("y"))
    got = [r["n"] for r in df.select("i", fingerprints.likeness(F.col("x"), F.col("y")).alias("n")).orderBy("i").collect()]
    error = np.array(got) - np.array(true)
    assert abs(error.mean()) < 0.03 and error.std() < 0.09


@pytest.mark.parametrize(
    ("run", "rows_of_nulls"),
    [
        (lambda d: bpe.round_trip_digests(d, P.path("byte_bpe_multi_50k.tiktoken"), P.PATTERN), 3),
        (lambda d: private_data.sanitised(d), 3),
        (lambda d: private_data.private_spans(d), 3),
        (lambda d: fingerprints.edited_fingerprints(d), 3),
        (lambda d: line_dedup.line_digests(d), 3),
        (lambda d: substring_dedup.dedup_substrings(d), 3),
        (lambda d: quality.judged(d, P.path("piece_bpe_32k.model")), 3),
        (lambda d: quality.kept_documents(d, P.path("piece_bpe_32k.model")), 0),
        (lambda d: packing.pack_documents(d, P.path("word_bpe_49k.json")), 3),
        (lambda d: jaccard_join.join_rows(d, 3, 90), 3),
        (lambda d: jaccard_join.one_of_each(d), 2),
    ],
)
def test_empty_tables_and_all_null_rows(spark, empty, run, rows_of_nulls):
    assert run(empty).count() == 0
    nulls = spark.createDataFrame([(None,) * 9, (1, None, None, None, None, None, None, None, None), (None,) * 9], SCHEMA)
    assert run(nulls).count() == rows_of_nulls


def test_language_id_without_labels(empty, spark):
    assert language_id.identify(empty).count() == 0
    out = language_id.identify(spark.createDataFrame([(1, "some text", None), (None, None, None)], "doc_id long, text string, lang string"))
    assert {r["lang_pred"] for r in out.collect()} == {"und"}


def test_terms_are_sanitised_wherever_they_stand(spark):
    rng = random.Random(9)
    word = lambda: "".join(rng.choice("abcdefgh") for _ in range(3))
    some = lambda n: " ".join(word() for _ in range(n))
    rows = [(i, some(30)) for i in range(200)]
    rows += [(1000 + i, f"{some(4)} Winterbottom asked {some(3)} mail ann.w@example.org today") for i in range(6)]
    rows += [(2000, rows[-1][1] + f" {some(40)} Winterbottom"), (2001, f"{some(20)} Winterbottom, {some(20)}"), (2002, f"{some(5)} Winterbottom:bob@example.net {some(5)}")]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    out = {r["doc_id"]: r["spans"].split(",") for r in private_data.private_spans(docs).collect()}
    for i, t in rows[200:]:
        for m in re.finditer(r"Winterbottom[,:]?", t):
            assert f"term:{m.start()}:{m.end()}" in out[i]
    assert all("Winterbottom" not in r["text"] for r in private_data.sanitised(docs).collect())


def test_terms_of_copied_passages_and_rare_entities_are_sanitised(spark):
    rng = random.Random(9)
    some = lambda n: " ".join("".join(rng.choice("abcdefgh") for _ in range(3)) for _ in range(n))
    rows = [(i, some(30)) for i in range(200)]
    passage = f"{some(13)} Winterbottom mail ann.w@example.org {some(13)}"
    rows += [(1000 + i, f"{some(10)} {passage} {some(10)}") for i in range(6)] + [(2000, f"{some(9)} Summerfield at bob@example.net {some(9)}")]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    clean = {r["doc_id"]: r["text"] for r in private_data.sanitised(docs).collect()}
    assert not any("Winterbottom" in t or "Summerfield" in t for t in clean.values())
    assert clean[5] == rows[5][1]


def test_part_hashes_of_sets_beyond_the_usual_bands():
    s = np.arange(jaccard_join.bands(80)[-1], dtype=np.uint64) * np.uint64((1 << 64) // 20_500_000)
    assert len(jaccard_join.part_hashes(s, 80)) > 1000


def test_every_language_is_learned(spark):
    rows = [(i, f"some text {i}", f"l{i % 1100}") for i in range(6600)]
    assert len({lang for lang, _ in language_id.training_segments(spark.createDataFrame(rows, "doc_id long, text string, lang string"), 1500)}) > 1090
