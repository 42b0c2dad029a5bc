"""Document fingerprints by consistent weighted sampling.

A text's terms are its word 5-grams, weighted by how often they occur. A term with weight w draws r and c from
Gamma(2, 1) and b from [0, 1), all from hashes of the term, and competes with ln c - r (t - b + 1), where
t = floor(ln w / r + b); the least wins and leaves (term, t) as the sample. The same sample wins in two texts with the
probability of their generalised Jaccard similarity. Terms are dealt into `BINS` bins by hash and each bin keeps one
sample, so a term draws once and not once for each sample; bins that are empty in both texts don't count.

DataFrame and SQL functions only. Texts move once, in ranges of doc_id that also hold the next document.

Defined results: texts with fewer than five words have one term, the whole sequence; null, empty and blank texts have an
empty fingerprint, alike (1.0) only among themselves; a null doc_id comes first, rows with one doc_id are ordered by
text; the only row of a table is its own next document; n_chars of the input is not used.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .common import SPACE, documents, shards

BINS = 128
WIDTH = 5
#: Text bytes (as stored) of one range of documents, and the most ranges: past it ranges grow and their sorts spill, but
#: neither the plan nor the rows that the driver collects and broadcasts do (16 bytes or so a range).
RANGE_BYTES = 16 << 20
MOST_RANGES = 16_384


def bound(value: Column, use) -> Column:
    """use(value) with the value computed once: a lambda's variable isn't expanded as an alias would be."""
    return F.transform(F.array(value), use)[0]


def term_hashes(text: Column, width: int = WIDTH) -> Column:
    """Ascending hashes of all word n-grams, repeats kept."""

    def grams(w: Column) -> Column:
        many = F.transform(F.sequence(F.lit(1), F.size(w) - (width - 1)), lambda i: F.xxhash64(F.slice(w, i, width)))
        return F.when(F.size(w) >= width, many).when(F.size(w) > 0, F.array(F.xxhash64(w))).otherwise(F.array().cast("array<bigint>"))

    return F.sort_array(bound(F.array_remove(F.split(text, SPACE + "+"), ""), grams))


def _unit(h: Column, shift: int) -> Column:
    """A number inside (0, 1) from 31 bits of a hash."""
    return (F.shiftrightunsigned(h, shift).bitwiseAND(0x7FFFFFFF).cast("double") + 0.5) / float(1 << 31)


def _gamma(h: Column) -> Column:
    """Gamma(2, 1) by two uniform numbers."""
    return -F.ln(_unit(h, 0) * _unit(h, 32))


def sample(h: Column, log_weight: Column | None) -> Column:
    """bin, rank and sample of one term in one ascending number: 7, 40 and 16 bits."""
    b = _unit(h, 16)
    r, c = bound(F.xxhash64(h, F.lit(1)), _gamma), bound(F.xxhash64(h, F.lit(2)), _gamma)

    def coded(rank: Column, t: Column) -> Column:
        value = F.floor((rank + 96.0) * float(1 << 33)).cast("bigint")
        tag = F.pmod(F.xxhash64(h, t), F.lit(65535)) + 1
        return F.shiftleft(h.bitwiseAND(BINS - 1), 56) + F.shiftleft(value, 16) + tag

    # a weight of one makes t = 0
    once = coded(F.ln(c) - r * (1 - b), F.lit(0).cast("bigint"))
    if log_weight is None:
        return once
    more = bound(r, lambda x: bound(F.floor(log_weight / x + b).cast("bigint"), lambda t: coded(F.ln(c) - x * (t - b + 1), t)))
    return F.when(log_weight == 0, once).otherwise(more)


def samples(text: Column, width: int = WIDTH) -> Column:
    """The winning (bin, sample) numbers of a text, ascending: bin * 65536 + sample."""

    def of_terms(s: Column) -> Column:
        begins = F.filter(F.sequence(F.lit(1), F.size(s)), lambda i: (i == 1) | (F.try_element_at(s, i) != F.coalesce(F.try_element_at(s, F.greatest(i - 1, F.lit(1))), F.lit(0))))
        weighted = bound(begins, lambda at: F.transform(at, lambda i, k: sample(F.element_at(s, i), F.ln((F.coalesce(F.try_element_at(at, k + 2), F.size(s) + 1) - i).cast("double")))))
        return F.when(F.size(F.array_distinct(s)) == F.size(s), F.transform(s, lambda h: sample(h, None))).otherwise(weighted)

    def winners(p: Column) -> Column:
        first = F.filter(p, lambda x, i: (i == 0) | (F.shiftright(x, 56) != F.shiftright(F.element_at(p, F.greatest(i, F.lit(1))), 56)))
        return F.transform(first, lambda x: (F.shiftright(x, 56) * 65536 + x.bitwiseAND(65535)).cast("int"))

    return bound(F.sort_array(bound(term_hashes(text, width), of_terms)), winners)


def likeness(a: Column, b: Column) -> Column:
    """Share of the bins filled in either that hold the same sample."""
    bins = lambda x: F.transform(x, lambda y: F.shiftright(y, 16))
    filled = F.size(F.array_union(bins(a), bins(b)))
    return F.when(filled == 0, F.lit(1.0)).otherwise(F.size(F.array_intersect(a, b)) / filled)


def as_string(a: Column) -> Column:
    """Six hexadecimal digits for each filled bin."""
    return F.array_join(F.transform(a, lambda x: F.lpad(F.lower(F.hex(x)), 6, "0")), "")


def fingerprints(docs: DataFrame, width: int = WIDTH) -> DataFrame:
    """doc_id, samples, fingerprint for every row; nothing is shuffled."""
    rows = documents(docs).select("doc_id", samples(F.col("text"), width).alias("samples"))
    return rows.select("doc_id", "samples", as_string(F.col("samples")).alias("fingerprint"))


def _ranges(docs: DataFrame) -> tuple[list[int], list[int], dict[int, int]]:
    """Lower ends of the doc_id ranges, the ranges that hold rows, and each range's first doc_id.

    Spark's own range exchange cuts the ids; at most MOST_RANGES rows come to the driver, one for each range.
    """
    n = shards(docs, RANGE_BYTES, least=1, most=MOST_RANGES)
    ids = docs.select(F.col("doc_id").cast("long").alias("doc_id"))
    ends: list[int] = []
    if n > 1:
        cut = ids.where("doc_id is not null").repartitionByRange(n, "doc_id").groupBy(F.spark_partition_id().alias("p")).agg(F.min("doc_id").alias("least"))
        ends = sorted({r["least"] for r in cut.collect()})[1:]
    rows = ids.select("doc_id", _range_of(F.col("doc_id"), ends).alias("range")).groupBy("range")
    found = rows.agg(F.min("doc_id").alias("least"), F.max(F.col("doc_id").isNull()).alias("none")).collect()
    first = {r["range"]: None if r["none"] else r["least"] for r in found}
    return ends, sorted(first), first


def _range_of(doc_id: Column, ends: list[int]) -> Column:
    """How many ends are at most doc_id, by binary search; a null doc_id is in range 0. The ends are one text constant."""
    if not ends:
        return F.lit(0)
    steps = [1 << i for i in reversed(range(len(ends).bit_length()))]
    table = F.split(F.lit(",".join(map(str, ends))), ",").cast("array<bigint>")
    return F.aggregate(F.array(*map(F.lit, steps)), F.lit(0), lambda at, s: F.when(F.coalesce(F.try_element_at(table, at + s), F.lit(None)) <= doc_id, at + s).otherwise(at))


def edited_fingerprints(docs: DataFrame, width: int = WIDTH) -> DataFrame:
    """doc_id, n_chars, edited_sha256, fingerprint, edited_fingerprint, near_edited, near_next for every row."""
    spark = docs.sparkSession
    ends, ranges, first = _ranges(docs)
    d = documents(docs).select("doc_id", "text", _range_of(F.col("doc_id"), ends).alias("range"))
    if ranges:
        # each range's first document also ends the range before it; the very first one ends the last range
        heads = [(first[r], ranges[i - 1], int(i == 0)) for i, r in enumerate(ranges)]
        heads = F.broadcast(spark.createDataFrame(heads, "head long, before int, turn int"))  # one row for each range
        d = d.join(heads, d["doc_id"].eqNullSafe(heads["head"]), "left")
        own = F.struct(F.col("range"), F.lit(0).alias("turn"), F.lit(True).alias("real"))
        copy = F.struct(F.col("before").alias("range"), F.col("turn"), F.lit(False).alias("real"))
        d = d.select("doc_id", "text", F.explode(F.when(F.col("before").isNull(), F.array(own)).otherwise(F.array(own, copy))).alias("at")).select("doc_id", "text", "at.*")
    else:
        d = d.select("doc_id", "text", "range", F.lit(0).alias("turn"), F.lit(True).alias("real"))
    dealt = d.repartitionById(max(1, len(ends) + 1), F.col("range"))
    # copies come after the rows of their range, whatever their text
    order = W.partitionBy("range").orderBy("turn", F.col("doc_id").asc_nulls_first(), F.col("real").desc(), "text")
    n, half = F.length("text"), (F.length("text") / 2).cast("int")
    edited = F.concat(F.substring("text", F.lit(1), n - half), F.substring(F.coalesce("following", F.lit("")), F.lit(1), half))
    rows = dealt.withColumn("following", F.lead("text").over(order)).withColumn("edited", F.when(F.col("real"), edited))
    rows = rows.select("range", "turn", "real", "doc_id", "text", n.cast("long").alias("n_chars"), F.sha2(F.col("edited").cast("binary"), 256).alias("edited_sha256"), samples(F.col("text"), width).alias("own"), F.when(F.col("real"), samples(F.col("edited"), width)).alias("changed"))
    rows = rows.withColumn("after", F.lead("own").over(order)).where("real")
    return rows.select("doc_id", "n_chars", "edited_sha256", as_string(F.col("own")).alias("fingerprint"), as_string(F.col("changed")).alias("edited_fingerprint"), likeness(F.col("own"), F.col("changed")).alias("near_edited"), likeness(F.col("own"), F.col("after")).alias("near_next"))
