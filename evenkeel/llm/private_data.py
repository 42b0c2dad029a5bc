"""Personal data: fixed patterns, and terms that reveal the entities those patterns find.

Sanitisation by information content: an entity (a normalised value of a base span) has the content log2(N / n_c) over N
documents; a term t near it reveals PMI = log2(N n_tc / (n_t n_c)) of that. A term is disclosing if it reveals at least
`share` of the content and was seen with the entity in `support` documents, or in all of them if the entity has fewer;
copies count as documents. It is marked wherever it stands outside base spans, in every document and near whatever entity. Terms that
reveal all of an entity are removed, the others are generalised to their kind.

Counts are over all documents. Terms come only from the surroundings of entities; their document counts are taken in a
second pass, and the places of disclosing ones in a third, that skip words outside a fixed-size bitmap of the terms.

Defined results: null texts are empty; offsets are code points, end exclusive; rows that share a doc_id are apart.
"""

from __future__ import annotations

import hashlib
import re
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark import Broadcast
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Remembered, documents, raw, slices, whole_rows, written

# The kinds in their listed order and the patterns of the base.
KINDS = ("email", "ip", "card", "phone")
LOCAL_PART = "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-"
DOMAIN = re.compile(r"[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
# a match never starts inside a run of digits, so saying so changes nothing but the time that long runs take
IP = re.compile(r"(?<![0-9])[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++")
CARD = re.compile(r"[0-9](?:[\x20-]?[0-9])+")
PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
_NOT_DIGIT = re.compile("[^0-9]")
_MAY_SPAN = re.compile(rb"[@0-9]")
_WORD = re.compile(r"[^\x20\x09-\x0D]+")
_EDGES = ".,;:!?()[]{}\"'"
Span = tuple[int, int, int]  # start, kind's number, end


def luhn(digits: str) -> bool:
    total = 0
    for i, c in enumerate(reversed(digits)):
        x = int(c) * (1 + i % 2)
        total += x - 9 * (x > 9)
    return total % 10 == 0


def _emails(text: str) -> Iterator[tuple[int, int]]:
    """Driven by the @ signs, so that long runs of other characters are looked at once."""
    last, at = 0, text.find("@")
    while at >= 0:
        start = at
        while start > last and text[start - 1] in LOCAL_PART:
            start -= 1
        if start < at and (m := DOMAIN.match(text, at + 1)):
            yield start, m.end()
            last = m.end()
        at = text.find("@", max(at + 1, last))


def base_spans(text: str) -> list[Span]:
    found = [(s, 0, e) for s, e in _emails(text)]
    for m in IP.finditer(text):
        if all(len(p.lstrip("0")) <= 3 and int(p.lstrip("0") or 0) <= 255 for p in m[0].split(".")):
            found.append((m.start(), 1, m.end()))
    for m in CARD.finditer(text):
        if m.end() - m.start() >= 14 and 14 <= len(digits := _NOT_DIGIT.sub("", m[0])) <= 19 and luhn(digits):
            found.append((m.start(), 2, m.end()))
    if "+" in text:
        for m in PHONE.finditer(text):
            if 10 <= len(_NOT_DIGIT.sub("", m[0])) <= 15:
                found.append((m.start(), 3, m.end()))
    return sorted(found)


def entity(text: str, span: Span) -> str:
    value = text[span[0] : span[2]]
    return f"{KINDS[span[1]]}:{value.lower() if span[1] == 0 else value if span[1] == 1 else _NOT_DIGIT.sub('', value)}"


def term(word: str) -> str:
    return word.strip(_EDGES).lower()


def _hash(x: str) -> int:
    return xxhash.xxh3_64_intdigest(x.encode()) - 2**63


def outside(text: str, spans: list[Span]) -> str:
    """The text with blanks for the base spans, so that offsets stay; what is glued to a span is a word of its own."""
    out, last = [], 0
    for s, _, e in spans:
        if e > last:
            out += [text[last:s], " " * (e - max(s, last))]
            last = e
    return "".join(out) + text[last:]


def _apart(text: bytes) -> bytes:
    """What is outside base spans; a text with neither a digit nor an @ has none."""
    return outside(text.decode(), base_spans(text.decode())).encode() if _MAY_SPAN.search(text) else text


def around(text: str, span: Span, reach: int) -> list[str]:
    """Up to `reach` whole words on each side of the span, however long they are; text as outside() gives it."""
    after = [m[0] for m, _ in zip(_WORD.finditer(text, span[2]), range(reach), strict=False)]
    width = 40 * reach
    while True:  # what lies before is looked at in growing pieces
        low = max(0, span[0] - width)
        before = [m for m in _WORD.finditer(text, low, span[0]) if m.start() > low or not low or _WORD.match(text, low - 1) is None]
        if len(before) >= reach or not low:
            return [m[0] for m in before[-reach:]] + after
        width *= 4


NEAR = "row_a long, row_b long, entity long, term long"


def near_terms(d: DataFrame, reach: int = 12) -> DataFrame:
    """A row for each entity of a document and each term within `reach` words of it; one without a term for the entity itself."""

    def near(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches):
            rows = []
            for a, b, text in zip(batch.column("row_a").to_pylist(), batch.column("row_b").to_pylist(), raw(batch), strict=True):
                text = text.decode()
                spans = base_spans(text)
                rest = outside(text, spans)
                found = set()
                for span in spans:
                    name = _hash(entity(text, span))
                    found.add((a, b, name, None))
                    found |= {(a, b, name, _hash(t)) for t in map(term, around(rest, span, reach)) if len(t) > 1}
                rows += found
            columns = list(zip(*rows, strict=True)) if rows else [()] * 4
            yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in columns], names=["row_a", "row_b", "entity", "term"])

    return d.select("row_a", "row_b", "text").mapInArrow(near, NEAR)


_BITS = 1 << 23


def _bitmap(terms: DataFrame) -> Broadcast:
    """A fixed-size bitmap of the terms' hashes, for all tasks."""
    cells = terms.select(F.shiftright("term", 41).bitwiseAND(_BITS - 1).cast("int").alias("cell")).distinct()

    def gather(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bits = np.zeros(_BITS // 8, np.uint8)
        for batch in batches:
            at = batch.column("cell").to_numpy()
            np.bitwise_or.at(bits, at >> 3, (1 << (at & 7)).astype(np.uint8))
        yield pa.RecordBatch.from_arrays([pa.array([bits.tobytes()], pa.binary())], names=["bits"])

    # at most _BITS cells, gathered as one bitmap of a megabyte for each of at most 8 tasks
    bits = np.bitwise_or.reduce([np.frombuffer(bytes(r.bits), np.uint8) for r in cells.coalesce(8).mapInArrow(gather, "bits binary").collect()])
    return terms.sparkSession.sparkContext.broadcast(bits)


def _wanted(bits: np.ndarray, t: str) -> int | None:
    """The hash of a term that the bitmap may hold."""
    h = _hash(t)
    cell = h >> 41 & (_BITS - 1)
    return h if bits[cell >> 3] >> (cell & 7) & 1 else None


def _document_counts(d: DataFrame, terms: DataFrame) -> DataFrame:
    """term, n_t: in how many rows each of the terms occurs."""
    shared = _bitmap(terms)

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bits, counts, asked = shared.value, Counter(), {}

        def flush() -> pa.RecordBatch:
            out = pa.RecordBatch.from_arrays([pa.array(list(counts), pa.int64()), pa.array(list(counts.values()), pa.int64())], names=["term", "n"])
            counts.clear()
            return out

        for batch in slices(batches):
            split = [set(_apart(t).split()) for t in raw(batch)]
            if len(asked) > 400_000:
                asked.clear()
            asked |= {w: _wanted(bits, term(w.decode())) for w in set().union(*split) - asked.keys()}
            for words in split:
                found = set(map(asked.__getitem__, words))
                found.discard(None)
                counts.update(found)
            if len(counts) > 500_000:
                yield flush()
        yield flush()

    counted = d.select("text").mapInArrow(count, "term long, n long").groupBy("term").agg(F.sum("n").alias("n_t"))
    return counted.join(terms, "term", "left_semi")


HITS = "row_a long, row_b long, term long, start int, stop int, shape string"


def occurrences(d: DataFrame, terms: DataFrame) -> DataFrame:
    """Each occurrence outside base spans of the terms in any document; of other terms too, where the bitmap has them."""
    shared = _bitmap(terms)

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bits = shared.value
        asked, known = Remembered(lambda w: _wanted(bits, term(w.decode()))), Remembered(lambda w: _wanted(bits, term(w)))
        for batch in slices(batches):
            rows = []
            for a, b, text in zip(batch.column("row_a").to_pylist(), batch.column("row_b").to_pylist(), raw(batch), strict=True):
                rest = _apart(text)
                if any(asked[w] is not None for w in set(rest.split())):
                    for m in _WORD.finditer(rest.decode()):
                        if (h := known[m[0]]) is not None:
                            t = term(m[0])
                            rows.append((a, b, h, m.start(), m.end(), "NAME" if m[0][:1].isupper() else "NUMBER" if any(c.isdigit() for c in t) else "TERM"))
            columns = list(zip(*rows, strict=True)) if rows else [()] * 6
            types = [pa.int64()] * 3 + [pa.int32()] * 2 + [pa.string()]
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, types, strict=True)], names=["row_a", "row_b", "term", "start", "stop", "shape"])

    return d.select("row_a", "row_b", "text").mapInArrow(scan, HITS)


def disclosing(d: DataFrame, near: DataFrame, share: float = 0.8, support: int = 3) -> DataFrame | None:
    """entity, term, revealed (share of the entity's content); None if no term has the support."""
    rows = F.countDistinct("row_a", "row_b")
    n_c = near.groupBy("entity").agg(rows.alias("n_c"))
    pairs = near.where("term is not null").groupBy("entity", "term").agg(rows.alias("n_tc"))
    pairs = pairs.join(n_c, "entity").where(F.col("n_tc") >= F.least(F.lit(support), "n_c"))
    pairs = written(pairs)
    if pairs.isEmpty():
        return None
    total = d.count()
    n_t = _document_counts(d, pairs.select("term").distinct())
    content = F.log2(F.lit(float(total)) / F.col("n_c"))
    pmi = F.log2(F.lit(float(total)) * F.col("n_tc") / (F.col("n_t") * F.col("n_c")))
    found = pairs.join(n_t, "term").withColumn("revealed", F.when(content > 0, pmi / content))
    return found.where(F.col("revealed") >= share).select("entity", "term", "revealed")


def term_spans(docs: DataFrame, share: float = 0.8, support: int = 3) -> DataFrame | None:
    """row_a, row_b, terms (sorted array of start, stop, shape, revealed) for rows with disclosing terms."""
    d = documents(docs)
    near = written(near_terms(d))
    found = disclosing(d, near, share, support)
    if found is None or (found := written(found)).isEmpty():
        return None
    found = found.groupBy("term").agg(F.max("revealed").alias("revealed"))
    hits = occurrences(d, found).join(found, "term")
    # a set, as rows that are alike have one key
    return hits.groupBy("row_a", "row_b").agg(F.sort_array(F.collect_set(F.struct("start", "stop", "shape", "revealed"))).alias("terms"))


def _joined(d: DataFrame, terms: DataFrame | None) -> DataFrame:
    kind = "array<struct<start:int,stop:int,shape:string,revealed:double>>"
    return d.withColumn("terms", F.lit(None).cast(kind)) if terms is None else d.join(terms, ["row_a", "row_b"], "left")


def private_spans(docs: DataFrame, share: float = 0.8, support: int = 3) -> DataFrame:
    """doc_id, n_email, n_ip, n_card, n_phone, base_sha256, spans, n_terms; no text is shuffled."""

    def digest(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches):
            rows = []
            for text in raw(batch):
                spans = base_spans(text.decode())
                said = ",".join(f"{KINDS[k]}:{s}:{e}" for s, k, e in spans)
                kinds = Counter(k for _, k, _ in spans)
                rows.append((*(kinds[k] for k in range(4)), hashlib.sha256(said.encode()).hexdigest(), said))
            columns = list(zip(*rows, strict=True)) if rows else [()] * 6
            types = [pa.int64()] * 4 + [pa.string()] * 2
            yield pa.RecordBatch.from_arrays([batch.column(c) for c in ("doc_id", "row_a", "row_b")] + [pa.array(c, t) for c, t in zip(columns, types, strict=True)], names=["doc_id", "row_a", "row_b", *(f"n_{k}" for k in KINDS), "base_sha256", "base"])

    terms = term_spans(docs, share, support)
    base = documents(docs).mapInArrow(digest, "doc_id long, row_a long, row_b long, n_email long, n_ip long, n_card long, n_phone long, base_sha256 string, base string")
    rows = _joined(base, terms)
    # base spans first at equal starts, as kinds are listed and terms come last
    split = F.transform(F.filter(F.split("base", ","), lambda x: x != ""), lambda x: F.struct(F.element_at(F.split(x, ":"), 2).cast("int").alias("start"), F.lit(0).alias("late"), F.array_position(F.array(*map(F.lit, KINDS)), F.element_at(F.split(x, ":"), 1)).alias("kind"), x.alias("said")))
    more = F.transform("terms", lambda t: F.struct(t["start"].alias("start"), F.lit(1).alias("late"), F.lit(0).cast("long").alias("kind"), F.concat_ws(":", F.lit("term"), t["start"], t["stop"]).alias("said")))
    spans = F.when(F.col("terms").isNull(), F.col("base")).otherwise(F.array_join(F.transform(F.array_sort(F.concat(split, more)), lambda x: x["said"]), ","))
    return rows.select("doc_id", *(f"n_{k}" for k in KINDS), "base_sha256", spans.alias("spans"), F.coalesce(F.size("terms"), F.lit(0)).cast("long").alias("n_terms"))


def redacted(text: str, terms: list | None) -> str:
    """Base spans become [KIND]; fully disclosing terms go, others become [SHAPE]; overlapping spans become one."""
    marks = [(s, e, f"[{KINDS[k].upper()}]") for s, k, e in base_spans(text)]
    marks += [(t["start"], t["stop"], "" if t["revealed"] >= 1 else f"[{t['shape']}]") for t in terms or ()]
    out, last = [], 0
    for s, e, label in sorted(marks):
        if s >= last:
            out += [text[last:s], label]
        last = max(last, e)
    return "".join(out) + text[last:]


@whole_rows
def sanitised(docs: DataFrame, share: float = 0.8, support: int = 3) -> DataFrame:
    """docs' own columns with the sanitised text."""
    more = [c for c in docs.columns if c not in ("doc_id", "text")]

    def apply(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches):
            texts = [redacted(t.decode(), x) for t, x in zip(raw(batch), batch.column("terms").to_pylist(), strict=True)]
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(texts, pa.string()), *(batch.column(c) for c in more)], names=["doc_id", "text", *more])

    rows = _joined(documents(docs, *more), term_spans(docs, share, support))
    return rows.select("doc_id", "text", "terms", *more).mapInArrow(apply, rows.select("doc_id", "text", *more).schema)
