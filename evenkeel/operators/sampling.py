"""Samples of rows and pages, taken without reading what isn't needed where the source allows it."""

from __future__ import annotations

import heapq
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.errors import AnalysisException
from pyspark.sql import Column, DataFrame, Row
from pyspark.sql import Window as W
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_type

from ..functions.keys import h32, key_of, missing, named
from ..sources.tables import with_pages


UNITS = ("row", "page", "strata")
#: Rows of a sampled page.
PAGE_ROWS = 64


def _collected(keys: DataFrame) -> list:
    """One column of a small frame, in order: executors sort, the driver merges their runs (its sort finds runs)."""
    return sorted(tuple(r[0]) if isinstance(r[0], Row) else r[0] for r in keys.sortWithinPartitions("key").collect())


def sample_keys(df: DataFrame, on: list[str], n: int, total: int | None = None, seed: int = 3, unit: str = "row", page_rows: int = PAGE_ROWS) -> tuple[list, int]:
    """About n non-null keys, sorted, from all input splits in proportion to their rows; and the number of rows.

    unit "row" draws rows in one pass over the key columns. "page" draws whole pages of the files through their extent
    map and "strata" gives each file its share of the pages: only files with a chosen page are read. Frames that
    aren't scans have no pages and fall back to rows. The sample comes to the driver: n is k times a constant, never a
    share of the data.
    """
    if unit not in UNITS:
        raise ValueError(f"unit is one of {UNITS}")
    if unit != "row" and _is_scan(df):
        extents = ExtentMap.of_table(df, page_rows)
        total = sum(e.rows for e in extents.extents)
        if total > n:
            rows = page_sample(df, on, n, page_rows, seed, extents, stratified=unit == "strata")
            return _collected(rows.where(~missing(on)).select(key_of(on).alias("key"))), total
    some = df.where(~missing(on)).select(key_of(on).alias("key"))
    total = df.count() if total is None else total
    if total > n:
        some = some.sample(min(1.0, n / max(1, total)), seed)
    return _collected(some), total


def _is_scan(df: DataFrame) -> bool:
    """Whether rows know their file: a scan, perhaps under filters and projections, that isn't streaming."""
    try:
        return not df.isStreaming and bool(df.select("_metadata.file_path").columns)
    except AnalysisException:
        return False


def hashed_sample(df: DataFrame, on: str, share: float, seed: str, row_id: list[str]) -> DataFrame:
    """Rows whose md5-based hash lies under a share of its range: the same rows on every engine and in every run."""
    return df.where(h32(F.lit(seed), *(F.col(c).cast("string") for c in row_id)) < int(share * (1 << 32))).select(on)


def stratified_sample(df: DataFrame, on: list[str], n: int, strata: Column, order: list[Column]) -> DataFrame:
    """n / strata rows from each stratum, the first by `order`; what smaller strata lack isn't made up for.

    Quotas are cut by a ranked window, which Spark limits inside each task before the shuffle.
    """
    k = max(1, df.select(strata.alias("s")).distinct().count())
    placed = df.select(*on, strata.alias("stratum"), F.row_number().over(W.partitionBy(strata).orderBy(*order)).alias("place"))
    return placed.where(F.col("place") <= max(1, n // k))


def stratum_quota(counts: dict, n: int) -> dict:
    """n shared out in proportion to the strata's rows, by largest remainders."""
    total = sum(counts.values())
    if not total:
        return dict.fromkeys(counts, 0)
    exact = {s: n * c / total for s, c in counts.items()}
    out = {s: int(x) for s, x in exact.items()}
    for s in sorted(exact, key=lambda s: (out[s] - exact[s], str(s)))[: n - sum(out.values())]:
        out[s] += 1
    return out


@dataclass(frozen=True)
class Extent:
    """A run of pages that lie together: a file, or a part of one from first_row on."""

    name: str
    first_row: int
    rows: int


class ExtentMap:
    """Pages of extents by number: a uniform page is found by position, without an index."""

    def __init__(self, extents: list[Extent], page_rows: int):
        self.extents, self.page_rows = extents, page_rows
        self.pages = np.array([-(-e.rows // page_rows) for e in extents], np.int64)
        self.ends = np.cumsum(self.pages)

    @classmethod
    def of_table(cls, df: DataFrame, page_rows: int) -> ExtentMap:
        """From counts by file: no column is read, so file footers answer. One row a file comes to the driver.

        Splits of a file change with what is read, its row ordinals don't: a file is an extent.
        """
        found = df.groupBy(F.col("_metadata.file_path").alias("f")).agg(F.count("*").alias("n")).orderBy("f").collect()
        return cls([Extent(r["f"], 0, r["n"]) for r in found], page_rows)

    @property
    def total(self) -> int:
        return int(self.ends[-1]) if len(self.ends) else 0

    def place(self, number: int) -> tuple[int, int]:
        """(extent, page in it) of a page number."""
        e = int(np.searchsorted(self.ends, number, side="right"))
        return e, number - int(self.ends[e] - self.pages[e])

    def rows_on(self, number: int) -> int:
        e, p = self.place(number)
        return min(self.page_rows, self.extents[e].rows - p * self.page_rows)

    def random_pages(self, m: int, seed: int) -> list[int]:
        return np.random.default_rng(seed).integers(0, max(1, self.total), m).tolist() if self.total else []

    def accept_pages(self, pages: list[int], seed: int) -> list[int]:
        """Keeps a page with probability rows / page_rows, so that rows are equally likely on unequal pages."""
        u = np.random.default_rng(seed).random(len(pages))
        return [p for p, x in zip(pages, u.tolist(), strict=True) if x < self.rows_on(p) / self.page_rows]

    def random_rows(self, m: int, seed: int) -> list[tuple[str, int]]:
        """(extent, row ordinal) of m equally likely rows."""
        rng, out = np.random.default_rng(seed), []
        while self.total and len(out) < m:
            for p in self.accept_pages(rng.integers(0, self.total, 2 * (m - len(out)) + 8).tolist(), int(rng.integers(1 << 31))):
                e, at = self.place(p)
                out.append((self.extents[e].name, self.extents[e].first_row + at * self.page_rows + int(rng.integers(0, self.rows_on(p)))))
        return out[:m]

    def io_cost(self, m: int, by_page: bool = False) -> float:
        """Page reads for m sampled rows: 1 / fill for each row, or one for each page of rows."""
        fill = sum(e.rows for e in self.extents) / max(1, self.total * self.page_rows)
        return m / max(fill, 1e-9) / (self.page_rows * fill if by_page else 1)


def page_sample(df: DataFrame, on: list[str], n_rows: int, page_rows: int, seed: int = 5, extents: ExtentMap | None = None, stratified: bool = False) -> DataFrame:
    """All rows of randomly chosen pages of a file scan: file, page, row and the keys.

    Pages are drawn without repeats, over all extents or, stratified, each extent its share by rows. Only files that
    hold a chosen page are scanned; in those, rows are told by their ordinals.
    """
    pages = extents or ExtentMap.of_table(df, page_rows)
    wanted = -(-n_rows // page_rows)
    rng = np.random.default_rng(seed)
    chosen: list[int] = []
    if stratified:
        quota = stratum_quota({i: e.rows for i, e in enumerate(pages.extents)}, wanted)
        for i, m in quota.items():
            begin, have = int(pages.ends[i] - pages.pages[i]), int(pages.pages[i])
            chosen += (begin + rng.choice(have, min(m, have), replace=False)).tolist()
    elif pages.total:
        chosen = rng.choice(pages.total, min(wanted, pages.total), replace=False).tolist()
    rows = [(pages.extents[e].name, pages.extents[e].first_row // page_rows + p) for e, p in map(pages.place, sorted(chosen))]
    return _rows_at(df, on, rows, "page", page_rows).select("file", "page", "row", *(named(c) for c in on))


def row_sample(df: DataFrame, on: list[str], m: int, seed: int = 5, page_rows: int = PAGE_ROWS) -> DataFrame:
    """About m equally likely rows of a file scan, drawn as (page, place on it) and read by their ordinals.

    Draws that fall on one row are one row.
    """
    rows = sorted(set(ExtentMap.of_table(df, page_rows).random_rows(m, seed)))
    return _rows_at(df, on, rows, "row", page_rows).select("file", "row", *(named(c) for c in on))


def _rows_at(df: DataFrame, on: list[str], wanted: list[tuple[str, int]], what: str, page_rows: int) -> DataFrame:
    """The rows of a scan whose (file, page) or (file, row) is wanted: as many broadcast rows as were drawn."""
    files = sorted({f for f, _ in wanted})
    names = df.sparkSession.createDataFrame(wanted, f"file string, {what} long")
    scan = with_pages(df.where(F.col("_metadata.file_path").isin(files)).select(*(named(c) for c in on), "_metadata"), page_rows)
    return scan.join(F.broadcast(names), ["file", what])


def page_correlation(df: DataFrame, on: str, page_rows: int) -> DataFrame:
    """Mean share of distinct keys on a page: near 1 a page is as good as a random sample of its rows."""
    by_page = with_pages(df.select(on, "_metadata"), page_rows).groupBy("file", "page").agg((F.countDistinct(on) / F.count("*")).alias("share"))
    return by_page.agg(F.round(F.avg("share"), 6).alias("distinct_share"), F.count("*").alias("pages"))


def presorted(df: DataFrame, on: str) -> list[list]:
    """Each task's keys, sorted by the task itself; for merging at the coordinator."""
    kind = df.schema[on].dataType
    arrow = to_arrow_type(kind)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        keys = pa.chunked_array([b.column(0).cast(arrow) for b in batches], arrow).combine_chunks()
        yield pa.RecordBatch.from_arrays([pa.array([keys.take(pc.array_sort_indices(keys)).to_pylist()], pa.list_(arrow))], names=["keys"])

    return [r["keys"] for r in df.select(on).mapInArrow(run, f"keys array<{kind.simpleString()}>").collect()]


def merge_sorted_samples(parts: list[list]) -> list:
    return list(heapq.merge(*parts))


def repeated_samples(sample: DataFrame, on: str) -> DataFrame:
    """How many samples repeat a value met before."""
    return sample.agg(F.count(on).alias("samples"), F.countDistinct(on).alias("values")).select("samples", "values", (F.col("samples") - F.col("values")).alias("repeats"))

