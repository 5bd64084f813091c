"""Benchmark decontamination: which documents contain a test item.

An item is contained if at least `percent` / 100 of its distinct k-word shingles are shingles of the document.
Words are runs of letters and digits (those of Unicode) in lower case, so case, punctuation, quotes, dashes and
blanks of any kind don't hide an item.

Documents are partitioned by the size of their shingle set (powers of two). Each partition has its own
one-permutation MinHash with bins in proportion to that size, so a long document doesn't drown a short item:
a document keeps the least hash of each bin, an item has one sketch a partition, and a bin with equal
values makes a candidate. With `load` shingles a bin, each shared shingle survives with chance
(1 - exp(-load)) / load; items with so few shingles that all could be lost (under `sure` shared ones) are sought
by all their shingles, which is the same search with a bin for each. Candidates are verified on full sets.

Items are dealt in blocks of at most `block_shingles` shingles; a block is what each task holds. Null or wordless
texts contain nothing and are contained in nothing; items of fewer than k words are one shingle of all their
words, sought among runs of so many words. Repeated rows give repeated pairs. Other columns are ignored (or handed on by
`decontaminated`, which keeps null and empty texts), whatever their names. Without documents or without items nothing is found.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import textvec as V
from .runtime import pick, serve


_SEPARATORS = re.compile(r"[\W_]+")


def _words(text: str | None) -> np.ndarray:
    if not text:
        return np.empty(0, dtype=np.uint64)
    # The kernel takes every byte beyond ASCII for a part of a word: what isn't a letter or digit there goes first.
    lower = text.lower()
    plain = lower if lower.isascii() else _SEPARATORS.sub(" ", lower)
    return V.words_of(plain.encode("utf-8", "surrogatepass"), alnum_only=True)


def _bins(size_class: int, load: float) -> int:
    return max(16, int(2**size_class / load))


def _sketch(items: np.ndarray, bins: int) -> np.ndarray:
    """Least hash of each bin that has one, with the bin in its place value; sorted."""
    h = V.mix(items)
    where = (h >> np.uint64(32)) * np.uint64(bins) >> np.uint64(32)
    order = np.lexsort((items, where))
    where = where[order]
    first = np.flatnonzero(np.concatenate([[True], where[1:] != where[:-1]]))
    return np.sort(items[order][first])


class _Items:
    """A block of items: their shingles, and their sketches for each size class of documents."""

    def __init__(self, rows: list[tuple[int, np.ndarray, int]], percent: int, load: float, sure: int):
        self.ids = [r[0] for r in rows]
        self.sets = [r[1] for r in rows]
        self.widths = [r[2] for r in rows]
        self.need = [-(-percent * len(s) // 100) for s in self.sets]
        self.load, self.sure = load, sure
        self.short = sorted({w for w in self.widths})
        self._tables: dict[tuple[int, int], tuple[np.ndarray, np.ndarray, np.ndarray]] = {}

    def table(self, width: int, size_class: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(values, owners, is_sketch) sorted by value, for items with shingles of `width` words."""
        key = (width, size_class)
        if key not in self._tables:
            values, owners, thin = [], [], []
            for i, s in enumerate(self.sets):
                if self.widths[i] == width and len(s):
                    sketched = self.need[i] >= self.sure
                    v = _sketch(s, _bins(size_class, self.load)) if sketched else s
                    values.append(v)
                    owners.append(np.full(len(v), i))
                    thin.append(np.full(len(v), sketched))
            v = np.concatenate(values) if values else np.empty(0, dtype=np.uint64)
            order = np.argsort(v, kind="stable")
            self._tables[key] = (v[order], np.concatenate(owners)[order] if values else np.empty(0, int), np.concatenate(thin)[order] if values else np.empty(0, bool))
        return self._tables[key]

    def candidates(self, found: np.ndarray, width: int) -> np.ndarray:
        size_class = max(4, int(len(found) - 1).bit_length())
        values, owners, thin = self.table(width, size_class)
        if not len(values) or not len(found):
            return np.empty(0, dtype=int)
        kept = _sketch(found, _bins(size_class, self.load))
        at = np.minimum(np.searchsorted(kept, values), len(kept) - 1)
        hit = kept[at] == values
        at = np.minimum(np.searchsorted(found, values), len(found) - 1)
        hit = np.where(thin, hit, found[at] == values)
        return np.unique(owners[hit])

    def contained(self, text: str | None) -> list[tuple[int, int, int]]:
        """(item, shared, size) of the items that the text contains."""
        words, out = _words(text), []
        for width in self.short:
            if len(words) < width:
                continue
            found = V.shingle_set(words, width)
            for i in self.candidates(found, width):
                s = self.sets[i]
                at = np.minimum(np.searchsorted(found, s), len(found) - 1)
                shared = int((found[at] == s).sum())
                if shared >= self.need[i]:
                    out.append((self.ids[i], shared, len(s)))
        return out


def _blocks(items: DataFrame, k: int, block_shingles: int) -> Iterator[list[tuple[int, np.ndarray, int]]]:
    rows, size = [], 0
    for r in items.toLocalIterator():
        words = _words(r["text"])
        if not len(words):
            continue
        width = min(k, len(words))
        s = V.shingle_set(words, width)
        if rows and size + len(s) > block_shingles:
            yield rows
            rows, size = [], 0
        rows.append((r["item_id"], s, width))
        size += len(s)
    if rows:
        yield rows


def contaminated(docs: DataFrame, items: DataFrame, *, k: int = 5, percent: int = 80, load: float = 2.0, sure: int = 24, block_shingles: int = 500_000) -> DataFrame:
    """doc_id, item_id, shared, item_shingles of each pair of a document and an item that it contains."""
    spark = docs.sparkSession
    narrow = pick(docs, "doc_id", "text").select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).where("text IS NOT NULL")
    schema = "doc_id long, item_id long, shared int, item_shingles int"
    out = None
    sources = pick(items, "item_id", "text").where("text IS NOT NULL").select(F.col("item_id").cast("long").alias("item_id"), F.col("text").cast("string").alias("text")).orderBy("item_id")
    for rows in _blocks(sources, k, block_shingles):
        sent = spark.sparkContext.broadcast(rows)  # at most block_shingles hashes, or one longer item

        def run(batches: Iterator[pd.DataFrame], sent=sent) -> Iterator[pd.DataFrame]:
            serve("test items")
            block = _Items(sent.value, percent, load, sure)
            for b in batches:
                found = [(d, *x) for d, t in zip(b["doc_id"], b["text"], strict=True) for x in block.contained(t)]
                yield pd.DataFrame(found, columns=["doc_id", "item_id", "shared", "item_shingles"])

        part = narrow.mapInPandas(run, schema)
        out = part if out is None else out.unionByName(part)
    return out if out is not None else spark.createDataFrame([], schema)


def _clean_udf(sent, percent: int, load: float, sure: int):
    @F.pandas_udf("boolean")
    def clean(batches: Iterator[pd.Series]) -> Iterator[pd.Series]:
        serve("test items")
        block = _Items(sent.value, percent, load, sure)
        for texts in batches:
            yield pd.Series([not block.contained(t) for t in texts], dtype=bool)

    return clean


def decontaminated(docs: DataFrame, items: DataFrame, *, k: int = 5, percent: int = 80, load: float = 2.0, sure: int = 24, block_shingles: int = 500_000) -> DataFrame:
    """The rows of docs that contain no item, judged row by row where they lie, with all their columns."""
    out = docs
    sources = pick(items, "item_id", "text").where("text IS NOT NULL").select(F.col("item_id").cast("long").alias("item_id"), F.col("text").cast("string").alias("text")).orderBy("item_id")
    for rows in _blocks(sources, k, block_shingles):
        sent = docs.sparkSession.sparkContext.broadcast(rows)  # at most block_shingles hashes, or one longer item

        out = out.where(_clean_udf(sent, percent, load, sure)(F.col("`text`").cast("string")))
    return out
