"""Combining words over the queries of a form: keyword-major and query-major.

Both return bindings as shapes (see wildcard.py). Keyword-major takes each word's bindings over all queries and meets
them word by word. Query-major reads each query once, with the words of its bindings as bits, and folds the
queries: old rows, new rows, and compatible pairs with their bits or-ed.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .invert import BindingTable, pcol
from .keyword import hits, with_bits
from .wildcard import Shapes, flat, join_bits, join_bits_tolerant, meet, merged, shaped


def mask_of(bt: BindingTable, order: list[str]) -> int:
    return sum(1 << i for i, p in enumerate(order) if p not in bt.params)


def _widened(df: DataFrame, bt: BindingTable, order: list[str]) -> DataFrame:
    return df.select(*[(F.col(pcol(p)) if p in bt.params else F.lit(None)).cast("string").alias(pcol(p)) for p in order], *[c for c in df.columns if c == "kw_bits"])


def keyword_bindings(tables: list[BindingTable], word: str, order: list[str], *, plan: str = "direct", mode: str = "token", live: list[list[str]] | None = None, index=None) -> Shapes:
    """Bindings over all queries that show one word. live: the words that each query can have at all."""
    out: dict[int, list[DataFrame]] = {}
    for i, bt in enumerate(tables):
        if live is None or word in live[i]:
            out.setdefault(mask_of(bt, order), []).append(_widened(hits(bt, word, plan=plan, mode=mode, index=index), bt, order))
    return {m: reduce(DataFrame.unionByName, x).distinct() for m, x in out.items()}


def keyword_major(tables: list[BindingTable], words: list[str], order: list[str], *, plan: str = "direct", mode: str = "token", stage=None, live: list[list[str]] | None = None, index=None) -> Shapes:
    """Words in turn. stage: a function that materialises a DataFrame; without it the plan stays one piece."""
    result: Shapes | None = None
    for w in words:
        now = keyword_bindings(tables, w, order, plan=plan, mode=mode, live=live, index=index)
        result = now if result is None else meet(result, now, order)
        if stage is not None:
            result = {m: stage(df) for m, df in result.items()}
    return result or {}


def query_bits(bt: BindingTable, words: list[str], order: list[str], *, mode: str = "token", plan: str = "pushed", index=None) -> DataFrame:
    return _widened(with_bits(bt, words, mode=mode, plan=plan, index=index), bt, order)


def _hopeful(shapes: Shapes, missing: int) -> Shapes:
    """Rows that have all words which the queries to come can't give (`missing` as bits)."""
    if not missing:
        return shapes
    return {m: df.where(F.col("kw_bits").bitwiseAND(F.lit(missing)) == missing) for m, df in shapes.items()}


def query_major(tables: list[BindingTable], words: list[str], order: list[str], *, join: str = "shape", mode: str = "token", stage=None, plan: str = "pushed", live: list[list[str]] | None = None, index=None, min_match: int | None = None) -> Shapes:
    """Queries in turn. join: shape (equi-joins by shape) or tolerant (one null-tolerant condition). live: the words that
    each query can have at all: queries without one are left out, and after each query only rows are kept which the
    queries to come can still complete. min_match: bindings with so many of the words are answers (kw_bits stays)."""
    full = (1 << len(words)) - 1
    live = live if live is not None else [list(words)] * len(tables)
    chosen = [(bt, own) for bt, own in zip(tables, live, strict=True) if own]
    parts = [(mask_of(bt, order), query_bits(bt, words, order, mode=mode, plan=plan, index=index)) for bt, _ in chosen]
    if not parts:
        return {}
    # Words that only queries before the i-th can give.
    to_come = [sum(1 << j for j, w in enumerate(words) if any(w in own for _, own in chosen[i:])) for i in range(len(chosen) + 1)]
    prune = (lambda shapes, i: _hopeful(shapes, full & ~to_come[i])) if min_match is None else (lambda shapes, i: shapes)
    if len({m for m, _ in parts}) == 1:  # the same parameters everywhere: one union and one grouping
        mask = parts[0][0]
        result: Shapes = merged({mask: reduce(DataFrame.unionByName, [df for _, df in parts])})
    else:
        result = prune({parts[0][0]: parts[0][1]}, 1)
        for i, (mask, df) in enumerate(parts[1:], 2):
            if join == "tolerant":
                always = {p for j, p in enumerate(order) if not (mask | reduce(lambda x, y: x | y, result, 0)) & 1 << j}
                pairs = join_bits_tolerant(flat(result), df.withColumn("wild_mask", F.lit(mask).cast("bigint")), order, always)
                pairs = shaped(pairs, {m & mask for m in result})
            else:
                pairs = join_bits(result, {mask: df}, order)
            both: dict[int, list[DataFrame]] = {}
            for s in (prune(result, i), prune({mask: df}, i), prune(pairs, i)):
                for m, x in s.items():
                    both.setdefault(m, []).append(x)
            # One binding may come with several sets of words, each complete or not: they are or-ed, then judged.
            result = merged({m: reduce(DataFrame.unionByName, x) for m, x in both.items()})
            if stage is not None:
                result = {m: stage(x) for m, x in result.items()}
    if min_match is not None:
        return {m: df.where(F.bit_count("kw_bits") >= min_match) for m, df in result.items()}
    return {m: df.where(F.col("kw_bits") == full).drop("kw_bits") for m, df in result.items()}
