"""Keyword phase: from a binding table and words to the bindings whose rows show the words.

Plans for several relations and several words, all with the same answers:

direct / disjunction   one condition over all searched columns (above the join)
union                  one branch a relation, each with its condition on that relation only, so that it reaches the scan
intersect, intersect_union   hit sets of the words, intersected (each hit set distinct first)
conjunction            one pass, for binding tables with at most one row a binding
bitmap                 one pass: the words of each row as bits, or-ed per binding
pushed                 the bits are found in the base relations and travel through the joins (the default, see pushed.py)
postings               only base rows that the index names are joined (needs an index, see store.py)

The last two fall back to bitmap for queries that aren't made of selections, projections and joins.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.text import bits, matches, row_text, text_of
from ..ir import Agg, Filter, Join, Node, Project, Rel
from ..sources.tables import SCHEMAS
from .invert import BindingTable
from .pushed import postings_bits, pushable, pushed_bits

PLANS = ("intersect", "intersect_union", "conjunction", "bitmap", "pushed", "postings")


def _by_relation(bt: BindingTable, with_params: bool) -> list[list[str]]:
    groups: dict[str, list[str]] = {}
    for c in bt.searched(with_params):
        groups.setdefault(bt.source.get(c, "computed"), []).append(c)
    return list(groups.values())


def contains_any(df: DataFrame, columns: list[str], word: str, mode: str) -> Column:
    return matches(row_text(df, columns), word, mode)


def hits(bt: BindingTable, word: str, *, plan: str = "direct", mode: str = "token", with_params: bool = True, index=None) -> DataFrame:
    """Distinct bindings with a row that has the word."""
    groups = _by_relation(bt, with_params)
    if plan in ("pushed", "postings"):
        found = with_bits(bt, [word], mode=mode, with_params=with_params, plan=plan, index=index)
        return found.select(*bt.pcols()) if bt.params else found.select(F.lit(1).alias("any"))
    if plan == "direct":
        found = bt.df.where(contains_any(bt.df, bt.searched(with_params), word, mode))
    elif plan == "disjunction":
        found = bt.df.where(reduce(lambda a, b: a | b, [contains_any(bt.df, g, word, mode) for g in groups]))
    elif plan == "union":
        found = reduce(DataFrame.unionByName, [bt.df.where(contains_any(bt.df, g, word, mode)).select(*bt.pcols()) for g in groups])
    else:
        raise ValueError(plan)
    return found.select(*bt.pcols()).distinct() if bt.params else found.select(F.lit(1).alias("any")).limit(1)


def _unique_by(node: Node) -> set[str] | None:
    """Columns of which a result row has each combination of values once, as far as declared keys tell; None: unknown."""
    if isinstance(node, Rel):
        key = SCHEMAS.get(node.table, ((), ()))[1]
        names = dict(zip(node.cols, node.columns(), strict=True))
        return {names[k] for k in key} if key and all(k in names for k in key) else None
    if isinstance(node, Filter):
        return _unique_by(node.child)
    if isinstance(node, Project):
        unique, kept = _unique_by(node.child), {e: o for o, e in node.exprs}
        if unique is None or unique & {o for o, e in node.exprs if o != e}:  # a name that means another column above
            return None
        return {kept.get(c, c) for c in unique}
    if isinstance(node, Join):
        left = _unique_by(node.left)
        if node.kind in ("semi", "anti", "not_in") or left is None:
            return left
        right = _unique_by(node.right)
        if right is None or node.kind not in ("inner", "left"):
            return None
        if node.kind == "inner" and left <= {a for a, _ in node.on}:  # a row of the right meets one of the left
            return right
        return left if right <= {b for _, b in node.on} else left | right
    if isinstance(node, Agg):
        return set(node.groups)
    return None


def _fixed_by_params(node: Node) -> set[str]:
    """Columns that have one value for a binding: equated to a parameter, or joined to such a column."""
    from ..safety import split_equality

    if isinstance(node, Filter):
        return _fixed_by_params(node.child) | {hit[0] for c in node.conditions if (hit := split_equality(c))}
    if isinstance(node, Join):
        out = _fixed_by_params(node.left) | (_fixed_by_params(node.right) if node.kind == "inner" else set())
        if node.kind == "inner":
            for a, b in node.on:
                out |= {a, b} if a in out or b in out else set()
        return out
    if isinstance(node, Project):
        kept = {e: o for o, e in node.exprs}
        return {kept.get(c, c) for c in _fixed_by_params(node.child)}
    return _fixed_by_params(node.children()[0]) if node.children() else set()


def single_row(bt: BindingTable) -> bool:
    """Told from declared keys alone, without reading data: no binding has two rows."""
    if bt.origin is None:
        return False
    unique = _unique_by(bt.origin[0])
    return unique is not None and unique <= _fixed_by_params(bt.origin[0])


def at_most_one_row(bt: BindingTable) -> bool:
    """By keys where these tell, else checked on the data: no binding has two rows."""
    return single_row(bt) or bt.df.groupBy(*bt.pcols()).count().where("count > 1").isEmpty()


def with_bits(bt: BindingTable, words: list[str], *, mode: str = "token", with_params: bool = True, plan: str = "pushed", index=None) -> DataFrame:
    """p__ columns (nulls dropped) and kw_bits, one row a binding; partial aggregation leaves one row a task and binding."""
    if plan != "bitmap" and bt.origin is not None and pushable(bt.origin[0]):
        if plan == "postings":
            return postings_bits(bt, words, index, mode=mode, with_params=with_params)
        return pushed_bits(bt, words, mode=mode, with_params=with_params)
    rows = bt.df.select(*bt.pcols(), bits(bt.df, bt.searched(with_params), words, mode).alias("b")).where("b <> 0")
    rows = rows.dropna(subset=bt.pcols()) if bt.params else rows
    return rows.groupBy(*bt.pcols()).agg(F.bit_or("b").alias("kw_bits")).where("kw_bits IS NOT NULL")


def hits_all(bt: BindingTable, words: list[str], *, plan: str = "pushed", mode: str = "token", with_params: bool = True, limit: int | None = None, min_match: int | None = None, index=None) -> DataFrame:
    """Bindings whose rows together have all words (or min_match of them); with a limit the first by their values."""
    if plan in ("bitmap", "pushed", "postings") or min_match is not None:
        full = (1 << len(words)) - 1
        found = with_bits(bt, words, mode=mode, with_params=with_params, plan=plan if plan in ("bitmap", "postings") else "pushed", index=index)
        keep = F.bit_count("kw_bits") >= min_match if min_match is not None else F.col("kw_bits") == full
        out = found.where(keep)
        out = out if min_match is not None else out.drop("kw_bits")
    elif plan == "conjunction":
        if not at_most_one_row(bt):
            raise ValueError("a binding has several rows: their words must be intersected")
        text = row_text(bt.df, bt.searched(with_params))
        out = bt.df.where(reduce(lambda a, b: a & b, [matches(text, w, mode) for w in words])).select(*bt.pcols()).distinct()
    else:
        single = {"intersect": "direct", "intersect_union": "union"}[plan]
        out = reduce(DataFrame.intersect, [hits(bt, w, plan=single, mode=mode, with_params=with_params) for w in words])
    return out.orderBy(*bt.pcols()).limit(limit) if limit else out


def hits_progressive(bt: BindingTable, words: list[str], *, limit: int, start: int = 64, mode: str = "token") -> DataFrame:
    """The first `limit` bindings by their values, from growing heads of the first word's hits: each round takes twice as
    many of them and checks the other words there only."""
    first = hits(bt, words[0], mode=mode)
    take = max(start, limit)
    while True:
        some = first.orderBy(*bt.pcols()).limit(take)
        kept = BindingTable(bt.df.join(some, bt.pcols(), "left_semi"), bt.params, bt.attrs, bt.source)
        found = hits_all(kept, words, mode=mode, plan="bitmap", limit=limit)
        if found.count() >= limit or some.count() < take:
            return found
        take *= 2


def hits_indexed(bt: BindingTable, words: list[str], terms: DataFrame, *, mode: str = "token") -> DataFrame:
    """Two-step lookup: the table index over all columns first says which relations hold a term like the word at
    all; only columns of those relations are then tested."""
    out = None
    for w in words:
        cond = F.col("term") == w.lower() if mode == "token" else F.contains("term", F.lit(w.lower()))
        holders = {r["relation"] for r in terms.where(cond).select("relation").distinct().limit(100).collect()}  # relations, not rows
        columns = [c for c in bt.searched() if bt.source.get(c) in holders or bt.source.get(c) in ("computed", "domain")]
        found = bt.df.where(contains_any(bt.df, columns, w, mode)).select(*bt.pcols()).distinct()
        out = found if out is None else out.intersect(found)
    return out


def text_view(bt: BindingTable) -> DataFrame:
    """Row per column: p__ columns, column, text (unpivoted), for inspection and documents."""
    cols = bt.searched()
    pairs = F.array(*[F.struct(F.lit(c).alias("column"), text_of(bt.df, c).alias("text")) for c in cols])
    return bt.df.select(*bt.pcols(), F.explode(pairs).alias("t")).select(*bt.pcols(), "t.column", "t.text")
