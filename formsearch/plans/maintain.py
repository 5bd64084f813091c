"""Materialised binding tables under updates: deltas where the algebra allows, touched keys for groups, else a rebuild."""

from __future__ import annotations

import re
from dataclasses import replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..ir import Agg, Filter, Join, Node, Project, Rel
from ..sources.tables import Tables
from .invert import BindingTable, Inverter, binding_table, with_empty


def kind_of(node: Node) -> str:
    """delta (select, project, inner join), touched (a grouping above such a tree), or rebuild."""
    if isinstance(node, Agg):
        return "touched" if kind_of(node.child) == "delta" else "rebuild"
    if isinstance(node, Filter) and isinstance(node.child, Agg):
        return kind_of(node.child)
    if isinstance(node, Rel):
        return "delta"
    if isinstance(node, Project) and node.distinct or isinstance(node, Join) and node.kind != "inner" or not isinstance(node, (Project, Join, Filter)):
        return "rebuild"
    return "delta" if all(kind_of(c) == "delta" for c in node.children()) else "rebuild"


def _numbered(node: Node, table: str, count: list[int]) -> Node:
    """Each use of the table gets a number, so that one can be the delta and the others old or new."""
    if isinstance(node, Rel):
        if node.table != table:
            return node
        count[0] += 1
        return replace(node, table=f"{table}__{count[0]}")
    if isinstance(node, Join):
        return replace(node, left=_numbered(node.left, table, count), right=_numbered(node.right, table, count))
    return replace(node, child=_numbered(node.child, table, count))


class Versions(Tables):
    """Tables with some versions put in their place."""

    def __init__(self, base: Tables, given: dict[str, DataFrame]):
        super().__init__(base.spark, base.sf_dir, base._known | given)


def delta_rows(node: Node, table: str, delta: DataFrame, old: DataFrame, new: DataFrame, tables: Tables) -> BindingTable:
    """Rows that the change of one table adds to a delta-kind view: for each use of the table in turn, uses before it
    see the new rows, itself the delta, uses after it the old rows."""
    count = [0]
    numbered = _numbered(node, table, count)
    out = None
    for i in range(1, count[0] + 1):
        given = {f"{table}__{j}": (new if j < i else delta if j == i else old) for j in range(1, count[0] + 1)}
        bt = binding_table(numbered, Versions(tables, given))
        out = bt if out is None else replace(out, df=out.df.unionByName(bt.df))
    if out is None:  # the query doesn't read the table
        bt = binding_table(node, tables)
        out = replace(bt, df=bt.df.limit(0))
    return out


def counted(bt: BindingTable) -> DataFrame:
    """The view as stored: its rows with their multiplicity."""
    return bt.df.groupBy(*bt.pcols(), *bt.attrs).agg(F.count("*").alias("n"))


def apply_delta(node: Node, view: DataFrame, table: str, tables: Tables, *, inserted: DataFrame | None = None, deleted: DataFrame | None = None, domains: dict[str, str] | None = None) -> tuple[DataFrame, DataFrame]:
    """(view after the change, the table after it). view is what `counted` gave. Deleted rows leave first."""
    base = tables[table]
    if deleted is not None:
        rest = base.exceptAll(deleted.select(*base.columns))
        view = _change(node, view, table, deleted.select(*base.columns), rest, base, rest, -1, tables, domains)
        base = rest
    if inserted is not None:
        grown = base.unionByName(inserted.select(*base.columns))
        view = _change(node, view, table, inserted.select(*base.columns), base, base, grown, 1, tables, domains)
        base = grown
    return view, base


def _change(node: Node, view: DataFrame, table: str, delta: DataFrame, kept: DataFrame, before: DataFrame, after: DataFrame, sign: int, tables: Tables, domains) -> DataFrame:
    kind = kind_of(node)
    if kind == "rebuild":
        return counted(binding_table(node, Versions(tables, {table: after}), domains))
    if kind == "delta":
        # For deletions the roles are mirrored: rows of the larger state less those of the smaller one.
        old, new = (before, after) if sign > 0 else (after, before)
        d = delta_rows(node, table, delta, old, new, tables)
        keys = [*d.pcols(), *d.attrs]
        signed = d.df.groupBy(*keys).agg(F.count("*").alias("n")).withColumn("n", F.col("n") * sign)
        return view.select(*keys, "n").unionByName(signed.select(*keys, "n")).groupBy(*keys).agg(F.sum("n").alias("n")).where("n > 0")
    agg = node if isinstance(node, Agg) else node.child
    own = node.params()
    bare = not agg.groups and own and all(p in (domains or {}) for p in own)  # a row for each value of the domains
    if bare and any(re.search(rf"\b{table}\b", domains[p]) for p in own):  # the domains change, too
        return counted(binding_table(node, Versions(tables, {table: after}), domains))
    old, new = (before, after) if sign > 0 else (after, before)
    d = delta_rows(agg.child, table, delta, old, new, tables)
    keys = [*agg.groups, *d.pcols()]
    touched = d.df.select(*keys).distinct()
    whole = binding_table(agg.child, Versions(tables, {table: after}))
    fresh = whole.df.join(touched, keys, "left_semi").groupBy(*keys).agg(*[F.expr(e).alias(o) for o, e in agg.aggs])
    if bare:
        fresh = with_empty(fresh, whole.df, agg.aggs, Inverter(tables, domains).bindings(d.params).join(touched, keys, "left_semi"))
    if isinstance(node, Filter):
        for c in node.conditions:
            fresh = fresh.where(F.expr(c))
    return view.join(touched, keys, "left_anti").unionByName(fresh.withColumn("n", F.lit(1).cast("bigint")).select(*view.columns))


def store_view(bt: BindingTable, name: str, buckets: int = 64) -> None:
    """Keep a binding table as a bucketed table: finding the bindings that an update touches needs no shuffle of it."""
    from ..sources.tables import write_bucketed

    write_bucketed(counted(bt), name, bt.pcols() or bt.attrs[:1], buckets)
