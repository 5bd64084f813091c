"""Words found in the base relations, below the joins of a form.

Where a query is made of selections, projections and joins, each searched column of a row is a column of one of its base rows.
So the words of a result row are the words of its base rows, and can be found there:

* *pushed*: every base row gets the words of its searched columns as bits, in one pass over the relation; the bits travel
  through the joins as one BIGINT each, and no text of a joined row is ever put together;
* *postings*: for each relation in turn, only the rows that the index names for the words are joined with the rest, with their bits.
  Or-ed by binding, the branches give what the whole join would give.

Only columns that are computed above the base rows are still read as text, after the joins.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.text import bits
from ..ir import Filter, Join, Node, Project, Rel
from ..safety import split_equality
from ..sources.tables import SCHEMAS
from .invert import BindingTable, Inverter, pcol

Place = tuple[int, str]  # number of the relation in the tree, from the left, and its column


def pushable(node: Node) -> bool:
    """Only selections, projections and joins whose rows come from rows of their inputs."""
    if isinstance(node, Rel):
        return True
    if isinstance(node, (Filter, Project)):
        return pushable(node.child)
    if isinstance(node, Join):
        return pushable(node.left) and (node.kind in ("semi", "anti", "not_in") and not node.right.params() or node.kind == "inner" and pushable(node.right))
    return False


def relations(node: Node) -> list[Rel]:
    """The relations whose rows make up a result row, from the left."""
    if isinstance(node, Rel):
        return [node]
    if isinstance(node, Join):
        return relations(node.left) + (relations(node.right) if node.kind == "inner" else [])
    return relations(node.child)


def places(node: Node, first: int = 0) -> tuple[dict[str, Place], dict[str, Place]]:
    """Where each column and each parameter of a pushable tree comes from; computed ones are left out."""
    if isinstance(node, Rel):
        return {o: (first, c) for c, o in zip(node.cols, node.columns(), strict=True)}, {}
    if isinstance(node, Join):
        cols, params = places(node.left, first)
        if node.kind == "inner":
            more, own = places(node.right, first + len(relations(node.left)))
            return cols | more, own | params
        return cols, params
    cols, params = places(node.child, first)
    if isinstance(node, Filter):
        for c in node.conditions:
            hit = split_equality(c)
            if hit and hit[1] not in params and hit[0] in cols:
                params[hit[1]] = cols[hit[0]]
        return cols, params
    return {o: cols[e] for o, e in node.exprs if e in cols}, params


class _Marked(Inverter):
    """Inversion that carries a column _kw<i> from relation i to the top. mark(i, relation, table) adds it."""

    def __init__(self, tables, domains, mark):
        super().__init__(tables, domains)
        self.mark, self.seen = mark, 0

    def _rel(self, n: Rel) -> BindingTable:
        t = super()._rel(n)
        df = self.mark(self.seen, n, self.tables[n.table])
        self.seen += 1
        return t if df is None else BindingTable(df, [], t.attrs, t.source)

    def _project(self, n: Project) -> BindingTable:
        t = self.run(n.child)  # distinct rows have the same words as all rows
        carried = [c for c in t.df.columns if c.startswith("_kw")]
        df = t.df.select(*[F.expr(e).alias(o) for o, e in n.exprs], *t.pcols(), *carried)
        source = {o: t.source.get(e, "computed") for o, e in n.exprs} | {pcol(p): t.source[pcol(p)] for p in t.params}
        return BindingTable(df, t.params, n.columns(), source, t.wild)

    def _reduced(self, n: Join, left: BindingTable) -> BindingTable:
        right = Inverter(self.tables, self.domains).run(n.right)
        on = [F.col(a) == F.col(b) for a, b in n.on] + ([F.expr(n.extra)] if n.extra else [])
        if n.kind == "not_in":
            return super()._reduced_by(n, left, right)
        keys = right.df if n.extra else right.df.select(*[b for _, b in n.on])
        how = "left_semi" if n.kind == "semi" else "left_anti"
        return BindingTable(left.df.join(keys, reduce(lambda a, b: a & b, on), how), left.params, left.attrs, left.source)


def _named(n: Rel, df: DataFrame, *more) -> DataFrame:
    return df.select(*[F.col(c).alias(o) for c, o in zip(n.cols, n.columns(), strict=True)], *more)


def _searched(bt: BindingTable, node: Node, with_params: bool) -> tuple[dict[int, list[str]], list[str]]:
    """Searched base columns by relation, and searched columns that are computed above them."""
    cols, params = places(node)
    of = {a: cols.get(a) for a in bt.attrs} | ({pcol(p): params.get(p) for p in bt.params} if with_params else {})
    base: dict[int, list[str]] = {}
    for place in of.values():
        if place is not None and place[1] not in base.setdefault(place[0], []):
            base[place[0]].append(place[1])
    return base, [c for c, place in of.items() if place is None]


def _gathered(rows: DataFrame, bt: BindingTable) -> DataFrame:
    """One row a binding with its bits; null parameters are no binding."""
    rows = rows.where("b <> 0")
    rows = rows.dropna(subset=bt.pcols()) if bt.params else rows
    return rows.groupBy(*bt.pcols()).agg(F.bit_or("b").alias("kw_bits")).where("kw_bits IS NOT NULL")


def pushed_bits(bt: BindingTable, words: list[str], *, mode: str = "token", with_params: bool = True) -> DataFrame:
    """p__ columns and kw_bits: words found in one pass over each relation, bits carried through the joins."""
    node, tables, domains = bt.origin
    base, computed = _searched(bt, node, with_params)

    def mark(i: int, n: Rel, df: DataFrame) -> DataFrame | None:
        return _named(n, df, bits(df, base[i], words, mode).alias(f"_kw{i}")) if i in base else None

    df = _Marked(tables, domains, mark).run(node).df
    found = [F.col(f"_kw{i}") for i in sorted(base)] + ([bits(df, computed, words, mode)] if computed else [])
    return _gathered(df.select(*bt.pcols(), reduce(lambda a, b: a.bitwiseOR(b), found).alias("b")), bt)


def postings_bits(bt: BindingTable, words: list[str], index, *, mode: str = "token", with_params: bool = True) -> DataFrame:
    """The same, from the rows that the index (plans/store.py) names for the words: one branch a relation with hits. Relations that the
    directory has without any of the words need no postings."""
    node, tables, domains = bt.origin
    base, computed = _searched(bt, node, with_params)
    branches = []
    holders = set().union(*index.locate(words, mode).values()) | set(SCHEMAS) - set(index.relations)
    for i, n in enumerate(relations(node)):
        if i not in base or n.table not in holders:
            continue
        rows = index.marked(n.table, tables[n.table], base[i], words, mode)
        if rows is None:
            continue

        def mark(j: int, m: Rel, df: DataFrame, i=i, rows=rows) -> DataFrame | None:
            return _named(m, rows, F.col("_bits").alias(f"_kw{j}")) if j == i else None

        df = _Marked(tables, domains, mark).run(node).df
        branches.append(df.select(*bt.pcols(), F.col(f"_kw{i}").alias("b")))
    if computed:
        df = _Marked(tables, domains, lambda *_: None).run(node).df
        branches.append(df.select(*bt.pcols(), bits(df, computed, words, mode).alias("b")))
    if not branches:  # no relation has any of the words
        branches = [bt.df.where(F.lit(False)).select(*bt.pcols(), F.lit(0).cast("bigint").alias("b"))]
    return _gathered(reduce(DataFrame.unionByName, branches), bt)
