"""Many tasks on one reading of each form: how many bindings answer each task, and the form's size, from the same rows.

The words of all tasks are sought together, each as one bit. Forms that select and project the same joined rows share them: the join is
made once, with the words of every searched column as bits found below it, and written. Each form then groups these rows by its own
parameters. The words of the parameters themselves are read once a binding, not once a row.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.text import bits
from ..ir import Filter, Join, Node, Project, Rel
from ..safety import split_equality
from ..sources.shared import written
from ..sources.tables import Tables
from .invert import BindingTable, pcol
from .pushed import _Marked, _named, places, pushable
from .wildcard import flat, meet

Plain = tuple[Node, list[tuple[str, str]], tuple]


def plain(node: Node) -> Plain | None:
    """(rows, (term, parameter) pairs, expressions) of a query that projects rows selected by equalities alone; None for others."""
    if isinstance(node, Project) and not node.distinct and isinstance(node.child, Filter):
        hits = [split_equality(c) for c in node.child.conditions]
        base = node.child.child
        if all(hits) and pushable(base) and not base.params():
            return base, hits, node.exprs
    return None


def _or(columns: list[Column]) -> Column:
    return reduce(lambda a, b: a.bitwiseOR(b), columns, F.lit(0).cast("bigint"))


class SharedRows:
    """The rows that plain queries select from, with their terms as _t<k> and the words of each searched expression as bits."""

    def __init__(self, queries: list[Plain], tables: Tables, words: list[str], mode: str):
        base = queries[0][0]
        cols, _ = places(base)
        shown = sorted({e for _, _, exprs in queries for _, e in exprs})
        self.terms = {t: f"_t{k}" for k, t in enumerate(sorted({t for _, hits, _ in queries for t, _ in hits}))}
        self.words = {e: f"_kw{cols[e][0]}_{cols[e][1]}" if e in cols else f"_own{k}" for k, e in enumerate(shown)}
        need: dict[int, list[str]] = {}
        for i, c in sorted({cols[e] for e in shown if e in cols}):
            need.setdefault(i, []).append(c)

        def mark(i: int, n: Rel, df: DataFrame) -> DataFrame | None:
            return _named(n, df, *[bits(df, [c], words, mode).alias(f"_kw{i}_{c}") for c in need[i]]) if i in need else None

        df = _Marked(tables, {}, mark).run(base).df
        own = [e for e in shown if e not in cols]
        df = df.select("*", *[F.expr(e).alias(f"_x{k}") for k, e in enumerate(own)])
        computed = [bits(df, [f"_x{k}"], words, mode).alias(self.words[e]) for k, e in enumerate(own)]
        kept = sorted({self.words[e] for e in shown if e in cols})
        self.df = df.select(*[F.expr(t).alias(c) for t, c in self.terms.items()], *kept, *computed)
        if len(queries) > 1 and isinstance(base, Join):
            self.df = written(self.df, "rows")

    def of(self, queries: dict[str, Plain]) -> DataFrame:
        """p__ columns of queries that bind the same terms, and the words of each query's rows under its name."""
        hits = next(iter(queries.values()))[1]
        df, first = self.df, {}
        for term, p in hits:
            if p in first:  # equated to several attributes: all must agree
                df = df.where(F.col(self.terms[term]) == F.col(first[p]))
            else:
                first[p] = self.terms[term]
        df = df.dropna(subset=list(first.values()))
        shown = {f: sorted({self.words[e] for _, e in exprs}) for f, (_, _, exprs) in queries.items()}
        return df.select(*[F.col(c).alias(pcol(p)) for p, c in first.items()], *[_or([F.col(c) for c in own]).alias(f) for f, own in shown.items()])


def rows_of(form_id: str, bt: BindingTable, words: list[str], mode: str) -> DataFrame:
    """The same of any query, from the text of its rows."""
    return bt.df.select(*bt.pcols(), bits(bt.df, bt.attrs, words, mode).alias(form_id))


def grouped(rows: DataFrame, params: list[str], words: list[str], mode: str) -> DataFrame:
    """One row a binding: p__ columns, for each form the words of its rows and of the parameters, and n, the number of rows."""
    names = [pcol(p) for p in params]
    forms = [c for c in rows.columns if c not in names]
    per = rows.groupBy(*names).agg(*[F.bit_or(f).alias(f) for f in forms], F.count("*").alias("n"))
    own = bits(per, names, words, mode)
    return per.select(*names, *[_or([F.coalesce(f, F.lit(0).cast("bigint")), own]).alias(f) for f in forms], "n")


def need_of(own: list[str], words: list[str]) -> int:
    return sum(1 << words.index(w) for w in set(own))


def _whole(names: list[str]) -> Column:
    return reduce(lambda a, b: a & b, [F.col(c).isNotNull() for c in names], F.lit(True))


Asked = dict[str, dict[str, list[str]]]  # form -> task -> words that the form doesn't show itself
Counted = tuple[float, dict[str, dict[str, int]]]


def query_major_counts(per: DataFrame, params: list[str], words: list[str], asked: Asked, cap: int) -> Counted:
    """Mean rows a binding, and for each form and task the number of bindings (up to cap) that have all its words: one row comes back."""
    whole = _whole([pcol(p) for p in params])
    pairs = [(f, task, need_of(own, words)) for f, tasks in asked.items() for task, own in tasks.items()]
    each = [F.coalesce(F.sum(F.when(whole & (F.col(f).bitwiseAND(F.lit(need)) == need), 1).otherwise(0)), F.lit(0)).alias(f"_{i}") for i, (f, _, need) in enumerate(pairs)]
    row = per.agg(F.avg("n").alias("size"), *each).first()
    out: dict[str, dict[str, int]] = {f: {} for f in asked}
    for i, (f, task, _) in enumerate(pairs):
        out[f][task] = min(row[f"_{i}"], cap)
    return float(row["size"] or 0.0), out


def keyword_major_counts(per: DataFrame, params: list[str], words: list[str], asked: Asked, cap: int) -> Counted:
    """The same by each word's own bindings, met word by word."""
    kept, order = written(per, "bindings"), sorted(params)
    names = [pcol(p) for p in order]
    rows = kept.where(_whole(names))
    counted: dict[str, dict[str, int]] = {}
    for f, tasks in asked.items():
        out = None
        for task, own in tasks.items():
            result = None
            for w in own:
                found = rows.where(F.col(f).bitwiseAND(F.lit(need_of([w], words))) != 0)
                now = {0: found.select(*[F.col(c).cast("string").alias(c) for c in names])}
                result = now if result is None else meet(result, now, order)
            one = flat(result).select(F.lit(task).alias("task")).limit(cap)
            out = one if out is None else out.unionByName(one)
        got = {r["task"]: r["n"] for r in out.groupBy("task").agg(F.count("*").alias("n")).collect()}  # one row a task
        counted[f] = {task: got.get(task, 0) for task in tasks}
    return float(kept.agg(F.avg("n")).first()[0] or 0.0), counted


COUNTS = {"query_major": query_major_counts, "keyword_major": keyword_major_counts}
