"""The merged text index over all tables, the term directory, and pruning with it."""

from __future__ import annotations

from collections.abc import Iterable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.text import TOKENS, text_of
from ..ir import Agg, Filter, Form, Join, Node, Opaque, Project, Rel, SetOp, WindowFn
from ..sources.tables import SCHEMAS, Tables
from .invert import branches

Located = dict[str, set[str]]


def postings(tables: Tables, names: Iterable[str]) -> DataFrame:
    """relation, column, term, row_key (the declared key as text, else null), one row a term and row."""
    out = None
    for name in names:
        df, key = tables[name], SCHEMAS[name][1]
        cells = F.array(*[F.struct(F.lit(c).alias("column"), text_of(df, c).alias("text")) for c in SCHEMAS[name][0]])
        row_key = F.concat_ws("|", *[F.col(k).cast("string") for k in key]) if key else F.lit(None).cast("string")
        one = df.select(row_key.alias("row_key"), F.explode(cells).alias("cell")).where("cell.text IS NOT NULL")
        one = one.select(F.lit(name).alias("relation"), "cell.column", "row_key", F.explode(F.array_distinct(F.split(F.lower("cell.text"), TOKENS))).alias("term")).where("term <> ''")
        out = one if out is None else out.unionByName(one)
    return out.select("relation", "column", "term", "row_key")


#: Cells of more bytes are texts, which seldom repeat: their words are taken row by row, and the text is never shuffled.
SHORT = 64


def cells(df: DataFrame, table: str) -> DataFrame:
    """column, text, times: the cells that have text, equal short ones as one with their number."""
    names = SCHEMAS[table][0]
    pairs = lambda cols: df.select(F.explode(F.array(*[F.struct(F.lit(c).alias("column"), text_of(df, c).alias("text")) for c in cols])).alias("c")).select("c.*")
    short = pairs(names).where(F.octet_length("text") <= SHORT).groupBy("column", "text").agg(F.count("*").alias("times"))
    texts = [c for c in names if df.schema[c].dataType.simpleString() == "string"]
    return short.unionByName(pairs(texts).where(F.octet_length("text") > SHORT).withColumn("times", F.lit(1).cast("bigint"))) if texts else short


def term_directory(tables: Tables, names: Iterable[str]) -> DataFrame:
    """term, relation, column, row_freq: what pruning and word statistics need, a small part of the postings."""
    out = None
    for name in names:
        one = cells(tables[name], name).select(F.explode(F.array_distinct(F.split(F.lower("text"), TOKENS))).alias("term"), F.lit(name).alias("relation"), "column", "times").where("term <> ''")
        out = one if out is None else out.unionByName(one)
    return out.groupBy("term", "relation", "column").agg(F.sum("times").alias("row_freq"))


class TermDirectory:
    """A directory kept for many searches: written clustered by term, so that a lookup reads few row groups.
    relations: those it covers. Of others it says nothing, so nothing is pruned by them."""

    def __init__(self, df: DataFrame, relations: Iterable[str]):
        self.df, self.relations = df, set(relations)

    @staticmethod
    def build(tables: Tables, names: Iterable[str], path: str) -> TermDirectory:
        names = list(names)
        term_directory(tables, names).repartitionByRange("term").sortWithinPartitions("term").write.mode("overwrite").parquet(path)
        return TermDirectory(tables.spark.read.parquet(path), names)

    def locate(self, words: list[str], mode: str = "token") -> Located:
        """Relations that hold each word, in one pass for all words. The answer is words x relations rows."""
        tests = [(F.col("term") == w.lower()) if mode == "token" else F.contains("term", F.lit(w.lower())) for w in words]
        hits = F.array_compact(F.array(*[F.when(t, F.lit(i)) for i, t in enumerate(tests)]))
        found: Located = {w: set() for w in words}
        for r in self.df.select("relation", F.explode(hits).alias("i")).distinct().collect():
            found[words[r["i"]]].add(r["relation"])
        return found


def prunable(node: Node) -> bool:
    """Its words all come from base tables: no computed columns, whose text stands in no index."""
    if isinstance(node, (Agg, WindowFn, Opaque)):
        return False
    if isinstance(node, Project) and any(n != e and not e.isidentifier() for n, e in node.exprs):
        return False
    if isinstance(node, Filter) and any("(" in c for c in node.conditions):
        return False
    return all(prunable(c) for c in node.children())


def relations_of(node: Node) -> set[str]:
    if isinstance(node, Rel):
        return {node.table}
    out = set()
    for c in node.children():
        if not (isinstance(node, Join) and node.kind in ("anti", "not_in") and c is node.right) and not (isinstance(node, SetOp) and node.kind == "except" and c is node.right):
            out |= relations_of(c)
    return out


def live_words(node: Node, located: Located, words: list[str], covered: set[str]) -> list[str]:
    """The words that rows of a query can have: all of them, unless its words are all in relations that the directory covers."""
    here = relations_of(node)
    if not prunable(node) or not here <= covered:
        return list(words)
    return [w for w in words if located[w] & here]


def keep_form(form: Form, located: Located, words: list[str], covered: set[str]) -> bool:
    """False if there is a word that no query of the form can show."""
    live = {w for q in form.queries for b in branches(q) for w in live_words(b, located, words, covered)}
    return live >= set(words)


def prune_forms(forms: list[Form], located: Located, words: list[str], covered: set[str]) -> list[Form]:
    return [f for f in forms if keep_form(f, located, words, covered)]


def prune_branches(form: Form, located: Located, words: list[str], covered: set[str]) -> list[tuple[int, str]]:
    """(branch number, word) pairs that can't match: their branch needs no plan for the word."""
    parts = [b for q in form.queries for b in branches(q)]
    return [(i, w) for i, b in enumerate(parts) for w in words if w not in live_words(b, located, words, covered)]


def prune_catalog(form_relations: DataFrame, directory: DataFrame, words: list[str], mode: str = "token") -> DataFrame:
    """The same for catalogs too large for the driver. form_relations: form_id, relation. Forms that keep every word."""
    tests = F.array_compact(F.array(*[F.when((F.col("term") == w.lower()) if mode == "token" else F.contains("term", F.lit(w.lower())), F.lit(w)) for w in words]))
    holders = directory.select("relation", F.explode(tests).alias("word")).distinct()
    return form_relations.join(holders, "relation").groupBy("form_id").agg(F.count_distinct("word").alias("n")).where(F.col("n") == len(words)).select("form_id")
