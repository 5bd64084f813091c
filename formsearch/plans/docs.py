"""The rival: form results materialised as documents with a text index."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.text import TOKENS, row_text
from .invert import BindingTable, pcol


def binding_key(order: list[str]):
    return F.to_json(F.struct(*[F.coalesce(F.col(pcol(p)).cast("string"), F.lit("*")).alias(p) for p in order])) if order else F.lit("{}")


def _rows(form_id: str, bts: list[BindingTable], order: list[str]) -> DataFrame:
    """form_id, binding, text: the rows' words by binding. Queries must share their parameters."""
    parts = [bt.df.select(F.lit(form_id).alias("form_id"), binding_key(order).alias("binding"), row_text(bt.df, bt.searched()).alias("text")) for bt in bts]
    return reduce(DataFrame.unionByName, parts)


def build_docs(form_id: str, bts: list[BindingTable], order: list[str]) -> DataFrame:
    """form_id, binding, doc (distinct words): one document a binding. The words are made distinct before they meet."""
    words = _rows(form_id, bts, order).select("form_id", "binding", F.explode(F.array_distinct(F.split("text", TOKENS))).alias("term")).where("term <> ''").distinct()
    return words.groupBy("form_id", "binding").agg(F.array_sort(F.collect_list("term")).alias("doc"))


def virtual_postings(form_id: str, bts: list[BindingTable], order: list[str]) -> DataFrame:
    """term, form_id, binding: the index without keeping documents."""
    return _rows(form_id, bts, order).select(F.explode(F.array_distinct(F.split("text", TOKENS))).alias("term"), "form_id", "binding").where("term <> ''").distinct()


def postings_of(docs: DataFrame) -> DataFrame:
    return docs.select(F.explode("doc").alias("term"), "form_id", "binding")


def search_docs(docs: DataFrame, words: list[str]) -> DataFrame:
    """Documents that hold all words."""
    cond = reduce(lambda a, b: a & b, [F.array_contains("doc", w.lower()) for w in words])
    return docs.where(cond).select("form_id", "binding")


def search_postings(postings: DataFrame, words: list[str]) -> DataFrame:
    """The same on an index: rows of the words only, counted by document."""
    words = sorted({w.lower() for w in words})
    return postings.where(F.col("term").isin(words)).groupBy("form_id", "binding").agg(F.count_distinct("term").alias("n")).where(F.col("n") == len(words)).select("form_id", "binding")


def touched_docs(form_id: str, changed: list[BindingTable], order: list[str]) -> DataFrame:
    """form_id, binding of the documents that a change concerns. changed: the form inverted over the changed rows."""
    return _rows(form_id, changed, order).select("form_id", "binding").distinct()


def maintained(docs: DataFrame, touched: DataFrame, form_id: str, now: list[BindingTable], order: list[str]) -> DataFrame:
    """The documents after a change: those it concerns made anew from the binding tables as they are now, the others kept."""
    rows = _rows(form_id, now, order).join(touched, ["form_id", "binding"], "left_semi")
    words = rows.select("form_id", "binding", F.explode(F.array_distinct(F.split("text", TOKENS))).alias("term")).where("term <> ''").distinct()
    anew = words.groupBy("form_id", "binding").agg(F.array_sort(F.collect_list("term")).alias("doc"))
    return docs.join(touched, ["form_id", "binding"], "left_anti").unionByName(anew)
