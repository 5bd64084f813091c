"""What is kept beside the tables for many searches: the term directory, the postings, sizes of forms.

All of it is written once, in the shared folder or under a path of the application's choice, and read by every search:

* the directory (term, relation, column, row_freq), dealt and sorted by term, so that a lookup reads few row groups;
* postings (term, column, cell, times), one table a relation, sorted by term: the distinct cells of a column that have a word, and how
  many rows have that cell;
* sizes (form_id, text of its queries, avg_rows): computed for forms that are new or changed.

Rows are found by a join of the relation with the cells that a word has. A cell is its text, or a digest of a long one. Columns repeat
their values (dates, prices, keys of other relations), so postings of cells are a small part of what postings of rows would be.
"""

from __future__ import annotations

from collections.abc import Iterable
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.text import TOKENS, text_of
from ..ir import Form
from ..sources.shared import fresh_path
from ..sources.tables import SCHEMAS, Tables
from .postings import SHORT, Located, TermDirectory, cells
from .rank import size_stats

_OPEN: dict[tuple[str, str], Store] = {}


def cell_of(text: Column) -> Column:
    """What a cell is known by: its text, or for a long one a digest that is longer than any short text."""
    return F.when(F.octet_length(text) <= SHORT, text).otherwise(F.concat(F.sha2(text, 256), F.lit("\u0001")))


def _cells(df: DataFrame, table: str) -> DataFrame:
    """term, column, cell, times: each distinct term of each cell, of all columns that have text."""
    terms = F.explode(F.array_distinct(F.split(F.lower("text"), TOKENS))).alias("term")
    return cells(df, table).select(terms, "column", cell_of(F.col("text")).alias("cell"), "times").where("term <> ''")


class Store:
    """The stored index of one data set. Parts are built when they are first asked for."""

    def __init__(self, tables: Tables, path: str | None = None, relations: Iterable[str] | None = None):
        self.tables, self.path = tables, path or fresh_path(tables.spark, "store")
        self.relations = list(relations) if relations is not None else list(SCHEMAS)
        self._directory: TermDirectory | None = None
        self._postings: dict[str, DataFrame] = {}
        self._sizes: dict[str, float] = {}
        self._located: dict[tuple[str, str], set[str]] = {}

    @staticmethod
    def of(tables: Tables) -> Store:
        """The one store of this application for a data set that is read from its directory, and taken as unchanged meanwhile."""
        at = (tables.spark.sparkContext.applicationId, tables.sf_dir)
        if at not in _OPEN:
            _OPEN[at] = Store(Tables(tables.spark, tables.sf_dir))
        return _OPEN[at]

    # -- directory ------------------------------------------------------------------------------------
    def directory(self) -> TermDirectory:
        if self._directory is None:
            self._directory = TermDirectory.build(self.tables, self.relations, f"{self.path}/directory")
        return self._directory

    def locate(self, words: list[str], mode: str = "token") -> Located:
        """Relations that hold each word; remembered, since words come again."""
        new = [w for w in words if (w.lower(), mode) not in self._located]
        if new:
            self._located |= {(w.lower(), mode): found for w, found in self.directory().locate(new, mode).items()}
        return {w: self._located[w.lower(), mode] for w in words}

    # -- postings -------------------------------------------------------------------------------------
    def postings(self, table: str) -> DataFrame:
        if table not in self._postings:
            path = f"{self.path}/postings/{table}"
            _cells(self.tables[table], table).repartitionByRange("term").sortWithinPartitions("term").write.mode("overwrite").parquet(path)
            self._postings[table] = self.tables.spark.read.schema("term string, column string, cell string, times long").parquet(path)
        return self._postings[table]

    def marked(self, table: str, df: DataFrame, columns: list[str], words: list[str], mode: str = "token") -> DataFrame | None:
        """Rows of the relation that have a word in one of the columns, with the words as _bits; a row comes once for each such
        column. Only the words' row groups are read of the postings. None if no column has any of the words."""
        lowered = [w.lower() for w in words]
        found = [F.col("term") == w if mode == "token" else F.contains("term", F.lit(w)) for w in lowered]
        hit = self.postings(table).where(F.col("column").isin(columns)).where(F.col("term").isin(lowered) if mode == "token" else reduce(lambda a, b: a | b, found))
        bits = F.lit(0).cast("bigint")
        for i, f in enumerate(found):
            bits = bits.bitwiseOR(F.when(f, F.lit(1 << i).cast("bigint")).otherwise(F.lit(0).cast("bigint")))
        out = None
        for c in sorted(r["column"] for r in hit.select("column").distinct().collect()):  # columns, not rows
            named = hit.where(F.col("column") == c).select("cell", bits.alias("b")).groupBy("cell").agg(F.bit_or("b").alias("_bits"))
            one = df.withColumn("_cell", cell_of(text_of(df, c))).join(named, F.col("_cell") == F.col("cell")).select(*df.columns, "_bits")
            out = one if out is None else out.unionByName(one)
        return out

    # -- sizes ----------------------------------------------------------------------------------------
    def sizes(self, forms: list[Form]) -> dict[str, float]:
        """Mean rows a binding of each form, by its text: computed once a form, in one job for all that are missing."""
        texts = {f.form_id: " ; ".join(q.sql({}) for q in f.queries) for f in forms}
        missing = [f for f in forms if texts[f.form_id] not in self._sizes]
        if missing:
            found = size_stats(missing, self.tables)
            rows = {r["form_id"]: float(r["avg_rows"]) for r in found.collect()}  # one row a form
            self._sizes |= {texts[f]: n for f, n in rows.items()}
            kept = self.tables.spark.createDataFrame([(f, texts[f], n) for f, n in rows.items()], "form_id string, queries string, avg_rows double")
            kept.write.mode("append").parquet(f"{self.path}/sizes")
        return {f: self._sizes[t] for f, t in texts.items()}
