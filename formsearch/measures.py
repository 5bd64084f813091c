"""Measures of the experiments: time, positions, pruning gain, storage, maintenance."""

from __future__ import annotations

import time
from collections.abc import Callable, Iterable
from itertools import combinations
from statistics import mean

from pyspark.sql import DataFrame

from .ir import Form
from .plans import docs as D
from .plans import maintain as M
from .plans.invert import invert_form
from .search import Catalog, Report
from .sources.shared import fresh_path, removed
from .sources.tables import Tables


def timed(run: Callable[[], DataFrame], *, repeats: int = 3, warm: bool = False) -> list[float]:
    """Seconds of each run, results discarded by the noop sink. warm: a first run isn't counted."""
    out = []
    for i in range(repeats + warm):
        began = time.time()
        run().write.format("noop").mode("overwrite").save()
        if i or not warm:
            out.append(time.time() - began)
    return out


def summary(seconds: Iterable[float]) -> dict[str, float]:
    s = list(seconds)
    return {"min": round(min(s), 3), "max": round(max(s), 3), "mean": round(mean(s), 3)}


def search_seconds(make: Callable[[], Catalog], tasks: Iterable[list[str]], *, store=None, **how) -> list[float]:
    """Seconds of one search a task. store: a new one in place of the application's, so that the first search is cold: it
    builds the directory and the sizes it needs."""
    out = []
    for words in tasks:
        catalog = make()
        if store is not None:
            catalog.store = store
        began = time.time()
        catalog.search(words, **how).collect()  # at most max_forms lists of a bounded length
        out.append(time.time() - began)
    return out


def position(found: DataFrame, form_id: str) -> int | None:
    """Rank of the desired form in an answer; None if it isn't there."""
    row = found.where(found["form_id"] == form_id).select("form_rank").first()
    return row["form_rank"] if row else None


def subsets(words: list[str]) -> list[list[str]]:
    return [list(c) for k in range(1, len(words) + 1) for c in combinations(words, k)]


def pruning_gain(off: float, on: float) -> float:
    """Per cent of time saved."""
    return 100 * (off - on) / off if off else 0.0


def by_keyword_count(catalog: Catalog, words: list[str], **how) -> dict[int, float]:
    """Mean seconds of a search over all subsets of so many words."""
    out: dict[int, list[float]] = {}
    for s in subsets(words):
        r = Report()
        catalog.search(s, report=r, **how)
        out.setdefault(len(s), []).append(r.seconds)
    return {k: mean(v) for k, v in out.items()}


def by_form_count(make: Callable[[list], Catalog], forms: list, sizes: Iterable[int], tasks: list[list[str]], *, groups: int | None = None, **how) -> dict[int, tuple[float, float]]:
    """Mean seconds (whole, after the pruning lookup) with so many forms: all forms are cut into groups of that size, of
    which the first `groups` count (None: all)."""
    out = {}
    for n in sizes:
        whole, after = [], []
        for at in list(range(0, len(forms) - n + 1, n))[:groups]:
            catalog = make(forms[at : at + n])
            for words in tasks:
                r = Report()
                catalog.search(words, report=r, **how)
                whole.append(r.seconds)
                after.append(r.seconds - r.lookup_seconds)
        out[n] = (mean(whole), mean(after))
    return out


def stored_bytes(spark, path: str) -> int:
    """Bytes under a path, in whatever store it is."""
    p = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    return p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).getContentSummary(p).getLength()


def same_answers(a: DataFrame, b: DataFrame) -> bool:
    return a.exceptAll(b).isEmpty() and b.exceptAll(a).isEmpty()


def storage(tables: Tables, forms: list[Form], names: Iterable[str]) -> dict[str, int]:
    """Bytes of the tables, of the forms' binding tables kept as views with their multiplicities, and of the text index over
    the documents that they make. Forms whose queries have different parameters have one view a query."""
    spark, root = tables.spark, fresh_path(tables.spark, "storage")
    for f in forms:
        for i, bt in enumerate(invert_form(f, tables)):
            M.counted(bt).write.parquet(f"{root}/views/{f.form_id}-{i}")
            D.virtual_postings(f.form_id, [bt], bt.params).sortWithinPartitions("term").write.parquet(f"{root}/index/{f.form_id}-{i}")
    out = {"tables": sum(stored_bytes(spark, f"{tables.sf_dir}/{n}.parquet") for n in names), "views": stored_bytes(spark, f"{root}/views"), "index": stored_bytes(spark, f"{root}/index")}
    removed(spark, root)
    return out


def update_seconds(tables: Tables, contract) -> dict[str, float]:
    """Seconds of a nine-row insert: into the plain table (nine rows appended), into a view by its delta, by a rebuild of the same view."""
    spark, root = tables.spark, fresh_path(tables.spark, "update")
    out = {}
    for name in ("view_nine_rows_delta", "view_nine_rows_rebuild"):
        contract.QUERIES[name](spark, tables.sf_dir).write.format("noop").mode("overwrite").save()  # the view is stored by now
        began = time.time()
        contract.QUERIES[name](spark, tables.sf_dir).write.parquet(f"{root}/{name}")
        out[name] = round(time.time() - began, 3)
    nine = contract._nine(tables).collect()  # nine rows
    began = time.time()
    spark.createDataFrame(nine, tables["lineitem"].schema).write.mode("append").parquet(f"{root}/plain")
    out["plain_append"] = round(time.time() - began, 3)
    removed(spark, root)
    return out
