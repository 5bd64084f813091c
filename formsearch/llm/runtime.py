"""Shared folders, staged tables and table access for the operators of this subpackage."""

from __future__ import annotations

import ctypes
import gc
import os
import sys
import tempfile
import uuid
from collections.abc import Iterable
from contextlib import contextmanager, suppress

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    ready(spark)
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


#: Rows of an Arrow batch, where the session has Spark's own 10,000: texts are long, and a Python worker holds a batch whole.
BATCH_ROWS = 1_000


def ready(spark: SparkSession) -> None:
    """Send this package to Python workers that could not import it by path, and set Arrow batches for long texts."""
    key = "spark.sql.execution.arrow.maxRecordsPerBatch"
    if spark.conf.get(key) == "10000":
        spark.conf.set(key, str(BATCH_ROWS))
    root = os.path.dirname(os.path.dirname(os.path.dirname(os.path.abspath(__file__))))
    paths = os.environ.get("PYTHONPATH", "").split(os.pathsep) + [os.getcwd()]
    if any(p and os.path.isdir(os.path.join(p, "formsearch")) for p in paths) or getattr(spark, "_formsearch_sent", False):
        return
    import shutil

    bundle = shutil.make_archive(os.path.join(tempfile.mkdtemp(), "formsearch_src"), "zip", root, "formsearch")
    spark.sparkContext.addPyFile(bundle)
    spark._formsearch_sent = True


def shared_dir(spark: SparkSession) -> str:
    """The folder all executors see: spark.checkpoint.dir, or one of our own where it is unset (tests)."""
    set_to = spark.sparkContext.getConf().get("spark.checkpoint.dir", None) or spark.conf.get("spark.checkpoint.dir", None)
    if not set_to:
        known = spark.sparkContext._jsc.sc().getCheckpointDir()
        if known.isDefined():
            set_to = known.get()
        else:
            set_to = tempfile.mkdtemp(prefix="formsearch-shared-")
            spark.sparkContext.setCheckpointDir(set_to)
    return set_to.rstrip("/")


FILE_BYTES = 32 << 20


def told_bytes(df: DataFrame) -> int:
    """Bytes of a table as the planner knows them: those of its files, for what is read from files."""
    return int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))


class Stage:
    """Intermediate tables under the shared folder: each is written once and read again, which cuts
    lineage and survives lost executors. drop() removes one when nothing reads it any more."""

    def __init__(self, spark: SparkSession, name: str, of: DataFrame | None = None):
        """of: the table that the intermediate ones come from. They then have files in proportion to its bytes (as its files
        tell them), FILE_BYTES each, or one a core if that is more, however many partitions a shuffle has."""
        self.spark = spark
        self.root = f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex[:12]}"
        self._n = 0
        self.files = max(spark.sparkContext.defaultParallelism, told_bytes(of) // FILE_BYTES) if of is not None else None

    def put(self, df: DataFrame, name: str) -> DataFrame:
        self._n += 1
        path = f"{self.root}/{name}-{self._n}"
        df = df.coalesce(min(self.files, 1_000_000)) if self.files else df
        df.write.option("compression", "zstd").parquet(path)
        out = self.spark.read.schema(df.schema).parquet(path)
        out._stage_path = path
        return out

    def put_bucketed(self, df: DataFrame, name: str, by: str, buckets: int) -> DataFrame:
        """A table dealt to buckets by a column and sorted in them; joins on the column read it without a shuffle."""
        self._n += 1
        path, known = f"{self.root}/{name}-{self._n}", f"formsearch_{uuid.uuid4().hex}"
        writer = df.write.format("parquet").option("path", path).option("compression", "zstd")
        writer.bucketBy(buckets, by).sortBy(by).saveAsTable(known)
        out = self.spark.table(known)
        out._stage_path, out._stage_table = path, known
        return out

    def settle(self) -> None:
        """Let Spark delete the shuffle files of jobs that are over. It does so once the driver's collector has seen that
        nothing refers to them, and that may be long after; the tables written so far don't need them."""
        self.spark.sparkContext._jvm.System.gc()

    def drop(self, df: DataFrame) -> None:
        path, known = getattr(df, "_stage_path", None), getattr(df, "_stage_table", None)
        if known:
            self.spark.sql(f"DROP TABLE IF EXISTS {known}")
        if path:
            hadoop = self.spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
            hadoop.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration()).delete(hadoop, True)


class Memo(dict):
    """What a worker remembers. Whoever adds entries says what they weigh; see memo()."""

    weight = 0

    def learn(self, entries: Iterable[tuple], weight: int) -> None:
        self.update(entries)
        self.weight += weight


#: Bytes of an entry besides its own text: two objects and their place in the dict.
ENTRY = 220


def memo(name: str, limit_bytes: int | None = None) -> Memo:
    """A dict that lives as long as the Python worker. Beyond `limit_bytes` it is emptied at the next call (what was
    dropped is computed again), so it holds the limit and what one call adds at most."""
    kept = sys.__dict__.setdefault("_formsearch_memo", {}).setdefault(name, Memo())
    if limit_bytes is not None and kept.weight > limit_bytes:
        kept.clear()
        kept.weight = 0
    return kept


def serve(operator: str) -> None:
    """Called where a Python task of an operator begins. Workers outlive their tasks: one that has served another operator
    forgets first what it remembers of that (words, automata, tokenizers), and gives the memory back to the system."""
    before, sys._formsearch_serves = getattr(sys, "_formsearch_serves", None), operator
    if before != operator and sys.__dict__.get("_formsearch_memo"):
        for kept in sys._formsearch_memo.values():
            kept.clear()
        sys._formsearch_memo.clear()
        gc.collect()
        pa.default_memory_pool().release_unused()
        with suppress(OSError, AttributeError):  # glibc only
            ctypes.CDLL(None).malloc_trim(0)


@contextmanager
def arrow_batch(spark: SparkSession, rows: int):
    """Smaller Arrow batches while a plan with Python nodes is built (a runtime SQL setting)."""
    key = "spark.sql.execution.arrow.maxRecordsPerBatch"
    before = spark.conf.get(key)
    spark.conf.set(key, str(rows))
    try:
        yield
    finally:
        spark.conf.set(key, before)


def pick(df: DataFrame, *names: str) -> DataFrame:
    """Only the named columns, by exact name (extra or clashing columns do no harm)."""
    return df.select(*[F.col(f"`{n}`") for n in names])


def unused(docs: DataFrame, base: str) -> str:
    """A column name that docs doesn't have, in any case of letters."""
    taken = {c.lower() for c in docs.columns}
    while base.lower() in taken:
        base = "_" + base
    return base


def text_key(text):
    """Column that stands for a text: 128 bits of its sha256, so equal keys are equal texts."""
    return F.unhex(F.substring(F.sha2(text, 256), 1, 32))
