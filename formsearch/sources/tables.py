"""Base tables: declared columns and keys, checked when they are loaded."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from ..ir import Rel

#: Columns of each relation and its declared key.
SCHEMAS: dict[str, tuple[tuple[str, ...], tuple[str, ...]]] = {
    "region": (("r_regionkey", "r_name"), ("r_regionkey",)),
    "nation": (("n_nationkey", "n_name", "n_regionkey"), ("n_nationkey",)),
    "customer": (("c_custkey", "c_name", "c_nationkey", "c_acctbal", "c_mktsegment"), ("c_custkey",)),
    "supplier": (("s_suppkey", "s_name", "s_nationkey", "s_acctbal"), ("s_suppkey",)),
    "part": (("p_partkey", "p_name", "p_brand", "p_type", "p_size", "p_retailprice"), ("p_partkey",)),
    "orders": (("o_orderkey", "o_custkey", "o_orderstatus", "o_totalprice", "o_orderdate", "o_orderpriority"), ("o_orderkey",)),
    "lineitem": (("l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_quantity", "l_extendedprice", "l_discount", "l_tax", "l_returnflag", "l_linestatus", "l_shipdate"), ()),
    "events": (("event_id", "ts", "user_id", "event_type", "value", "props"), ("event_id",)),
    "documents": (("doc_id", "text", "lang", "source", "n_chars"), ("doc_id",)),
    "embeddings": (("vec_id", "embedding", "label"), ("vec_id",)),
    "pages": (("page_id", "url", "html"), ("page_id",)),
    "benchmark": (("item_id", "text"), ("item_id",)),
    "labels": (("doc_id", "quality", "toxic"), ("doc_id",)),
    "conversations": (("conv_id", "turn", "role", "text"), ()),
}


def rel(table: str, *cols: str, alias: str = "") -> Rel:
    """A relation, with all its declared columns or those named."""
    known = SCHEMAS[table][0]
    if missing := set(cols) - set(known):
        raise KeyError(f"{table} has no {sorted(missing)}")
    return Rel(table, tuple(cols) or known, alias)


class Tables:
    """The tables of one data set, read lazily and checked against their declaration."""

    def __init__(self, spark: SparkSession, sf_dir: str = "", given: dict[str, DataFrame] | None = None):
        self.spark, self.sf_dir, self._known = spark, sf_dir, dict(given or {})
        self.checked: set[str] = set()  # domains known to be small

    def __getitem__(self, name: str) -> DataFrame:
        if name not in self._known:
            df = self.spark.read.parquet(f"{self.sf_dir}/{name}.parquet")
            if name in SCHEMAS and (missing := set(SCHEMAS[name][0]) - set(df.columns)):
                raise ValueError(f"{name} lacks {sorted(missing)}")
            self._known[name] = df
        return self._known[name]

    def sql(self, text: str) -> DataFrame:
        """SQL over the tables; they are views of this session under their own names."""
        import re

        for name in set(re.findall(r"\b[a-z_]+\b", text)) & (set(SCHEMAS) | set(self._known)):
            if re.search(rf"(?:FROM|JOIN)\s+{name}\b", text, re.I):
                self[name].createOrReplaceTempView(name)
        return self.spark.sql(text)


def read_csv(spark: SparkSession, path: str, schema: str) -> DataFrame:
    return spark.read.schema(schema).option("header", True).csv(path)


def read_json(spark: SparkSession, path: str, schema: str) -> DataFrame:
    return spark.read.schema(schema).json(path)


def read_orc(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.orc(path)


def read_text(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.text(path)


def write(df: DataFrame, path: str, *, kind: str = "parquet", partition: list[str] | None = None, cluster: list[str] | None = None) -> None:
    """Partitioned and clustered files: rows of one cluster key lie together, so that scans skip row groups."""
    if cluster:
        df = df.repartitionByRange(*cluster).sortWithinPartitions(*cluster)
    out = df.write.mode("overwrite")
    if kind == "csv":
        out = out.option("header", True)
    (out.partitionBy(*partition) if partition else out).format(kind).save(path)


def write_bucketed(df: DataFrame, name: str, keys: list[str], buckets: int) -> None:
    """A bucketed table: later joins and groupings on the keys need no shuffle."""
    df.write.mode("overwrite").bucketBy(buckets, *keys).sortBy(*keys).saveAsTable(name)
