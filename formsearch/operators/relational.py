"""Operators around the methods that Spark has no single call for."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def as_of_join(left: DataFrame, right: DataFrame, by: str, left_time: str, right_time: str, values: list[str]) -> DataFrame:
    """left plus the values of the last right row at or before its time, one shuffle: both sides are put in one order and
    the last right value is carried on."""
    l = left.select(F.col(by).alias("_k"), F.col(left_time).alias("_t"), F.lit(1).alias("_side"), F.struct(*left.columns).alias("_l"), *[F.lit(None).cast(right.schema[v].dataType).alias(v) for v in values], F.lit(None).cast("boolean").alias("_has"))  # noqa: E741
    r = right.select(F.col(by).alias("_k"), F.col(right_time).alias("_t"), F.lit(0).alias("_side"), F.lit(None).cast(l.schema["_l"].dataType).alias("_l"), *values, F.lit(True).alias("_has"))
    w = Window.partitionBy("_k").orderBy("_t", "_side").rowsBetween(Window.unboundedPreceding, 0)
    row = F.struct(*values)
    carried = l.unionByName(r).withColumn("_v", F.last(F.when(F.col("_has"), row), ignorenulls=True).over(w))
    return carried.where("_side = 1").select("_l.*", *[F.col(f"_v.{v}").alias(v) for v in values])


def range_join(left: DataFrame, right: DataFrame, by: str, left_time: str, right_time: str, seconds: int) -> DataFrame:
    """Pairs with the same key whose right time is within so many seconds after the left one. Times are cut into buckets of
    that width, so the join is on equal (key, bucket); a left row looks into its own and the next bucket."""
    l = left.withColumn("_b", F.explode(F.array(*[F.floor(F.unix_timestamp(F.col(left_time).cast("timestamp")) / seconds) + i for i in (0, 1)])))  # noqa: E741
    r = right.withColumn("_b", F.floor(F.unix_timestamp(F.col(right_time).cast("timestamp")) / seconds))
    gap = F.unix_timestamp(F.col(right_time).cast("timestamp")) - F.unix_timestamp(F.col(left_time).cast("timestamp"))
    return l.join(r, [by, "_b"]).where((gap > 0) & (gap <= seconds)).drop("_b")


def salted_join(left: DataFrame, right: DataFrame, on: list[str], salts: int = 16) -> DataFrame:
    """Join whose left side has hot keys: left rows are dealt over salts by hash of the row, right rows are repeated
    and dealt with them, since repeated they are too many for a broadcast."""
    l = left.withColumn("_s", F.pmod(F.xxhash64(*left.columns), F.lit(salts)))  # noqa: E741
    r = right.withColumn("_s", F.explode(F.sequence(F.lit(0).cast("bigint"), F.lit(salts - 1).cast("bigint"))))
    return l.join(r.hint("merge"), [*on, "_s"]).drop("_s")  # the repeated rows are never sent whole to every task


#: Most rows and bytes of a side that is sent to every task.
BROADCAST_ROWS, BROADCAST_BYTES = 1_000_000, 32_000_000


def fits_broadcast(df: DataFrame) -> bool:
    """Is the table small enough to be sent to every task? Counted, not estimated; no more than the limit is read for it."""
    texts = [f.name for f in df.schema if f.dataType.simpleString() in ("string", "binary")]
    text = sum((F.coalesce(F.octet_length(F.col(f"`{c}`")), F.lit(0)) for c in texts), F.lit(8 * len(df.columns)))
    n, size = df.limit(BROADCAST_ROWS + 1).agg(F.count("*"), F.sum(text)).first()
    return n <= BROADCAST_ROWS and (size or 0) <= BROADCAST_BYTES


def broadcast_join(left: DataFrame, right: DataFrame, on) -> DataFrame:
    """Inner join that sends the right side to every task, or the left one, whichever is small enough; if neither is, both are dealt
    by their keys. The rows are the same."""
    if fits_broadcast(right):
        return left.join(F.broadcast(right), on)
    return F.broadcast(left).join(right, on) if fits_broadcast(left) else left.join(right.hint("merge"), on)


def repeatable_sample(df: DataFrame, key: str, fraction: float) -> DataFrame:
    """The same rows on every run, engine and layout: by the first digits of the key's md5."""
    from ..plans.rank import sampled

    return df.where(sampled([key], fraction))


def html_text(html) -> F.Column:
    """Text of an HTML page: scripts, styles, comments and tags out, entities for the five signs back."""
    out = F.regexp_replace(html, r"(?is)<(script|style)[^>]*>.*?</(script|style)>", " ")
    out = F.regexp_replace(out, r"(?s)<!--.*?-->", " ")
    out = F.regexp_replace(out, r"(?s)<[^>]*>", " ")
    for a, b in (("&lt;", "<"), ("&gt;", ">"), ("&quot;", '"'), ("&#39;", "'"), ("&amp;", "&")):
        out = F.replace(out, F.lit(a), F.lit(b))
    return F.trim(F.regexp_replace(out, r"\s+", " "))


def words_table(df: DataFrame, key: str, text: str) -> DataFrame:
    """key, place, term of each word (native tokenizer table)."""
    return df.select(key, F.posexplode(F.split(F.lower(text), r"[^\p{L}\p{N}]+")).alias("place", "term")).where("term <> ''")


def stem(column) -> F.Column:
    """A light stemmer for English words as a vectorised function; costly beside plain tokens, so it is optional."""

    @F.pandas_udf("string")
    def run(words: Iterator[pd.Series]) -> Iterator[pd.Series]:
        for w in words:
            yield w.str.replace(r"(?<=\w{3})(ations?|ings?|edly|ed|ly|es|s)$", "", regex=True)

    return run(column)


def spread(column) -> F.Column:
    """An aggregate of one's own, vectorised: the distance between the largest and the smallest value of a group. A group comes
    to one task whole, so it is for small groups; built-in aggregates combine before they are shuffled."""

    @F.pandas_udf("double")
    def run(values: pd.Series) -> float:
        return float(values.max() - values.min())

    return run(column)


def register_word_places(spark) -> None:
    """word_places(text): a table function that gives place and word of each blank-separated word."""
    from pyspark.sql.functions import udtf

    @udtf(returnType="place int, word string")
    class WordPlaces:
        def eval(self, text: str):
            yield from enumerate(text.split(" ") if text is not None else [])

    spark.udtf.register("word_places", WordPlaces)
