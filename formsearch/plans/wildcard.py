"""Bindings with any-value parameters: meet, reduction and expansion.

A set of bindings is a DataFrame with columns p__* (strings) and wild_mask. Rows are handled by *shape*, the mask:
which shapes occur is known from the queries, so a meet of two sets is a union of equi-joins, one for
each pair of shapes, never a join on "equal or any".
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .invert import pcol

Shapes = dict[int, DataFrame]  # mask -> rows of that shape, columns p__* and whatever goes along


def _bit(order: list[str], p: str) -> int:
    return 1 << order.index(p)


def shaped(df: DataFrame, masks: set[int]) -> Shapes:
    return {m: df.where(F.col("wild_mask") == m).drop("wild_mask") for m in sorted(masks)}


def flat(shapes: Shapes) -> DataFrame:
    return reduce(DataFrame.unionByName, [df.withColumn("wild_mask", F.lit(m).cast("bigint")) for m, df in shapes.items()])


def _pair(a: DataFrame, ma: int, b: DataFrame, mb: int, order: list[str], extra: list) -> DataFrame:
    both = [p for p in order if not (ma | mb) & _bit(order, p)]
    renamed = b.select(*[F.col(c).alias("r_" + c) for c in b.columns])
    on = [F.col(pcol(p)) == F.col("r_" + pcol(p)) for p in both]
    joined = a.join(renamed, reduce(lambda x, y: x & y, on)) if on else a.crossJoin(renamed)
    value = {p: F.col("r_" + pcol(p)) if ma & _bit(order, p) else F.col(pcol(p)) for p in order}
    return joined.select(*[value[p].alias(pcol(p)) for p in order], *extra)


def meet(a: Shapes, b: Shapes, order: list[str]) -> Shapes:
    """Bindings covered by both sets: concrete wins over any value, two concrete values must agree."""
    out: dict[int, list[DataFrame]] = {}
    for ma, da in a.items():
        for mb, db in b.items():
            out.setdefault(ma & mb, []).append(_pair(da, ma, db, mb, order, []))
    return {m: reduce(DataFrame.unionByName, x).distinct() for m, x in out.items()}


def join_bits(a: Shapes, b: Shapes, order: list[str]) -> Shapes:
    """Like meet, with the kw_bits of both sides or-ed."""
    out: dict[int, list[DataFrame]] = {}
    for ma, da in a.items():
        for mb, db in b.items():
            out.setdefault(ma & mb, []).append(_pair(da, ma, db, mb, order, [F.col("kw_bits").bitwiseOR(F.col("r_kw_bits")).alias("kw_bits")]))
    return {m: reduce(DataFrame.unionByName, x) for m, x in out.items()}


def join_bits_tolerant(a: DataFrame, b: DataFrame, order: list[str], always: set[str] = frozenset()) -> DataFrame:
    """The variant with one condition that tolerates any-value parameters. Those in `always`, which both sides always
    have, are compared by plain equality, so that the join can be dealt by them."""
    renamed = b.select(*[F.col(c).alias("r_" + c) for c in b.columns])
    on = F.lit(True)
    for i, p in enumerate(order):
        same = F.col(pcol(p)) == F.col("r_" + pcol(p))
        bit = F.lit(1 << i)
        on = on & (same if p in always else (F.col("wild_mask").bitwiseAND(bit) != 0) | (F.col("r_wild_mask").bitwiseAND(bit) != 0) | same)
    j = a.join(renamed, on)
    cols = [F.coalesce(F.col(pcol(p)), F.col("r_" + pcol(p))).alias(pcol(p)) for p in order]
    return j.select(*cols, F.col("wild_mask").bitwiseAND(F.col("r_wild_mask")).alias("wild_mask"), F.col("kw_bits").bitwiseOR(F.col("r_kw_bits")).alias("kw_bits"))


def merged(shapes: Shapes) -> Shapes:
    """Rows with equal parameters as one, bits or-ed."""
    return {m: df.groupBy(*[c for c in df.columns if c != "kw_bits"]).agg(F.bit_or("kw_bits").alias("kw_bits")) for m, df in shapes.items()}


def reduced(shapes: Shapes, order: list[str]) -> Shapes:
    """Without bindings that a more general one covers: an anti-join for each pair of nested shapes."""
    out: Shapes = {}
    for m, df in shapes.items():
        for g, general in shapes.items():
            if g != m and g & m == m:
                keys = [pcol(p) for p in order if not g & _bit(order, p)]
                if keys:
                    df = df.join(general.select(*keys).distinct(), keys, "left_anti")
                else:
                    df = df.join(general.limit(1).select(F.lit(1).alias("_all")), F.lit(True), "left_anti")
        out[m] = df
    return out


#: Most values of a domain that is sent to every task; beyond, the domain is joined as a table.
SMALL_DOMAIN = 1_000_000


def expanded(df: DataFrame, order: list[str], domains: dict[str, DataFrame]) -> DataFrame:
    """Any-value parameters take all values of their domain (one column v each); distinct concrete bindings. That
    makes bindings times values rows by definition."""
    for i, p in enumerate(order):
        bit = F.col("wild_mask").bitwiseAND(F.lit(1 << i)) != 0
        dom = domains[p].select(F.col("v").cast("string").alias("_any")).where("_any IS NOT NULL").distinct()
        n, longest = dom.limit(SMALL_DOMAIN + 1).agg(F.count("*"), F.max(F.octet_length("_any"))).first()
        small = n <= SMALL_DOMAIN and n * (longest or 0) <= 100_000_000
        concrete, wild = df.where(~bit), df.where(bit)
        df = concrete.unionByName(wild.drop(pcol(p)).crossJoin(F.broadcast(dom) if small else dom).withColumnRenamed("_any", pcol(p)))
    return df.select(*map(pcol, order)).distinct()
