"""Exact top-k by integer inner product: three phases with a uniform threshold.

The dimensions are dealt to `nodes` blocks; a vector's score is the sum of one partial score a block.
Queries come in blocks of at most `block` rows (the only thing broadcast, so its size is bounded), and
every block is scored against all rows, partition by partition:

1. each block's list of best partial scores in each partition names vectors; only these are scored exactly,
   and the lists also give each block's least partial score, which serves as zero point;
2. the k-th best exact score seen so far, less the zero points and divided by the number of blocks, is the
   safe cutoff: a vector that reaches the top k must reach the cutoff in at least one block;
3. entries over the cutoff are collected where they lie, vectors whose upper bound (their entries, and the cutoff where they have none)
   stays below the k-th score are dropped, the rest are scored exactly, and the best k of each partition meet in one ranking.

The partial scores are counted anew in phase 3, so that nothing but the lists and the answers is ever written. They
are double precision products where these are exact (all sums below 2**53); beyond, products of Python's integers.
A score beyond 64 bits is given as the nearest 64-bit number; its rank is that of the true score.

Vectors that are null, or hold null or non-finite components (times the scale), take no part, nor do null ids. Rows that
share a query's id count as the query's own. Repeated ids are rows of their own. Vectors of another length
than the query's are no candidates for it; empty vectors take no part. Ties go to the smaller vec_id. Other columns
are ignored, whatever their names; an empty table gives an empty result.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .runtime import Stage, arrow_batch, pick

_LOW = np.float64(-np.inf)
_NONE = -1e290  # no score is as low


def quantized(vectors: DataFrame, *, scale: int = 256) -> DataFrame:
    """vec_id and q (array of floor(scale * x), whole numbers as doubles) of the vectors that take part."""
    x = F.transform(F.col("embedding").cast("array<double>"), lambda v: v * scale)
    sound = F.col("vec_id").isNotNull() & x.isNotNull() & (F.size(x) > 0) & ~F.exists(x, lambda v: v.isNull() | F.isnan(v) | (F.abs(v) == float("inf")))
    whole = F.transform(x, lambda v: F.when(F.abs(v) < 2.0**52, F.floor(v).cast("double")).otherwise(v))  # doubles beyond 2**52 are whole
    return pick(vectors, "vec_id", "embedding").where(sound).select(F.col("vec_id").cast("long").alias("vec_id"), whole.alias("q"))


def _matrix(rows: pd.Series, width: int) -> np.ndarray:
    return np.stack([np.asarray(r, dtype=np.float64) for r in rows]) if len(rows) else np.empty((0, width))


def _whole(m: np.ndarray) -> np.ndarray:
    return np.array([[int(x) for x in row] for row in m], dtype=object).reshape(m.shape)


class _Block:
    """One block of queries of one length."""

    def __init__(self, no: int, ids: list[int], rows: list, nodes: int, k: int):
        self.no, self.k = no, k
        self.ids = np.array(ids, dtype=np.int64)
        self.q = np.array(rows, dtype=np.float64)
        self.top = float(np.abs(self.q).max())
        self.cuts = np.array_split(np.arange(self.q.shape[1]), max(1, min(nodes, self.q.shape[1])))

    def partials(self, b: pd.DataFrame) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray, list[np.ndarray]]]:
        """Chunks of candidates: ids, the queries and vectors to multiply, and a (queries x rows) matrix of partial scores a node."""
        width = self.q.shape[1]
        b = b[b["q"].map(len) == width]
        rows = max(64, 2_000_000 // max(1, len(self.ids)))
        for i in range(0, len(b), rows):
            part = b.iloc[i : i + rows]
            q, m = self.q, _matrix(part["q"], width)
            if self.top * float(np.abs(m).max()) * width >= 2.0**53:  # doubles would round
                q, m = _whole(q), _whole(m)
            yield part["vec_id"].to_numpy(), q, m, [q[:, c] @ m[:, c].T for c in self.cuts]

    def merge(self, best: tuple | None, ids: np.ndarray, scores: np.ndarray) -> tuple:
        """The k best per query of what is kept and new columns, ties to smaller ids."""
        ids = np.broadcast_to(ids, scores.shape)
        if best is not None:
            ids, scores = np.concatenate([best[0], ids], 1), np.concatenate([best[1], scores], 1)
        if scores.shape[1] > self.k:
            order = _order(ids, scores)[:, : self.k]
            ids, scores = np.take_along_axis(ids, order, 1), np.take_along_axis(scores, order, 1)
        return ids, scores


def _order(ids: np.ndarray, scores: np.ndarray) -> np.ndarray:
    """Columns of each row by falling score, then rising id."""
    if scores.dtype != object:
        return np.lexsort((ids, -scores), axis=1)
    return np.array([sorted(range(len(s)), key=lambda j: (-s[j], i[j])) for i, s in zip(ids, scores, strict=True)])


def _top_columns(m: np.ndarray, k: int) -> np.ndarray:
    if m.shape[1] <= k:
        return np.tile(np.arange(m.shape[1]), (m.shape[0], 1))
    return np.argpartition(m.astype(np.float64), m.shape[1] - k, axis=1)[:, -k:]


def _exact(q: np.ndarray, m: np.ndarray, rows: np.ndarray, columns: np.ndarray) -> np.ndarray:
    """Scores of (query, vector) pairs, a run of pairs at a time."""
    out = np.empty(len(rows), dtype=q.dtype)
    for i in range(0, len(rows), 50_000):
        out[i : i + 50_000] = (q[rows[i : i + 50_000]] * m[columns[i : i + 50_000]]).sum(axis=1)
    return out


def _phase_one(block: _Block):
    k = block.k

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        best, least = None, None
        for b in batches:
            for ids, q, m, parts in block.partials(b):
                lows = np.stack([p.min(1) for p in parts], 1).astype(np.float64)
                least = lows if least is None else np.minimum(least, lows)
                # k + 1 of each node's list: the query's own row may be one.
                named = np.sort(np.concatenate([_top_columns(p, k + 1) for p in parts], 1), axis=1)
                drop = ids[named] == block.ids[:, None]
                drop[:, 1:] |= named[:, 1:] == named[:, :-1]  # named by several nodes
                at, place = np.nonzero(~drop)
                scores = np.full(named.shape, _LOW, dtype=np.float64)
                scores[at, place] = _exact(q, m, at, named[at, place])
                best = block.merge(best, np.zeros(named.shape, dtype=np.int64), scores)
        if best is not None:
            yield pd.DataFrame({"at": np.arange(len(block.ids), dtype=np.int32), "least": list(least), "seen": [list(x[np.isfinite(x)]) for x in best[1]]})

    return run


def _phase_three(block: _Block, cutoff: np.ndarray, least: np.ndarray):
    """cutoff: a number that the k-th exact score of each query reaches; least: zero point of each query and node."""
    uniform = (cutoff - least.sum(1)) / least.shape[1]
    slack = 1e-9 * (np.abs(cutoff) + np.abs(least).sum(1)) + 1e-6  # more than the rounding of the bounds themselves

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        found = []
        for b in batches:
            for ids, q, m, parts in block.partials(b):
                seen = np.zeros(parts[0].shape, dtype=bool)
                bound = np.zeros(parts[0].shape)
                for j, p in enumerate(parts):
                    p = p.astype(np.float64)
                    over = p - least[:, j : j + 1] >= (uniform - slack)[:, None]
                    seen |= over
                    bound += np.where(over, p, (uniform + least[:, j])[:, None])
                seen &= bound >= (cutoff - slack)[:, None]
                seen &= ids[None, :] != block.ids[:, None]
                at, column = np.nonzero(seen)
                if not len(at):
                    continue
                scores = _exact(q, m, at, column)
                # The best k of each query in this chunk: pairs by query, falling score, rising id.
                order = sorted(range(len(at)), key=lambda i: (at[i], -scores[i], ids[column[i]])) if scores.dtype == object else np.lexsort((ids[column], -scores, at))
                first = np.searchsorted(at[order], np.arange(len(block.ids)))
                keep = np.arange(len(order)) - first[at[order]] < block.k
                found.append((at[order][keep], ids[column][order][keep], scores[order][keep]))
        if found:
            at, ids = (np.concatenate([f[i] for f in found]) for i in (0, 1))
            scores = [int(s) for f in found for s in f[2]]
            order = sorted(range(len(at)), key=lambda i: (at[i], -scores[i], ids[i]))
            place, last = [], None
            for i in order:  # ranks within this partition decide ties of scores beyond 64 bits
                place.append(place[-1] + 1 if last == at[i] else 0)
                last = at[i]
            order = [i for i, p in zip(order, place, strict=True) if p < block.k]
            yield pd.DataFrame({"at": at[order].astype(np.int32), "query_id": block.ids[at[order]], "vec_id": ids[order], "true_score": [str(scores[i]) for i in order]})

    return run


def top_k(vectors: DataFrame, queries, *, k: int = 5, nodes: int = 4, block: int = 4096) -> DataFrame:
    """query_id, rank, vec_id, score: each query's k best rows. queries: a condition on vec_id."""
    spark = vectors.sparkSession
    stage = Stage(spark, "topk")
    rows = quantized(vectors)
    blocks: dict[int, tuple[list[int], list]] = {}
    written: list[str] = []

    def resolve(ids: list[int], vecs: list) -> None:
        one = _Block(len(written), ids, vecs, nodes, k)
        with arrow_batch(spark, 2_000):  # every plan of a block runs in here
            lists = rows.mapInPandas(_phase_one(one), "at int, least array<double>, seen array<double>")
            zero = lists.select("at", F.posexplode("least")).groupBy("at", "pos").agg(F.min("col").alias("least"))
            nth = lists.select("at", F.explode("seen").alias("score")).withColumn("n", F.row_number().over(Window.partitionBy("at").orderBy(F.desc("score")))).where(F.col("n") <= k)
            nth = nth.groupBy("at").agg(F.count("*").alias("n"), F.min("score").alias("score"))
            least, cutoff = np.zeros((len(ids), len(one.cuts))), np.full(len(ids), _NONE)
            both = zero.select("at", F.col("pos").alias("node"), F.col("least").alias("x")).unionByName(nth.where(F.col("n") == k).select("at", F.lit(-1).alias("node"), F.col("score").alias("x")))
            for r in both.toLocalIterator():  # at most block * (nodes + 1) numbers
                if r["node"] < 0:
                    cutoff[r["at"]] = r["x"]
                else:
                    least[r["at"], r["node"]] = r["x"]
            found = rows.mapInPandas(_phase_three(one, cutoff, least), "at int, query_id long, vec_id long, true_score string")
            # Ranked by the true score, whatever its size: sign, then length and digits of the number's spelling.
            size, digits = F.length("true_score"), F.col("true_score")
            below = digits.startswith("-")
            falling = [below.cast("int"), F.when(below, size).otherwise(-size), F.when(~below, digits).desc(), F.when(below, digits)]
            ranked = found.withColumn("rank", F.row_number().over(Window.partitionBy("at").orderBy(*falling, "vec_id"))).where(F.col("rank") <= k)
            # Out of range: the nearest 64-bit number.
            score = F.coalesce(F.expr("try_cast(true_score AS long)"), F.when(below, F.lit(-(2**63))).otherwise(F.lit(2**63 - 1)))
            written.append(stage.put(ranked.select("query_id", "rank", "vec_id", score.alias("score")), "found")._stage_path)

    for r in rows.where(queries).toLocalIterator():  # one block of queries at a time
        ids, vecs = blocks.setdefault(len(r["q"]), ([], []))
        ids.append(r["vec_id"])
        vecs.append(r["q"])
        if len(ids) == block:
            resolve(*blocks.pop(len(r["q"])))
    for width in sorted(blocks):
        resolve(*blocks[width])
    schema = "query_id long, rank int, vec_id long, score long"
    return spark.read.schema(schema).parquet(*written) if written else spark.createDataFrame([], schema)
