"""Near-duplicate documents: fast similarity sketches, banding, exact verification, components.

1. Every text becomes its set of k-word shingles (64-bit hashes) and a sketch of `bins` coordinates. In round
   i each shingle lands in one hashed bin with a value of that round, and a bin keeps the least value of
   the first round that reached it; after `bins` rounds, round bins + j puts all shingles into bin j. So every
   coordinate fills, whatever the set's size.
2. Texts with equal sets are one representative (grouped by a 128-bit digest of the set, pre-aggregated).
3. Coordinates form `bands`; representatives that share a band are candidates. A bucket is never expanded
   into all its pairs. First each member is compared with the bucket's least one. Buckets whose members are then
   still of several components are *open*: of those, small ones (SMALL members at most) are compared pair by pair,
   large ones in blocks. A block holds the sets of one chunk of a bucket and of all its *outsiders*, the members that are
   not of the bucket's largest component, compares each outsider with the chunk's members of other components, and
   gives only the links that join components. So members of the largest component go to one block, only outsiders go to
   all. A pair is looked at in the first band it shares. So every pair between two components of a bucket is seen.
4. A candidate pair becomes a link when the full sets' overlap reaches the threshold in integers.
5. Components are minima over links, in joins. Nothing of this comes to the driver but row counts.

Null or wordless texts have an empty set, are linked with nothing and are kept. Rows without doc_id take no
part: component null, kept. Rows that share a doc_id are one vertex. Repeated rows stay in the result. Other columns
are ignored, whatever their names; an empty table gives an empty result; very long texts are hashed in blocks.
"""

from __future__ import annotations

from collections.abc import Iterator
from hashlib import md5

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import textvec as V
from .components import components
from .runtime import Stage, arrow_batch, pick, serve, text_key, unused

_SEEDS: dict[int, np.ndarray] = {}


def _seeds(bins: int) -> np.ndarray:
    if bins not in _SEEDS:
        _SEEDS[bins] = V.mix(np.arange(1, 2 * bins + 1, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15))
    return _SEEDS[bins]


def sketch(items: np.ndarray, bins: int = 128) -> np.ndarray:
    """Fast similarity sketch of a non-empty set of 64-bit hashes; bins is a power of two."""
    seeds, shift = _seeds(bins), np.uint64(64 - (bins.bit_length() - 1))
    out, empty = np.zeros(bins, dtype=np.uint64), np.ones(bins, dtype=bool)
    for i in range(bins):
        v = V.mix(items ^ seeds[i])
        v.sort()
        where = (v >> shift).astype(np.int64)
        first = np.flatnonzero(np.diff(where, prepend=-1))
        first = first[empty[where[first]]]
        out[where[first]] = V.mix(v[first] + seeds[i])
        empty[where[first]] = False
        if not empty.any():
            return out
    for j in np.flatnonzero(empty):
        out[j] = V.mix(V.mix(items ^ seeds[bins + j]).min()[None] + seeds[bins + j])[0]
    return out


SMALL = 8
ROWS = 4  # coordinates a band
BLOCK = 400_000  # shingles a chunk of a large bucket


def band_keys(coords: np.ndarray, bands: int) -> np.ndarray:
    rows = coords[: bands * ROWS].reshape(bands, ROWS)
    key = np.arange(1, bands + 1, dtype=np.uint64) * np.uint64(0xA24BAED4963EE407)
    for c in range(rows.shape[1]):
        key = V.mix(key ^ rows[:, c])
    return key.view(np.int64)


def _shingles(text: str | None, k: int) -> np.ndarray:
    return V.shingle_set(V.words_of(text.encode("utf-8", "surrogatepass"), fold=True), k) if text else np.empty(0, dtype=np.uint64)


def _signatures(k: int, bins: int, bands: int):
    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        serve("near duplicates")
        for b in batches:
            n, node, keys = [], [], []
            for text in b["text"]:
                s = _shingles(text, k)
                n.append(len(s))
                node.append(md5(s.tobytes()).digest() if len(s) else None)
                keys.append(band_keys(sketch(s, bins), bands) if len(s) else None)
            yield pd.DataFrame({"doc_id": b["doc_id"], "n": n, "node": node, "keys": keys})

    return run


def _sets(k: int):
    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        serve("near duplicates")
        for b in batches:
            for at in range(0, len(b), 256):
                part = b.iloc[at : at + 256]
                yield pd.DataFrame({"rid": part["doc_id"], "items": [_shingles(t, k).view(np.int64) for t in part["text"]]})

    return run


def _verify(pairs: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """Pairs (a, b) whose full sets overlap in at least percent / 100 of their union."""
    left = sets.select(F.col("rid").alias("a"), F.col("items").alias("sa"))
    right = sets.select(F.col("rid").alias("b"), F.col("items").alias("sb"))
    both = pairs.join(left, "a").join(right, "b").select("a", "b", F.size("sa").alias("na"), F.size("sb").alias("nb"), F.size(F.array_intersect("sa", "sb")).alias("shared"))
    return both.where(100 * F.col("shared") >= percent * (F.col("na") + F.col("nb") - F.col("shared"))).select("a", "b")


def joining_links(bucket: int, rid: np.ndarray, component: np.ndarray, outside: np.ndarray, home: np.ndarray, keys: np.ndarray, items: list[np.ndarray], percent: int) -> list[tuple[int, int]]:
    """Links between members of different components of one block, as few as join them. home: members of the block's
    chunk; the others are outsiders on a visit."""
    n = np.array([len(x) for x in items])
    label = np.unique(component, return_inverse=True)[1]
    rank = np.argsort(np.argsort(rid, kind="stable"), kind="stable")
    ends = np.cumsum(n)
    flat = np.concatenate(items) if len(items) else np.empty(0, dtype=np.int64)
    out = []
    for i in np.flatnonzero(outside):
        near = home & (label != label[i]) & (100 * np.minimum(n, n[i]) >= percent * np.maximum(n, n[i]))
        near &= ~outside | (rank > rank[i])  # two outsiders meet once, at home of the later one
        at = np.flatnonzero(near)
        if not len(at):
            continue
        same = keys[at] == keys[i]
        at = at[keys[i][same.argmax(1)] == bucket]  # the first band that both share is this one
        if not len(at):
            continue
        own = items[i]
        total = n[at]
        where = np.repeat(ends[at] - total - np.concatenate([[0], np.cumsum(total)[:-1]]), total) + np.arange(total.sum())
        other = flat[where]
        spot = np.minimum(np.searchsorted(own, other), len(own) - 1)
        shared = np.bincount(np.repeat(np.arange(len(at)), total), weights=own[spot] == other, minlength=len(at)).astype(np.int64)
        for j in at[100 * shared >= percent * (n[i] + total - shared)]:
            if label[j] != label[i]:
                out.append((int(rid[i]), int(rid[j])))
                label[label == label[j]] = label[i]
    return out


def _blocks(percent: int):
    def run(key: tuple, b: pd.DataFrame) -> pd.DataFrame:
        serve("near duplicates")
        items = [np.sort(np.asarray(x, dtype=np.int64)) for x in b["items"]]
        links = joining_links(key[0], b["rid"].to_numpy(), b["component"].to_numpy(), b["outside"].to_numpy(), b["home"].to_numpy(), np.stack(b["keys"]), items, percent)
        return pd.DataFrame(links, columns=["a", "b"], dtype=np.int64)

    return run


def _open_links(members: DataFrame, labels: DataFrame, reps: DataFrame, sets: DataFrame, percent: int, stage: Stage) -> DataFrame:
    """Links between components inside buckets that are still open."""
    named = members.join(labels.withColumnRenamed("node", "rid"), "rid", "left").withColumn("component", F.coalesce("component", "rid"))
    # One row a bucket and component, then one a bucket: no group is ever gathered.
    parts = named.groupBy("key", "component").agg(F.count("*").alias("size"), F.min("rid").alias("hub"), F.sum("n").alias("weight"))
    state = parts.groupBy("key").agg(F.count("*").alias("parts"), F.sum("size").alias("size"), F.min("hub").alias("hub"), F.sum("weight").alias("weight"), F.max(F.struct("size", "component")).alias("most"))
    state = state.where("parts > 1 AND size > 2").select("key", "size", "hub", F.ceil(F.col("weight") / BLOCK).cast("int").alias("chunks"), F.col("most.component").alias("chief"))
    state = stage.put(state, "state")  # a table of its own, so that Spark splits large buckets where it is joined
    there = stage.put(named.join(state, "key"), "open")
    few = there.where(F.col("size") <= SMALL).select("key", "rid", "n", "component", "hub")
    other = few.select("key", F.col("rid").alias("b"), F.col("n").alias("bn"), F.col("component").alias("bc"))
    fit = (F.col("rid") < F.col("b")) & (F.col("rid") != F.col("hub")) & (F.col("component") != F.col("bc")) & (100 * F.least("n", "bn") >= percent * F.greatest("n", "bn"))
    pairs = few.join(other, "key").where(fit).select(F.col("rid").alias("a"), "b").distinct()
    many = there.where(F.col("size") > SMALL).withColumn("chunk", F.pmod(F.xxhash64("rid"), F.col("chunks")).cast("int")).withColumn("outside", F.col("component") != F.col("chief"))
    # A member goes to the block of its chunk, an outsider to all blocks of its bucket.
    blocks = F.explode(F.when(F.col("outside"), F.sequence(F.lit(0), F.col("chunks") - 1)).otherwise(F.array("chunk")))
    dealt = many.select("key", "rid", "component", "outside", "chunk", blocks.alias("block")).withColumn("home", F.col("chunk") == F.col("block"))
    full = dealt.join(reps.select("rid", "keys"), "rid").join(sets, "rid")
    found = full.groupBy("key", "block").applyInPandas(_blocks(percent), "a long, b long")
    return _verify(pairs, sets, percent).unionByName(found)


def near_duplicates(docs: DataFrame, *, k: int = 5, percent: int = 80, bins: int = 128, bands: int = 28) -> DataFrame:
    """doc_id, n_shingles, component_id, kept of each row of docs."""
    spark = docs.sparkSession
    stage = Stage(spark, "neardup", docs)
    narrow = pick(docs, "doc_id", "text").select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    with arrow_batch(spark, 1_000):
        signed = stage.put(narrow.mapInPandas(_signatures(k, bins, bands), "doc_id long, n long, node binary, keys array<long>"), "signatures")
        live = signed.where("node IS NOT NULL AND doc_id IS NOT NULL")
        # Texts with one set have the same band keys, so any row's will do for all.
        reps = stage.put(live.groupBy("node").agg(F.min("doc_id").alias("rid"), F.max("n").cast("int").alias("n"), F.first("keys").alias("keys")), "representatives")
        entries = reps.select(F.explode("keys").alias("key"), "rid", "n")
        buckets = entries.groupBy("key").agg(F.min(F.struct("rid", "n")).alias("hub"), F.max("rid").alias("most")).where("hub.rid < most")
        members = stage.put(entries.join(buckets.select("key", F.col("hub.rid").alias("hub"), F.col("hub.n").alias("hub_n")), "key"), "members")
        wanted = members.select(F.col("rid").alias("doc_id")).distinct()
        sets = stage.put(narrow.join(wanted, "doc_id", "left_semi").mapInPandas(_sets(k), "rid long, items array<long>"), "sets")
        stage.settle()
        pairs = members.where((F.col("rid") != F.col("hub")) & (100 * F.least("n", "hub_n") >= percent * F.greatest("n", "hub_n")))
        links = stage.put(_verify(pairs.select(F.col("hub").alias("a"), F.col("rid").alias("b")).distinct(), sets, percent), "links")
        labels = components(links, stage)
        stage.settle()
        more = stage.put(_open_links(members.select("key", "rid", "n"), labels, reps, sets, percent, stage), "more")
    if not more.isEmpty():
        labels = components(links.unionByName(more), stage)
    stage.settle()
    stage.drop(members)  # the labels are written: nothing below reads these
    stage.drop(sets)
    by_node = reps.select("node", "rid").join(labels.withColumnRenamed("node", "rid"), "rid", "left").select("node", F.coalesce("component", "rid").alias("component_id"))
    plain = signed.drop("keys")
    # Texts without a set have no node: they don't go through the join, where all would meet in one task.
    out = plain.where("node IS NOT NULL").join(by_node, "node", "left").unionByName(plain.where("node IS NULL").withColumn("component_id", F.lit(None).cast("long")))
    own = F.when(F.col("doc_id").isNull(), F.lit(None)).otherwise(F.coalesce("component_id", "doc_id"))
    return out.select("doc_id", F.col("n").alias("n_shingles"), own.alias("component_id")).withColumn("kept", F.coalesce(F.col("doc_id") == F.col("component_id"), F.lit(True)))


def one_of_each(docs: DataFrame, **how) -> DataFrame:
    """One row of each group of near duplicates, with all columns of docs: of the rows with the least doc_id one.

    Here the texts themselves are linked, each distinct text once, so that repeated rows, rows without doc_id and
    different texts under one doc_id take part like all others. Null and wordless texts stay, an empty table gives an empty
    table, and columns of docs may have any names."""
    stage = Stage(docs.sparkSession, "one-of-each", docs)
    k, i = unused(docs, "text_key"), unused(docs, "own_id")
    text, doc_id = F.col("`text`").cast("string"), F.col("`doc_id`").cast("long")
    key = text_key(text)
    own = docs.where(text.rlike(r"[^\x20\x09-\x0D]")).select(key.alias(k), doc_id.alias(i), text.alias("text"))
    # Distinct texts get numbers of their own; the table is written, so they stay.
    texts = stage.put(own.select(k, "text").dropDuplicates([k]).withColumn("doc_id", F.monotonically_increasing_id()), "texts")
    found = near_duplicates(texts, **how).select("doc_id", "component_id").join(texts.select("doc_id", k), "doc_id").select(k, "component_id")
    pairs = stage.put(own.groupBy(k, i).agg(F.count("*").alias("n")), "pairs")
    least = pairs.groupBy(k).agg(F.min(F.struct(F.col(i).isNull().alias("none"), i)).alias("of"))
    best = least.join(found, k).groupBy("component_id").agg(F.min(F.struct("of", k)).alias("w"))
    best = best.select(F.col(f"w.{k}").alias("b_key"), F.col(f"w.of.{i}").alias("b_id"), F.lit(True).alias("stays"))
    marked = stage.put(pairs.join(best, (F.col(k) == F.col("b_key")) & F.col(i).eqNullSafe(F.col("b_id")), "left").select(k, i, "n", "stays"), "marked")
    stage.drop(texts)
    stage.drop(pairs)
    same = (key == F.col(k)) & doc_id.eqNullSafe(F.col(i))
    kept = docs.join(marked.where("stays IS NULL").select(k, i), same, "left_anti")
    twice = marked.where("stays AND n > 1").select(k, i)
    if not twice.isEmpty():  # rows with one text and one doc_id: only these are grouped with all their columns
        one = docs.join(twice, same, "left_semi").withColumn(k, key).dropDuplicates(["doc_id", k])
        kept = kept.join(twice, same, "left_anti").unionByName(one.drop(k))
    return kept.select(*[F.col(f"`{c}`") for c in docs.columns])
