"""Repeated passages: a log-structured index of window fingerprints, then exact windows.

A window is `width` consecutive words. Its fingerprint is its anchor: the least hash among its inner runs of
`GRAM` words, so equal windows have equal fingerprints, and a text has far fewer of them than windows. The index
keeps fingerprints in immutable runs, dealt to buckets by fingerprint and sorted in them:

* `append(batch)` merge-joins the batch's fingerprints with the runs and returns those seen before or twice in
  the batch, then writes the batch as a new run. Only the batch is shuffled: runs are read bucket by bucket where they lie;
* when more than `fan` runs lie there, `compact()` merges them into one, also bucket by bucket.

Repeated fingerprints only nominate windows. These are verified on their words: each nominated window is spelled out
and its 128-bit cryptographic digest compared, and a word is removed if a window that covers it starts at two places.
Texts are told apart by 128 bits of their sha256. Equal texts need no windows: if they are long enough for one, all
their words go.

`substring_dedup` and `without_repeats` judge a whole table; `repeats_of_batch` judges a new batch against what the index has seen.

Hot passages are pre-aggregated before each shuffle (a fingerprint or window is one row a task, whatever
its number of copies); where places are joined to them, the other side is a written table, so that Spark splits hot keys.
Nothing is sampled or capped.

Null or wordless texts: 0 words, nothing removed, sha256 of nothing. Texts shorter than a window stay whole.
Repeated rows are copies of each other. Rows without doc_id are judged like others. Other columns are ignored (or
handed on by `without_repeats`), whatever their names. An empty table gives an empty result.
"""

from __future__ import annotations

from collections.abc import Iterator
from hashlib import blake2b, sha256

import numpy as np
import pandas as pd
import zstandard
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import textvec as V
from .runtime import Stage, arrow_batch, pick, serve, text_key, unused

GRAM = 16


def _place(key: bytes, at: np.ndarray) -> np.ndarray:
    """A number for a place: text key and word position mixed."""
    return V.mix(V.mix(at.astype(np.uint64) + np.uint64(1)) ^ np.uint64(int.from_bytes(key[:8], "little")))


def anchors(words: np.ndarray, width: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(gram hashes, least gram of each window, mask of grams that are some window's anchor)."""
    gram = min(GRAM, width)
    span = width - gram + 1
    x = V.shingles(words, gram)
    least = V.sliding(x, span, np.minimum)
    pad = np.zeros(span - 1, dtype=np.uint64)
    chosen = V.sliding(np.concatenate([pad, least, pad]), span, np.maximum) == x
    return x, least, chosen


def _words(text: str) -> np.ndarray:
    return V.words_of(text.encode("utf-8", "surrogatepass"))


def _keys(texts: DataFrame) -> DataFrame:
    """text (as a string, not null) and its key."""
    return texts.select(F.col("`text`").cast("string").alias("text")).where("text IS NOT NULL").withColumn("key", text_key(F.col("text")))


class FingerprintIndex:
    """Fingerprints of all texts so far. Runs are bucketed tables (fp, again), sorted by fp; again: seen at two places."""

    def __init__(self, spark: SparkSession, *, width: int = 35, fan: int = 2, buckets: int | None = None):
        self.spark, self.width, self.fan = spark, width, fan
        self.buckets = buckets or int(spark.conf.get("spark.sql.shuffle.partitions"))
        self.stage = Stage(spark, "windows")
        self.runs: list[DataFrame] = []
        self.scratch: list[DataFrame] = []

    def _first_pass(self, texts: DataFrame) -> DataFrame:
        width = self.width

        def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
            serve("repeated passages")
            done: set[bytes] = set()
            for b in batches:
                fps, places = [], []
                for text, key in zip(b["text"], b["key"], strict=True):
                    if key in done:  # one copy a task is enough
                        continue
                    done.add(key)
                    words = _words(text)
                    if len(words) >= width:
                        x, _, chosen = anchors(words, width)
                        at = np.flatnonzero(chosen)
                        fps.append(x[at])
                        places.append(_place(key, at))
                if fps:
                    fp, place = np.concatenate(fps), np.concatenate(places)
                    order = np.argsort(fp, kind="stable")
                    fp, place = fp[order].view(np.int64), place[order].view(np.int64)
                    starts = np.flatnonzero(np.concatenate([[True], fp[1:] != fp[:-1]]))
                    yield pd.DataFrame({"fp": fp[starts], "lo": np.minimum.reduceat(place, starts), "hi": np.maximum.reduceat(place, starts)})

        found = texts.select("text", "key").mapInPandas(run, "fp long, lo long, hi long")
        return found.groupBy("fp").agg(F.min("lo").alias("lo"), F.max("hi").alias("hi")).select("fp", (F.col("lo") != F.col("hi")).alias("again"))

    def append(self, texts: DataFrame) -> DataFrame:
        """Index a batch (columns text and key, texts not null). Returns the batch's repeated fingerprints (fp)."""
        batch = self._first_pass(texts)
        for older in self.runs:
            batch = batch.join(older.select("fp", F.lit(True).alias("known")).hint("merge"), "fp", "left").select("fp", (F.col("again") | F.coalesce("known", F.lit(False))).alias("again"))
        run = self.stage.put_bucketed(batch, "run", "fp", self.buckets)
        self.runs.append(run)
        hits = self.stage.put(run.where("again").select("fp"), "hits")  # outlives the run
        self.scratch.append(hits)
        if len(self.runs) > self.fan:
            self.compact()
        return hits

    def compact(self) -> None:
        """Merge all runs into one sorted run: equal buckets of two runs are joined in place, nothing is shuffled."""
        if len(self.runs) < 2:
            return
        merged, both = self.runs[0], F.coalesce("again", F.lit(False)) | F.coalesce("more", F.lit(False))
        for other in self.runs[1:]:
            other = other.select("fp", F.col("again").alias("more")).hint("merge")
            merged = merged.join(other, "fp", "full").select("fp", (both | (F.col("again").isNotNull() & F.col("more").isNotNull())).alias("again"))
        old, self.runs = self.runs, [self.stage.put_bucketed(merged, "run", "fp", self.buckets)]
        for run in old:
            self.stage.drop(run)

    def clear(self) -> None:
        """Remove the runs and what was staged for one answer."""
        for table in [*self.runs, *self.scratch]:
            self.stage.drop(table)
        self.runs, self.scratch = [], []

    def repeated(self) -> DataFrame:
        """Fingerprints seen at two places or more, over all runs."""
        if len(self.runs) == 1:
            return self.runs[0].where("again").select("fp")
        # A later run marks what it shares with earlier ones, so the marked rows are all there are.
        marked = [run.where("again").select("fp") for run in self.runs]
        for other in marked[1:]:
            marked[0] = marked[0].join(other, "fp", "full")
        return marked[0]


def _occurrences(texts: DataFrame, width: int) -> DataFrame:
    """fp, key, at: places of anchors in the texts, one copy of a text a task."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        serve("repeated passages")
        done: set[bytes] = set()
        for b in batches:
            out = []
            for text, key in zip(b["text"], b["key"], strict=True):
                if key in done:
                    continue
                done.add(key)
                words = _words(text)
                if len(words) >= width:
                    x, _, chosen = anchors(words, width)
                    at = np.flatnonzero(chosen)
                    out.append(pd.DataFrame({"fp": x[at].view(np.int64), "key": [key] * len(at), "at": at.astype(np.int32)}))
            if out:
                yield pd.concat(out, ignore_index=True)

    return texts.select("text", "key").mapInPandas(run, "fp long, key binary, at int")


def _packed(texts: DataFrame, *, once: bool) -> DataFrame:
    """key, body: zstd of the text, so that a shuffle of texts stays small."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        serve("repeated passages")
        done: set[bytes] = set()
        press = zstandard.ZstdCompressor(level=3)
        for b in batches:
            if once:
                fresh = [k not in done and not done.add(k) for k in b["key"]]
                b = b[fresh]
            yield pd.DataFrame({"key": b["key"], "body": [press.compress(t.encode("utf-8", "surrogatepass")) for t in b["text"]]})

    return texts.select("text", "key").mapInPandas(run, "key binary, body binary")


def _text_of(body: bytes) -> bytes:
    return zstandard.ZstdDecompressor().decompressobj().decompress(body)


def _spelled(words: list[bytes], starts: np.ndarray, width: int) -> list[bytes]:
    """Digest of each window's words, joined by one blank."""
    whole, sizes = b" ".join(words), np.array([len(w) + 1 for w in words])
    ends = np.cumsum(sizes)
    begins = ends - sizes
    return [blake2b(whole[a:b], digest_size=16).digest() for a, b in zip(begins[starts].tolist(), (ends[starts + width - 1] - 1).tolist(), strict=True)]


def _nominated(width: int):
    """Windows with a repeated fingerprint: one row a run of neighbouring windows, with their digests."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        serve("repeated passages")
        for b in batches:
            for at in range(0, len(b), 200):
                out = []
                for key, body, places in zip(*(b[c].iloc[at : at + 200] for c in ("key", "body", "places")), strict=True):
                    text = _text_of(body)
                    x, least, _ = anchors(V.words_of(text), width)
                    hot = np.full(len(x), np.iinfo(np.uint64).max, dtype=np.uint64)
                    where = np.asarray(places, dtype=np.int64)
                    hot[where] = x[where]
                    start = np.flatnonzero(V.sliding(hot, len(x) - len(least) + 1, np.minimum) == least)
                    if len(start):
                        cut = np.flatnonzero(np.concatenate([[True], np.diff(start) != 1]))
                        digests = _spelled(_split(text), start, width)
                        stops = [*cut[1:].tolist(), len(start)]
                        out.append(pd.DataFrame({"key": [key] * len(cut), "at": start[cut].astype(np.int32), "windows": [digests[a:b] for a, b in zip(cut.tolist(), stops, strict=True)]}))
                if out:
                    yield pd.concat(out, ignore_index=True)

    return run


def repeated_windows(texts: DataFrame, hits: DataFrame, index: FingerprintIndex) -> DataFrame:
    """key, starts: starts of the windows of each text that also start elsewhere (other text or place). hits: a
    written table of the fingerprints that can repeat."""
    width, stage = index.width, index.stage
    found = _occurrences(texts, width).join(hits, "fp")
    per_text = found.groupBy("key").agg(F.collect_set("at").alias("places"))  # bounded by one text
    rows = per_text.join(_packed(texts, once=True), "key").mapInPandas(_nominated(width), "key binary, at int, windows array<binary>")
    rows = stage.put(rows, "nominated")
    flat = rows.select("key", "at", F.posexplode("windows").alias("i", "window"))
    place = F.xxhash64("key", F.col("at") + F.col("i"))
    twice = flat.select("window", place.alias("place")).groupBy("window").agg(F.min("place").alias("lo"), F.max("place").alias("hi")).where("lo <> hi").select("window")
    twice = stage.put(twice, "twice")  # a table of its own, so that Spark splits hot windows in the join
    index.scratch += [rows, twice]
    again = flat.join(twice, "window").select("key", (F.col("at") + F.col("i")).alias("start"))
    return again.groupBy("key").agg(F.collect_set("start").alias("starts"))  # bounded by one text


def repeats_of_batch(batch: DataFrame, history: DataFrame, index: FingerprintIndex) -> DataFrame:
    """Appends a batch (with a column text) to an index that has seen `history`, and returns key, starts: the windows of
    each text of the batch that start elsewhere, in the history or in the batch. key: text_key of the text. Texts that the
    history has already give nothing new to compare with; their windows count as repeated all the same.

    Where the index knows no fingerprint of the batch, the history isn't read."""
    new, old = _keys(batch), _keys(history)
    with arrow_batch(batch.sparkSession, 1_000):
        hits = index.append(new)
        if hits.isEmpty():
            return batch.sparkSession.createDataFrame([], "key binary, starts array<int>")
        # A text of the history is another place than the same text in the batch.
        marked = old.select("text", F.concat(F.col("key"), F.lit(b"h")).alias("key"))
        found = repeated_windows(new.unionByName(marked), hits, index)
        return index.stage.put(found.where(F.length("key") == 16), "of-batch")


def _spans(starts, width: int, n: int) -> np.ndarray:
    """Mask of the words that stay."""
    edge = np.zeros(n + 1, dtype=np.int64)
    at = np.asarray(starts, dtype=np.int64)
    np.add.at(edge, at, 1)
    np.add.at(edge, np.minimum(at + width, n), -1)
    return np.cumsum(edge[:-1]) == 0


def kept_words(text: bytes, starts, width: int) -> tuple[int, list[bytes]]:
    words = _split(text)
    if not len(starts):
        return len(words), words
    keep = _spans(starts, width, len(words))
    return len(words), [w for w, k in zip(words, keep, strict=True) if k]


def _split(text: bytes) -> list[bytes]:
    return text.split()  # bytes: blanks are x20 and x09 to x0D, as in textvec


def _starts(texts: DataFrame, stage: Stage, *, width: int, batches: int) -> DataFrame:
    """Starts of repeated windows by key, as a written table; the texts go through an index in so many batches."""
    index = FingerprintIndex(texts.sparkSession, width=width)
    with arrow_batch(texts.sparkSession, 1_000):
        for i in range(batches):
            index.append(texts.where(F.pmod(F.xxhash64("key"), F.lit(batches)) == i))
        index.compact()
        hits = index.stage.put(index.repeated(), "repeated")
        index.scratch.append(hits)
        stage.settle()
        starts = stage.put(repeated_windows(texts, hits, index), "starts")
        index.clear()
        stage.settle()
    return starts


def substring_dedup(docs: DataFrame, *, width: int = 35, batches: int = 2) -> DataFrame:
    """doc_id, n_words, n_removed, kept_sha256 of each row of docs."""
    spark = docs.sparkSession
    stage = Stage(spark, "cut", docs)
    narrow = pick(docs, "doc_id", "text").select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    texts = narrow.withColumn("key", text_key(F.col("text")))
    starts = _starts(texts.select("text", "key"), stage, width=width, batches=batches)
    empty = sha256(b"").hexdigest()

    def whole(parts: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        serve("repeated passages")
        for b in parts:
            words = [_split(t.encode("utf-8", "surrogatepass")) for t in b["text"]]
            yield pd.DataFrame({"doc_id": b["doc_id"], "key": b["key"], "n_words": [len(w) for w in words], "whole": [sha256(b" ".join(w)).hexdigest() for w in words]})

    def cut(parts: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        serve("repeated passages")
        for b in parts:
            got = [kept_words(_text_of(t), s, width) for t, s in zip(b["body"], b["starts"], strict=True)]
            yield pd.DataFrame({"key": b["key"], "n_kept": [len(w) for _, w in got], "cut": [sha256(b" ".join(w)).hexdigest() for _, w in got]})

    with arrow_batch(spark, 1_000):
        rows = stage.put(texts.select("doc_id", "key", "text").mapInPandas(whole, "doc_id long, key binary, n_words long, whole string"), "rows")
        bodies = _packed(texts, once=True)
        trimmed = bodies.join(starts, "key").mapInPandas(cut, "key binary, n_kept long, cut string").groupBy("key").agg(F.min("n_kept").alias("n_kept"), F.min("cut").alias("cut"))
        copies = rows.groupBy("key").agg(F.count("*").alias("copies")).where("copies > 1")
        touched = stage.put(trimmed.join(copies, "key", "full"), "touched")  # only texts that change
    out = rows.join(touched, "key", "left")
    all_gone = (F.col("copies") > 1) & (F.col("n_words") >= width)
    kept = F.when(all_gone, F.lit(0)).otherwise(F.coalesce("n_kept", "n_words"))
    digest = F.when(all_gone, F.lit(empty)).otherwise(F.coalesce("cut", "whole"))
    return out.select("doc_id", "n_words", (F.col("n_words") - kept).alias("n_removed"), digest.alias("kept_sha256"))


def without_repeats(docs: DataFrame, *, width: int = 50, batches: int = 2) -> DataFrame:
    """docs with repeated passages cut from text and n_chars set anew. Texts without one stay as they are;
    where words go, those that stay are joined by one blank. Equal texts of a window or more lose all. Null texts stay
    null, and all other columns as they were, whatever their names; an empty table stays empty."""
    spark = docs.sparkSession
    stage = Stage(spark, "cut", docs)
    text = F.col("`text`").cast("string")
    starts = _starts(_keys(docs), stage, width=width, batches=batches)
    copies = _keys(docs).groupBy("key").agg(F.count("*").alias("copies")).where("copies > 1")
    touched = stage.put(starts.join(copies, "key", "full"), "touched")  # only texts that change
    k, at, n = unused(docs, "text_key"), unused(docs, "cut_starts"), unused(docs, "cut_copies")
    names = touched.select(F.col("key").alias(k), F.col("starts").alias(at), F.col("copies").alias(n))

    @F.pandas_udf("string")
    def trim(texts: pd.Series, cut: pd.Series, copied: pd.Series) -> pd.Series:
        serve("repeated passages")
        out = []
        for t, s, c in zip(texts, cut, copied, strict=True):
            if t is None or (s is None and not c):
                out.append(t)
                continue
            raw = t.encode("utf-8", "surrogatepass")
            n, words = kept_words(raw, [] if s is None else s, width)
            if c and n >= width:
                words = []
            out.append(t if len(words) == n else b" ".join(words).decode("utf-8", "surrogatepass"))
        return pd.Series(out, dtype=object)

    marked = docs.withColumn(k, text_key(text)).join(names, k, "left")
    new = trim(text, F.col(at), F.coalesce(F.col(n) > 1, F.lit(False)))
    cut = marked.select(*[new.alias("text") if c == "text" else F.col(f"`{c}`") for c in docs.columns])
    if "n_chars" not in docs.columns:
        return cut
    size = F.when(F.col("text").isNull(), F.col("n_chars")).otherwise(F.length("text")).cast(docs.schema["n_chars"].dataType)
    return cut.withColumn("n_chars", size)
