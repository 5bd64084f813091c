"""Token ids as one wavelet matrix a shard.

Documents are dealt to shards in ascending doc_id order. A shard holds its ids as bit planes from the
highest bit down; each plane is the order left by a stable split on the plane before. A rank directory (ones
before every 512 bits) serves access, rank (count of an id before a place) and select (place of an id's n-th
occurrence): access and rank walk the planes downwards, select finds the id's run on the lowest plane and walks back up
by the planes' own selects.

File format, little endian: magic "WMX2", u32 length of the head, the head (zstd), then the blocks. The head has u32 planes,
u64 length n, u64 documents d, d doc ids (i64), d lengths (u64), then for each plane u64 zeros, u32 directory entries,
the directory (u32), u32 blocks and their compressed sizes (u32). A block is 65,536 bytes of a plane's bits, compressed on its own, so a
query reads the head and the blocks it meets (`bytes_read` tells how much that was), not the file. Files are the `body`
values of a Parquet table (shard, seq, body), since only Spark's writers reach every store; `export` copies them to
single files. `wordbook.encode_texts` makes the ids.

Null texts are empty: only the end id. Documents without doc_id come first, in one order with the rest. Rows
with equal doc_id follow each other in any order; each has its own entry. A shard closes when a run of texts (about
2,000,000 characters, or one longer text) brings it to `shard_ids` ids, so memory is bounded whatever repeats. An empty table gives no shards. Other columns are ignored, whatever their names.
"""

from __future__ import annotations

import struct
import zlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
import zstandard
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .runtime import Stage, arrow_batch, pick, told_bytes
from .tokens import slices
from .wordbook import encode_texts

BLOCK = 512
STORED = 1 << 16  # bytes of a plane compressed together
MAGIC = b"WMX2"


class Plane:
    """The bits of one plane. Stored blocks are decompressed when a query first meets them."""

    def __init__(self, zeros: int, ones: np.ndarray, blocks: list):
        self.zeros, self.ones, self.blocks = zeros, ones, blocks
        self.read = 0  # compressed bytes of the blocks met so far

    @staticmethod
    def of(bits: np.ndarray) -> Plane:
        packed = np.packbits(bits, bitorder="little")
        packed = np.concatenate([packed, np.zeros(-len(packed) % (BLOCK // 8), dtype=np.uint8)])
        counts = np.bitwise_count(packed.view(np.uint64)).reshape(-1, BLOCK // 64).sum(1)
        ones = np.concatenate([[0], np.cumsum(counts)]).astype(np.uint32)
        return Plane(int(len(bits) - ones[-1]), ones, [packed[i : i + STORED] for i in range(0, len(packed), STORED)])

    def _stored(self, no: int) -> np.ndarray:
        if isinstance(self.blocks[no], bytes):
            self.read += len(self.blocks[no])
            self.blocks[no] = np.frombuffer(zstandard.ZstdDecompressor().decompress(self.blocks[no]), dtype=np.uint8)
        return self.blocks[no]

    def packed(self) -> np.ndarray:
        parts = [self._stored(i) for i in range(len(self.blocks))]
        return np.concatenate(parts) if parts else np.empty(0, dtype=np.uint8)

    def _block(self, no: int) -> np.ndarray:
        """The bits of one block of the directory."""
        at = no * (BLOCK // 8)
        return np.unpackbits(self._stored(at // STORED)[at % STORED : at % STORED + BLOCK // 8], bitorder="little")

    def bit(self, at: int) -> int:
        return int(self._block(at // BLOCK)[at % BLOCK])

    def rank1(self, at: int) -> int:
        """Ones before a place."""
        no, rest = divmod(at, BLOCK)
        return int(self.ones[no]) + (int(self._block(no)[:rest].sum()) if rest else 0)

    def select(self, bit: int, nth: int) -> int:
        """Place of the nth one (bit 1) or zero (bit 0), counted from 0; it must be there."""
        if bit:
            no = int(np.searchsorted(self.ones, nth, side="right")) - 1
            return no * BLOCK + int(np.flatnonzero(self._block(no))[nth - int(self.ones[no])])
        before = np.arange(len(self.ones), dtype=np.int64) * BLOCK - self.ones
        no = int(np.searchsorted(before, nth, side="right")) - 1
        return no * BLOCK + int(np.flatnonzero(self._block(no) == 0)[nth - int(before[no])])


class WaveletMatrix:
    """Bit planes with rank and select over a sequence of ids."""

    def __init__(self, n: int, planes: list[Plane], doc_ids: np.ndarray, lengths: np.ndarray, head_size: int = 0):
        self.n, self.planes, self.doc_ids, self.lengths, self.head_size = n, planes, doc_ids, lengths, head_size

    @staticmethod
    def build(ids: np.ndarray, doc_ids: np.ndarray, lengths: np.ndarray) -> WaveletMatrix:
        depth = max(1, int(ids.max(initial=0)).bit_length())
        level = ids.astype(np.uint16 if depth <= 16 else np.uint32)
        planes = []
        for bit in range(depth - 1, -1, -1):
            b = (level & level.dtype.type(1 << bit)) != 0
            planes.append(Plane.of(b))
            level = np.concatenate([np.compress(~b, level), np.compress(b, level)])
        return WaveletMatrix(len(ids), planes, np.asarray(doc_ids, dtype=np.int64), np.asarray(lengths, dtype=np.uint64))

    # -- queries ---------------------------------------------------------------------------------
    @property
    def bytes_read(self) -> int:
        """Compressed bytes that were needed so far, of a matrix that was loaded."""
        return self.head_size + sum(p.read for p in self.planes)

    def access(self, at: int) -> int:
        """The id at a place."""
        value = 0
        for plane in self.planes:
            bit, ones = plane.bit(at), plane.rank1(at)
            value = value << 1 | bit
            at = plane.zeros + ones if bit else at - ones
        return value

    def _run(self, token: int, at: int) -> tuple[int, int]:
        """Where the id's run starts below the lowest plane, and where those before `at` end."""
        depth, start = len(self.planes), 0
        if token < 0 or token >> depth:
            return 0, 0
        for level, plane in enumerate(self.planes):
            a, b = plane.rank1(start), plane.rank1(at)
            if token >> (depth - 1 - level) & 1:
                start, at = plane.zeros + a, plane.zeros + b
            else:
                start, at = start - a, at - b
        return start, at

    def rank(self, token: int, at: int) -> int:
        """Occurrences of an id before a place."""
        start, end = self._run(token, at)
        return end - start

    def select(self, token: int, nth: int) -> int:
        """Place of the nth occurrence (from 0) of an id; -1 if there are fewer."""
        start, end = self._run(token, self.n)
        if nth < 0 or nth >= end - start:
            return -1
        at = start + nth
        for level in range(len(self.planes) - 1, -1, -1):
            plane, bit = self.planes[level], token >> (len(self.planes) - 1 - level) & 1
            at = plane.select(bit, at - plane.zeros if bit else at)
        return at

    def ids(self) -> np.ndarray:
        """All ids in order: the splits undone from the lowest plane up."""
        dtype = np.uint16 if len(self.planes) <= 16 else np.uint32
        level = np.zeros(self.n, dtype=dtype)
        for bit, plane in enumerate(reversed(self.planes)):
            b = np.unpackbits(plane.packed(), bitorder="little")[: self.n].view(bool)
            up = np.empty(self.n, dtype=dtype)
            up[np.flatnonzero(~b)] = level[: plane.zeros]
            up[np.flatnonzero(b)] = level[plane.zeros :] | dtype(1 << bit)
            level = up
        return level.astype(np.uint32)

    # -- file format -----------------------------------------------------------------------------
    def dumps(self) -> bytes:
        press = zstandard.ZstdCompressor(level=1)
        head = [struct.pack("<IQQ", len(self.planes), self.n, len(self.doc_ids)), self.doc_ids.astype("<i8").tobytes(), self.lengths.astype("<u8").tobytes()]
        body = []
        for plane in self.planes:
            blocks = [press.compress(plane._stored(i).tobytes()) for i in range(len(plane.blocks))]
            body += blocks
            sizes = np.array([len(x) for x in blocks], dtype="<u4")
            head += [struct.pack("<QI", plane.zeros, len(plane.ones)), plane.ones.astype("<u4").tobytes(), struct.pack("<I", len(sizes)), sizes.tobytes()]
        packed = press.compress(b"".join(head))
        return b"".join([MAGIC, struct.pack("<I", len(packed)), packed, *body])

    @staticmethod
    def loads(body: bytes) -> WaveletMatrix:
        if body[:4] != MAGIC:
            raise ValueError("not a wavelet matrix file")
        (size,) = struct.unpack_from("<I", body, 4)
        head, place = zstandard.ZstdDecompressor().decompress(body[8 : 8 + size]), 8 + size
        depth, n, d = struct.unpack_from("<IQQ", head)
        at = 20
        doc_ids, lengths = np.frombuffer(head, "<i8", d, at), np.frombuffer(head, "<u8", d, at + 8 * d)
        at += 16 * d
        planes = []
        for _ in range(depth):
            zeros, marks = struct.unpack_from("<QI", head, at)
            ones = np.frombuffer(head, "<u4", marks, at + 12)
            at += 12 + 4 * marks
            (count,) = struct.unpack_from("<I", head, at)
            sizes = np.frombuffer(head, "<u4", count, at + 4)
            at += 4 + 4 * count
            blocks = []
            for s in sizes.tolist():
                blocks.append(body[place : place + s])
                place += s
            planes.append(Plane(zeros, ones, blocks))
        return WaveletMatrix(n, planes, doc_ids, lengths, 8 + size)


NO_ID = -(1 << 63)
#: Bytes of the table (as its files tell them) for one range of documents.
RANGE_BYTES = 64 << 20


def _ranges(docs: DataFrame) -> int:
    """Ranges in proportion to the table's bytes, so that a range stays of one size whatever the table's."""
    least = int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    return max(least, min(told_bytes(docs) // RANGE_BYTES, 1_000_000))


def write_shards(docs: DataFrame, tokenizer_path: str, *, end_id: int = 1, shard_ids: int = 2_000_000, partitions: int | None = None) -> DataFrame:
    """Writes the files in the shared folder; returns the table (shard, seq, n_ids, body) read back from there."""
    spark = docs.sparkSession
    stage = Stage(spark, "wavelet")
    key = F.coalesce(F.col("doc_id").cast("long"), F.lit(NO_ID))
    narrow = pick(docs, "doc_id", "text").select(key.alias("doc_id"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    parts = partitions or _ranges(docs)
    ordered = narrow.repartitionByRange(parts, "doc_id").sortWithinPartitions("doc_id").withColumn("shard", F.spark_partition_id())

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        seq, held, ids, lengths, doc_ids, shard = 0, 0, [], [], [], 0

        def close() -> pd.DataFrame:
            matrix = WaveletMatrix.build(np.concatenate(ids), np.concatenate(doc_ids), np.concatenate(lengths))
            return pd.DataFrame({"shard": [shard], "seq": [seq], "n_ids": [held], "body": [matrix.dumps()]})

        for b in batches:
            shard = int(b["shard"].iloc[0]) if len(b) else shard
            texts, own = list(b["text"]), b["doc_id"].to_numpy(dtype=np.int64)
            for at, stop in slices(texts, 2_000_000):
                got, count = encode_texts(texts[at:stop], tokenizer_path, end_id)
                ids.append(got)
                lengths.append(count)
                doc_ids.append(own[at:stop])
                held += len(got)
                if held >= shard_ids:
                    yield close()
                    seq, held, ids, lengths, doc_ids = seq + 1, 0, [], [], []
        if ids:
            yield close()

    with arrow_batch(spark, 1_000):  # put() runs the plan here
        return stage.put(ordered.mapInPandas(run, "shard int, seq int, n_ids long, body binary"), "shards")


def read_documents(shards: DataFrame) -> DataFrame:
    """doc_id, start, n_tokens, ids_crc32 of each document, from the files."""
    # A shard's start: ids of the range partitions before it, then of the files before it in its own. One row a
    # partition, then one a file, is all that is ordered.
    totals = shards.groupBy("shard").agg(F.sum("n_ids").alias("n"))
    before = Window.orderBy("shard").rowsBetween(Window.unboundedPreceding, -1)
    bases = totals.select("shard", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("base"))
    inner = Window.partitionBy("shard").orderBy("seq").rowsBetween(Window.unboundedPreceding, -1)
    files = shards.select("shard", "seq", "n_ids").withColumn("inner", F.coalesce(F.sum("n_ids").over(inner), F.lit(0)))
    starts = files.join(bases, "shard").select("shard", "seq", (F.col("base") + F.col("inner")).alias("first"))

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            for shard, seq, body in zip(b["shard"], b["seq"], b["body"], strict=True):
                matrix = WaveletMatrix.loads(body)
                ids = matrix.ids().astype("<u4")
                ends = np.cumsum(matrix.lengths.astype(np.int64))
                begins = ends - matrix.lengths.astype(np.int64)
                crc = [zlib.crc32(ids[s:e].tobytes()) for s, e in zip(begins, ends, strict=True)]
                yield pd.DataFrame({"shard": shard, "seq": seq, "doc_id": matrix.doc_ids, "begin": begins, "n_tokens": ends - begins, "ids_crc32": crc})

    # A scan partition has maxPartitionBytes of files at most, or one row group; so has a batch.
    found = shards.select("shard", "seq", "body").mapInPandas(run, "shard int, seq int, doc_id long, begin long, n_tokens long, ids_crc32 long")
    out = found.join(starts, ["shard", "seq"])
    return out.select(F.when(F.col("doc_id") != NO_ID, F.col("doc_id")).alias("doc_id"), (F.col("first") + F.col("begin")).alias("start"), "n_tokens", "ids_crc32")


def export(shards: DataFrame, folder: str) -> list[str]:
    """Copies the files, one at a time, to a local folder of the driver."""
    import os

    os.makedirs(folder, exist_ok=True)
    names = []
    for r in shards.select("shard", "seq", "body").toLocalIterator():
        names.append(f"{folder}/part-{r['shard']:06d}-{r['seq']:06d}.wmx")
        with open(names[-1], "wb") as f:
            f.write(bytes(r["body"]))
    return sorted(names)
