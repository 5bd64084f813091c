"""Token counts without token ids.

A text is cut into pre-tokens. Of each run of texts the distinct pre-tokens form one table, in which a pre-token's
pieces are counted once (and remembered by the worker, within a bound in bytes). The texts' own table holds how often
each has each pre-token; joined by the pre-token's code and multiplied, it gives the sums. A count is the
length of the vocabulary model's answer for one pre-token; no ids of a text are ever listed.

Nulls count as empty texts (0 tokens). Special strings count as one token, as the library counts them. Rows come
back one for one: repeated rows and ties stay, other columns are ignored, whatever their names, an empty table gives
an empty result. Very long texts make a run of their own.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import chain

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .pretokens import byte_letters, load, specials
from .runtime import ENTRY, memo, pick

MEMO_BYTES = 96 << 20


def slices(texts: list[str], chars: int = 2_000_000) -> Iterator[tuple[int, int]]:
    """Row ranges of about so many characters, so that a batch of very long texts stays bounded."""
    start = size = 0
    for i, t in enumerate(texts):
        size += len(t)
        if size >= chars:
            yield start, i + 1
            start, size = i + 1, 0
    if start < len(texts):
        yield start, len(texts)


def _piece_counter(path: str):
    """Pieces of one pre-token, by the vocabulary's model alone: a pre-token needs no normalising and no splitting."""
    special, model = specials(path), load(path).model
    letters = {b: c for c, b in byte_letters().items()}

    def count(word: str) -> int:
        if word in special.ids:
            return 1
        return len(model.tokenize(word.encode().decode("latin-1").translate(letters)))

    return count


def count_tokens(texts: list[str], path: str) -> np.ndarray:
    """Tokens of each text, special tokens neither added nor hidden."""
    out = np.zeros(len(texts), dtype=np.int64)
    special, count = specials(path), _piece_counter(path)
    for at, stop in slices(texts):
        split = [special.pre_tokens(t) for t in texts[at:stop]]
        total = sum(map(len, split))
        if not total:
            continue
        distinct = list(set().union(*split))
        number = dict(zip(distinct, range(len(distinct)), strict=True))
        code = np.fromiter(map(number.__getitem__, chain.from_iterable(split)), dtype=np.int64, count=total)
        known = memo(f"piece counts:{path}", MEMO_BYTES)
        fresh = [w for w in distinct if w not in known]
        known.learn(((w, count(w)) for w in fresh), sum(map(len, fresh)) + ENTRY * len(fresh))
        pieces = np.fromiter(map(known.__getitem__, distinct), dtype=np.int64, count=len(distinct))
        owner = np.repeat(np.arange(len(split)), [len(s) for s in split])
        pair, frequency = np.unique(owner * len(distinct) + code, return_counts=True)
        owner, code = np.divmod(pair, len(distinct))
        out[at:stop] = np.bincount(owner, weights=frequency * pieces[code], minlength=len(split)).astype(np.int64)
    return out


def token_counts(docs: DataFrame, tokenizer_path: str, *, limit: int = 512, key: str = "doc_id", text: str = "text") -> DataFrame:
    """doc_id, n_bytes (UTF-8), n_tokens, over_limit (n_tokens > limit) for each row of docs."""
    narrow = pick(docs, key, text).select(F.col(key).cast("long").alias("doc_id"), F.coalesce(F.col(text).cast("string"), F.lit("")).alias("text"))

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            yield pd.DataFrame({"doc_id": b["doc_id"], "n_bytes": b["n_bytes"], "n_tokens": count_tokens(list(b["text"]), tokenizer_path)})

    counted = narrow.withColumn("n_bytes", F.octet_length("text").cast("long")).mapInPandas(run, "doc_id long, n_bytes long, n_tokens long")
    return counted.withColumn("over_limit", F.col("n_tokens") > limit)
