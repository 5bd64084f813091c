"""Toxicity by non-negative positive-unlabelled learning.

Confirmed toxic rows are the positives; every other text is unlabelled, whatever it may hold. A linear
model over hashed word and word-prefix features is trained in numpy on the risk

    prior * R_pos(+) + max(0, R_unl(-) - prior * R_pos(-)),

with the class prior estimated from the labelled rows; where the second term falls below zero on a batch, its
gradient is turned round, as the non-negative estimator asks. Training takes at most `max_positive` and
`max_unlabelled` rows (documented bounds, chosen by hash of the text, so that they are the same at every run); scoring
reads every whole text. Scores depend on the text alone: equal texts have equal scores.

Null and empty texts have no features: their score is that of the bias. Repeated rows stay; rows without doc_id
are scored and never held out. Without a positive row in training, or without a feature that sets positives apart, every score is about 2e-9. An empty table
gives an empty result. Other columns are ignored (`clean` hands them on, whatever their names).
"""

from __future__ import annotations

import re
from collections.abc import Callable, Iterator
from hashlib import blake2b

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .runtime import ENTRY, Memo, Stage, memo, pick, serve, unused

BITS = 20
MEMO_BYTES = 48 << 20
_WORD = re.compile(r"[^\W\d_]+")
_PREFIXES = (4, 5, 6, 7, 8)


def _slot(token: str) -> int:
    return int.from_bytes(blake2b(token.encode("utf-8", "surrogatepass"), digest_size=4).digest(), "little") & ((1 << BITS) - 1)


def _slots_of(word: str, known: Memo) -> tuple[int, ...]:
    got = known.get(word)
    if got is None:
        got = known[word] = (_slot("w" + word), *(_slot(f"p{n}" + word[:n]) for n in _PREFIXES if len(word) > n))
        known.weight += len(word) + ENTRY
    return got


def features(text: str | None, known: Memo) -> np.ndarray:
    """Sorted distinct feature slots of the whole text."""
    if not text:
        return np.empty(0, dtype=np.int64)
    words = set(_WORD.findall(text.lower()))
    return np.unique(np.fromiter((s for w in words for s in _slots_of(w, known)), dtype=np.int64))


#: Bias of a model without slots: every score is about 2e-9.
NO_EVIDENCE = -20.0


class Model:
    """Weights of the slots that matter (sorted), and the bias."""

    def __init__(self, slots: np.ndarray, weights: np.ndarray, bias: float):
        self.slots, self.weights, self.bias = slots, weights, bias

    def dense(self) -> np.ndarray:
        out = np.zeros(1 << BITS, dtype=np.float32)
        out[self.slots] = self.weights
        return out


def train(rows: Callable[[], Iterator[tuple[int, np.ndarray]]], prior: float, *, steps: int = 300, rate: float = 0.08, l2: float = 1e-6, max_slots: int = 4_000, least_g: float = 18.0) -> Model:
    """nnPU with the logistic loss, Adam, full batches of positives and dealt batches of unlabelled rows.

    rows() gives (1 for a positive or 0, feature slots) of each row, the same each time: it is read once to count, once to keep
    what concerns the chosen slots. So memory is bounded by max_slots a row, whatever the texts' lengths."""
    size, n = 1 << BITS, [0, 0]
    seen = [np.zeros(size, dtype=np.int64), np.zeros(size, dtype=np.int64)]
    for positive, slots in rows():
        seen[positive][slots] += 1  # slots of a row are distinct
        n[positive] += 1
    (nu, np_), (in_u, in_p) = n, seen
    if not np_ or not nu:
        return Model(np.empty(0, dtype=np.int64), np.empty(0), NO_EVIDENCE)
    # A slot takes part if positives hold it more often than unlabelled rows by a clear margin (signed G statistic).
    a, b, both = (in_p + 0.5) / (np_ + 1), (in_u + 0.5) / (nu + 1), (in_p + in_u + 1.0) / (np_ + nu + 2)
    xlog = lambda n, p, q: n * np.log(p / q)
    g_stat = 2 * (xlog(in_p, a, both) + xlog(np_ - in_p, 1 - a, 1 - both) + xlog(in_u, b, both) + xlog(nu - in_u, 1 - b, 1 - both))
    slots = np.flatnonzero((a > 2 * b) & (in_p >= 3) & (g_stat >= least_g))
    if len(slots) > max_slots:
        slots = np.sort(slots[np.argsort(-g_stat[slots], kind="stable")[:max_slots]])
    del seen, in_u, in_p, a, b, both, g_stat
    if not len(slots):  # nothing sets positives apart: no text has evidence against it
        return Model(slots, np.empty(0), NO_EVIDENCE)
    place = np.full(size, -1, dtype=np.int16)
    place[slots] = np.arange(len(slots))
    held: list[list[np.ndarray]] = [[], []]
    for positive, found in rows():
        at = place[found]
        held[positive].append(at[at >= 0])

    def flat(parts: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
        return np.concatenate(parts).astype(np.int64), np.repeat(np.arange(len(parts)), [len(x) for x in parts])

    (uc, ur), (pc, pr) = map(flat, held)
    w, bias = np.full(len(slots), 1.0), np.log(prior / (1 - prior))
    m, v = np.zeros(len(slots) + 1), np.zeros(len(slots) + 1)
    sigmoid = lambda z: 1 / (1 + np.exp(-np.clip(z, -30, 30)))
    batches = max(1, nu // 8_000)
    bounds = np.linspace(0, nu, batches + 1).astype(int)
    for step in range(1, steps + 1):
        lo, hi = bounds[(step - 1) % batches], bounds[(step - 1) % batches + 1]
        s, e = np.searchsorted(ur, [lo, hi])
        zp = np.bincount(pr, weights=w[pc], minlength=np_) + bias
        zu = np.bincount(ur[s:e] - lo, weights=w[uc[s:e]], minlength=hi - lo) + bias
        risk_u, risk_pn = np.logaddexp(0, zu).mean(), np.logaddexp(0, zp).mean()
        sp, su = sigmoid(zp), sigmoid(zu)
        if risk_u - prior * risk_pn >= 0:
            gp, gu = prior * (sp - 1) / np_ - prior * sp / np_, su / (hi - lo)
        else:  # the estimate went below zero: give back
            gp, gu = prior * sp / np_, -su / (hi - lo)
        g = np.empty(len(slots) + 1)
        g[:-1] = (np.bincount(pc, weights=gp[pr], minlength=len(slots)) + np.bincount(uc[s:e], weights=gu[ur[s:e] - lo], minlength=len(slots))) + l2 * w
        g[-1] = gp.sum() + gu.sum()
        m, v = 0.9 * m + 0.1 * g, 0.999 * v + 0.001 * g * g
        move = rate * (m / (1 - 0.9**step)) / (np.sqrt(v / (1 - 0.999**step)) + 1e-9)
        w, bias = w - move[:-1], bias - move[-1]
    # The bias is set last, so that the mean score of the unlabelled rows is the class prior.
    z = np.bincount(ur, weights=w[uc], minlength=nu)
    low, high = -40.0, 40.0
    for _ in range(60):
        bias = (low + high) / 2
        low, high = (bias, high) if sigmoid(z + bias).mean() < prior else (low, bias)
    return Model(slots, w, float(bias))


def fit(docs: DataFrame, labels: DataFrame, *, keep, max_positive: int = 4_000, max_unlabelled: int = 16_000) -> Model:
    """Train on rows of docs for which `keep` (a column condition on doc_id) holds. Labels give the positives and,
    by their share, the class prior; at most so many rows of either kind come to the driver."""
    one = pick(labels, "doc_id", "toxic").where("doc_id IS NOT NULL AND toxic IS NOT NULL").groupBy("doc_id").agg(F.max(F.col("toxic").cast("int")).alias("toxic"))
    one = one.where(keep)
    share = one.agg(F.avg(F.when(F.col("toxic") == 1, 1.0).otherwise(0.0)).alias("p")).first()["p"]
    texts = pick(docs, "doc_id", "text").where(keep & F.col("text").isNotNull()).select(F.col("doc_id"), F.col("text").cast("string").alias("text"))
    # Ranks by hash need no texts: only the rows that are taken carry them to the driver.
    ranked = texts.select("doc_id", F.xxhash64("text").alias("h")).join(one, "doc_id", "left")
    positive = ranked.where("toxic = 1").groupBy("h").agg(F.min("doc_id").alias("doc_id")).orderBy("h").limit(max_positive)
    # The unlabelled sample is drawn from all texts, so that positives are in it by their share.
    other = ranked.groupBy("h").agg(F.min("doc_id").alias("doc_id")).orderBy("h").limit(max_unlabelled)
    taken = F.broadcast(positive.select("doc_id", "h", F.lit(1).alias("pos")).unionByName(other.select("doc_id", "h", F.lit(0).alias("pos"))))

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        serve("toxicity")
        known = memo("toxic words", MEMO_BYTES)
        for b in batches:
            yield pd.DataFrame({"pos": b["pos"], "slots": [features(t, known).astype(np.int32).tobytes() for t in b["text"]]})

    stage = Stage(docs.sparkSession, "toxicity")
    found = texts.withColumn("h", F.xxhash64("text")).join(taken, ["doc_id", "h"]).dropDuplicates(["h", "pos"]).select("pos", "text").mapInPandas(run, "pos int, slots binary")
    drawn = stage.put(found, "drawn")

    def rows() -> Iterator[tuple[int, np.ndarray]]:
        for r in drawn.toLocalIterator():  # max_positive + max_unlabelled rows at most, one partition of them at a time
            yield r["pos"], np.frombuffer(r["slots"], dtype=np.int32)

    prior = min(max(share or 0.01, 0.005), 0.5)
    model = train(rows, prior)
    stage.drop(drawn)
    return model


def score_texts(texts: list[str | None], model: Model) -> np.ndarray:
    dense, known = model.dense(), memo("toxic words", MEMO_BYTES)
    z = np.array([dense[features(t, known)].sum(dtype=np.float64) for t in texts]) + model.bias
    return 1 / (1 + np.exp(-np.clip(z, -30, 30)))


def scored(docs: DataFrame, model: Model, name: str = "score") -> DataFrame:
    """docs plus a column of scores, which docs must not have."""
    sent = docs.sparkSession.sparkContext.broadcast((model.slots, model.weights, model.bias))  # at most max_slots pairs

    @F.pandas_udf("double")
    def score(texts: pd.Series) -> pd.Series:
        serve("toxicity")
        return pd.Series(score_texts(list(texts), Model(*sent.value)))

    return docs.select(*[F.col(f"`{c}`") for c in docs.columns], score(F.col("`text`").cast("string")).alias(name))


def held_out(doc_id) -> F.Column:
    return F.coalesce(F.crc32(F.encode(doc_id.cast("string"), "UTF-8")) % 4 == 2, F.lit(False))


def toxicity(docs: DataFrame, labels: DataFrame, *, threshold: float = 0.3) -> DataFrame:
    """doc_id, held_out, score, predicted of every row of docs; labels of held-out rows are never read."""
    model = fit(docs, labels, keep=~held_out(F.col("doc_id")))
    out = scored(pick(docs, "doc_id", "text"), model)
    return out.select(F.col("doc_id").cast("long").alias("doc_id"), held_out(F.col("doc_id")).alias("held_out"), "score", (F.col("score") >= threshold).cast("int").alias("predicted"))


def clean(docs: DataFrame, labels: DataFrame, *, threshold: float = 0.3) -> DataFrame:
    """The rows of docs that the classifier doesn't reject, with all columns of docs as they were; it learns from all labels.

    A row is rejected if its score reaches the threshold and is above the score of a text without features: the
    share of toxic rows alone rejects nothing. Null, empty and wordless texts stay, as do rows without doc_id and repeated
    rows that pass; an empty table gives an empty table."""
    model = fit(docs, labels, keep=F.lit(True))
    name, base = unused(docs, "model_score"), float(score_texts([None], model)[0])
    kept = scored(docs, model, name).where((F.col(name) < threshold) | (F.col(name) <= base))
    return kept.select(*[F.col(f"`{c}`") for c in docs.columns])
