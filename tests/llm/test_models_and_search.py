"""Exact top-k and the toxicity classifier."""

import random
import zlib

import numpy as np
from pyspark.sql import functions as F

from formsearch.llm import topk, toxicity


def _brute(rows, k):
    live = []
    for i, v in rows:
        if i is not None and v is not None and all(x is not None and np.isfinite(x) for x in v):
            live.append((i, [int(np.floor(256 * float(np.float32(x)))) for x in v]))
    out = []
    for i, v in live:
        if i % 50 == 0:
            scores = sorted((-sum(a * b for a, b in zip(v, w, strict=True)), j) for j, w in live if j != i and len(w) == len(v))[:k]
            out += [(i, r, j, -s) for r, (s, j) in enumerate(scores, 1)]
    return sorted(out)


def test_top_k_is_exact(spark):
    rng = np.random.default_rng(1)
    rows = [(i, [float(x) for x in rng.normal(size=16).astype(np.float32)]) for i in range(400)]
    rows += [(400 + i, rows[i][1]) for i in range(30)]  # ties
    rows += [(900, None), (950, [float("nan")] * 16), (1000, [None] * 16), (1050, [1.0, 2.0]), (None, [0.5] * 16), (1100, [])]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>").withColumns({"score": F.lit(1), "q": F.lit("x"), "rank": F.lit(0)}).repartition(3)
    for block in (4096, 3):
        got = topk.top_k(df, F.col("vec_id") % 50 == 0, block=block)
        assert sorted(tuple(r) for r in got.collect()) == _brute(rows, 5)
    # Sums past 2**53 and past 64 bits, repeated ids: exact all the same.
    for powers, low, high in (([1, 6], 2**53, 2**63), ([1, 6, 30], 2**63, 2**400)):
        big = [(i, [float(np.float32(x)) for x in rng.normal(size=8) * 10.0 ** rng.choice(powers)]) for i in range(120)] + [(50, [2e6] * 8), (7, [1.0] * 8)]
        got = topk.top_k(spark.createDataFrame(big, "vec_id long, embedding array<float>").repartition(3), F.col("vec_id") % 50 == 0).collect()
        want = _brute(big, 5)
        assert any(low < abs(w[3]) < high for w in want)
        assert sorted(tuple(r) for r in got) == [(q, r, v, max(-(2**63), min(2**63 - 1, s))) for q, r, v, s in want]
    few = spark.createDataFrame(rows[:3], "vec_id long, embedding array<float>")
    assert topk.top_k(few, F.col("vec_id") % 50 == 0).count() == 2
    assert topk.top_k(few.limit(0), F.col("vec_id") % 50 == 0).isEmpty()


def test_toxicity_held_out(spark):
    rng = random.Random(2)
    words, bad = [f"mot{chr(97 + i % 26)}{chr(97 + i // 26)}" for i in range(300)], ["vile", "nasty", "horrid"]
    rows, labels = [], []
    for i in range(1500):
        text = [rng.choice(words) for _ in range(rng.randint(5, 60))]
        toxic = int(rng.random() < 0.12)
        if toxic:
            for _ in range(rng.randint(1, 3)):
                text.insert(rng.randrange(len(text)), rng.choice(bad))
        rows.append((i, " ".join(text)))
        if rng.random() < 0.6:
            labels.append((i, toxic))
    rows += [(2000, None), (2001, ""), (5, rows[5][1])]
    docs = spark.createDataFrame(rows, "doc_id long, text string").withColumn("score", F.lit(9))
    marks = spark.createDataFrame(labels + [(None, 1), (2000, None)], "doc_id long, toxic int")
    got = toxicity.toxicity(docs, marks).collect()
    assert len(got) == len(rows) and all(0 <= r.score <= 1 and r.predicted == int(r.score >= 0.3) for r in got)
    assert all(r.held_out == (zlib.crc32(str(r.doc_id).encode()) % 4 == 2) for r in got)
    truth = dict(labels)
    held = [(r.predicted, truth[r.doc_id]) for r in got if r.held_out and r.doc_id in truth]
    assert sum(p != t for p, t in held) <= 0.02 * len(held)
    assert toxicity.clean(docs, marks).columns == docs.columns
    none = toxicity.toxicity(docs, marks.limit(0)).agg(F.max("score")).first()[0]
    assert none < 1e-6 and toxicity.toxicity(docs.limit(0), marks).isEmpty()
