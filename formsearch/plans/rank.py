"""Ranking of forms and bindings, presentation and access."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.text import bits
from ..ir import Form
from ..sources.tables import Tables
from .invert import BindingTable, binding_table, branches, pcol


def sampled(columns: list[str], fraction: float):
    """Condition that holds for the same share of values on every run, engine and layout: by the first digits of their md5."""
    text = F.concat_ws("|", *[F.col(c).cast("string") for c in columns])
    return F.substring(F.md5(text), 1, 8) < f"{min(int(fraction * 2**32), 2**32 - 1):08x}"


def form_size(tables_of_form: list[BindingTable], *, fraction: float | None = None) -> float:
    """Sum over queries of the mean rows a binding; of a repeatable sample of bindings if fraction is given."""
    total = 0.0
    for bt in tables_of_form:
        df = bt.df
        if fraction is not None and bt.params:
            df = df.where(sampled(bt.pcols(), fraction))
        per = df.groupBy(*bt.pcols()).count() if bt.params else df.agg(F.count("*").alias("count"))
        total += per.agg(F.avg("count")).first()[0] or 0.0
    return total


def sized(form: Form, tables: Tables) -> list[BindingTable]:
    """What the size statistic counts: each query as a whole, or its branches where they use different parameters."""
    out = []
    for q in form.queries:
        parts = branches(q)
        same = len({frozenset(b.params()) for b in parts}) == 1
        out += [binding_table(n, tables, form.domains) for n in ([q] if same else parts)]
    return out


def size_stats(forms: list[Form], tables: Tables, *, fraction: float | None = None) -> DataFrame:
    """form_id, avg_rows; computed once and refreshed at times."""
    out = None
    for f in forms:
        for bt in sized(f, tables):
            df = bt.df
            if fraction is not None and bt.params:
                df = df.where(sampled(bt.pcols(), fraction))
            per = df.groupBy(*bt.pcols()).count() if bt.params else df.agg(F.count("*").alias("count"))
            one = per.agg(F.coalesce(F.avg("count"), F.lit(0.0)).alias("avg_rows")).withColumn("form_id", F.lit(f.form_id))
            out = one if out is None else out.unionByName(one)
    return out.groupBy("form_id").agg(F.sum("avg_rows").alias("avg_rows"))


def rank_forms(sizes: dict[str, float], answers: dict[str, int] | None = None, *, how: str = "avg", cap: int = 500) -> list[str]:
    """avg: short forms first. avgmult: mean size times the number of bindings found, counted up to cap."""
    if how == "avg":
        return sorted(sizes, key=lambda f: (sizes[f], f))
    return sorted(answers or {}, key=lambda f: (sizes[f] * min(answers[f], cap), f))


def prefix_sizes(bts: list[BindingTable]) -> list[float]:
    """Size of each prefix of a form's queries."""
    out, total = [], 0.0
    for bt in bts:
        total += form_size([bt])
        out.append(total)
    return out


def prefix_rank(found_at: dict[str, list[int]], sizes: dict[str, list[float]], *, how: str = "avg", cap: int = 500) -> list[str]:
    """Early queries count more: a form's score is the best over the prefixes that answer. found_at: bindings
    found by each prefix."""
    best = {}
    for f, counts in found_at.items():
        scores = [s * (min(n, cap) if how == "avgmult" else 1) for n, s in zip(counts, sizes[f], strict=True) if n]
        if scores:
            best[f] = min(scores)
    return sorted(best, key=lambda f: (best[f], f))


def idf(directory: DataFrame, words: list[str]) -> dict[str, float]:
    """ln((N + 1) / (df + 1)) over indexed rows."""
    n = directory.agg(F.sum("row_freq")).first()[0] or 0
    freq = {r["term"]: r["n"] for r in directory.where(F.col("term").isin([w.lower() for w in words])).groupBy("term").agg(F.sum("row_freq").alias("n")).collect()}
    return {w: math.log((n + 1) / (freq.get(w.lower(), 0) + 1)) for w in words}


def tfidf(bts: list[BindingTable], words: list[str], weights: dict[str, float], *, mode: str = "token") -> DataFrame:
    """p__ columns and score: a word found by the j-th query counts 1 / j, times its idf. The form's queries must have
    the same parameters."""
    out = None
    for j, bt in enumerate(bts, 1):
        per = bt.df.select(*bt.pcols(), bits(bt.df, bt.searched(), words, mode).alias("b")).groupBy(*bt.pcols()).agg(F.bit_or("b").alias("b"))
        score = sum((F.when(F.col("b").bitwiseAND(F.lit(1 << i)) != 0, F.lit(weights[w] / j)).otherwise(F.lit(0.0)) for i, w in enumerate(words)), F.lit(0.0))
        one = per.select(*bt.pcols(), score.alias("score"), "b")
        out = one if out is None else out.unionByName(one)
    keys = [c for c in out.columns if c.startswith("p__")]
    full = (1 << len(words)) - 1
    return out.groupBy(*keys).agg(F.sum("score").alias("score"), F.bit_or("b").alias("b")).where(F.col("b") == full).drop("b")


def fuzzy_score(found: DataFrame, words: list[str], weights: dict[str, float]) -> DataFrame:
    """Bindings that lack words score the share of the words' weight that they have."""
    total = sum(weights.values()) or 1.0
    got = sum((F.when(F.col("kw_bits").bitwiseAND(F.lit(1 << i)) != 0, F.lit(weights[w])).otherwise(F.lit(0.0)) for i, w in enumerate(words)), F.lit(0.0))
    return found.withColumn("score", got / F.lit(total))


def rank_bindings(answers: DataFrame, prefer: dict[str, str], order: list[str]) -> DataFrame:
    """answers plus rank within the form: preferred values (the current year, the user's own department) first."""
    keys = [F.when(F.col(c).cast("string") == v, 0).otherwise(1) for c, v in prefer.items()]
    by = Window.partitionBy("form_id") if "form_id" in answers.columns else Window.partitionBy(F.lit(0))
    return answers.withColumn("rank", F.row_number().over(by.orderBy(*keys, *[F.col(c) for c in order])))


def links(answers: DataFrame, order: list[str], base: str = "/form") -> DataFrame:
    """answers plus a link that runs the form: any-value parameters are left open."""
    parts = [F.when(F.col(pcol(p)).isNotNull(), F.concat(F.lit(p + "="), F.url_encode(F.col(pcol(p)).cast("string")))) for p in order]
    return answers.withColumn("link", F.concat(F.lit(base + "/"), F.col("form_id"), F.lit("?"), F.concat_ws("&", *parts)))


def authorize(answers: DataFrame, policy: DataFrame, user: str) -> DataFrame:
    """Only forms that the policy (user_id, form_id, param, allowed; param null: the whole form) opens to the user, and
    only values it allows; an any-value parameter is open only if the parameter isn't restricted."""
    mine = policy.where(F.col("user_id") == user)
    out = answers.join(mine.select("form_id").distinct(), "form_id", "left_semi")
    for p in [c for c in answers.columns if c.startswith("p__")]:
        rules = mine.where(F.col("param") == p[3:]).select("form_id", F.col("allowed").alias("_ok"))
        free = out.join(rules.select("form_id").distinct(), "form_id", "left_anti")
        bound = out.join(rules.withColumnRenamed("form_id", "_form"), (F.col("form_id") == F.col("_form")) & (F.col(p) == F.col("_ok")), "left_semi")
        out = free.unionByName(bound)
    return out
