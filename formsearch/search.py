"""The search itself: words to ranked (form, binding) answers."""

from __future__ import annotations

import time
from concurrent.futures import ThreadPoolExecutor
from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .functions.text import TOKENS
from .ir import Form, bind_session
from .plans import rank as R
from .plans.invert import BindingTable, branches, invert_form, pcol
from .plans.merge import keyword_major, query_major
from .plans.once import COUNTS, SharedRows, grouped, plain, rows_of
from .plans.postings import Located, TermDirectory, live_words, prune_forms
from .plans.store import Store
from .plans.wildcard import expanded, flat, reduced
from .safety import classify
from .sources.shared import written
from .sources.tables import Tables

_SPLIT = __import__("re").compile(r"[\W_]+")
#: Bindings a form of the list that a user reads.
LISTED = {"avg": 10, "avgmult": 500, "prefix": 10, "prefixmult": 500, "tfidf": 10}
_ANSWER = "form_id string, form_rank int, params map<string,string>, wild array<string>, score double"


def static_words(form: Form) -> set[str]:
    return {w for w in _SPLIT.split(f"{form.title} {form.static_text}".lower()) if w}


def split_static(form: Form, words: list[str]) -> list[str]:
    """Words that the form's own text doesn't already show."""
    have = static_words(form)
    return [w for w in words if w.lower() not in have]


def split_static_table(forms: list[Form], words: DataFrame) -> DataFrame:
    """The same for the words of a table (column word): form_id, word, each distinct word that the form's own text doesn't show."""
    own = words.sparkSession.createDataFrame([(f.form_id, sorted(static_words(f))) for f in forms], "form_id string, own array<string>")
    left = words.select("word").distinct().crossJoin(F.broadcast(own))
    return left.where(~F.array_contains("own", F.lower("word"))).select("form_id", "word")


def search_descriptions(forms: DataFrame, words: list[str]) -> DataFrame:
    """Baseline: forms (form_id, title, static_text) whose description has all words; no parameters."""
    tokens = F.split(F.lower(F.concat_ws(" ", "title", "static_text")), TOKENS)
    cond = F.lit(True)
    for w in words:
        cond = cond & F.array_contains(tokens, w.lower())
    return forms.where(cond).select("form_id")


@dataclass
class Report:
    """What one search did, for the measures."""

    seconds: float = 0.0
    lookup_seconds: float = 0.0
    pruned: int = 0
    branches_pruned: int = 0
    ran: list[str] = field(default_factory=list)


class Catalog:
    """Forms over one data set. Binding tables are kept as lazy plans. With a store, the directory, postings and sizes are those written
    once for all searches; else a directory may be given, and sizes are computed once a catalog."""

    def __init__(self, tables: Tables, forms: list[Form], directory: TermDirectory | None = None, store: Store | None = None):
        self.tables, self.store = tables, store
        self._given = directory
        self.forms: dict[str, Form] = {}
        self._inverted: dict[str, list[BindingTable]] = {}
        self._sizes: dict[str, float] = {}
        for f in forms:
            self.register(f)

    def register(self, form: Form) -> None:
        bad = [v for v in classify(form) if not v.safe and v.param not in form.domains and v.param not in form.session]
        if bad:
            raise ValueError(f"{form.form_id}: unsafe without a domain: {bad}")
        self.forms[form.form_id] = form

    @property
    def directory(self) -> TermDirectory | None:
        return self._given if self._given is not None or self.store is None else self.store.directory()

    def locate(self, words: list[str], mode: str) -> Located | None:
        if self._given is not None:
            return self._given.locate(words, mode)
        return None if self.store is None else self.store.locate(words, mode)

    def inverted(self, form_id: str) -> list[BindingTable]:
        """Cached inversion of a form."""
        if form_id not in self._inverted:
            self._inverted[form_id] = invert_form(self.forms[form_id], self.tables)
        return self._inverted[form_id]

    def size(self, form_id: str) -> float:
        if form_id not in self._sizes:
            self.load_sizes([form_id])
        return self._sizes[form_id]

    def load_sizes(self, form_ids: list[str]) -> None:
        """Sizes of the forms that have none yet, in one job: one row a form."""
        missing = [self.forms[f] for f in form_ids if f not in self._sizes]
        if missing and self.store is not None:
            self._sizes |= self.store.sizes(missing)
        elif missing:
            self._sizes |= {r["form_id"]: r["avg_rows"] for r in R.size_stats(missing, self.tables).collect()}

    def live(self, form_id: str, words: list[str], located: Located | None) -> list[list[str]] | None:
        """The words that each branch of the form's queries can have; None if nothing tells."""
        if located is None:
            return None
        parts = [b for q in self.forms[form_id].queries for b in branches(q)]
        return [live_words(b, located, words, self.directory.relations) for b in parts]

    def form_answers(self, form_id: str, words: list[str], *, strategy: str = "query_major", mode: str = "token", reduce: bool = True, join: str = "shape", plan: str = "pushed", located: Located | None = None, min_match: int | None = None, queries: int | None = None) -> DataFrame:
        """p__ columns (text), wild_mask: bindings of one form for words not in its static text. located: relations that
        hold each word, to leave out branches that can't show it. min_match: so many of the words are enough (kw_bits
        tells which). queries: only so many of the form's queries, from the first."""
        form = self.forms[form_id]
        order = form.params()
        left = split_static(form, words)
        spark = self.tables.spark
        if min_match is not None:
            min_match -= len(words) - len(left)  # the form's own words are there already
        if not left or min_match is not None and min_match <= 0:  # the form itself shows enough: any value
            row = spark.range(1).select(*[F.lit(None).cast("string").alias(pcol(p)) for p in order], F.lit((1 << len(order)) - 1).cast("bigint").alias("wild_mask"))
            return row if min_match is None else row.withColumn("kw_bits", F.lit(0).cast("bigint"))
        tables, live = self.inverted(form_id), self.live(form_id, left, located)
        if queries is not None:
            parts = sum(len(branches(q)) for q in form.queries[:queries])
            tables, live = tables[:parts], live and live[:parts]
        how = {"mode": mode, "plan": plan, "live": live, "index": self.store}
        if strategy == "keyword_major" and min_match is None:
            shapes = keyword_major(tables, left, order, **how)
        else:
            shapes = query_major(tables, left, order, join=join, min_match=min_match, **how)
        if not shapes:
            none = spark.range(0).select(*[F.lit(None).cast("string").alias(pcol(p)) for p in order], F.lit(0).cast("bigint").alias("wild_mask"))
            return none if min_match is None else none.withColumn("kw_bits", F.lit(0).cast("bigint"))
        return flat(reduced(shapes, order) if reduce and min_match is None and len(shapes) > 1 else shapes)

    def _scored(self, form_id: str, words: list[str], rank: str, weights: dict[str, float], min_match: int | None, how: dict) -> DataFrame:
        """form_answers plus score: the binding's own, null where the ranking gives it none."""
        form, none = self.forms[form_id], F.lit(None).cast("double")
        left = split_static(form, words)
        if min_match is not None:
            found = self.form_answers(form_id, words, min_match=min_match, **how)
            own = {w: weights[w] for w in left}
            return R.fuzzy_score(found, left, own).drop("kw_bits")
        bts = self.inverted(form_id)
        if rank == "tfidf" and left and len({tuple(sorted(b.params)) for b in bts}) == 1:
            found = R.tfidf(bts, left, {w: weights[w] for w in left}, mode=how["mode"])
            return found.select(*[F.col(pcol(p)).cast("string").alias(pcol(p)) for p in form.params()], F.lit(0).cast("bigint").alias("wild_mask"), "score")
        return self.form_answers(form_id, words, **how).withColumn("score", none)

    def _prefix_sizes(self, form_id: str) -> list[float]:
        form = self.forms[form_id]
        heads = [Form(f"{form_id}/{i}", form.queries[:i], domains=form.domains) for i in range(1, len(form.queries) + 1)]
        found = self.store.sizes(heads) if self.store is not None else {r["form_id"]: r["avg_rows"] for r in R.size_stats(heads, self.tables).collect()}
        return [found[h.form_id] for h in heads]

    def counts(self, tasks: dict[str, list[str]], *, strategy: str = "query_major", mode: str = "token", cap: int, prune: bool = False, at_once: int = 3) -> tuple[dict[str, float], dict[str, dict[str, int]]]:
        """What a search for each task's words would find, from one reading of each form for all tasks: sizes of the forms, and by task the
        number of bindings (up to cap) of each form that answers."""
        found: dict[str, dict[str, int]] = {name: {} for name in tasks}
        sizes: dict[str, float] = {}
        asked: dict[str, dict[str, list[str]]] = {}
        located = self.locate(sorted({w for words in tasks.values() for w in words}), mode) if prune else None
        for f in (f for f in self.forms.values() if not f.session):
            for name, words in tasks.items():
                left = split_static(f, words)
                if not left:  # the form itself shows enough: any value
                    found[name][f.form_id] = 1
                elif located is None or prune_forms([f], located, left, self.directory.relations):
                    asked.setdefault(f.form_id, {})[name] = left
        words = sorted({w for own in asked.values() for left in own.values() for w in left})
        whole = {f for f in asked if len(self.inverted(f)) == 1 and "wild_mask" not in self.inverted(f)[0].df.columns and not self.inverted(f)[0].wild}
        groups: dict[object, list[str]] = {}
        for f in asked:
            query = plain(self.inverted(f)[0].origin[0]) if f in whole else None
            groups.setdefault(query[0] if query else f, []).append(f)

        def counted(rows: DataFrame, members: list[str]) -> None:
            params, own = self.inverted(members[0])[0].params, {f: asked[f] for f in members}
            size, n = COUNTS[strategy](grouped(rows, params, words, mode), params, words, own, cap)
            for f in members:
                sizes[f] = size
                for name in own[f]:
                    found[name] |= {f: n[f][name]} if n[f][name] else {}

        with ThreadPoolExecutor(max_workers=max(1, at_once)) as pool:
            for key, members in groups.items():
                if isinstance(key, str) and key in whole:
                    continue
                if isinstance(key, str):  # several queries: folded for each task in turn
                    for name, left in asked[key].items():
                        n = self.form_answers(key, left, strategy=strategy, mode=mode, located=located).limit(cap).count()
                        found[name] |= {key: n} if n else {}
                    continue
                queries = {f: plain(self.inverted(f)[0].origin[0]) for f in members}
                shared = SharedRows(list(queries.values()), self.tables, words, mode)
                list(pool.map(lambda f: counted(shared.of({f: queries[f]}), [f]), members))  # noqa: B023
            single = [f for f, members in groups.items() if isinstance(f, str) and f in whole]
            list(pool.map(lambda f: counted(rows_of(f, self.inverted(f)[0], words, mode), [f]), single))
        return sizes, found

    def search(
        self,
        words: list[str],
        *,
        strategy: str = "query_major",
        rank: str = "avg",
        prune: bool = True,
        mode: str = "token",
        plan: str = "pushed",
        max_forms: int = 25,
        limit_per_form: int | str | None = "listed",
        stop_after: int | None = None,
        session: dict[str, str] | None = None,
        min_match: int | None = None,
        prefer: dict[str, str] | None = None,
        policy: DataFrame | None = None,
        user: str | None = None,
        expand: bool = False,
        at_once: int = 4,
        report: Report | None = None,
    ) -> DataFrame:
        """form_id, form_rank, params (map), wild (array), score: answers of the best forms.

        rank: avg tries forms by size, at_once of them at a time, until max_forms have answered (or stop_after answers are there).
        avgmult counts the answers of all forms that pruning leaves up to 500 first. prefix and prefixmult do the same
        with the best of a form's first queries. tfidf orders bindings, and forms by their best one, by word weights.
        min_match: so many of the words are enough; bindings score the share of the words' weight that they show.
        prefer: values that come first in a form. policy and user: only what the policy opens to the user (see rank.authorize).
        expand: any-value parameters as all values of their domain.
        limit_per_form: "listed" is the length of the list that a user reads (10 and 500), None is all bindings. Bindings are cut
        off after ordering (by score, preference, then values), so that a search always gives the same ones.
        """
        report = report if report is not None else Report()
        began = time.time()
        limit = LISTED[rank] if limit_per_form == "listed" else limit_per_form
        if session:  # constants of this user first, then the same search
            bound = Catalog(self.tables, [bind_session(f, session) for f in self.forms.values()], self._given, self.store)
            return bound.search(words, strategy=strategy, rank=rank, prune=prune, mode=mode, plan=plan, max_forms=max_forms, limit_per_form=limit_per_form, stop_after=stop_after, min_match=min_match, prefer=prefer, policy=policy, user=user, expand=expand, at_once=at_once, report=report)
        forms = [f for f in self.forms.values() if not f.session]
        located = self.locate(words, mode) if prune else None
        if located is not None and min_match is None:
            kept = []
            for f in forms:
                left = split_static(f, words)
                kept += prune_forms([f], located, left, self.directory.relations) if left else [f]
            report.pruned, forms = len(forms) - len(kept), kept
        if located is not None:
            report.branches_pruned = sum(not own for f in forms for own in self.live(f.form_id, split_static(f, words) or words, located))
        weights = R.idf(self.directory.df, words) if (rank == "tfidf" or min_match is not None) and self.directory is not None else dict.fromkeys(words, 1.0)
        report.lookup_seconds = time.time() - began
        self.load_sizes([f.form_id for f in forms])
        how = {"strategy": strategy, "mode": mode, "plan": plan, "located": located}

        def run(form_id: str):
            """The answers of one form and their number: rows here if there is a limit (a bounded number), else a written table."""
            form = self.forms[form_id]
            order = form.params()
            found = self._scored(form_id, words, rank, weights, min_match, how)
            if expand:
                scores = found.select(*map(pcol, order), "wild_mask", "score")
                flat_ = expanded(scores.drop("score"), order, {p: self.tables.sql(form.domains[p]) for p in order}) if order else scores.drop("score", "wild_mask")
                found = flat_.withColumn("wild_mask", F.lit(0).cast("bigint")).withColumn("score", F.lit(None).cast("double"))
            if policy is not None:
                found = R.authorize(found.withColumn("form_id", F.lit(form_id)), policy, user).drop("form_id")
            columns = [*map(pcol, order), "wild_mask", "score"]
            first = [F.when(F.col(pcol(p)).cast("string") == v, 0).otherwise(1) for p, v in (prefer or {}).items() if p in order]
            by = [F.col("score").desc_nulls_last(), *first, *[F.col(pcol(p)) for p in order], "wild_mask"]
            if limit is not None:
                rows = found.select(*columns).orderBy(*by).limit(limit).collect()
                return rows, len(rows)
            table = written(found.select(*columns), "answers")
            return table, table.count()

        found: dict[str, tuple] = {}
        total = 0
        line = sorted((f.form_id for f in forms), key=lambda f: (self.size(f), f))
        with ThreadPoolExecutor(max_workers=max(1, at_once)) as pool:
            for at in range(0, len(line), max(1, at_once)):
                wave = line[at : at + max(1, at_once)]
                full = False
                for form_id, (answers, n) in zip(wave, pool.map(run, wave), strict=True):
                    report.ran.append(form_id)
                    if n and not full:
                        found[form_id] = (answers, n)
                        total += n
                    full = full or rank == "avg" and (len(found) >= max_forms or bool(stop_after) and total >= stop_after)
                if full:
                    break
        order = self._ordered(found, words, rank, how)[:max_forms]
        out = self._answer_table(order, found, rank)
        report.seconds = time.time() - began
        return out

    def _ordered(self, found: dict[str, tuple], words: list[str], rank: str, how: dict) -> list[str]:
        sizes, counts = {f: self.size(f) for f in found}, {f: n for f, (_, n) in found.items()}
        if rank in ("avg", "avgmult"):
            return R.rank_forms(sizes, counts, how=rank)
        if rank == "tfidf":
            best = {f: max([r["score"] or 0.0 for r in a] if isinstance(a, list) else [a.agg(F.max("score")).first()[0] or 0.0]) for f, (a, _) in found.items()}
            return sorted(found, key=lambda f: (-best[f], sizes[f], f))
        at, heads = {}, {}
        for f in found:
            heads[f] = self._prefix_sizes(f)
            at[f] = [self.form_answers(f, words, queries=i, **how).limit(500).count() for i in range(1, len(heads[f]))] + [counts[f]]
        return R.prefix_rank(at, heads, how="avgmult" if rank == "prefixmult" else "avg")

    def _answer_table(self, order: list[str], found: dict[str, tuple], rank: str) -> DataFrame:
        spark, rows, out = self.tables.spark, [], None
        for place, form_id in enumerate(order, 1):
            params = self.forms[form_id].params()
            answers, n = found[form_id]
            own = float(self.size(form_id) * (min(n, 500) if rank == "avgmult" else 1))
            if isinstance(answers, list):
                for r in answers:
                    values = {p: r[pcol(p)] for p in params if r[pcol(p)] is not None}
                    wild = [p for i, p in enumerate(params) if r["wild_mask"] >> i & 1]
                    rows.append((form_id, place, values, wild, own if r["score"] is None else r["score"]))
                continue
            kv = [x for p in params for x in (F.lit(p), F.col(pcol(p)))]
            wild = F.array_compact(F.array(*[F.when(F.col("wild_mask").bitwiseAND(F.lit(1 << i)) != 0, F.lit(p)) for i, p in enumerate(params)])) if params else F.array().cast("array<string>")
            values = F.map_filter(F.create_map(*kv), lambda k, v: v.isNotNull()) if params else F.create_map().cast("map<string,string>")
            one = answers.select(F.lit(form_id).alias("form_id"), F.lit(place).alias("form_rank"), values.alias("params"), wild.alias("wild"), F.coalesce("score", F.lit(own)).alias("score"))
            out = one if out is None else out.unionByName(one)
        listed = spark.createDataFrame(rows, _ANSWER) if rows or out is None else None
        whole = listed if out is None else out if listed is None else out.unionByName(listed)
        return whole.withColumn("params", F.map_from_entries(F.array_sort(F.map_entries("params"))))  # parameters in one order
