"""Queries of the driver contract and their oracles."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.text import TOKENS
from ..ir import Form
from ..plans import keyword, merge, wildcard
from ..plans.invert import BindingTable, binding_table, branches, invert_form, pcol
from ..plans.store import Store
from ..sources.catalogs import load_forms, save_forms
from ..sources.shared import fresh_path, written
from ..sources.sql_forms import query_from_sql, to_safe_form
from ..sources.tables import Tables
from . import forms as W
from . import oracle as O

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLE_SQL: dict[str, str] = {}
FORMS = W.catalog()


def _add(name: str, run: Callable[[Tables], DataFrame], sql: str | None = None) -> None:
    QUERIES[name] = lambda spark, sf_dir: run(Tables(spark, sf_dir))
    if sql:
        ORACLE_SQL[name] = sql


# -- keyword-independent inversion: one query a kind of algebra -----------------------------------
KIQ = {
    "spj": "F06", "projection_pullup": "F02", "single_row": "F01", "order_detail": "F04", "aggregate": "F11", "having": "F12",
    "global_aggregate": "F13", "distinct_agg": "W02", "distinct": "W04", "intersect_set": "F14", "intersect_bag": "F15",
    "union_same": "F16", "union_below_agg": "W08", "semijoin_right": "F20", "semijoin_under_agg": "W06", "antijoin_left": "F21",
    "antijoin_right": "F22", "not_in": "W03", "difference": "F23", "left_outer": "F24", "right_outer": "F24r",
    "outer_null_side_domain": "W07", "chain": "F25", "loop": "F26", "domain_inequality": "F27", "or_domain": "F28",
    "parameterless": "F29", "function_domain": "F37", "topk": "F38", "window": "W01", "opaque_lateral": "W05", "all_op": "F41",
    "repeated_param": "F43", "expression_column": "F35", "events_per_day": "F32", "labels_join": "F36", "containment_join": "F40",
    "semijoin_left": "W09", "not_in_param": "W10", "except_all": "W11", "join_condition_domain": "W14",
    "buyers": "F08", "brand_type": "F09", "region_overview": "F10", "flags": "F45", "vectors_by_label": "F39",
}


def _kiq(form: Form) -> Callable[[Tables], DataFrame]:
    def run(t: Tables) -> DataFrame:
        bt = binding_table(form.queries[0], t, form.domains)
        return bt.select(*bt.pcols(), *bt.attrs)

    return run


for _name, _id in KIQ.items():
    _add(f"kiq_{_name}", _kiq(FORMS[_id]), O.inversion(FORMS[_id].queries[0], FORMS[_id].domains))


def _padded_union(form: Form) -> Callable[[Tables], DataFrame]:
    def run(t: Tables) -> DataFrame:
        bt = binding_table(form.queries[0], t, form.domains)
        return bt.select(*bt.pcols(), *bt.attrs, "wild_mask")

    return run


_PADDED = "SELECT CAST(NULL AS VARCHAR) AS p__brand, n_name AS p__nation, c_name AS who, c_mktsegment AS what, CAST(1 AS BIGINT) AS wild_mask FROM customer JOIN nation ON c_nationkey = n_nationkey {} SELECT p_brand, NULL, p_name, p_type, CAST(2 AS BIGINT) FROM part"
_add("kiq_union_padded", _padded_union(FORMS["F17"]), _PADDED.format("UNION"))
_add("kiq_union_padded_all", _padded_union(FORMS["W13"]), _PADDED.format("UNION ALL"))


def _outer_union(form: Form) -> Callable[[Tables], DataFrame]:
    """All queries of a form as one table: columns of other queries are null, query_no tells them apart."""

    def run(t: Tables) -> DataFrame:
        bts = invert_form(form, t)
        parts = [bt.df.select(*[F.col(c).cast("string").alias(c) for c in [*bt.pcols(), *bt.attrs]]).withColumn("query_no", F.lit(i)) for i, bt in enumerate(bts)]
        out = parts[0]
        for more in parts[1:]:
            out = out.unionByName(more, allowMissingColumns=True)
        return out

    return run


_add("kiq_outer_union", _outer_union(FORMS["F19"]), "SELECT CAST(c_custkey AS VARCHAR) AS p__cust, c_name, n_name, c_mktsegment, NULL AS o_orderkey, NULL AS o_orderpriority, 0 AS query_no FROM customer JOIN nation ON c_nationkey = n_nationkey UNION ALL SELECT CAST(o_custkey AS VARCHAR), NULL, NULL, NULL, CAST(o_orderkey AS VARCHAR), o_orderpriority, 1 FROM orders")


def _full(t: Tables) -> DataFrame:
    bt = binding_table(FORMS["W12"].queries[0], t, FORMS["W12"].domains)
    return bt.select(*bt.pcols(), *bt.attrs).withColumn("c_custkey", F.col("c_custkey").cast("string"))


_add("kiq_full_outer_domain", _full, "SELECT * REPLACE (CAST(c_custkey AS VARCHAR) AS c_custkey) FROM (" + O.inversion(FORMS["W12"].queries[0], FORMS["W12"].domains) + ") x")


def _safe(form: Form) -> Callable[[Tables], DataFrame]:
    """Rewritten so that its rows show every parameter, then inverted without any domain."""

    def run(t: Tables) -> DataFrame:
        bt = binding_table(to_safe_form(form).queries[0], t, {})
        return bt.select(*bt.pcols(), *bt.attrs)

    return run


for _name, _id in {"inequality": "F27", "disjunction": "F28", "function": "F37", "join_condition": "W14"}.items():
    _add(f"kiq_to_safe_{_name}", _safe(FORMS[_id]), O.inversion(FORMS[_id].queries[0], FORMS[_id].domains))


def _text(df: DataFrame, order: list[str]) -> DataFrame:
    return df.select(*[F.col(pcol(p)).cast("string").alias(pcol(p)) for p in order])


def _hits_all(form: Form, words: list[str], **how) -> Callable[[Tables], DataFrame]:
    def run(t: Tables) -> DataFrame:
        bt = invert_form(form, t)[0]
        return _text(keyword.hits_all(bt, words, **how), form.params())

    return run


def _hits(form: Form, word: str, **how) -> Callable[[Tables], DataFrame]:
    return lambda t: _text(keyword.hits(invert_form(form, t)[0], word, **how), form.params())


# -- one word, several words ----------------------------------------------------------------------
def _stored(plan: str, form: Form, words: list[str], mode: str = "token") -> Callable[[Tables], DataFrame]:
    """Through the stored postings."""

    def run(t: Tables) -> DataFrame:
        bt = invert_form(form, t)[0]
        found = keyword.hits(bt, words[0], plan=plan, mode=mode, index=Store.of(t)) if len(words) == 1 else keyword.hits_all(bt, words, plan=plan, mode=mode, index=Store.of(t))
        return _text(found, form.params())

    return run


_add("single_kw_postings", _stored("postings", FORMS["F06"], ["anvil"]), O.bindings(FORMS["F06"], ["anvil"]))
_add("multi_kw_postings", _stored("postings", FORMS["F06"], ["red", "anvil"]), O.bindings(FORMS["F06"], ["red", "anvil"]))
_add("multi_kw_postings_substring", _stored("postings", FORMS["F02"], ["nation", "build"], "substring"), O.bindings(FORMS["F02"], ["nation", "build"], "substring"))
_add("multi_kw_postings_no_key", _stored("postings", FORMS["F34"], ["that", "from"]), O.bindings(FORMS["F34"], ["that", "from"]))
for _plan in ("direct", "disjunction", "union", "pushed"):
    _add(f"single_kw_{_plan}", _hits(FORMS["F06"], "anvil", plan=_plan), O.bindings(FORMS["F06"], ["anvil"]))
for _plan in ("intersect", "intersect_union", "bitmap", "pushed"):
    _add(f"multi_kw_{_plan}", _hits_all(FORMS["F06"], ["red", "anvil"], plan=_plan), O.bindings(FORMS["F06"], ["red", "anvil"]))
_add("multi_kw_conjunction", _hits_all(FORMS["F07"], ["red", "widget"], plan="conjunction"), O.bindings(FORMS["F07"], ["red", "widget"]))
_add("kw_token_mode", _hits_all(FORMS["F02"], ["nation_1"[:6], "building"], mode="token"), O.bindings(FORMS["F02"], ["nation", "building"]))
_add("kw_substring_mode", _hits_all(FORMS["F02"], ["nation_1", "build"], mode="substring"), O.bindings(FORMS["F02"], ["nation_1", "build"], "substring"))
_add("kw_nontext_columns", _hits_all(FORMS["F07"], ["42"]), O.bindings(FORMS["F07"], ["42"]))
_add("kw_bound_columns_searched", _hits_all(FORMS["F03"], ["42"]), O.bindings(FORMS["F03"], ["42"]))
_add("kw_fuzzy", lambda t: _text(keyword.hits_all(invert_form(FORMS["F04"], t)[0], ["red", "anvil", "gizmo"], min_match=2), ["order"]), O.bindings(FORMS["F04"], ["red", "anvil", "gizmo"], min_match=2))
_add("kw_text_documents", _hits_all(FORMS["F33"], ["that", "with"]), O.bindings(FORMS["F33"], ["that", "with"]))
_add("kw_text_conversations", _hits_all(FORMS["F34"], ["that", "from"]), O.bindings(FORMS["F34"], ["that", "from"]))
_add("kw_aggregate_output", _hits_all(FORMS["F32"], ["error", "purchase"]), O.bindings(FORMS["F32"], ["error", "purchase"]))
_add("kw_progressive_limit", lambda t: _text(keyword.hits_progressive(invert_form(FORMS["F03"], t)[0], ["o", "5"], limit=10, mode="substring"), ["cust"]), "SELECT * FROM (" + O.bindings(FORMS["F03"], ["o", "5"], "substring") + ") x ORDER BY CAST(p__cust AS BIGINT) LIMIT 10")
_add("kw_top_level_limit", lambda t: _text(keyword.hits_all(invert_form(FORMS["F08"], t)[0], ["widget"], limit=50), ["part"]), "SELECT * FROM (" + O.bindings(FORMS["F08"], ["widget"]) + ") x ORDER BY CAST(p__part AS BIGINT) LIMIT 50")

# -- several queries, unions with different parameters: concrete answers after expansion -----------
FULL = {"F16": ["customer"], "F17": ["building", "red"], "F18": ["building", "anvil"], "F19": ["furniture", "high"]}


def _expanded(form: Form, shapes, t: Tables) -> DataFrame:
    order = form.params()
    return wildcard.expanded(wildcard.flat(shapes), order, {p: t.sql(form.domains[p]) for p in order})


def _strategy(form: Form, words: list[str], how: str) -> Callable[[Tables], DataFrame]:
    def run(t: Tables) -> DataFrame:
        order, tables = form.params(), invert_form(form, t)
        if how == "keyword_major":
            shapes = merge.keyword_major(tables, words, order)
        elif how == "keyword_major_union":
            shapes = merge.keyword_major(tables, words, order, plan="union")
        elif how == "keyword_major_staged":
            shapes = merge.keyword_major(tables, words, order, stage=lambda df: written(df, "stage"))
        else:
            shapes = merge.query_major(tables, words, order, join=how)
        return _expanded(form, shapes, t)

    return run


for _id, _words in FULL.items():
    for _how in ("keyword_major", "shape", "tolerant"):
        _add(f"{_how if _how == 'keyword_major' else 'query_major_' + _how}_{_id.lower()}", _strategy(FORMS[_id], _words, _how), O.bindings(FORMS[_id], _words))
_add("keyword_major_union_branches", _strategy(FORMS["F18"], ["building", "anvil"], "keyword_major_union"), O.bindings(FORMS["F18"], ["building", "anvil"]))
_add("keyword_major_staged", _strategy(FORMS["F17"], ["building", "red"], "keyword_major_staged"), O.bindings(FORMS["F17"], ["building", "red"]))
_add("three_query_counterexample", _strategy(FORMS["F18"], ["building", "anvil", "red"], "shape"), O.bindings(FORMS["F18"], ["building", "anvil", "red"]))

# -- wildcards ------------------------------------------------------------------------------------
def _pairs(t: Tables):
    order = ["a", "b"]
    base = t["nation"].select((F.col("n_nationkey") % 4).cast("string").alias("p__a"), (F.col("n_nationkey") % 5).cast("string").alias("p__b"))
    left = {0: base, 2: base.select("p__a", F.lit(None).cast("string").alias("p__b")).where("p__a < '2'")}
    right = {1: base.select(F.lit(None).cast("string").alias("p__a"), "p__b").where("p__b > '2'"), 0: base.where("p__a = p__b")}
    return left, right, order


_LEFT = "(SELECT CAST(n_nationkey % 4 AS VARCHAR) AS a, CAST(n_nationkey % 5 AS VARCHAR) AS b, 0 AS m FROM nation UNION SELECT CAST(n_nationkey % 4 AS VARCHAR), NULL, 2 FROM nation WHERE n_nationkey % 4 < 2)"
_RIGHT = "(SELECT NULL AS a, CAST(n_nationkey % 5 AS VARCHAR) AS b, 1 AS m FROM nation WHERE n_nationkey % 5 > 2 UNION SELECT CAST(n_nationkey % 4 AS VARCHAR), CAST(n_nationkey % 5 AS VARCHAR), 0 FROM nation WHERE n_nationkey % 4 = n_nationkey % 5)"
_MEET = f"SELECT DISTINCT coalesce(l.a, r.a) AS p__a, coalesce(l.b, r.b) AS p__b, CAST(l.m & r.m AS BIGINT) AS wild_mask FROM {_LEFT} l JOIN {_RIGHT} r ON (l.a IS NULL OR r.a IS NULL OR l.a = r.a) AND (l.b IS NULL OR r.b IS NULL OR l.b = r.b)"


def _meet(t: Tables) -> DataFrame:
    left, right, order = _pairs(t)
    return wildcard.flat(wildcard.meet(left, right, order)).distinct()


def _reduce(t: Tables) -> DataFrame:
    left, _, order = _pairs(t)
    return wildcard.flat(wildcard.reduced(left, order)).distinct()


def _expand(t: Tables) -> DataFrame:
    left, _, order = _pairs(t)
    dom = t["nation"].select((F.col("n_nationkey") % 5).cast("string").alias("v"))
    return wildcard.expanded(wildcard.flat(left), order, {"a": dom, "b": dom})


_add("wildcard_meet", _meet, _MEET)
_add("wildcard_reduce", _reduce, f"SELECT DISTINCT a AS p__a, b AS p__b, CAST(m AS BIGINT) AS wild_mask FROM {_LEFT} x WHERE m = 2 OR NOT EXISTS (SELECT 1 FROM {_LEFT} y WHERE y.m = 2 AND y.a = x.a)")
_add("wildcard_expand", _expand, f"SELECT DISTINCT x.a AS p__a, coalesce(x.b, CAST(n_nationkey % 5 AS VARCHAR)) AS p__b FROM {_LEFT} x, nation")
_add("union_single_kw_wildcards", lambda t: wildcard.flat(merge.keyword_bindings(invert_form(FORMS["F17"], t), "building", FORMS["F17"].params())), "SELECT DISTINCT CAST(NULL AS VARCHAR) AS p__brand, n_name AS p__nation, CAST(1 AS BIGINT) AS wild_mask FROM customer JOIN nation ON c_nationkey = n_nationkey WHERE c_mktsegment = 'BUILDING'")

# -- index, pruning, ranking ----------------------------------------------------------------------
from ..plans import docs as D  # noqa: E402
from ..plans import maintain as M  # noqa: E402
from ..plans import postings as P  # noqa: E402
from ..plans import rank as R  # noqa: E402
from ..safety import classify  # noqa: E402
from ..search import Catalog, search_descriptions, split_static_table, static_words  # noqa: E402
from ..sources.tables import SCHEMAS  # noqa: E402

INDEXED = list(SCHEMAS)
_CELLS = " UNION ALL ".join(f"SELECT '{t}' AS relation, '{c}' AS \"column\", {O.sql_text([c])} AS txt FROM {t}" for t in INDEXED for c in SCHEMAS[t][0])
_TERMS = f"SELECT relation, \"column\", unnest(list_distinct(regexp_split_to_array(txt, '[^\\p{{L}}\\p{{N}}]+'))) AS term FROM ({_CELLS}) c"
_add("term_directory", lambda t: P.term_directory(t, INDEXED), f"SELECT term, relation, \"column\", count(*) AS row_freq FROM ({_TERMS}) x WHERE term <> '' GROUP BY ALL")
_WANTED = ["red", "building", "that", "error", "42"]
_IN = ", ".join(f"'{w}'" for w in _WANTED)


def _lookup(t: Tables) -> DataFrame:
    """Rows of each relation that have a word, from the stored postings."""
    out = None
    for name in INDEXED:
        one = Store.of(t).postings(name).where(F.col("term").isin(_WANTED)).groupBy("term", "column").agg(F.sum("times").alias("n")).withColumn("relation", F.lit(name))
        out = one if out is None else out.unionByName(one)
    return out


_add("postings_lookup", _lookup, f"SELECT relation, \"column\", term, count(*) AS n FROM ({_TERMS}) x WHERE term IN ({_IN}) GROUP BY ALL")
_add("directory_lookup", lambda t: t.spark.createDataFrame([(w, r) for w, found in Store.of(t).locate(_WANTED).items() for r in sorted(found)], "word string, relation string"), f"SELECT DISTINCT term AS word, relation FROM ({_TERMS}) x WHERE term IN ({_IN})")


def _prune_forms(t: Tables) -> DataFrame:
    words = ["red", "building"]
    store = Store.of(t)
    kept = P.prune_forms([f for f in FORMS.values() if all(P.prunable(q) for q in f.queries)], store.locate(words), words, store.directory().relations)
    return t.spark.createDataFrame([(f.form_id,) for f in kept], "form_id string")


_NEED = [f for f in FORMS.values() if all(P.prunable(q) for q in f.queries)]
_FORM_RELATIONS = ", ".join(f"('{f.form_id}', '{r}')" for f in _NEED for r in sorted(set().union(*[P.relations_of(q) for q in f.queries])))
_PRUNE_SQL = f"""WITH fr AS (SELECT * FROM (VALUES {_FORM_RELATIONS}) v(form_id, relation)),
h AS (SELECT DISTINCT relation, term FROM ({_TERMS}) x WHERE term IN ('red', 'building'))
SELECT form_id FROM fr JOIN h USING (relation) GROUP BY form_id HAVING count(DISTINCT term) = 2"""
_add("prune_forms", _prune_forms, _PRUNE_SQL)


def _prune_catalog(t: Tables) -> DataFrame:
    pairs = [(f.form_id, r) for f in _NEED for r in sorted(set().union(*[P.relations_of(q) for q in f.queries]))]
    return P.prune_catalog(t.spark.createDataFrame(pairs, "form_id string, relation string"), Store.of(t).directory().df, ["red", "building"])


_add("prune_catalog", _prune_catalog, _PRUNE_SQL)


def _prune_branches(t: Tables) -> DataFrame:
    words, store = ["building", "red", "that"], Store.of(t)
    gone = [(f, i, w) for f in ("F16", "F17", "F18", "F19") for i, w in P.prune_branches(FORMS[f], store.locate(words), words, store.directory().relations)]
    return t.spark.createDataFrame(gone, "form_id string, branch long, word string")


_BRANCHES = ", ".join(f"('{f}', {i}, '{r}')" for f in ("F16", "F17", "F18", "F19") for i, b in enumerate(x for q in FORMS[f].queries for x in branches(q)) for r in sorted(P.relations_of(b)))
_add("prune_branches", _prune_branches, f"""WITH b AS (SELECT * FROM (VALUES {_BRANCHES}) v(form_id, branch, relation)), w AS (SELECT * FROM (VALUES ('building'), ('red'), ('that')) v(word)),
h AS (SELECT DISTINCT relation, term FROM ({_TERMS}) x WHERE term IN ('building', 'red', 'that'))
SELECT form_id, CAST(branch AS BIGINT) AS branch, word FROM b CROSS JOIN w LEFT JOIN h ON h.relation = b.relation AND h.term = word GROUP BY ALL HAVING count(h.term) = 0""")
_add("kw_indexed_substring", lambda t: _text(keyword.hits_indexed(invert_form(FORMS["F02"], t)[0], ["build", "customer"], Store.of(t).directory().df, mode="substring"), ["nation", "segment"]), O.bindings(FORMS["F02"], ["build", "customer"], "substring"))

_SIZED = ["F01", "F02", "F03", "F07", "F10", "F16", "F19"]


def _size_sql(form: Form) -> str:
    parts = []
    for q in form.queries:
        own = ", ".join(f"p__{p}" for p in q.params())
        parts.append(f"(SELECT avg(n) FROM (SELECT count(*) AS n FROM ({O.inversion(q, form.domains)}) r GROUP BY {own}) g)")
    return f"SELECT '{form.form_id}' AS form_id, round({' + '.join(parts)}, 6) AS avg_rows"


_add("form_size_stats", lambda t: R.size_stats([FORMS[f] for f in _SIZED], t).withColumn("avg_rows", F.round("avg_rows", 6)), " UNION ALL ".join(_size_sql(FORMS[f]) for f in _SIZED))


def _sample_sql(form: Form) -> str:
    parts = []
    for q in form.queries:
        own = q.params()
        text = ", ".join(f"CAST(p__{p} AS VARCHAR)" for p in own)
        parts.append(f"(SELECT coalesce(avg(n), 0) FROM (SELECT count(*) AS n FROM ({O.inversion(q, form.domains)}) r WHERE substr(md5(concat_ws('|', {text})), 1, 8) < '33333333' GROUP BY {', '.join(f'p__{p}' for p in own)}) g)")
    return f"SELECT '{form.form_id}' AS form_id, round({' + '.join(parts)}, 6) AS avg_rows"


_add("form_size_sample", lambda t: R.size_stats([FORMS[f] for f in _SIZED], t, fraction=0.2).withColumn("avg_rows", F.round("avg_rows", 6)), " UNION ALL ".join(_sample_sql(FORMS[f]) for f in _SIZED))
_add("form_size_stored", lambda t: t.spark.createDataFrame(sorted(Store.of(t).sizes([FORMS[f] for f in _SIZED]).items()), "form_id string, avg_rows double").withColumn("avg_rows", F.round("avg_rows", 6)), " UNION ALL ".join(_size_sql(FORMS[f]) for f in _SIZED))


def _rank(how: str) -> Callable[[Tables], DataFrame]:
    def run(t: Tables) -> DataFrame:
        sizes = {f: R.form_size(invert_form(FORMS[f], t)) for f in ("F01", "F03", "F10")}
        counts = {f: keyword.hits_all(invert_form(FORMS[f], t)[0], ["1"], mode="substring").limit(500).count() for f in sizes}
        order = R.rank_forms(sizes, counts, how=how)
        return t.spark.createDataFrame([(f, i) for i, f in enumerate(order, 1)], "form_id string, place long")

    return run


def _rank_sql(how: str) -> str:
    one = [f"SELECT form_id, avg_rows{' * least(500, (SELECT count(*) FROM (' + O.bindings(FORMS[f], ['1'], 'substring') + ') b))' if how == 'avgmult' else ''} AS score FROM ({_size_sql(FORMS[f])}) s" for f in ("F01", "F03", "F10")]
    return f"SELECT form_id, row_number() OVER (ORDER BY score, form_id) AS place FROM ({' UNION ALL '.join(one)}) x"


_add("rank_avg", _rank("avg"), _rank_sql("avg"))
_add("rank_avgmult", _rank("avgmult"), _rank_sql("avgmult"))


def _prefix(t: Tables) -> DataFrame:
    sizes, found = {}, {}
    for f in ("F19", "F03"):
        bts = invert_form(FORMS[f], t)
        sizes[f] = R.prefix_sizes(bts)
        found[f] = [merge_count(bts[: i + 1], FORMS[f], ["42"]) for i in range(len(bts))]
    return t.spark.createDataFrame([(f, i) for i, f in enumerate(R.prefix_rank(found, sizes), 1)], "form_id string, place long")


def merge_count(bts: list[BindingTable], form: Form, words: list[str]) -> int:
    return wildcard.flat(merge.query_major(bts, words, form.params())).count()



def _heads(f: str) -> list[Form]:
    from dataclasses import replace

    form = FORMS[f]
    return [replace(form, queries=form.queries[:i], domains={p: form.domains[p] for q in form.queries[:i] for p in q.params()}) for i in range(1, len(form.queries) + 1)]


_PREFIX = " UNION ALL ".join(f"SELECT '{f}' AS form_id, (SELECT avg_rows FROM ({_size_sql(h)}) s) AS size, (SELECT count(*) FROM ({O.bindings(h, ['42'])}) b) AS n" for f in ("F19", "F03") for h in _heads(f))
_add("rank_prefix", _prefix, f"SELECT form_id, row_number() OVER (ORDER BY score, form_id) AS place FROM (SELECT form_id, min(size) AS score FROM ({_PREFIX}) x WHERE n > 0 GROUP BY 1) y")


def _tfidf(t: Tables) -> DataFrame:
    weights = R.idf(Store.of(t).directory().df, ["furniture", "high"])
    return R.tfidf(invert_form(FORMS["F19"], t), ["furniture", "high"], weights).select(F.col("p__cust").cast("string").alias("p__cust"), F.round("score", 6).alias("score"))


_add("rank_tfidf", _tfidf, f"""WITH n AS (SELECT count(*) AS n FROM ({_TERMS}) x WHERE term <> ''),
df AS (SELECT w, (SELECT count(*) FROM ({_TERMS}) x WHERE term = w) AS df FROM (VALUES ('furniture'), ('high')) v(w)),
i AS (SELECT w, ln((n + 1.0) / (df + 1.0)) AS idf FROM df, n),
q1 AS (SELECT c_custkey AS k FROM customer WHERE c_mktsegment = 'FURNITURE'),
q2 AS (SELECT DISTINCT o_custkey AS k FROM orders WHERE o_orderpriority LIKE '%HIGH%')
SELECT CAST(q1.k AS VARCHAR) AS p__cust, round((SELECT idf FROM i WHERE w = 'furniture') + (SELECT idf FROM i WHERE w = 'high') / 2, 6) AS score FROM q1 JOIN q2 ON q1.k = q2.k""")
_add("rank_fuzzy_score", lambda t: R.fuzzy_score(keyword.hits_all(invert_form(FORMS["F04"], t)[0], ["red", "anvil"], min_match=1), ["red", "anvil"], {"red": 1.0, "anvil": 3.0}).select(F.col("p__order").alias("p__order"), "score"),
     "SELECT l_orderkey AS p__order, (max(CASE WHEN p_name LIKE '%red%' THEN 1.0 ELSE 0 END) + max(CASE WHEN p_name LIKE '%anvil%' THEN 3.0 ELSE 0 END)) / 4.0 AS score FROM lineitem JOIN part ON l_partkey = p_partkey JOIN supplier ON l_suppkey = s_suppkey GROUP BY l_orderkey HAVING bool_or(p_name LIKE '%red%') OR bool_or(p_name LIKE '%anvil%')")
_add("rank_bindings_pref", lambda t: R.rank_bindings(keyword.hits_all(invert_form(FORMS["F06"], t)[0], ["anvil"]).withColumn("form_id", F.lit("F06")), {"p__year": "1998"}, ["p__nation", "p__year"]).select("p__nation", F.col("p__year").cast("string").alias("p__year"), F.col("rank").cast("long").alias("rank")),
     f"SELECT p__nation, p__year, row_number() OVER (ORDER BY CASE WHEN p__year = '1998' THEN 0 ELSE 1 END, p__nation, CAST(p__year AS INTEGER)) AS rank FROM ({O.bindings(FORMS['F06'], ['anvil'])}) b")
_add("answer_links", lambda t: R.links(_text(keyword.hits_all(invert_form(FORMS["F02"], t)[0], ["building"]), ["nation", "segment"]).withColumn("form_id", F.lit("F02")), ["nation", "segment"]).select("link"), f"SELECT '/form/F02?nation=' || p__nation || '&segment=' || p__segment AS link FROM ({O.bindings(FORMS['F02'], ['building'])}) b")


def _authorize(t: Tables) -> DataFrame:
    policy = t.spark.createDataFrame([("ann", "F02", "nation", "NATION_1"), ("ann", "F02", "nation", "NATION_2"), ("bob", "F02", None, None)], "user_id string, form_id string, param string, allowed string")
    answers = _text(keyword.hits_all(invert_form(FORMS["F02"], t)[0], ["building"]), ["nation", "segment"]).withColumn("form_id", F.lit("F02"))
    return R.authorize(answers, policy, "ann").select("p__nation", "p__segment")


_add("authorize_answers", _authorize, f"SELECT * FROM ({O.bindings(FORMS['F02'], ['building'])}) b WHERE p__nation IN ('NATION_1', 'NATION_2')")


def _session(t: Tables) -> DataFrame:
    cat = Catalog(t, [FORMS["F31"]])
    return cat.search(["purchase"], session={"user": "8"}).select(F.col("params")["etype"].alias("etype"))


_add("session_bound_search", _session, "SELECT DISTINCT event_type AS etype FROM events WHERE user_id = 8 AND event_type = 'purchase'")


def _safety(t: Tables) -> DataFrame:
    rows = [(f.form_id, v.param, v.safe, v.reason) for f in [*FORMS.values(), *W.unsafe_forms().values()] for v in classify(f)]
    return t.spark.createDataFrame(rows, "form_id string, param string, safe boolean, reason string")


def _static_tokens(f: Form) -> str:
    return "regexp_split_to_array('" + f"{f.title} {f.static_text}".lower().replace("'", "''") + "', '[^\\p{L}\\p{N}]+')"


_add("safety_report", _safety, "SELECT * FROM (VALUES " + ", ".join(f"('{f}', '{p}', {ok}, '{why}')" for f, p, ok, why in W.expected_verdicts()) + ") v(form_id, param, safe, reason)")
_NAME_WORDS = "SELECT DISTINCT unnest(regexp_split_to_array(lower(c_name || ' ' || c_mktsegment), '[^\\p{L}\\p{N}]+')) AS word FROM customer"
_add("kw_static_removed", lambda t: split_static_table([FORMS["F01"], FORMS["F30"]], t["customer"].select(F.explode(F.split(F.lower(F.concat_ws(" ", "c_name", "c_mktsegment")), TOKENS)).alias("word"))), " UNION ALL ".join(f"SELECT '{f}' AS form_id, word FROM ({_NAME_WORDS}) w WHERE NOT list_contains({_static_tokens(FORMS[f])}, word)" for f in ("F01", "F30")))
_add("kw_all_static", lambda t: wildcard.expanded(Catalog(t, [FORMS["F30"]]).form_answers("F30", ["returned", "goods"]), ["flag"], {"flag": t.sql(FORMS["F30"].domains["flag"])}), f"SELECT DISTINCT l_returnflag AS p__flag FROM lineitem WHERE list_has_all({_static_tokens(FORMS['F30'])}, ['returned', 'goods'])")
_add("kw_static_search", lambda t: Catalog(t, [FORMS["F30"]]).form_answers("F30", ["returned", "red", "anvil"]).select("p__flag"), O.bindings(FORMS["F30"], ["red", "anvil"]))
_add("kw_parameterless", lambda t: Catalog(t, [FORMS["F29"]]).search(["asia"]).select("form_id"), "SELECT 'F29' AS form_id FROM region WHERE r_name = 'ASIA'")

# -- the rivals -----------------------------------------------------------------------------------
_DOC_FORM, _DOC_WORDS = FORMS["F19"], ["furniture", "high"]
_DOC_SQL = "SELECT 'F19' AS form_id, '{\"cust\":\"' || p__cust || '\"}' AS binding FROM (" + O.bindings(_DOC_FORM, _DOC_WORDS) + ") b"
_add("materialized_docs_search", lambda t: D.search_docs(D.build_docs("F19", invert_form(_DOC_FORM, t), ["cust"]), _DOC_WORDS), _DOC_SQL)
_add("docs_index_search", lambda t: D.search_postings(D.postings_of(D.build_docs("F19", invert_form(_DOC_FORM, t), ["cust"])), _DOC_WORDS), _DOC_SQL)
_add("virtual_docs_search", lambda t: D.search_postings(D.virtual_postings("F19", invert_form(_DOC_FORM, t), ["cust"]), _DOC_WORDS), _DOC_SQL)
_add("description_search", lambda t: search_descriptions(t["documents"].select(F.col("doc_id").alias("form_id"), F.col("source").alias("title"), F.col("text").alias("static_text")), ["that", "with"]), "SELECT doc_id AS form_id FROM documents WHERE list_has_all(regexp_split_to_array(lower(concat_ws(' ', source, text)), '[^\\p{L}\\p{N}]+'), ['that', 'with'])")


def _nine(t: Tables) -> DataFrame:
    """Nine new lines of one customer: the lines of the customer with the least key, in the order of their columns, moved to that
    customer's least order."""
    who = t["orders"].groupBy("o_custkey").agg(F.min("o_orderkey").alias("first")).orderBy("o_custkey").limit(1)
    own = t["lineitem"].join(t["orders"], F.col("l_orderkey") == F.col("o_orderkey")).join(who.select(F.col("o_custkey").alias("k"), "first"), F.col("o_custkey") == F.col("k"))
    names = t["lineitem"].columns
    return own.orderBy(*names).limit(9).select(*[F.col("first").alias(c) if c == "l_orderkey" else F.col(c) for c in names])


_COLUMNS = ", ".join(SCHEMAS["lineitem"][0])
_NINE = f"(SELECT (SELECT min(o_orderkey) FROM orders WHERE o_custkey = (SELECT min(o_custkey) FROM orders)) AS l_orderkey, * EXCLUDE (l_orderkey) FROM (SELECT l.* FROM lineitem l JOIN orders ON l_orderkey = o_orderkey WHERE o_custkey = (SELECT min(o_custkey) FROM orders) ORDER BY {', '.join('l.' + c for c in SCHEMAS['lineitem'][0])} LIMIT 9) x)"


def _delta(form_id: str, *, nine: bool = False, rebuild: bool = False) -> Callable[[Tables], DataFrame]:
    """A view after a change of lineitem. nine: nine lines of one customer come. Else a seventh of the orders' lines come (they
    were held back) and those of an eleventh of the others go. rebuild: made anew from the changed table."""

    def run(t: Tables) -> DataFrame:
        form = FORMS[form_id]
        node = form.queries[0]
        base, less = t["lineitem"], None
        if nine:
            more = _nine(t)
        else:
            more, base = base.where("l_orderkey % 7 = 3"), base.where("l_orderkey % 7 <> 3")
            less = base.where("l_orderkey % 11 = 5").dropDuplicates()
        if rebuild:
            after = (base.exceptAll(less) if less is not None else base).unionByName(more)
            return M.counted(binding_table(node, Tables(t.spark, t.sf_dir, t._known | {"lineitem": after}), form.domains))
        held = Tables(t.spark, t.sf_dir, t._known | {"lineitem": base})
        view = _kept_view(t, form_id, nine, lambda: M.counted(binding_table(node, held, form.domains)))
        return M.apply_delta(node, view, "lineitem", held, inserted=more, deleted=less, domains=form.domains)[0]

    return run


_VIEWS: dict[tuple, DataFrame] = {}


def _kept_view(t: Tables, form_id: str, nine: bool, make: Callable[[], DataFrame]) -> DataFrame:
    """The view as it was stored before the change: written once an application."""
    at = (t.spark.sparkContext.applicationId, t.sf_dir, form_id, nine)
    if at not in _VIEWS:
        _VIEWS[at] = written(make(), "view")
    return _VIEWS[at]


def _changed_sql(form_id: str, nine: bool = False) -> str:
    form = FORMS[form_id]
    inner = O.inversion(form.queries[0], form.domains).replace("FROM lineitem", "FROM changed")
    changed = f"SELECT * FROM lineitem UNION ALL SELECT * FROM {_NINE} y" if nine else "SELECT * FROM lineitem WHERE l_orderkey % 7 <> 3 EXCEPT ALL SELECT DISTINCT * FROM lineitem WHERE l_orderkey % 7 <> 3 AND l_orderkey % 11 = 5 UNION ALL SELECT * FROM lineitem WHERE l_orderkey % 7 = 3"
    return f"WITH changed AS ({changed}) SELECT *, count(*) AS n FROM ({inner}) v GROUP BY ALL"


_add("view_delta_apply", _delta("F04"), _changed_sql("F04"))
_add("view_rebuild", _delta("F04", rebuild=True), _changed_sql("F04"))
_add("view_delta_touched_groups", _delta("F11"), _changed_sql("F11"))
_add("view_nine_rows_delta", _delta("F04", nine=True), _changed_sql("F04", nine=True))
_add("view_nine_rows_rebuild", _delta("F04", nine=True, rebuild=True), _changed_sql("F04", nine=True))
_add("view_nine_rows_touched", _delta("F11", nine=True), _changed_sql("F11", nine=True))
_add("view_rebuild_kind", _delta("F21", nine=True), _changed_sql("F21", nine=True))


def _docs_after_update(t: Tables) -> DataFrame:
    """Documents of changed bindings made anew, the others kept: after nine new lines."""
    form = FORMS["F04"]
    base, more = t["lineitem"], _nine(t)
    grown = Tables(t.spark, t.sf_dir, t._known | {"lineitem": base.unionByName(more)})
    old = D.build_docs("F04", invert_form(form, t), form.params())
    touched = D.touched_docs("F04", invert_form(form, Tables(t.spark, t.sf_dir, t._known | {"lineitem": more})), form.params())
    return D.search_docs(D.maintained(old, touched, "F04", invert_form(form, grown), form.params()), ["red", "anvil"])


_add("docs_maintained_search", _docs_after_update, "SELECT 'F04' AS form_id, '{\"order\":\"' || p__order || '\"}' AS binding FROM (" + O.bindings(FORMS["F04"], ["red", "anvil"]).replace("FROM lineitem", f"FROM (SELECT * FROM lineitem UNION ALL SELECT * FROM {_NINE} y) lineitem") + ") b")


def _merged_index(merged: bool) -> Callable[[Tables], DataFrame]:
    """The rival over several forms: one index of all, or one a form."""
    ids, words = ["F02", "F04", "F09"], ["red", "anvil"]

    def run(t: Tables) -> DataFrame:
        parts = [D.virtual_postings(i, invert_form(FORMS[i], t), FORMS[i].params()) for i in ids]
        if merged:
            whole = parts[0]
            for p in parts[1:]:
                whole = whole.unionByName(p)
            return D.search_postings(whole, words)
        found = [D.search_postings(p, words) for p in parts]
        return found[0].unionByName(found[1]).unionByName(found[2])

    return run


def _docs_sql(ids: list[str], words: list[str]) -> str:
    one = []
    for i in ids:
        kv = " || ',' || ".join(f"'\"{p}\":\"' || p__{p} || '\"'" for p in FORMS[i].params())
        one.append(f"SELECT '{i}' AS form_id, '{{' || {kv} || '}}' AS binding FROM ({O.bindings(FORMS[i], words)}) b{i}")
    return " UNION ALL ".join(one)


_add("docs_index_merged", _merged_index(True), _docs_sql(["F02", "F04", "F09"], ["red", "anvil"]))
_add("docs_index_per_form", _merged_index(False), _docs_sql(["F02", "F04", "F09"], ["red", "anvil"]))


# -- whole searches -------------------------------------------------------------------------------
def _search(ids: list[str], words: list[str], **how) -> Callable[[Tables], DataFrame]:
    def run(t: Tables) -> DataFrame:
        found = Catalog(t, [FORMS[i] for i in ids], store=Store.of(t)).search(words, **how)
        return found.select("form_id", F.to_json("params").alias("binding"), F.array_join("wild", ",").alias("wild"))

    return run


def _search_sql(ids: list[str], words: list[str], mode: str = "token") -> str:
    one = []
    for i in ids:
        f = FORMS[i]
        kv = " || ',' || ".join(f"'\"{p}\":\"' || p__{p} || '\"'" for p in f.params())
        one.append(f"SELECT '{i}' AS form_id, '{{' || {kv} || '}}' AS binding, '' AS wild FROM ({O.bindings(f, words, mode)}) b{i}")
    return " UNION ALL ".join(one)


#: All forms whose answers have no any-value parameter, so that their bindings are those that the oracle lists.
WHOLE = [f for f in FORMS if f not in ("F13", "F15", "F16", "F17", "F18", "F31", "W08", "W13", "F29", "W05", "F37")]
_FLAG = ["F02", "F04", "F06", "F09"]
_add("search_flagship", _search(_FLAG, ["red", "anvil"], limit_per_form=None), _search_sql(_FLAG, ["red", "anvil"]))
_add("search_keyword_major", _search(_FLAG, ["red", "anvil"], limit_per_form=None, strategy="keyword_major"), _search_sql(_FLAG, ["red", "anvil"]))
_add("search_no_pruning", _search(_FLAG, ["red", "anvil"], limit_per_form=None, prune=False), _search_sql(_FLAG, ["red", "anvil"]))
_add("search_avgmult", _search(_FLAG, ["red", "anvil"], limit_per_form=None, rank="avgmult"), _search_sql(_FLAG, ["red", "anvil"]))
_add("search_postings", _search(_FLAG, ["red", "anvil"], limit_per_form=None, plan="postings"), _search_sql(_FLAG, ["red", "anvil"]))


def _found_forms(words: list[str], **how) -> Callable[[Tables], DataFrame]:
    """Which forms of the whole catalog answer."""

    def run(t: Tables) -> DataFrame:
        cat = Catalog(t, [FORMS[f] for f in WHOLE], store=Store.of(t))
        _, found = cat.counts({"all": words}, cap=1, **how)  # nothing is ranked or listed: no sizes
        return t.spark.createDataFrame([(f,) for f in found["all"]], "form_id string")

    return run


def _found_sql(words: list[str], mode: str = "token") -> str:
    return " UNION ALL ".join(f"SELECT '{f}' AS form_id FROM (SELECT * FROM ({O.bindings(FORMS[f], [w for w in words if w not in static_words(FORMS[f])] or ['no such word'], mode)}) b LIMIT 1) x" for f in WHOLE)


for _words in (["red", "anvil"], ["that"], ["error"], ["000000042"]):
    _n = "_".join(_words)
    _add(f"search_catalog_{_n}", _found_forms(_words, prune=True), _found_sql(_words))
    _add(f"search_catalog_unpruned_{_n}", _found_forms(_words), _found_sql(_words))


def _best(ids: list[str], words: list[str], **how) -> Callable[[Tables], DataFrame]:
    """form_id, form_rank, binding, score of the answers."""

    def run(t: Tables) -> DataFrame:
        found = Catalog(t, [FORMS[i] for i in ids], store=Store.of(t)).search(words, **how)
        return found.select("form_id", F.col("form_rank").cast("long").alias("form_rank"), F.to_json("params").alias("binding"), F.round("score", 6).alias("score"))

    return run


_IDF = f"""n AS (SELECT count(*) AS n FROM ({_TERMS}) x WHERE term <> ''),
i AS (SELECT w, ln((n + 1.0) / ((SELECT count(*) FROM ({_TERMS}) x WHERE term = w) + 1.0)) AS idf FROM (VALUES ('red'), ('anvil'), ('furniture'), ('high')) v(w), n)"""
_add("search_fuzzy", _best(["F04"], ["red", "anvil"], min_match=1, limit_per_form=None), f"""WITH {_IDF}, a AS (SELECT (SELECT idf FROM i WHERE w = 'red') AS r, (SELECT idf FROM i WHERE w = 'anvil') AS v),
b AS (SELECT l_orderkey AS k, bool_or(list_contains(string_split(p_name, ' '), 'red')) AS red, bool_or(list_contains(string_split(p_name, ' '), 'anvil')) AS anvil FROM lineitem JOIN part ON l_partkey = p_partkey JOIN supplier ON l_suppkey = s_suppkey GROUP BY 1)
SELECT 'F04' AS form_id, CAST(1 AS BIGINT) AS form_rank, '{{"order":"' || k || '"}}' AS binding, round((CASE WHEN red THEN r ELSE 0 END + CASE WHEN anvil THEN v ELSE 0 END) / (r + v), 6) AS score FROM b, a WHERE red OR anvil""")
_add("search_tfidf", _best(["F19"], ["furniture", "high"], rank="tfidf", limit_per_form=None), f"""WITH {_IDF},
q1 AS (SELECT c_custkey AS k FROM customer WHERE c_mktsegment = 'FURNITURE'), q2 AS (SELECT DISTINCT o_custkey AS k FROM orders WHERE o_orderpriority LIKE '%HIGH%')
SELECT 'F19' AS form_id, CAST(1 AS BIGINT) AS form_rank, '{{"cust":"' || q1.k || '"}}' AS binding, round((SELECT idf FROM i WHERE w = 'furniture') + (SELECT idf FROM i WHERE w = 'high') / 2, 6) AS score FROM q1 JOIN q2 ON q1.k = q2.k""")
_add("search_preferred", lambda t: _best(["F06"], ["anvil"], prefer={"year": "1998"}, limit_per_form=10)(t).select("binding"), f"SELECT '{{\"nation\":\"' || p__nation || '\",\"year\":\"' || p__year || '\"}}' AS binding FROM ({O.bindings(FORMS['F06'], ['anvil'])}) b ORDER BY CASE WHEN p__year = '1998' THEN 0 ELSE 1 END, p__nation, p__year LIMIT 10")
_add("search_prefix", lambda t: _best(["F19", "F03"], ["42"], rank="prefix", limit_per_form=1)(t).select("form_id", "form_rank"), f"SELECT form_id, row_number() OVER (ORDER BY score, form_id) AS form_rank FROM (SELECT form_id, min(size) AS score FROM ({_PREFIX}) x WHERE n > 0 GROUP BY 1) y")
_add("search_expanded", _search(["F17"], ["building"], limit_per_form=None, expand=True), _search_sql(["F17"], ["building"]))


def _authorized(t: Tables) -> DataFrame:
    policy = t.spark.createDataFrame([("ann", "F02", "nation", "NATION_1"), ("ann", "F02", "nation", "NATION_2"), ("ann", "F09", None, None), ("bob", "F04", None, None)], "user_id string, form_id string, param string, allowed string")
    found = Catalog(t, [FORMS[i] for i in ("F02", "F04", "F09")], store=Store.of(t)).search(["building"], policy=policy, user="ann", limit_per_form=None)
    return found.select("form_id", F.to_json("params").alias("binding"))


_add("search_authorized", _authorized, "SELECT 'F02' AS form_id, '{\"nation\":\"' || p__nation || '\",\"segment\":\"' || p__segment || '\"}' AS binding FROM (" + O.bindings(FORMS["F02"], ["building"]) + ") b WHERE p__nation IN ('NATION_1', 'NATION_2')")
#: A form with a query that has no parameter: its words hold for every binding.
_MIXED = Form("M01", (FORMS["F02"].queries[0], FORMS["F29"].queries[0]), domains=FORMS["F02"].domains)


def _mixed(t: Tables) -> DataFrame:
    found = Catalog(t, [_MIXED], store=Store.of(t)).search(["building", "asia"], limit_per_form=None, expand=True)
    return found.select(*[F.col("params")[p].alias(f"p__{p}") for p in ("nation", "segment")])


_add("kw_parameterless_query_of_a_form", _mixed, O.bindings(_MIXED, ["building", "asia"]))


def _stored_catalog(t: Tables) -> DataFrame:
    """A search over forms that were saved and loaded again."""
    path = fresh_path(t.spark, "catalog")
    save_forms(t.spark, [FORMS[i] for i in _FLAG], path)
    found = Catalog(t, load_forms(t.spark.read.parquet(path)), store=Store.of(t)).search(["red", "anvil"], limit_per_form=None)
    return found.select("form_id", F.to_json("params").alias("binding"), F.array_join("wild", ",").alias("wild"))


_add("search_stored_catalog", _stored_catalog, _search_sql(_FLAG, ["red", "anvil"]))
_TOP = list(FORMS)[:12]
_add("search_top_answers", lambda t: _search(_TOP, ["red", "widget"])(t).groupBy("form_id").agg(F.count("*").alias("n")), " UNION ALL ".join(f"SELECT '{f}' AS form_id, least(10, count(*)) AS n FROM ({O.bindings(FORMS[f], ['red', 'widget'])}) b HAVING count(*) > 0" for f in _TOP))

# -- forms given as SQL ---------------------------------------------------------------------------
_SQL_JOIN = "SELECT s_name, p_name FROM supplier JOIN lineitem ON s_suppkey = l_suppkey JOIN part ON l_partkey = p_partkey WHERE p_brand = :brand AND p_size BETWEEN 5 AND 20 AND s_suppkey IN (SELECT s_suppkey FROM supplier WHERE s_acctbal > 0)"
_SQL_GROUP = "SELECT p_type, count(*) AS n FROM part WHERE p_brand = :brand AND p_size > 3 GROUP BY p_type HAVING count(*) > 1"
_SQL_OPAQUE = "SELECT DISTINCT n_name FROM nation JOIN customer ON n_nationkey = c_nationkey WHERE c_mktsegment = :segment ORDER BY n_name LIMIT 3"


def _from_sql(text: str, columns: tuple[str, ...] = ()) -> Callable[[Tables], DataFrame]:
    def run(t: Tables) -> DataFrame:
        bt = binding_table(query_from_sql(text, columns), t, W.D)
        return bt.select(*bt.pcols(), *bt.attrs)

    return run


def _from_sql_oracle(text: str, param: str) -> str:
    return f"SELECT d.v AS p__{param}, q.* FROM ({W.D[param]}) d, LATERAL ({text.replace(':' + param, 'd.v')}) q"


_add("form_sql_join", _from_sql(_SQL_JOIN), _from_sql_oracle(_SQL_JOIN, "brand"))
_add("form_sql_group", _from_sql(_SQL_GROUP), _from_sql_oracle(_SQL_GROUP, "brand"))
_add("form_sql_opaque", _from_sql(_SQL_OPAQUE, ("n_name",)), _from_sql_oracle(_SQL_OPAQUE, "segment"))
for _name, (_param, _sql) in {
    "or": ("brand", "SELECT p_name, p_size FROM part WHERE p_size = 7 OR p_size > 45 AND p_brand = :brand"),
    "agg_expr": ("brand", "SELECT round(avg(p_retailprice), 1) AS m, count(DISTINCT p_type) AS n FROM part WHERE p_brand = :brand"),
    "having": ("brand", "SELECT p_type, max(p_size) AS big FROM part WHERE p_brand = :brand AND p_size BETWEEN 3 AND 40 GROUP BY p_type HAVING count(*) > 1 AND min(p_size) < 30"),
    "in": ("brand", "SELECT s_name FROM supplier WHERE s_suppkey IN (SELECT l_suppkey FROM lineitem JOIN part ON l_partkey = p_partkey WHERE p_brand = :brand AND p_size < 3) AND s_acctbal > 0"),
    "not_in": ("size", "SELECT s_name FROM supplier WHERE s_suppkey NOT IN (SELECT l_suppkey FROM lineitem JOIN part ON l_partkey = p_partkey WHERE p_size = :size AND l_quantity > 48)"),
    "exists": ("priority", "SELECT c_name FROM customer WHERE c_acctbal > 0 AND EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_orderpriority = :priority)"),
    "not_exists": ("priority", "SELECT c_name FROM customer WHERE NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_orderpriority = :priority)"),
}.items():
    _add(f"form_sql_{_name}", _from_sql(_sql), _from_sql_oracle(_sql, _param))

from . import operators as _operators  # noqa: E402

for _n, (_run, _sql) in _operators.ALL.items():
    _add(_n, _run, _sql)

from . import tasks as _tasks  # noqa: E402

for _n, (_run, _sql) in _tasks.ALL.items():
    _add(_n, _run, _sql)
