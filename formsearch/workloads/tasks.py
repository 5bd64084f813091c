"""Search tasks and experiments as contract queries: name -> (run, SQL)."""

from __future__ import annotations

import re
from dataclasses import dataclass
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..ir import Opaque, Rel
from ..measures import subsets
from ..plans import keyword
from ..plans import maintain as M
from ..plans.invert import branches, invert_form, pcol
from ..plans.rank import rank_forms
from ..plans.store import Store
from ..plans.wildcard import expanded
from ..search import LISTED, Catalog, split_static
from ..sources.tables import SCHEMAS, Tables
from . import forms as W
from . import oracle as O

FORMS = W.catalog()
ALL: dict = {}


@dataclass(frozen=True)
class Task:
    name: str
    words: tuple[str, ...]
    form: str
    mode: str = "token"


#: Words that are taken from the data: a part that the customer of T10 bought.
FROM_DATA = {"@part": "SELECT CAST(min(l_partkey) AS STRING) AS v FROM orders JOIN lineitem ON o_orderkey = l_orderkey WHERE o_custkey = 12"}

#: Tasks like those of the study: overall information, grades, courses, students of a course, two courses at once.
TASKS = [
    Task("T01", ("000000042",), "F01"),
    Task("T02", ("customer", "000000042", "furniture"), "F01"),
    Task("T03", ("000000042", "returned"), "F45"),
    Task("T04", ("customer", "000000042", "returned"), "F45"),
    Task("T05", ("42",), "F07"),
    Task("T06", ("red", "widget"), "F07"),
    Task("T07", ("red", "widget", "machinery"), "F08"),
    Task("T08", ("red", "widget", "000000042"), "F08"),
    Task("T09", ("42", "building"), "F08"),
    Task("T10", ("@part", "000000012"), "F08"),
    Task("T11", ("42", "43"), "F44"),
    Task("T12", ("red", "widget", "blue", "ring"), "F44"),
    Task("T13", ("supplier", "000000003", "anvil"), "F05"),
    Task("T13b", ("supplier", "000000003", "anvil"), "F06"),
    Task("T14", ("red", "blue", "anvil", "gizmo", "promo"), "F04"),
    Task("T14b", ("red", "blue", "anvil", "gizmo", "promo"), "F05"),
    Task("T15", ("widget",), "F08"),
    Task("T18", ("promo", "anvil"), "F27"),
    Task("T19", ("that", "with"), "F33"),
    Task("T19b", ("that", "from"), "F34"),
    Task("T20", ("error", "purchase"), "F32"),
    Task("T22", ("red", "anvil"), "F09"),
]
#: The twelve tasks of the study.
STUDY = TASKS[:12]


def words_of(t: Tables, words: tuple[str, ...]) -> list[str]:
    return [t.sql(FROM_DATA[w]).first()["v"] if w in FROM_DATA else w for w in words]


def _sql(text: str) -> str:
    """An oracle's text with words that come from the data."""
    for w, query in FROM_DATA.items():
        text = text.replace(f"'{w}'", f"({query})")
    return text


def _own(form, words) -> list[str]:
    return split_static(form, list(words))


def _task(task: Task, strategy: str = "query_major"):
    form = FORMS[task.form]

    def run(t: Tables) -> DataFrame:
        found = Catalog(t, [form], store=Store.of(t)).form_answers(task.form, words_of(t, task.words), mode=task.mode, strategy=strategy)
        return found.select(*[pcol(p) for p in form.params()])

    return run, _sql(O.bindings(form, _own(form, task.words), task.mode))


for _t in TASKS:
    ALL[f"task_{_t.name.lower()}"] = _task(_t)
    if _t in STUDY or _t.name == "T14":
        ALL[f"task_{_t.name.lower()}_keyword_major"] = _task(_t, "keyword_major")


def _negation(form_id: str, word: str):
    form = FORMS[form_id]
    return lambda t: keyword.hits(invert_form(form, t)[0], word).select(*[F.col(pcol(p)).cast("string").alias(pcol(p)) for p in form.params()]), O.bindings(form, [word])


ALL["task_t17_antijoin"] = _negation("F22", "building")
ALL["task_t17_difference"] = _negation("F23", "red")


def catalog_of(t: Tables, forms: list | None = None) -> Catalog:
    """A catalog over the stored index of the data set."""
    return Catalog(t, forms if forms is not None else [f for f in FORMS.values() if not f.session], store=Store.of(t))


# -- positions of the desired form ----------------------------------------------------------------
#: What the positions are counted among: forms of the catalog without any-value answers and without session parameters.
RANKED = ["F01", "F02", "F03", "F04", "F05", "F06", "F07", "F08", "F09", "F10", "F14", "F20", "F22", "F24", "F25", "F26", "F30", "F33", "F34", "F35", "F38", "F43", "F44", "F45"]


def _positions(how: str, strategy: str = "query_major"):
    def run(t: Tables) -> DataFrame:
        """Position of the desired form for each task of the study, with their mean and maximum; each form is read once for all tasks."""
        cat = catalog_of(t, [FORMS[f] for f in RANKED])
        sizes, found = cat.counts({task.name: words_of(t, task.words) for task in STUDY}, strategy=strategy, cap=LISTED[how])
        cat.load_sizes([f for f in RANKED if f not in sizes])
        out = []
        for task in STUDY:
            n = found[task.name]
            order = rank_forms({f: sizes[f] if f in sizes else cat.size(f) for f in n}, n, how=how)
            out.append((task.name, float(order.index(task.form) + 1 if task.form in n else 0)))
        places = [p for _, p in out if p]
        rows = [*out, ("mean", sum(places) / len(places)), ("max", max(places))]
        return t.spark.createDataFrame(rows, "task string, position double").withColumn("position", F.round("position", 6))

    return run


def _size(form) -> str:
    parts = []
    for q in form.queries:
        own = ", ".join(f"p__{p}" for p in q.params())
        parts.append(f"(SELECT avg(n) FROM (SELECT count(*) AS n FROM ({O.inversion(q, form.domains)}) r GROUP BY {own}) g)")
    return f"round({' + '.join(parts)}, 6)"


def _positions_sql(how: str) -> str:
    """Every task's words on every form, run for all bindings of its domains; then the place of the task's form among those that answer."""
    sizes = " UNION ALL ".join(f"SELECT '{f}' AS form_id, {_size(FORMS[f])} AS size" for f in RANKED)
    counts = [_sql(O.counts(FORMS[f], {task.name: _own(FORMS[f], task.words) for task in STUDY})) for f in RANKED]
    score = "size" if how == "avg" else "size * least(n, 500)"
    want = ", ".join(f"('{t.name}', '{t.form}')" for t in STUDY)
    return f"""WITH s AS ({sizes}), c AS ({' UNION ALL '.join(counts)}),
r AS (SELECT task, form_id, row_number() OVER (PARTITION BY task ORDER BY {score}, form_id) AS place FROM c JOIN s USING (form_id) WHERE n > 0),
p AS (SELECT w.task, CAST(coalesce(r.place, 0) AS DOUBLE) AS position FROM (VALUES {want}) w(task, form_id) LEFT JOIN r ON r.task = w.task AND r.form_id = w.form_id)
SELECT task, round(position, 6) AS position FROM (SELECT * FROM p UNION ALL SELECT 'mean', avg(position) FROM p WHERE position > 0 UNION ALL SELECT 'max', max(position) FROM p) x"""


ALL["measure_position_avg"] = (_positions("avg"), _positions_sql("avg"))
ALL["measure_position_avgmult"] = (_positions("avgmult"), _positions_sql("avgmult"))
ALL["measure_position_keyword_major"] = (_positions("avg", "keyword_major"), _positions_sql("avg"))


# -- both strategies, pruning, growth -----------------------------------------------------------------
def _counts_by_strategy(t: Tables) -> DataFrame:
    """Number of concrete bindings that each strategy finds."""
    rows = []
    for form_id, words in (("F17", ["building", "red"]), ("F18", ["building", "anvil"]), ("F19", ["furniture", "high"])):
        form = FORMS[form_id]
        cat = catalog_of(t, [form])
        for strategy, join in (("keyword_major", "shape"), ("query_major", "shape"), ("query_major", "tolerant")):
            found = cat.form_answers(form_id, words, strategy=strategy, join=join)
            n = expanded(found, form.params(), {p: t.sql(form.domains[p]) for p in form.params()}).count()
            rows.append((form_id, strategy if join == "shape" else "query_major tolerant", n))
    return t.spark.createDataFrame(rows, "form_id string, strategy string, n long")


ALL["measure_same_answers"] = (_counts_by_strategy, " UNION ALL ".join(f"SELECT '{f}' AS form_id, strategy, n FROM (SELECT count(*) AS n FROM ({O.bindings(FORMS[f], w)}) b) x, (VALUES ('keyword_major'), ('query_major'), ('query_major tolerant')) v(strategy)" for f, w in (("F17", ["building", "red"]), ("F18", ["building", "anvil"]), ("F19", ["furniture", "high"]))))

FIVE = ["red", "blue", "anvil", "gizmo", "promo"]


def _subsets(t: Tables) -> DataFrame:
    """All 31 subsets of the five words on the form of T14: words and number of bindings. The form is read once: its bindings are
    counted by the words that they have, then each subset adds up the sets that hold it."""
    cat = catalog_of(t, [FORMS["F04"]])
    sets = cat.form_answers("F04", FIVE, min_match=1).groupBy("kw_bits").agg(F.count("*").alias("times"))
    wanted = t.spark.createDataFrame([(" ".join(s), sum(1 << FIVE.index(w) for w in s)) for s in subsets(FIVE)], "words string, need long")
    pairs = wanted.join(F.broadcast(sets), F.col("kw_bits").bitwiseAND(F.col("need")) == F.col("need"), "left")  # 31 sets of words at most
    return pairs.groupBy("words").agg(F.coalesce(F.sum("times"), F.lit(0)).alias("n")).select("n", "words")


_FLAGS = ", ".join(f"bool_or(list_contains(string_split(lower(p_name || ' ' || p_type), ' '), '{w}')) AS {w}" for w in FIVE)
ALL["measure_subsets"] = (_subsets, f"WITH b AS (SELECT l_orderkey, {_FLAGS} FROM lineitem JOIN part ON l_partkey = p_partkey JOIN supplier ON l_suppkey = s_suppkey GROUP BY 1) " + " UNION ALL ".join(f"SELECT '{' '.join(s)}' AS words, count(*) FILTER (WHERE {' AND '.join(s)}) AS n FROM b" for s in subsets(FIVE)))


def _forms_left(t: Tables) -> DataFrame:
    """What pruning leaves for 1 to 5 of the words: forms kept and branches of them that need no plan."""
    cat, rows = catalog_of(t), []
    for k in range(1, 6):
        located = cat.locate(FIVE[:k], "token")
        from ..plans.postings import keep_form, live_words

        relations = cat.directory.relations
        kept = [f for f in cat.forms.values() if not split_static(f, FIVE[:k]) or keep_form(f, located, split_static(f, FIVE[:k]), relations)]
        dead = sum(not live_words(b, located, FIVE[:k], relations) for f in kept for q in f.queries for b in branches(q))
        rows.append((k, len(kept), dead))
    return t.spark.createDataFrame(rows, "words int, forms_kept int, branches_dead int")


def _forms_left_sql() -> str:
    """The same from the tables' cells: a form stays if each word that it doesn't show itself is in a relation of a branch, or a branch computes columns."""
    from ..functions.text import sql_text
    from ..plans.postings import prunable, relations_of

    cells = " UNION ALL ".join(f"SELECT DISTINCT '{t}' AS relation, unnest(regexp_split_to_array({sql_text([c])}, '[^\\p{{L}}\\p{{N}}]+')) AS term FROM {t}" for t in SCHEMAS for c in SCHEMAS[t][0])
    rows = []
    for f in FORMS.values():
        for i, b in enumerate(x for q in f.queries for x in branches(q)):
            rows += [(f.form_id, i, r) for r in sorted(relations_of(b))] if prunable(b) else [(f.form_id, i, "*")]
    forms = ", ".join(f"('{f}', {i}, '{r}')" for f, i, r in rows if not FORMS[f].session)
    own = ", ".join(f"('{f.form_id}', '{w}')" for f in FORMS.values() for w in FIVE if w not in _own(f, FIVE)) or "('', '')"
    words = ", ".join(f"({i}, '{w}')" for i, w in enumerate(FIVE, 1))
    return f"""WITH w AS (SELECT * FROM (VALUES {words}) v(i, word)), b AS (SELECT * FROM (VALUES {forms}) v(form_id, branch, relation)), own AS (SELECT * FROM (VALUES {own}) v(form_id, word)),
h AS (SELECT DISTINCT relation, term FROM ({cells}) c WHERE term IN (SELECT word FROM w)),
l AS (SELECT form_id, branch, i, bool_or(b.relation = '*' OR h.term IS NOT NULL) AS live FROM b CROSS JOIN w LEFT JOIN h ON h.relation = b.relation AND h.term = w.word GROUP BY ALL),
f AS (SELECT form_id, i, bool_or(live) OR bool_or(o.word IS NOT NULL) AS shown FROM l JOIN w USING (i) LEFT JOIN own o USING (form_id, word) GROUP BY ALL),
k AS (SELECT form_id, n FROM (SELECT f.form_id, k.i AS n, bool_and(shown) AS kept FROM f JOIN w k ON f.i <= k.i GROUP BY ALL) x WHERE kept),
d AS (SELECT l.form_id, l.branch, k.i AS n, bool_or(live) AS live FROM l JOIN w k ON l.i <= k.i GROUP BY ALL)
SELECT CAST(n AS INTEGER) AS words, CAST(count(DISTINCT k.form_id) AS INTEGER) AS forms_kept, CAST(count(*) FILTER (WHERE NOT live) AS INTEGER) AS branches_dead FROM k JOIN d USING (form_id, n) GROUP BY n"""


ALL["measure_pruning"] = (_forms_left, _forms_left_sql())


def _reads(node) -> set[str]:
    """The tables that a query reads, to whatever end."""
    own = {node.table} if isinstance(node, Rel) else set(re.findall(r"(?:FROM|JOIN)\s+(\w+)", node.text)) if isinstance(node, Opaque) else set()
    return own.union(*[_reads(c) for c in node.children()])


def _maintainable(t: Tables) -> DataFrame:
    """How each query's view is maintained, and the rows of the tables that making it anew would read."""
    uses = [(f.form_id, i, M.kind_of(q), name) for f in FORMS.values() for i, q in enumerate(f.queries) for name in sorted(_reads(q))]
    known = [t[name].agg(F.count(SCHEMAS[name][0][0]).alias("n")).withColumn("table", F.lit(name)) for name in sorted({u[3] for u in uses})]
    kinds = t.spark.createDataFrame(uses, "form_id string, query_no int, kind string, table string")
    return kinds.join(reduce(DataFrame.unionByName, known), "table").groupBy("form_id", "query_no", "kind").agg(F.sum("n").alias("rows_read"))


#: How each query of the catalog is maintained, worked out by hand; what isn't named is by delta.
KINDS = {"touched": "F11 F12 F13 F32 W02", "rebuild": "F14 F15 F16 F17 F20 F21 F22 F23 F24 F24r F25 F26 F38 F41 W01 W03 W04 W05 W06 W07 W08 W09 W10 W11 W12 W13"}
_BY_HAND = {f: k for k, text in KINDS.items() for f in text.split()}
_USES = ", ".join(f"('{f.form_id}', {i}, '{_BY_HAND.get(f.form_id, 'delta')}', '{name}')" for f in FORMS.values() for i, q in enumerate(f.queries) for name in sorted(_reads(q)))
_ROWS = " UNION ALL ".join(f"SELECT '{name}' AS tbl, count(*) AS n FROM {name}" for name in SCHEMAS)
ALL["measure_maintainable"] = (_maintainable, f"SELECT form_id, query_no, kind, CAST(sum(n) AS BIGINT) AS rows_read FROM (VALUES {_USES}) v(form_id, query_no, kind, tbl) JOIN ({_ROWS}) r USING (tbl) GROUP BY ALL")


# -- generated and brokerage catalogs ---------------------------------------------------------------
def _found(forms: list, tasks: list[list[str]], **how):
    """task, form_id, n: bindings of each form for each task, over one catalog."""

    def run(t: Tables) -> DataFrame:
        cat, rows = catalog_of(t, forms), []
        for words in tasks:
            found = cat.search(words, max_forms=len(forms), at_once=8, **how)
            rows += [(" ".join(words), r["form_id"], r["n"]) for r in found.groupBy("form_id").agg(F.count("*").alias("n")).collect()]  # one row a form
        return t.spark.createDataFrame(rows, "task string, form_id string, n long")

    return run


def _counted(forms: list, tasks: list[list[str]]):
    """The same with as many bindings as a list has, each form read once for all tasks."""

    def run(t: Tables) -> DataFrame:
        _, found = catalog_of(t, forms).counts({" ".join(w): w for w in tasks}, cap=LISTED["avg"])
        return t.spark.createDataFrame([(task, f, n) for task, own in found.items() for f, n in own.items()], "task string, form_id string, n long")

    return run


def _found_sql(forms: list, tasks: list[list[str]], limit: int | None) -> str:
    each = " UNION ALL ".join(O.counts(f, {" ".join(w): _own(f, w) for w in tasks}) for f in forms)
    return f"SELECT task, form_id, {f'least({limit}, n)' if limit else 'n'} AS n FROM ({each}) x WHERE n > 0"


#: The tasks that the growth with the number of forms is measured with, and the seven queries of the brokerage.
GROWTH = [list(t.words) for t in TASKS if t.name in ("T02", "T07", "T08", "T12")]
BROKERAGE = [["000000042"], ["customer", "000000042", "building"], ["red", "widget"], ["red", "anvil"], ["42", "building"], ["supplier", "000000003", "anvil"], ["urgent"]]
for _n in (5, 10, 20, 40, 80):
    ALL[f"workload_generated_forms_{_n}"] = (_counted(W.generated(_n), GROWTH), _found_sql(W.generated(_n), GROWTH, LISTED["avg"]))
_FORMS = list(W.brokerage().values())
ALL["workload_brokerage"] = (_found(_FORMS, BROKERAGE, expand=True, limit_per_form=None), _found_sql(_FORMS, BROKERAGE, None))
ALL["workload_brokerage_keyword_major"] = (_found(_FORMS, BROKERAGE, expand=True, limit_per_form=None, strategy="keyword_major"), _found_sql(_FORMS, BROKERAGE, None))
