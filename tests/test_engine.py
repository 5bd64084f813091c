"""Contract queries against DuckDB, search, maintenance and streams at the smallest size."""

import os
from functools import reduce

import duckdb
import pytest

from formsearch.ir import Form, Join, Rel
from formsearch.plans.invert import binding_table, branches, invert_form
from formsearch.plans.keyword import single_row, with_bits
from formsearch.plans.maintain import apply_delta, counted, kind_of
from formsearch.plans.merge import query_major
from formsearch.plans.postings import TermDirectory, live_words, term_directory
from formsearch.plans.pushed import pushable
from formsearch.plans.store import Store
from formsearch.plans.wildcard import flat, join_bits, meet, merged
from formsearch.search import Catalog, Report
from formsearch.sources.tables import SCHEMAS, Tables
from formsearch.streaming import views
from formsearch.workloads import contract
from formsearch.workloads import forms as W
from formsearch.workloads.tasks import catalog_of
from formsearch.measures import by_keyword_count, position, pruning_gain, subsets, summary, timed

pytestmark = pytest.mark.skipif(not os.path.isdir("/root/testdata/sf0.001"), reason="no data")


@pytest.fixture(scope="module")
def duck(sf):
    c = duckdb.connect()
    for t in SCHEMAS:
        c.sql(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    return c


def _norm(df):
    def one(v):
        if v is None or v != v:
            return "null"
        return f"{float(v):.6f}" if isinstance(v, (int, float)) and not isinstance(v, bool) else str(v)

    return sorted(tuple(one(v) for v in r) for r in df[sorted(df.columns)].itertuples(index=False, name=None))


FAST = [n for n in contract.ORACLE_SQL if n.startswith(("kiq_", "single_", "multi_", "wildcard", "query_major", "keyword_major", "view_", "op_agg", "op_asof", "op_range"))]


@pytest.mark.parametrize("name", FAST)
def test_contract(spark, sf, duck, name):
    got, want = contract.QUERIES[name](spark, sf).toPandas(), duck.sql(contract.ORACLE_SQL[name]).df()
    assert sorted(got.columns) == sorted(want.columns)
    assert _norm(got) == _norm(want)


def test_search_prunes_and_ranks(spark, sf):
    t = Tables(spark, sf)
    forms = [W.catalog()[f] for f in ("F01", "F02", "F07", "F09", "F10")]
    own = ["region", "nation", "customer", "part"]
    cat = Catalog(t, forms, TermDirectory(term_directory(t, own), own))
    report = Report()
    found = cat.search(["red", "widget"], report=report)
    assert report.pruned == 3 and set(report.ran) == {"F07", "F09"} and position(found, "F07") is not None
    assert found.groupBy("form_id").count().where("count > 10").isEmpty()
    assert cat.search(["nosuchword"]).isEmpty()
    assert position(cat.search(["building"]), "F02") < position(cat.search(["building"]), "F10")
    with pytest.raises(ValueError):
        cat.register(W.unsafe_forms()["Q1"])


def test_nothing_is_pruned_by_a_table_outside_the_directory(spark, sf):
    t = Tables(spark, sf)
    forms = [W.catalog()[f] for f in ("F02", "F33")]
    own = ["region", "nation", "customer"]
    for directory, pruned in ((TermDirectory(term_directory(t, own), own), 1), (catalog_of(t).directory, 1)):
        report = Report()
        found = Catalog(t, forms, directory).search(["that"], report=report)
        assert report.pruned == pruned and position(found, "F33") == 1
    # Words of bound columns, and a table outside the directory (lineitem).
    own = ["region", "nation", "customer", "supplier", "part"]
    key = str(t["lineitem"].join(t["part"].where("p_name LIKE '%red%'"), t["lineitem"]["l_partkey"] == t["part"]["p_partkey"]).agg({"l_orderkey": "max"}).first()[0])
    for forms, words in ((["F04"], ["red", key]), (["F30"], ["red", "n"])):
        answers = []
        for cat in (Catalog(t, [W.catalog()[f] for f in forms], TermDirectory(term_directory(t, own), own)), Catalog(t, [W.catalog()[f] for f in forms], store=Store.of(t)), Catalog(t, [W.catalog()[f] for f in forms])):
            answers.append(sorted(map(str, cat.search(words).select("form_id", "params").collect())))
        assert answers[0] and answers[0] == answers[1] == answers[2]


PLANS = ("bitmap", "pushed", "postings")


def test_keyword_plans_agree_on_all_forms(spark, sf):
    """Word bits from joined rows, from base relations and from postings are the same, for every query of the catalog."""
    t = Tables(spark, sf)
    words, store = ["red", "that", "error", "42", "building", "1998"], Store.of(t)
    checked = 0
    for form in W.catalog().values():
        for bt in invert_form(form, t):
            if pushable(bt.origin[0]):
                for mode in ("token", "substring") if form.form_id in ("F01", "F06", "F43") else ("token",):
                    got = [sorted(map(str, with_bits(bt, words, plan=p, index=store, mode=mode).collect())) for p in PLANS]
                    assert got[0] == got[1] == got[2], form.form_id
                    checked += 1
    assert checked > 30


def test_single_rows_told_by_keys_are_single_rows(spark, sf):
    t, told = Tables(spark, sf), []
    for form in W.catalog().values():
        for bt in invert_form(form, t):
            if bt.params and single_row(bt):
                told.append(form.form_id)
                assert bt.df.groupBy(*bt.pcols()).count().where("count > 1").isEmpty(), form.form_id
    assert {"F01", "F07", "F13"} <= set(told) and not {"F03", "F04", "F08", "F24"} & set(told)


def test_losing_variants_lose(spark):
    """An inner join of three queries' word bits loses the answer that two of them give, and a full join of pairs one that
    needs a value from the third; the fold finds both."""
    order = ["a", "b", "c"]
    rows = [([("x", "y", None, 1)], 4), ([(None, "y", "z", 2)], 1), ([(None, "q", "z", 4)], 1)]
    schema = "p__a string, p__b string, p__c string, kw_bits long"
    parts = [({m: spark.createDataFrame(r, schema)}, m) for r, m in rows]
    fold, seen = parts[0][0], []
    for shapes, mask in parts[1:]:
        pairs = join_bits(fold, shapes, order)
        everything = {}
        for s in (fold, shapes, pairs):
            for m, df in s.items():
                everything.setdefault(m, []).append(df)
        fold = merged({m: reduce(lambda x, y: x.unionByName(y), d) for m, d in everything.items()})
    found = {tuple(r) for r in flat(fold).where("kw_bits = 3").select("p__a", "p__b", "p__c").collect()}
    assert ("x", "y", "z") in found
    inner = join_bits(join_bits(parts[0][0], parts[1][0], order), parts[2][0], order)
    assert flat(inner).where("(kw_bits & 3) = 3").isEmpty()  # the third query has no such b: all three together lose it


def test_fold_drops_only_what_cannot_be_completed(spark, sf):
    t, form = Tables(spark, sf), W.catalog()["F18"]
    words = ["building", "anvil", "red"]
    bts, store = invert_form(form, t), Store.of(t)
    located = store.locate(words)
    parts = [b for q in form.queries for b in branches(q)]
    live = [live_words(b, located, words, store.directory().relations) for b in parts]
    assert any(len(x) < 3 for x in live)
    got = [sorted(map(str, flat(query_major(bts, words, form.params(), join=j, live=w)).distinct().collect())) for j, w in (("shape", None), ("shape", live), ("tolerant", live))]
    assert got[0] and got[0] == got[1] == got[2]


def test_negations_with_nulls(spark):
    a = spark.createDataFrame([(1, "u"), (2, "v"), (None, "w")], "k int, name string")
    b = spark.createDataFrame([(1, 10), (None, 20), (3, 30)], "r int, p int")
    t = Tables(spark, given={"left_t": a, "right_t": b})
    dom = {"p": "SELECT * FROM VALUES (10), (20), (30), (40) AS d(v)"}
    node = Join(Rel("left_t", ("k", "name")), Rel("right_t", ("r", "p")).eq(p="p").select("r"), (("k", "r"),), "not_in")
    bt = binding_table(node, t, dom)
    got = {(r["p__p"], r["name"]) for r in bt.df.collect()}
    assert got == {(10, "v"), (30, "u"), (30, "v"), (40, "u"), (40, "v"), (40, "w")}
    plain = Join(Rel("left_t", ("k", "name")), Rel("right_t", ("r", "p")).where("p = 10").select("r"), (("k", "r"),), "not_in")
    assert {r["name"] for r in binding_table(plain, t).df.collect()} == {"v"}


def test_unknown_sql_stays_opaque_or_keeps_its_meaning(spark):
    from formsearch.ir import Agg, Filter, Opaque
    from formsearch.sources.sql_forms import query_from_sql

    either = query_from_sql("SELECT a FROM t WHERE a = 7 OR a > 45 AND b = :p")
    assert isinstance(either.child, Filter) and len(either.child.conditions) == 1
    assert isinstance(query_from_sql("SELECT count(DISTINCT a) AS n FROM t WHERE b = :p"), Agg)
    assert isinstance(query_from_sql("SELECT max_by(a, b) AS n FROM t WHERE b = :p"), Agg)
    for text in ("SELECT a FROM t WHERE b = :p UNION SELECT a FROM u", "SELECT a + :p AS x FROM t", "SELECT a FROM t WHERE b = :p ORDER BY a LIMIT 2", "SELECT a FROM (SELECT * FROM t WHERE c = :p) x"):
        assert isinstance(query_from_sql(text, ("a",)), Opaque), text


def test_search_without_a_cap_gives_all_bindings(spark, sf, monkeypatch):
    many = Tables(spark, given={"thing": spark.range(120_000).selectExpr("id AS k", "'red' AS name")})
    cat = Catalog(many, [Form("X", (Rel("thing", ("k", "name")).eq(k="k"),))])
    assert cat.search(["red"], limit_per_form=None).count() == 120_000
    assert cat.search(["red"]).count() == 10 and cat.search(["red"], rank="avgmult").count() == 500
    caps, own = [], Catalog.search
    monkeypatch.setattr(Catalog, "search", lambda self, words, **how: caps.append(how.get("limit_per_form", "listed")) or own(self, words, **how))
    for name in ("search_flagship", "search_keyword_major", "search_no_pruning", "search_avgmult"):
        contract.QUERIES[name](spark, sf)
    assert caps == [None] * 4


def test_maintenance_equals_rebuild(spark, sf):
    t, form = Tables(spark, sf), W.catalog()["F43"]
    node = form.queries[0]
    assert kind_of(node) == "delta" and kind_of(W.catalog()["F12"].queries[0]) == "touched" and kind_of(W.catalog()["F23"].queries[0]) == "rebuild"
    nation = t["nation"]  # two uses of one table: a self-join in the delta rule
    less, more = nation.where("n_nationkey < 4"), nation.where("n_nationkey = 2")
    view, after = apply_delta(node, counted(binding_table(node, t)), "nation", t, deleted=less, inserted=more)
    want = counted(binding_table(node, Tables(spark, sf, {"nation": after})))
    assert view.exceptAll(want.select(view.columns)).isEmpty() and want.select(view.columns).exceptAll(view).isEmpty()


def test_stream_maintains_view(spark, sf, tmp_path):
    def change(old, batch):
        one = batch.groupBy("event_type").count()
        return one if old is None else old.unionByName(one).groupBy("event_type").sum("count").withColumnRenamed("sum(count)", "count")

    views.maintain_view(views.event_stream(spark, sf), str(tmp_path), change)
    got = {r["event_type"]: r["count"] for r in spark.read.parquet(str(tmp_path / "v0")).collect()}
    want = {r["event_type"]: r["count"] for r in spark.read.parquet(f"{sf}/events.parquet").groupBy("event_type").count().collect()}
    assert got == want


@pytest.mark.parametrize("name", ["stream_tumbling", "stream_sliding", "stream_session"])
def test_windows_open_at_the_end_are_counted(spark, sf, duck, name):
    got, want = contract.QUERIES[name](spark, sf).toPandas(), duck.sql(contract.ORACLE_SQL[name]).df()
    assert got["n"].sum() == (2 if name == "stream_sliding" else 1) * spark.read.parquet(f"{sf}/events.parquet").count()
    assert _norm(got) == _norm(want)


def test_measures(spark, sf):
    assert len(subsets(list("abcde"))) == 31 and pruning_gain(4, 1) == 75
    s = summary(timed(lambda: spark.range(3), repeats=2, warm=True))
    assert s["min"] <= s["mean"] <= s["max"]
    t = Tables(spark, sf)
    times = by_keyword_count(Catalog(t, [W.catalog()["F09"]]), ["red", "widget"])
    assert set(times) == {1, 2}


def test_forms_are_stored_and_loaded(spark, tmp_path):
    from formsearch.sources.catalogs import load_forms, save_forms

    forms = sorted(W.catalog().values(), key=lambda f: f.form_id)
    save_forms(spark, forms, str(tmp_path / "forms"))
    assert load_forms(spark.read.parquet(str(tmp_path / "forms"))) == forms


def test_bindings_meet_as_on_the_driver(spark):
    """The meet of two sets of bindings, against their intersection in plain Python."""
    import random

    rng, order = random.Random(4), ["a", "b", "c"]
    schema = "p__a string, p__b string, p__c string"

    def some():
        shapes = {}
        for mask in rng.sample(range(8), 3):
            rows = {tuple(None if mask >> i & 1 else rng.choice("xyz") for i in range(3)) for _ in range(5)}
            shapes[mask] = rows
        return shapes

    for _ in range(4):
        left, right = some(), some()
        want = set()
        for ra in [r for rows in left.values() for r in rows]:
            for rb in [r for rows in right.values() for r in rows]:
                if all(x is None or y is None or x == y for x, y in zip(ra, rb)):
                    want.add(tuple(y if x is None else x for x, y in zip(ra, rb)))
        frames = [{m: spark.createDataFrame(sorted(rows, key=str), schema) for m, rows in s.items()} for s in (left, right)]
        got = {tuple(r)[:3] for r in flat(meet(*frames, order)).collect()}
        assert got == want
