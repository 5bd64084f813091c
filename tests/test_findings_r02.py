"""Findings of round 2: each of these tests failed before its finding was settled."""

import os

import pytest

from formsearch.ir import Rel
from formsearch.plans.invert import binding_table
from formsearch.plans.maintain import apply_delta, counted
from formsearch.sources.tables import Tables

pytestmark = pytest.mark.skipif(not os.path.isdir("/root/testdata/sf0.001"), reason="no data")


def test_aggregate_without_grouping_counts_nothing_too(spark):
    """a customer without orders has a count of 0, from the start and after the last order has gone."""
    orders = spark.createDataFrame([(1, 7), (1, 5), (3, 2)], "who int, price int")
    t = Tables(spark, given={"buys": orders, "people": spark.createDataFrame([(1,), (2,), (3,)], "k int")})
    node, dom = Rel("buys", ("who", "price")).eq(p="who").group(times="count(*)", total="sum(price)"), {"p": "SELECT k AS v FROM people"}
    rows = lambda df: sorted((r["p__p"], r["times"], r["total"]) for r in df.collect())
    bt = binding_table(node, t, dom)
    assert rows(bt.df) == [(1, 2, 12), (2, 0, None), (3, 1, 2)]
    assert rows(binding_table(node.where("times > 0"), t, dom).df) == [(1, 2, 12), (3, 1, 2)]
    assert rows(binding_table(node, t).df) == [(1, 2, 12), (3, 1, 2)]  # without a domain: values with rows
    after, _ = apply_delta(node, counted(bt), "buys", t, deleted=orders.where("who = 3"), domains=dom)
    assert rows(after) == [(1, 2, 12), (2, 0, None), (3, 0, None)]


def test_only_small_sides_are_broadcast(spark, sf, monkeypatch):
    """the side that is sent to every task is the small one, and none if both are large; the rows stay the same."""
    from formsearch.operators import relational as X
    from formsearch.workloads import contract

    def plan_and_rows():
        df = contract.QUERIES["op_join_broadcast"](spark, sf)
        return df._jdf.queryExecution().optimizedPlan().toString(), sorted(map(tuple, df.collect()))

    t = Tables(spark, sf)
    want = sorted(map(tuple, t["customer"].join(t["orders"].hint("merge"), t["customer"]["c_custkey"] == t["orders"]["o_custkey"]).select("c_custkey", "o_orderkey").collect()))
    plan, rows = plan_and_rows()
    assert "rightHint=(strategy=broadcast)" in plan and "c_custkey" in plan.split("rightHint")[1].splitlines()[-2] and rows == want
    monkeypatch.setattr(X, "BROADCAST_ROWS", 100)
    plan, rows = plan_and_rows()
    assert "strategy=broadcast" not in plan and rows == want


def test_salted_rows_are_not_broadcast(spark, sf):
    """the side that is repeated for every salt is dealt by its keys."""
    from formsearch.workloads import contract

    assert "BroadcastExchange" not in contract.QUERIES["op_salted_join"](spark, sf)._jdf.queryExecution().executedPlan().toString()


def test_subsets_read_the_form_once(spark, sf):
    """one reading of the form for all 31 subsets, not one for each."""
    from formsearch.workloads import contract

    df = contract.QUERIES["measure_subsets"](spark, sf)
    assert df.count() == 31 and df._jdf.queryExecution().optimizedPlan().toString().count("Relation [l_orderkey") == 1


@pytest.mark.parametrize("name", ["description_search", "kw_static_removed", "kw_all_static", "measure_maintainable"])
def test_jobs_read_given_tables(spark, sf, name):
    """these read no table; now Spark reads one, with the results of their SQL."""
    import duckdb

    from formsearch.workloads import contract

    df, duck = contract.QUERIES[name](spark, sf), duckdb.connect()
    for file in os.listdir(sf):
        duck.sql(f"CREATE VIEW {file.split('.')[0]} AS SELECT * FROM '{sf}/{file}'")
    want = duck.sql(contract.ORACLE_SQL[name])
    assert df.inputFiles() and sorted(df.columns) == sorted(want.columns)
    got = sorted(tuple(r[c] for c in want.columns) for r in df.collect())
    assert got and got == sorted(want.fetchall())


def test_tables_that_queries_read():
    """by hand."""
    from formsearch.workloads.tasks import FORMS, _reads

    assert {f: _reads(FORMS[f].queries[0]) for f in ("W05", "F25", "F21", "F07")} == {"W05": {"part"}, "F25": {"customer", "orders"}, "F21": {"customer", "nation", "orders"}, "F07": {"part"}}


def test_postings_are_of_cells_and_only_of_relations_with_hits(spark):
    """F8, F10: 3,000 rows with 30 distinct cells make 30 postings that count all rows; a relation without the words gets none."""
    from formsearch.plans import keyword
    from formsearch.plans.invert import invert_form
    from formsearch.plans.store import Store
    from formsearch.ir import Form
    from formsearch.sources.tables import SCHEMAS, rel

    long = "anvil " * 30
    parts = spark.range(3000).selectExpr("id AS p_partkey", f"CASE WHEN id = 7 THEN '{long}' ELSE concat('red ', id % 28) END AS p_name", "'b' AS p_brand", "'t' AS p_type", "1 AS p_size", "1.0D AS p_retailprice")
    lines = spark.range(3000).selectExpr("id AS l_orderkey", "id AS l_partkey", *[f"CAST(NULL AS STRING) AS {c}" for c in SCHEMAS["lineitem"][0][2:]])
    t = Tables(spark, given={"part": parts, "lineitem": lines})
    store = Store(t, relations=["part", "lineitem"])
    names = store.postings("part").where("column = 'p_name'")
    assert names.where("term = 'red'").count() == 28 and names.where("term = 'red'").agg({"times": "sum"}).first()[0] == 2999
    form = Form("X", (rel("lineitem", "l_orderkey", "l_partkey").join(rel("part", "p_partkey", "p_name"), ("l_partkey", "p_partkey")).eq(order="l_orderkey").select("p_name"),))
    bt = invert_form(form, t)[0]
    for words in (["red", "12"], ["anvil"], ["nothing"]):
        got, want = [sorted(map(tuple, keyword.with_bits(bt, words, plan=p, index=store).collect())) for p in ("postings", "pushed")]
        assert got == want and bool(got) == (words != ["nothing"])
    found = Store(t, relations=["part", "lineitem"])
    assert keyword.with_bits(bt, ["anvil"], plan="postings", index=found).count() == 1 and set(found._postings) == {"part"}


def test_forms_are_read_once_for_all_tasks(spark, sf, monkeypatch):
    """counts for all tasks are those of one search a task, by both strategies; each form is grouped once, and the position and
    growth queries do without a search for each task."""
    from formsearch.plans import once
    from formsearch.search import Catalog
    from formsearch.workloads import tasks as K

    read = []
    monkeypatch.setattr("formsearch.search.grouped", lambda rows, *a: read.extend(c for c in rows.columns if c.startswith("F")) or once.grouped(rows, *a))
    ids = ["F01", "F02", "F19", "F26", "F43", "F45"]
    cat = Catalog(Tables(spark, sf), [K.FORMS[f] for f in ids])
    tasks = {"a": ["returned"], "b": ["42"], "c": ["nation", "building"], "d": ["red", "widget"], "e": ["nosuchword"], "f": ["7", "42"]}
    for strategy in ("query_major", "keyword_major"):
        sizes, found = cat.counts(tasks, strategy=strategy, cap=10**9)
        assert found == {name: {f: n for f in ids if (n := cat.form_answers(f, words, strategy=strategy).count())} for name, words in tasks.items()}
        assert found["a"]["F45"] == 1 and not found["e"] and all(abs(sizes[f] - cat.size(f)) < 1e-9 for f in sizes) and set(sizes) == {*ids} - {"F19"}
    assert sorted(read) == sorted(2 * [f for f in ids if f != "F19"])
    assert max(cat.counts(tasks, cap=3)[1]["b"].values()) == 3
    monkeypatch.setattr(Catalog, "search", None)
    assert K.ALL["workload_generated_forms_5"][0](Tables(spark, sf)).count() > 0


def test_numbers_have_the_words_of_their_text(spark):
    """whole numbers are compared as numbers, with the words that their text has."""
    from formsearch.functions.text import bits, tokens_of

    df = spark.createDataFrame([(42, -42, "x"), (-42, None, "42"), (None, 7, None), (0, -(2**63), "042"), (-7, 2**63 - 1, "")], "a int, b long, c string")
    words = ["42", "042", "7", "0", "x", "-42", "9223372036854775808", "9223372036854775807", "٤"]
    got = [r["b"] for r in df.select(bits(df, ["a", "b", "c"], words, "token").alias("b")).collect()]
    from pyspark.sql import functions as F

    texts = [r["t"] for r in df.select(tokens_of(F.lower(F.concat_ws("\u0001", *[F.col(c).cast("string") for c in df.columns]))).alias("t")).collect()]
    assert got == [sum(1 << i for i, w in enumerate(words) if w in t) for t in texts]
    assert [r["b"] for r in df.select(bits(df, ["b"], ["x", "7"], "token").alias("b")).collect()] == [0, 0, 2, 0, 0]


@pytest.mark.parametrize("extra", ["", "a <> 2 OR b <> 21"])
def test_full_joins_hold_no_key_in_memory(spark, extra):
    """no full join, which puts out all pairs of a key at once; each binding of the domains shows what the form shows for it, and
    values outside the domains show nothing."""
    from collections import Counter

    from formsearch.ir import Join
    from formsearch.plans.invert import execute

    left = spark.createDataFrame([(1, 5, "s1"), (1, 5, "s1"), (2, 5, "s2"), (3, 6, "s1"), (4, None, "s2"), (5, 5, "s9"), (6, 5, None)], "a int, ka int, seg string")
    right = spark.createDataFrame([(20, 5, "n1"), (20, 5, "n1"), (21, 5, "n2"), (22, 7, "n2"), (23, None, "n1"), (24, 6, "n9")], "b int, kb int, nat string")
    values = {"seg": ["s1", "s2"], "nat": ["n1", "n2", "n3"]}
    t = Tables(spark, given={"l": left, "r": right, **{f"of_{p}": spark.createDataFrame([(v,) for v in vs], "v string") for p, vs in values.items()}})
    node = Join(Rel("l", ("a", "ka", "seg")).eq(seg="seg"), Rel("r", ("b", "kb", "nat")).eq(nat="nat"), (("ka", "kb"),), "full", extra).select("a", "b")
    df = binding_table(node, t, {p: f"SELECT v FROM of_{p}" for p in values}).df
    want = Counter((r["a"], r["b"], s, n) for s in values["seg"] for n in values["nat"] for r in execute(node, {"seg": f"'{s}'", "nat": f"'{n}'"}, t).collect())
    assert Counter((r["a"], r["b"], r["p__seg"], r["p__nat"]) for r in df.collect()) == want
    assert "FullOuter" not in df._jdf.queryExecution().optimizedPlan().toString()


def test_workers_forget_other_operators(spark, sf):
    """pipeline: a Python worker that goes on to another operator keeps nothing of the one before."""
    from formsearch.llm import runtime

    known = runtime.memo("of the first")
    runtime.serve("first")
    runtime.memo("of the first").learn([("word", 1)], 100)
    runtime.serve("first")
    assert runtime.memo("of the first") == {"word": 1}
    runtime.serve("second")
    assert not known and not runtime.memo("of the first") and runtime.memo("of the first").weight == 0
