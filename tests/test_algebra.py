"""Safety verdicts, inversion rules and the keyword phase on hand-made tables."""

import pytest

from formsearch.ir import Agg, Chain, Filter, Form, Join, Opaque, Rel, SetOp, TopK, Unsafe, bind_session
from formsearch.plans import keyword
from formsearch.plans.invert import binding_table, execute, invert_form
from formsearch.plans.merge import keyword_major, query_major
from formsearch.plans.wildcard import flat, reduced
from formsearch.safety import classify, split_equality
from formsearch.sources.tables import Tables
from formsearch.workloads import forms as W


@pytest.fixture(scope="module")
def mini(spark):
    person = spark.createDataFrame([(1, "John Doe", "CS"), (2, "Bob Ray", "EE"), (3, "Ann Lee", None)], "id int, name string, dept string")
    course = spark.createDataFrame([(10, "Database Systems", "CS"), (11, "Signals", "EE"), (12, "Logic", "CS")], "cid int, title string, cdept string")
    teaches = spark.createDataFrame([(1, 10, 2009), (1, 12, 2010), (2, 11, 2009), (1, 10, 2010)], "tid int, tcid int, year int")
    return Tables(spark, given={"person": person, "course": course, "teaches": teaches})


PERSON = Rel("person", ("id", "name", "dept"))
COURSE = Rel("course", ("cid", "title", "cdept"))
TEACHES = Rel("teaches", ("tid", "tcid", "year"))
DOM = {"dept": "SELECT 'CS' AS v UNION ALL SELECT 'EE' UNION ALL SELECT 'ME'", "year": "SELECT DISTINCT year AS v FROM teaches"}


def rows(df):
    return sorted((tuple(r) for r in df.collect()), key=repr)


def test_verdicts():
    def why(node):
        return {v.param: v.reason for v in classify(Form("x", (node,)))}

    assert why(PERSON.where("dept <> :d")) == {"d": "INEQUALITY"}
    assert why(PERSON.where("dept = :d OR id = :i")) == {"d": "DISJUNCTION", "i": "DISJUNCTION"}
    assert why(PERSON.where("dept = upper(:d)")) == {"d": "NON_INVERTIBLE_FN"}
    assert why(Join(PERSON, TEACHES.eq(y="year"), (("id", "tid"),), "anti")) == {"y": "NEGATED_SIDE"}
    assert why(Join(PERSON, TEACHES.eq(y="year"), (("id", "tid"),), "left")) == {"y": "OUTER_SIDE"}
    assert why(Join(PERSON.eq(d="dept"), TEACHES, (("id", "tid"),), "left")) == {"d": "SAFE"}
    assert why(SetOp("union", PERSON.eq(d="dept").select("name"), COURSE.select("title"))) == {"d": "ONE_BRANCH"}
    assert why(SetOp("union", PERSON.eq(d="dept").select("name"), COURSE.select("title")).group(n="count(*)")) == {"d": "WILDCARD_UNDER_AGG"}
    assert why(PERSON.eq(d="dept").group(n="count(*)")) == {"d": "EMPTY_GLOBAL_AGG"}
    assert why(PERSON.where("dept <> :d", "id = :d")) == {"d": "SAFE"}
    assert split_equality("year(x) = :y") == ("year(x)", "y") and split_equality("a >= :y") is None
    reasons = {f.form_id: {v.reason for v in classify(f)} for f in [*W.catalog().values(), *W.unsafe_forms().values()]}
    assert reasons["F42"] == {"OUTER_SIDE"} and reasons["F01"] == {"SAFE"} and reasons["F17"] == {"ONE_BRANCH"} and reasons["F27"] == {"INEQUALITY"}


def test_running_example(mini):
    q = PERSON.join(TEACHES, ("id", "tid")).join(COURSE, ("tcid", "cid")).eq(dept="dept", year="year").select("name", "title")
    bt = binding_table(q, mini)
    assert rows(bt.select("p__dept", "p__year", "name", "title")) == [("CS", 2009, "John Doe", "Database Systems"), ("CS", 2010, "John Doe", "Database Systems"), ("CS", 2010, "John Doe", "Logic"), ("EE", 2009, "Bob Ray", "Signals")]
    assert bt.source["name"] == "person" and bt.source["p__year"] == "teaches"
    for plan in ("direct", "disjunction", "union"):
        assert rows(keyword.hits(bt, "database", plan=plan)) == [("CS", 2009), ("CS", 2010)]
    for plan in ("bitmap", "intersect", "intersect_union"):
        assert rows(keyword.hits_all(bt, ["john", "logic"], plan=plan)) == [("CS", 2010)]
    assert rows(keyword.hits_all(bt, ["2009"])) == [("CS", 2009), ("EE", 2009)]  # bound columns are searched
    assert rows(keyword.hits_all(bt, ["2009"], with_params=False)) == []
    with pytest.raises(ValueError):
        keyword.hits_all(bt, ["john", "logic"], plan="conjunction")
    for p in [{"dept": "'CS'", "year": "2010"}, {"dept": "'EE'", "year": "2010"}]:
        shown = rows(execute(q, p, mini))
        assert shown == rows(bt.df.where(f"p__dept = {p['dept']} AND p__year = {p['year']}").select("name", "title"))


def test_null_parameter_never_matches(mini):
    assert rows(binding_table(PERSON.eq(d="dept").select("name"), mini).select("p__d")) == [("CS",), ("EE",)]


def test_rules_need_domains(mini):
    ineq = PERSON.where("dept <> :dept").select("name")
    with pytest.raises(Unsafe):
        binding_table(ineq, mini)
    assert rows(binding_table(ineq, mini, DOM).select("p__dept", "name")) == [("CS", "Bob Ray"), ("EE", "John Doe"), ("ME", "Bob Ray"), ("ME", "John Doe")]
    anti = Join(PERSON, TEACHES.eq(year="year"), (("id", "tid"),), "anti").select("name")
    assert rows(binding_table(anti, mini, DOM).select("p__year", "name")) == [(2009, "Ann Lee"), (2010, "Ann Lee"), (2010, "Bob Ray")]
    with pytest.raises(Unsafe):
        binding_table(Join(PERSON.eq(d="dept"), TEACHES, (("id", "tid"),), "full"), mini)


def test_aggregation_and_semijoin_do_not_double(mini):
    q = Join(PERSON, TEACHES.eq(year="year"), (("id", "tid"),), "semi").group("dept", n="count(*)")
    assert rows(binding_table(q, mini).select("p__year", "dept", "n")) == [(2009, "CS", 1), (2009, "EE", 1), (2010, "CS", 1)]
    q = Agg(TEACHES.eq(year="year"), ("tid",), (("n", "count(*)"),))
    assert rows(binding_table(Filter(q, ("n > 1",)), mini).select("p__year", "tid", "n")) == [(2010, 1, 2)]


def test_set_operations(mini):
    a, b = TEACHES.eq(y="year").select("tid"), TEACHES.eq(c="tcid").select("tid")
    bag = SetOp("intersect", a, b, all=True)
    got = {}
    for r in binding_table(bag, mini).df.collect():
        got[(r.p__y, r.p__c)] = got.get((r.p__y, r.p__c), 0) + 1
    assert got == {(2009, 10): 1, (2009, 11): 1, (2009, 12): 1, (2010, 10): 2, (2010, 12): 1}
    diff = SetOp("except", PERSON.eq(dept="dept").select("id"), TEACHES.eq(year="year").select("tid"))
    assert rows(binding_table(diff, mini, DOM).select("p__dept", "p__year", "id")) == [("EE", 2010, 2)]


def test_topk_chain_and_opaque(mini):
    top = TopK(TEACHES.eq(y="year").select("tcid"), "tcid DESC", 1)
    assert rows(binding_table(top, mini).select("p__y", "tcid")) == [(2009, 11), (2010, 12)]
    chain = Chain(PERSON.eq(who="name").select("id"), TEACHES.eq(k="tid").select("year"), "k", "id")
    assert rows(binding_table(chain, mini).select("p__who", "year").distinct()) == [("Bob Ray", 2009), ("John Doe", 2009), ("John Doe", 2010)]
    opaque = Opaque("SELECT count(*) AS n FROM teaches WHERE year = :year", ("n",))
    assert rows(binding_table(opaque, mini, DOM).select("p__year", "n")) == [(2009, 2), (2010, 2)]


def test_session_parameter(mini):
    form = Form("s", (PERSON.where("dept = :mine").eq(who="name").select("id"),), session=("mine",))
    bound = bind_session(form, {"mine": "'CS'"})
    assert bound.params() == ["who"] and rows(invert_form(bound, mini)[0].select("p__who")) == [("John Doe",)]


def test_lost_answer_pattern(spark):
    """Three queries over (a, b), (b, c), (b, c): each shows one word, and only the triple shows all."""
    t = Tables(spark, given={
        "r1": spark.createDataFrame([("1", "x", "red")], "a string, b string, w1 string"),
        "r2": spark.createDataFrame([("x", "5", "green")], "b2 string, c2 string, w2 string"),
        "r3": spark.createDataFrame([("x", "5", "blue")], "b3 string, c3 string, w3 string"),
    })
    form = Form("f", (Rel("r1", ("a", "b", "w1")).eq(a="a", b="b").select("w1"), Rel("r2", ("b2", "c2", "w2")).eq(b="b2", c="c2").select("w2"), Rel("r3", ("b3", "c3", "w3")).eq(b="b3", c="c3").select("w3")))
    bts, order = invert_form(form, t), form.params()
    for words, want in ((["red", "green", "blue"], [("1", "x", "5", 0)]), (["red"], [("1", "x", None, 4)]), (["green", "blue"], [(None, "x", "5", 1)])):
        for run in (keyword_major(bts, words, order), query_major(bts, words, order), query_major(bts, words, order, join="tolerant")):
            assert rows(flat(reduced(run, order)).distinct()) == want
