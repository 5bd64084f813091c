"""Forms over the given tables; each exercises one kind of query. See SURVEY 2.9."""

from __future__ import annotations

import random

from ..ir import Chain, Filter, Form, Join, Node, Opaque, Project, SetOp, TopK, WindowFn
from ..sources.tables import rel

YEAR = "year(l_shipdate)"
MONEY = "CAST(sum(CAST(l_extendedprice AS DECIMAL(18,2))) AS DOUBLE)"


def nation() -> Node:
    return rel("nation", "n_nationkey", "n_name")


def customer(*cols: str, alias: str = "") -> Node:
    return rel("customer", *(cols or ("c_custkey", "c_name", "c_nationkey", "c_mktsegment")), alias=alias)


def supplier() -> Node:
    return rel("supplier", "s_suppkey", "s_name", "s_nationkey")


def part() -> Node:
    return rel("part", "p_partkey", "p_name", "p_brand", "p_type", "p_size")


def orders() -> Node:
    return rel("orders", "o_orderkey", "o_custkey", "o_orderstatus", "o_orderpriority")


def lines(*more: str) -> Node:
    return rel("lineitem", "l_orderkey", "l_partkey", "l_suppkey", *more)


def taught(*more: str) -> Node:
    """Suppliers and the parts on their lines."""
    return supplier().join(nation(), ("s_nationkey", "n_nationkey")).join(lines("l_shipdate", "l_extendedprice"), ("s_suppkey", "l_suppkey")).join(part(), ("l_partkey", "p_partkey"))


def bought() -> Node:
    """Customers and the parts on their orders' lines."""
    return customer().join(orders(), ("c_custkey", "o_custkey")).join(lines("l_returnflag", "l_linestatus"), ("o_orderkey", "l_orderkey")).join(part(), ("l_partkey", "p_partkey"))


def customers_of() -> Node:
    return customer().join(nation(), ("c_nationkey", "n_nationkey"))


D = {
    "nation": "SELECT DISTINCT n_name AS v FROM nation",
    "region": "SELECT DISTINCT r_name AS v FROM region",
    "segment": "SELECT DISTINCT c_mktsegment AS v FROM customer",
    "brand": "SELECT DISTINCT p_brand AS v FROM part",
    "type": "SELECT DISTINCT p_type AS v FROM part",
    "size": "SELECT DISTINCT p_size AS v FROM part",
    "year": "SELECT DISTINCT year(l_shipdate) AS v FROM lineitem",
    "priority": "SELECT DISTINCT o_orderpriority AS v FROM orders",
    "flag": "SELECT DISTINCT l_returnflag AS v FROM lineitem",
    "discount": "SELECT DISTINCT l_discount AS v FROM lineitem",
    "cust": "SELECT DISTINCT c_custkey AS v FROM customer",
    "order": "SELECT DISTINCT o_orderkey AS v FROM orders",
    "supp": "SELECT DISTINCT s_suppkey AS v FROM supplier",
    "part": "SELECT DISTINCT p_partkey AS v FROM part",
    "name": "SELECT DISTINCT c_name AS v FROM customer",
    "user": "SELECT DISTINCT user_id AS v FROM events",
    "day": "SELECT DISTINCT CAST(CAST(ts AS DATE) AS STRING) AS v FROM events",
    "etype": "SELECT DISTINCT event_type AS v FROM events",
    "source": "SELECT DISTINCT source AS v FROM documents",
    "lang": "SELECT DISTINCT lang AS v FROM documents",
    "conv": "SELECT DISTINCT conv_id AS v FROM conversations",
    "host": "SELECT DISTINCT split_part(split_part(url, '://', 2), '/', 1) AS v FROM pages",
    "quality": "SELECT DISTINCT quality AS v FROM labels",
    "toxic": "SELECT DISTINCT toxic AS v FROM labels",
    "label": "SELECT DISTINCT label AS v FROM embeddings",
}


def _form(form_id: str, *queries: Node, title: str = "", text: str = "", session: tuple[str, ...] = (), need: bool = False) -> Form:
    params = {p for q in queries for p in q.params()}
    return Form(form_id, queries, title or form_id, text, {p: D[p] for p in params}, session)


def catalog() -> dict[str, Form]:
    """All forms by name. Domains are given for every parameter: the oracles read them, inversion only where it must."""
    big = rel("lineitem", "l_suppkey", "l_discount")
    f = [
        _form("F01", customers_of().eq(cust="c_custkey").select("c_name", "n_name", "c_mktsegment"), title="customer card"),
        _form("F02", customers_of().eq(nation="n_name", segment="c_mktsegment").select("c_custkey", "c_name")),
        _form("F03", orders().eq(cust="o_custkey").select("o_orderkey", "o_orderstatus", "o_orderpriority")),
        _form("F04", lines().join(part(), ("l_partkey", "p_partkey")).join(supplier(), ("l_suppkey", "s_suppkey")).eq(order="l_orderkey").select("p_name", "p_brand", "p_type", "s_name")),
        _form("F05", taught().eq(supp="l_suppkey").select("s_name", "p_name", "p_brand", "p_type")),
        _form("F06", taught().eq(nation="n_name", year=YEAR).select("s_name", "p_name")),
        _form("F07", part().eq(part="p_partkey").select("p_name", "p_brand", "p_type", "p_size"), title="part card"),
        _form("F08", bought().eq(part="l_partkey").select("p_name", "c_name", "c_mktsegment")),
        _form("F09", part().eq(brand="p_brand", type="p_type").select("p_name", "p_size")),
        _form("F10", rel("region", "r_regionkey", "r_name").join(rel("nation"), ("r_regionkey", "n_regionkey")).join(customer(), ("n_nationkey", "c_nationkey")).eq(region="r_name").select("n_name", "c_name", "c_mktsegment")),
        _form("F11", taught().eq(nation="n_name").group("p_brand", revenue=MONEY)),
        _form("F12", taught().eq(nation="n_name").group("p_brand", revenue=MONEY, n="count(*)").where("n >= 5")),
        _form("F13", orders().eq(cust="o_custkey").group(n="count(*)")),
        _form("F14", SetOp("intersect", supplier().join(nation(), ("s_nationkey", "n_nationkey")).eq(nation="n_name").select("s_name"), taught().eq(brand="p_brand").select("s_name"))),
        _form("F15", SetOp("intersect", taught().eq(nation="n_name").select("p_name"), part().eq(brand="p_brand").select("p_name"), all=True).group(n="count(*)").where("n > 0")),
        _form("F16", SetOp("union", supplier().join(nation(), ("s_nationkey", "n_nationkey")).eq(nation="n_name").select(who="s_name"), customers_of().eq(nation="n_name").select(who="c_name"))),
        _form("F17", SetOp("union", customers_of().eq(nation="n_name").select(who="c_name", what="c_mktsegment"), part().eq(brand="p_brand").select(who="p_name", what="p_type"))),
        _form("F18", customers_of().eq(segment="c_mktsegment", nation="n_name").select("c_name"), taught().eq(nation="n_name", brand="p_brand").select("s_name", "p_name"), bought().join(nation(), ("c_nationkey", "n_nationkey")).eq(nation="n_name", brand="p_brand").select("c_name", "p_name")),
        _form("F19", customers_of().eq(cust="c_custkey").select("c_name", "n_name", "c_mktsegment"), orders().eq(cust="o_custkey").select("o_orderkey", "o_orderpriority")),
        _form("F20", Join(customer(), orders().eq(priority="o_orderpriority"), (("c_custkey", "o_custkey"),), "semi").select("c_name", "c_mktsegment")),
        _form("F21", Join(customers_of().eq(nation="n_name"), orders().where("o_orderpriority = '1-URGENT'"), (("c_custkey", "o_custkey"),), "anti").select("c_name")),
        _form("F22", Join(customer().eq(segment="c_mktsegment"), orders().eq(priority="o_orderpriority"), (("c_custkey", "o_custkey"),), "anti").select("c_name", "c_mktsegment")),
        _form("F23", SetOp("except", part().eq(brand="p_brand").select("p_partkey", "p_name"), lines("l_shipdate").join(part(), ("l_partkey", "p_partkey")).eq(year=YEAR).select("p_partkey", "p_name"))),
        _form("F24", Join(customers_of().eq(nation="n_name"), rel("orders", "o_orderkey", "o_custkey"), (("c_custkey", "o_custkey"),), "left").select("c_name", "o_orderkey")),
        _form("F24r", Join(rel("orders", "o_orderkey", "o_custkey"), customers_of().eq(nation="n_name"), (("o_custkey", "c_custkey"),), "right").select("c_name", "o_orderkey")),
        _form("F25", Chain(customer().eq(name="c_name").select("c_custkey"), orders().eq(link="o_custkey").select("o_orderkey", "o_orderpriority"), "link", "c_custkey")),
        _form("F26", Chain(orders().eq(cust="o_custkey").select("o_orderkey"), lines().join(part(), ("l_partkey", "p_partkey")).eq(link="l_orderkey").select("p_name", "p_brand"), "link", "o_orderkey")),
        _form("F27", part().where("p_size < :size").select("p_name", "p_type")),
        _form("F28", customers_of().where("n_name = :nation OR c_mktsegment = :segment").select("c_name")),
        _form("F29", rel("region", "r_regionkey", "r_name").join(rel("nation"), ("r_regionkey", "n_regionkey")).select("r_name", "n_name")),
        _form("F30", lines("l_returnflag").join(part(), ("l_partkey", "p_partkey")).eq(flag="l_returnflag").select("p_name", "p_brand"), title="returned goods report", text="goods by return flag"),
        _form("F31", rel("events", "event_id", "user_id", "event_type", "value").where("user_id = :user").eq(etype="event_type").select("event_id", "event_type", "value"), session=("user",)),
        _form("F32", rel("events", "ts", "user_id", "event_type").eq(user="user_id", day="CAST(CAST(ts AS DATE) AS STRING)").group("event_type", n="count(*)")),
        _form("F33", rel("documents", "doc_id", "text", "lang", "source").eq(source="source", lang="lang").select("doc_id", "text")),
        _form("F34", rel("conversations").eq(conv="conv_id").select("turn", "role", "text")),
        _form("F35", rel("pages").eq(host="split_part(split_part(url, '://', 2), '/', 1)").select("page_id", "url")),
        _form("F36", rel("documents", "doc_id", "text", alias="d").join(rel("labels"), ("d_doc_id", "doc_id")).eq(quality="quality", toxic="toxic").select("d_doc_id", "d_text")),
        _form("F37", nation().where("n_name = upper(:nation)").select("n_name", "n_nationkey")),
        _form("F38", TopK(rel("orders", "o_orderkey", "o_custkey", "o_totalprice", "o_orderpriority").eq(cust="o_custkey").select("o_orderkey", "o_totalprice", "o_orderpriority"), "o_totalprice DESC, o_orderkey", 2)),
        _form("F39", rel("embeddings", "vec_id", "label").eq(label="label").select("vec_id")),
        _form("F40", Join(rel("documents", "doc_id", "text", "source", alias="d").eq(source="d_source"), rel("benchmark"), (), "inner", "contains(d_text, text)").select("d_doc_id", "item_id")),
        _form("F41", Join(supplier(), big.where("l_discount > :discount"), (("s_suppkey", "l_suppkey"),), "anti").select("s_suppkey", "s_name")),
        _form("F43", customer("c_custkey", "c_name", "c_nationkey").join(rel("nation", "n_nationkey", "n_name", alias="cn"), ("c_nationkey", "cn_n_nationkey")).join(rel("orders", "o_orderkey", "o_custkey"), ("c_custkey", "o_custkey")).join(lines(), ("o_orderkey", "l_orderkey")).join(supplier(), ("l_suppkey", "s_suppkey")).join(rel("nation", "n_nationkey", "n_name", alias="sn"), ("s_nationkey", "sn_n_nationkey")).where("cn_n_name = :nation", "sn_n_name = :nation").select("c_name", "s_name")),
        _form("F44", bought().eq(cust="o_custkey").select("c_name", "c_mktsegment", "p_partkey", "p_name", "p_brand", "p_type")),
        _form("F45", customer().join(orders(), ("c_custkey", "o_custkey")).join(lines("l_returnflag", "l_linestatus"), ("o_orderkey", "l_orderkey")).eq(cust="o_custkey", flag="l_returnflag").select("c_name", "l_linestatus", "o_orderkey"), title="lines by flag", text="returned goods"),
        _form("W01", WindowFn(orders().eq(cust="o_custkey").select("o_orderkey", "o_orderpriority"), "place", "row_number()", ("o_orderpriority",), "o_orderkey")),
        _form("W02", bought().eq(segment="c_mktsegment").group("p_brand", n="count(DISTINCT c_custkey)")),
        _form("W03", Join(supplier(), rel("lineitem", "l_suppkey", "l_discount", "l_quantity", "l_tax").where("l_discount > 0.09 AND l_quantity >= 50 AND l_tax > 0.07"), (("s_suppkey", "l_suppkey"),), "not_in").join(nation(), ("s_nationkey", "n_nationkey")).eq(nation="n_name").select("s_name")),
        _form("W04", bought().eq(brand="p_brand").select("c_mktsegment", distinct=True)),
        _form("W05", Opaque("SELECT p_name, count(*) AS n FROM part WHERE p_size <= :size GROUP BY p_name", ("p_name", "n"))),
        _form("W06", Join(customers_of(), orders().eq(priority="o_orderpriority"), (("c_custkey", "o_custkey"),), "semi").group("n_name", n="count(*)")),
        _form("W07", Join(nation(), customer().eq(segment="c_mktsegment"), (("n_nationkey", "c_nationkey"),), "left").select("n_name", "c_name")),
        _form("W09", Join(customer().eq(segment="c_mktsegment"), orders(), (("c_custkey", "o_custkey"),), "semi").select("c_custkey", "c_name")),
        _form("W10", Join(supplier(), lines().join(part(), ("l_partkey", "p_partkey")).eq(brand="p_brand", size="p_size").select("l_suppkey"), (("s_suppkey", "l_suppkey"),), "not_in").select("s_name")),
        _form("W11", SetOp("except", part().eq(brand="p_brand").select("p_name"), part().eq(size="p_size").select("p_name"), all=True)),
        _form("W12", Join(customers_of().eq(segment="c_mktsegment"), supplier().join(rel("nation", "n_nationkey", "n_name", alias="sn"), ("s_nationkey", "sn_n_nationkey")).eq(nation="sn_n_name"), (("c_nationkey", "s_nationkey"),), "full").select("c_custkey", "s_name")),
        _form("W13", SetOp("union", customers_of().eq(nation="n_name").select(who="c_name", what="c_mktsegment"), part().eq(brand="p_brand").select(who="p_name", what="p_type"), all=True)),
        _form("W14", Join(lines().join(part(), ("l_partkey", "p_partkey")), orders(), (("l_orderkey", "o_orderkey"),), "inner", "p_size < :size AND o_orderpriority = '1-URGENT'").select("o_orderkey", "p_name")),
        _form("W08", SetOp("union", customers_of().eq(nation="n_name").select(who="c_name"), part().eq(brand="p_brand").select(who="p_name"), all=True).group(n="count(*)").where("n > 0")),
    ]
    return {x.form_id: x for x in f}


#: Forms that must be rejected without a domain.
def unsafe_forms() -> dict[str, Form]:
    full = Join(customers_of().eq(nation="n_name"), supplier(), (("c_nationkey", "s_nationkey"),), "full").select("c_name", "s_name")
    return {
        "F42": Form("F42", (full,)),
        "Q1": Form("Q1", (supplier().where("s_name = :a OR s_suppkey = :b").select("s_name"),)),
        "Q2": Form("Q2", (Join(supplier(), lines().eq(a="l_partkey"), (("s_suppkey", "l_suppkey"),), "anti").select("s_name"),)),
        "Q3": Form("Q3", (Join(supplier(), lines().eq(a="l_partkey"), (("s_suppkey", "l_suppkey"),), "left").select("s_name", "l_partkey"),)),
    }


#: What safety must say of each parameter, worked out by hand: the test table of `classify`.
EXPECTED = {
    "EMPTY_GLOBAL_AGG": "F13.cust F15.brand F15.nation",
    "ONE_BRANCH": "F17.brand F17.nation F18.brand F18.segment W13.brand W13.nation",
    "NEGATED_SIDE": "F22.priority F23.year F41.discount W10.brand W10.size W11.size Q2.a",
    "INEQUALITY": "F27.size W14.size",
    "DISJUNCTION": "F28.nation F28.segment Q1.a Q1.b",
    "NON_INVERTIBLE_FN": "F37.nation",
    "OPAQUE": "W05.size",
    "OUTER_SIDE": "W07.segment W12.nation W12.segment F42.nation Q3.a",
    "WILDCARD_UNDER_AGG": "W08.brand W08.nation",
}


def expected_verdicts() -> list[tuple[str, str, bool, str]]:
    """form_id, parameter, safe, reason: EXPECTED, and SAFE for all parameters that it doesn't name."""
    named = {x: why for why, text in EXPECTED.items() for x in text.split()}
    out = []
    for f in [*catalog().values(), *unsafe_forms().values()]:
        for p in f.params():
            why = named.get(f"{f.form_id}.{p}", "SAFE")
            out.append((f.form_id, p, why in ("SAFE", "EMPTY_GLOBAL_AGG", "ONE_BRANCH"), why))
    return out


def generated(n: int, seed: int = 3) -> list[Form]:
    """n forms: variants of single-query forms by choice of parameters and columns, all safe."""
    rng = random.Random(seed)
    bases = [
        (customers_of, {"cust": "c_custkey", "nation": "n_name", "segment": "c_mktsegment"}, ["c_name", "n_name", "c_mktsegment"]),
        (part, {"part": "p_partkey", "brand": "p_brand", "type": "p_type", "size": "p_size"}, ["p_name", "p_brand", "p_type"]),
        (orders, {"cust": "o_custkey", "priority": "o_orderpriority"}, ["o_orderkey", "o_orderstatus", "o_orderpriority"]),
        (taught, {"supp": "l_suppkey", "nation": "n_name", "brand": "p_brand"}, ["s_name", "p_name", "p_brand", "p_type"]),
        (bought, {"part": "l_partkey", "cust": "o_custkey", "segment": "c_mktsegment"}, ["c_name", "p_name", "c_mktsegment", "p_brand"]),
    ]
    out = []
    for i in range(n):
        make, params, cols = bases[i % len(bases)]
        chosen = rng.sample(sorted(params), rng.randint(1, min(2, len(params))))
        shown = rng.sample(cols, rng.randint(2, len(cols)))
        out.append(_form(f"G{i:03d}", make().eq(**{p: params[p] for p in chosen}).select(*shown)))
    return out


def brokerage() -> dict[str, Form]:
    """16 forms of a trading application: account, trade, holding, security and broker on the given tables."""
    base = catalog()
    names = ["F01", "F02", "F03", "F04", "F05", "F07", "F09", "F10", "F11", "F16", "F17", "F19", "F20", "F24", "F25", "F44"]
    return {n: base[n] for n in names}
