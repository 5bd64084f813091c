"""Keyword-independent inversion: from "parameters give rows" to a table of rows with their parameters.

`binding_table` rewrites an algebra tree into one DataFrame plan whose extra columns `p__<name>` hold the
parameter values that show each row. Plans stay lazy and are made of joins, groupings and set operations, so
Catalyst prunes columns and pushes predicates as in any other query.

A parameter that only some branches of a union use is *any value* in the others: null in its column and a bit in
`wild_mask` (bit i for the i-th parameter in alphabetical order). Null alone is never a wildcard.
"""

from __future__ import annotations

import uuid
from dataclasses import dataclass, field, replace
from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..ir import Agg, Chain, Filter, Form, Join, Node, Opaque, Project, Rel, SetOp, TopK, Unsafe, WindowFn, params_in, put_params
from ..safety import split_equality
from ..sources.tables import Tables

PARAM = "p__"


def pcol(name: str) -> str:
    return PARAM + name


@dataclass
class BindingTable:
    df: DataFrame
    params: list[str]  # bound in df, as columns p__<name>
    attrs: list[str]  # projected columns
    source: dict[str, str] = field(default_factory=dict)  # column -> relation it comes from, or "computed"
    wild: list[str] = field(default_factory=list)  # parameters that are any value for all rows
    origin: tuple | None = None  # (tree, tables, domains) that it was made from

    def searched(self, with_params: bool = True) -> list[str]:
        return self.attrs + ([pcol(p) for p in self.params] if with_params else [])

    def pcols(self) -> list[str]:
        return [pcol(p) for p in self.params]

    def select(self, *names: str) -> DataFrame:
        return self.df.select(*[F.col(n) for n in names])


class Inverter:
    """One inversion over given tables and parameter domains (SQL with one column v)."""

    def __init__(self, tables: Tables, domains: dict[str, str] | None = None):
        self.tables, self.domains = tables, domains or {}

    def domain(self, param: str) -> DataFrame:
        if param not in self.domains:
            raise Unsafe(f":{param} needs a domain")
        v = self.tables.sql(self.domains[param])
        return v.select(F.col("v").alias(pcol(param))).where(F.col(pcol(param)).isNotNull()).distinct()

    def run(self, n: Node) -> BindingTable:
        return getattr(self, "_" + type(n).__name__.lower())(n)

    # -- leaves and unary nodes ---------------------------------------------------------------------
    def _rel(self, n: Rel) -> BindingTable:
        df = self.tables[n.table].select(*[F.col(c).alias(o) for c, o in zip(n.cols, n.columns(), strict=True)])
        return BindingTable(df, [], n.columns(), dict.fromkeys(n.columns(), n.alias or n.table))

    def _filter(self, n: Filter) -> BindingTable:
        t = self.run(n.child)
        df, params, source = t.df, list(t.params), dict(t.source)
        later = []
        for c in n.conditions:
            hit = split_equality(c)
            if not params_in(c):
                df = df.where(F.expr(c))
            elif hit is None:
                later.append(c)
            else:
                term, p = hit
                if p in params:  # equated to several attributes: all must agree
                    df = df.where(F.expr(f"({term}) = {pcol(p)}"))
                else:
                    df = df.withColumn(pcol(p), F.expr(term)).where(F.col(pcol(p)).isNotNull())
                    params.append(p)
                    source[pcol(p)] = t.source.get(term, "computed")
        for c in later:  # what equality doesn't bind is bound by its domain, then filtered
            for p in params_in(c):
                if p not in params:
                    df = df.crossJoin(F.broadcast(self._values(p)))
                    params.append(p)
                    source[pcol(p)] = "domain"
            df = df.where(F.expr(put_params(c, {p: pcol(p) for p in params_in(c)})))
        return BindingTable(df, params, t.attrs, source, t.wild)

    def _small(self, domain: DataFrame, limit: int = 1_000_000) -> DataFrame:
        """A domain is a drop-down list or a key column; one beyond the limit is a design error of the form. Its values are
        numbers or short strings; LONGEST bytes a value bound what is broadcast."""
        text = F.octet_length(F.col(domain.columns[0]).cast("string"))
        n, longest = domain.limit(limit + 1).agg(F.count("*"), F.max(text)).first()
        if n > limit or (longest or 0) > self.LONGEST:
            raise Unsafe("the domain is too large to be combined with every row")
        return domain

    LONGEST = 1_000

    def _values(self, param: str) -> DataFrame:
        """A parameter's domain, checked once for these tables."""
        domain = self.domain(param)
        if self.domains[param] not in self.tables.checked:
            self._small(domain)
            self.tables.checked.add(self.domains[param])
        return domain

    def bindings(self, params: list[str]) -> DataFrame:
        """All combinations of the domains' values."""
        return reduce(lambda df, p: df.crossJoin(F.broadcast(self._values(p))), params[1:], self.domain(params[0]))

    def _times(self, t: BindingTable, params: list[str]) -> BindingTable:
        """Every row for every value of the domains of those parameters that it doesn't have."""
        for p in params:
            if p not in t.params:
                t = BindingTable(t.df.crossJoin(F.broadcast(self._values(p))), [*t.params, p], t.attrs, t.source | {pcol(p): "domain"})
        return t

    def _project(self, n: Project) -> BindingTable:
        t = self.run(n.child)
        df = t.df.select(*[F.expr(e).alias(o) for o, e in n.exprs], *t.pcols())
        if n.distinct:
            df = df.distinct()
        source = {o: t.source.get(e, "computed") for o, e in n.exprs} | {pcol(p): t.source[pcol(p)] for p in t.params}
        return BindingTable(df, t.params, n.columns(), source, t.wild)

    def _agg(self, n: Agg) -> BindingTable:
        t = self._expanded(self.run(n.child))
        df = t.df.groupBy(*n.groups, *t.pcols()).agg(*[F.expr(e).alias(o) for o, e in n.aggs])
        if not n.groups and t.params and all(p in self.domains for p in t.params):
            df = with_empty(df, t.df, n.aggs, self.bindings(t.params))
        source = {g: t.source.get(g, "computed") for g in (*n.groups, *t.pcols())} | {o: "computed" for o, _ in n.aggs}
        return BindingTable(df, t.params, n.columns(), source)

    def _topk(self, n: TopK) -> BindingTable:
        t = self._expanded(self.run(n.child))
        order = [F.expr(x.rsplit(" ", 1)[0]).desc() if x.upper().endswith(" DESC") else F.expr(x) for x in (y.strip() for y in n.order.split(","))]
        rank = F.row_number().over(Window.partitionBy(*t.pcols()).orderBy(*order)) if t.params else F.row_number().over(Window.partitionBy(F.lit(1)).orderBy(*order))
        return BindingTable(t.df.withColumn("_rank", rank).where(F.col("_rank") <= n.k).drop("_rank"), t.params, t.attrs, t.source)

    def _windowfn(self, n: WindowFn) -> BindingTable:
        t = self._expanded(self.run(n.child))
        by = ", ".join([*n.partition, *t.pcols()])
        df = t.df.withColumn(n.name, F.expr(f"{n.function} OVER ({f'PARTITION BY {by} ' if by else ''}ORDER BY {n.order})"))
        return BindingTable(df, t.params, n.columns(), t.source | {n.name: "computed"})

    def _expanded(self, t: BindingTable) -> BindingTable:
        """Any-value parameters take all values of their domain: needed below whatever counts or orders rows."""
        df, source = t.df, dict(t.source)
        if "wild_mask" in df.columns:
            for i, p in enumerate(sorted(t.params)):
                c, dom = pcol(p), self._values(p).withColumnRenamed(pcol(p), "_any")
                bit = F.col("wild_mask").bitwiseAND(F.lit(1 << i)) != 0
                df = df.where(~bit).unionByName(df.where(bit).drop(c).crossJoin(F.broadcast(dom)).withColumnRenamed("_any", c))
            df = df.drop("wild_mask")
        return BindingTable(df, t.params, t.attrs, source)

    # -- joins --------------------------------------------------------------------------------------
    def _join(self, n: Join) -> BindingTable:
        left = self.run(n.left)
        if n.kind in ("semi", "anti", "not_in"):
            return self._reduced(n, left)
        right = self.run(n.right)
        extra = params_in(n.extra)
        if n.kind == "inner" and not extra:
            df, params = self._meet(left, right, [F.col(a) == F.col(b) for a, b in n.on] + ([F.expr(n.extra)] if n.extra else []), "inner")
            return BindingTable(df, params, n.columns(), left.source | right.source)
        if n.kind == "inner":
            free = BindingTable(*self._meet(left, right, [F.col(a) == F.col(b) for a, b in n.on], "inner"), n.columns(), left.source | right.source)
            return self._filter_over(free, n.extra)
        return self._outer(n, left, right)

    def _filter_over(self, t: BindingTable, condition: str) -> BindingTable:
        class Done(Node):
            pass

        self._done = lambda _: t
        return self._filter(Filter(Done(), (condition,)))

    def _meet(self, left: BindingTable, right: BindingTable, on: list[Column], how: str) -> tuple[DataFrame, list[str]]:
        """Join two binding tables; parameters of both must agree."""
        both = [p for p in right.params if p in left.params]
        r = right.df
        for p in both:
            r = r.withColumnRenamed(pcol(p), "r" + pcol(p))
        on = on + [F.col(pcol(p)) == F.col("r" + pcol(p)) for p in both]
        df = left.df.join(r, reduce(lambda a, b: a & b, on), how) if on else left.df.crossJoin(r)
        return df.drop(*["r" + pcol(p) for p in both]), left.params + [p for p in right.params if p not in both]

    def _outer(self, n: Join, left: BindingTable, right: BindingTable) -> BindingTable:
        preserved, other = (left, right) if n.kind in ("left", "full") else (right, left)
        if n.kind == "full":
            return self._full(n, left, right)
        preserved = self._times(preserved, other.params)  # only a domain says for which values the padded rows are shown
        on = [F.col(a) == F.col(b) for a, b in n.on] + ([F.expr(n.extra)] if n.extra else [])
        df, params = self._meet(preserved, other, on, "left")
        return BindingTable(df.select(*n.columns(), *map(pcol, params)), params, n.columns(), left.source | right.source | preserved.source)

    #: Parts that one key's rows are dealt to where all pairs of a full join are made.
    SALTS = 16

    def _full(self, n: Join, left: BindingTable, right: BindingTable) -> BindingTable:
        """The pairs by an inner join, then each side's rows without a partner, for all values of the other's parameters. Spark's
        own full join puts out all pairs of a key at once, which is more than a task can hold where keys are frequent."""
        left, right = self._only(left, right), self._only(right, left)
        on = [F.col(a) == F.col(b) for a, b in n.on] + ([F.expr(n.extra)] if n.extra else []) or [F.lit(True)]
        pairs, params = self._dealt(n, left, right, on) if n.on else self._meet(left, right, on, "inner")
        shown = [*n.columns(), *map(pcol, params)]
        df = pairs.select(*shown)
        for own, other in ((left, right), (right, left)):
            rest, _ = self._meet(self._times(own, other.params), BindingTable(self._partners(n, other), other.params, [], {}), on, "left_anti")
            df = df.unionByName(rest.select(*[F.col(c) if c in rest.columns else F.lit(None).cast(pairs.schema[c].dataType).alias(c) for c in shown]))
        return BindingTable(df, params, n.columns(), right.source | left.source)

    def _only(self, t: BindingTable, other: BindingTable) -> BindingTable:
        """Rows of one side of a full join whose own parameters have values of their domains: other values are never shown."""
        df = t.df
        for p in t.params:
            if p not in other.params:
                own = self._values(p).withColumnRenamed(pcol(p), "_own")
                df = df.join(F.broadcast(own), F.col(pcol(p)) == F.col("_own"), "left_semi")
        return replace(t, df=df)

    def _partners(self, n: Join, t: BindingTable) -> DataFrame:
        """What decides whether a row of the other side has a partner here."""
        if n.extra:
            return t.df
        return t.df.select(*[c for pair in n.on for c in pair if c in t.df.columns], *t.pcols()).distinct()

    def _dealt(self, n: Join, left: BindingTable, right: BindingTable, on: list[Column]) -> tuple[DataFrame, list[str]]:
        """An inner join on equal columns that deals the left rows of a key to SALTS parts; the right ones go to all of them."""
        parts = max(int(self.tables.spark.conf.get("spark.sql.shuffle.partitions")), self.tables.spark.sparkContext.defaultParallelism)
        keys = [[F.col(pair[i]) for pair in n.on] for i in (0, 1)]
        l = left.df.withColumn("_salt", F.pmod(F.xxhash64(*left.df.columns), F.lit(self.SALTS)).cast("int"))  # noqa: E741
        r = right.df.withColumn("_rsalt", F.explode(F.sequence(F.lit(0), F.lit(self.SALTS - 1))))
        l, r = l.repartition(parts, *keys[0], "_salt"), r.repartition(parts, *keys[1], "_rsalt")  # noqa: E741
        df, params = self._meet(replace(left, df=l), replace(right, df=r), [*on, F.col("_salt") == F.col("_rsalt")], "inner")
        return df.drop("_salt", "_rsalt"), params

    def _reduced(self, n: Join, left: BindingTable) -> BindingTable:
        return self._reduced_by(n, left, self.run(n.right))

    def _reduced_by(self, n: Join, left: BindingTable, right: BindingTable) -> BindingTable:
        on = [F.col(a) == F.col(b) for a, b in n.on] + ([F.expr(n.extra)] if n.extra else [])
        if n.kind == "not_in":
            return self._not_in(n, left, right)
        keys = right.df.select(*[b for _, b in n.on], *right.pcols()) if not n.extra else right.df
        if n.kind == "semi":
            if not right.params:
                return BindingTable(left.df.join(keys, reduce(lambda a, b: a & b, on), "left_semi"), left.params, left.attrs, left.source)
            # The right side's parameters come out by a join with its distinct keys, so that no row is doubled.
            t = BindingTable(keys.distinct(), right.params, [], right.source)
            df, params = self._meet(left, t, on, "inner")
            return BindingTable(df.select(*left.attrs, *map(pcol, params)), params, left.attrs, left.source | {pcol(p): right.source[pcol(p)] for p in right.params})
        base = self._times(left, right.params)  # every value of the domain, less those that have a match
        df, _ = self._meet(base, BindingTable(keys, right.params, [], {}), on, "left_anti")
        return BindingTable(df.select(*left.attrs, *base.pcols()), base.params, left.attrs, base.source)

    def _not_in(self, n: Join, left: BindingTable, right: BindingTable) -> BindingTable:
        """NOT IN: for a binding with a null on the right nothing is shown; a null on the left is shown only if the right is
        empty. So three anti-joins, each on equal columns: by the value, by a null on the right, by a null on the left."""
        ((a, b),) = n.on
        base = self._times(left, right.params)
        keys = right.df.select(F.col(b).alias("_b"), *[F.col(pcol(p)).alias("r" + pcol(p)) for p in right.params]).distinct()
        same = [F.col(pcol(p)) == F.col("r" + pcol(p)) for p in right.params]
        meets = lambda *more: reduce(lambda x, y: x & y, [*same, *more, F.lit(True)])
        df = base.df.join(keys.where("_b IS NOT NULL"), meets(F.col(a) == F.col("_b")), "left_anti")
        with_null = keys.where("_b IS NULL")
        seen = keys.drop("_b").distinct() if right.params else keys.limit(1)
        df = df.join(with_null, meets(), "left_anti")
        known, unknown = df.where(F.col(a).isNotNull()), df.where(F.col(a).isNull())
        df = known.unionByName(unknown.join(seen, meets(), "left_anti"))
        return BindingTable(df, base.params, left.attrs, base.source)

    # -- set operations -------------------------------------------------------------------------------
    def _named(self, t: BindingTable, names: list[str]) -> BindingTable:
        df = t.df.select(*[F.col(a).alias(o) for a, o in zip(t.attrs, names, strict=True)], *t.pcols(), *[c for c in ("wild_mask",) if c in t.df.columns])
        return BindingTable(df, t.params, names, {o: t.source.get(a, "computed") for a, o in zip(t.attrs, names, strict=True)} | {pcol(p): t.source[pcol(p)] for p in t.params}, t.wild)

    def _setop(self, n: SetOp) -> BindingTable:
        left, right = self.run(n.left), self._named(self.run(n.right), n.columns())
        return getattr(self, "_" + n.kind)(n, left, right)

    def _union(self, n: SetOp, left: BindingTable, right: BindingTable) -> BindingTable:
        params = sorted({*left.params, *right.params})
        source = {c: left.source.get(c) if left.source.get(c) == right.source.get(c, left.source.get(c)) else "computed" for c in left.attrs}
        source |= {pcol(p): left.source.get(pcol(p)) or right.source.get(pcol(p)) for p in params}
        if set(left.params) == set(right.params) and "wild_mask" not in left.df.columns + right.df.columns:
            df = left.df.unionByName(right.df)
        else:
            df = padded(left, params).unionByName(padded(right, params))
        return BindingTable(df if n.all else df.distinct(), params, n.columns(), source)

    def _intersect(self, n: SetOp, left: BindingTable, right: BindingTable) -> BindingTable:
        both = [p for p in right.params if p in left.params]
        lk, rk = [*left.attrs, *left.pcols()], [*right.attrs, *right.pcols()]
        l = left.df.groupBy(*lk).agg(F.count("*").alias("_nl"))  # noqa: E741
        r = right.df.groupBy(*rk).agg(F.count("*").alias("_nr")).select(*[F.col(c).alias("r_" + c) for c in [*right.attrs, *map(pcol, both)]], *[pcol(p) for p in right.params if p not in both], "_nr")
        on = [F.col(c).eqNullSafe(F.col("r_" + c)) for c in left.attrs] + [F.col(pcol(p)) == F.col("r_" + pcol(p)) for p in both]
        df = l.join(r, reduce(lambda a, b: a & b, on))
        params = left.params + [p for p in right.params if p not in both]
        if n.all:  # as often as in the side that has fewer
            df = df.withColumn("_i", F.explode(F.sequence(F.lit(1).cast("bigint"), F.least("_nl", "_nr"))))
        return BindingTable(df.select(*left.attrs, *map(pcol, params)), params, n.columns(), left.source | {pcol(p): right.source[pcol(p)] for p in right.params})

    def _except(self, n: SetOp, left: BindingTable, right: BindingTable) -> BindingTable:
        right = self._expanded(right)
        base = self._times(self._expanded(left), right.params)
        keys = [*base.attrs, *base.pcols()]
        # Parameters that only the left side has are any value on the right: the condition leaves them out.
        r = right.df.select(*[F.col(c).alias("r_" + c) for c in [*right.attrs, *right.pcols()]])
        on = [F.col(c).eqNullSafe(F.col("r_" + c)) for c in base.attrs] + [F.col(pcol(p)) == F.col("r_" + pcol(p)) for p in right.params]
        if n.all:  # as many of each row as the left has more than the right
            l = base.df.groupBy(*keys).agg(F.count("*").alias("_nl"))  # noqa: E741
            r = r.groupBy(*r.columns).agg(F.count("*").alias("_nr"))
            more = l.join(r, reduce(lambda a, b: a & b, on), "left").withColumn("_n", F.col("_nl") - F.coalesce("_nr", F.lit(0))).where("_n > 0")
            df = more.select(*keys, F.explode(F.sequence(F.lit(1).cast("bigint"), F.col("_n"))).alias("_i")).drop("_i")
            return BindingTable(df, base.params, base.attrs, base.source)
        return BindingTable(base.df.select(*keys).distinct().join(r, reduce(lambda a, b: a & b, on), "left_anti"), base.params, base.attrs, base.source)

    # -- dependent and opaque queries -----------------------------------------------------------------
    def _chain(self, n: Chain) -> BindingTable:
        first, second = self._expanded(self.run(n.first)), self._expanded(self.run(n.second))
        first = BindingTable(first.df.select(F.col(n.column).alias("_link"), *first.pcols()), first.params, ["_link"], first.source)
        second_rest = BindingTable(second.df.withColumnRenamed(pcol(n.param), "_taken"), [p for p in second.params if p != n.param], second.attrs, second.source)
        df, params = self._meet(second_rest, first, [F.col("_taken") == F.col("_link")], "inner")
        return BindingTable(df.select(*n.columns(), *map(pcol, params)), params, n.columns(), second.source | {pcol(p): first.source.get(pcol(p), "computed") for p in first.params})

    def _opaque(self, n: Opaque) -> BindingTable:
        """Every value of the domains in turn: a lateral join of their product with the query."""
        params = n.own_params()
        if not params:
            return BindingTable(self.tables.sql(n.text), [], list(n.cols), dict.fromkeys(n.cols, "computed"))
        own = uuid.uuid4().hex[:12]  # several searches may invert at once
        for p in params:
            self._values(p).withColumnRenamed(pcol(p), f"v_{p}").createOrReplaceTempView(f"_dom_{p}_{own}")
        inner = put_params(n.text, {p: f"v_{p}" for p in params})
        text = f"SELECT {', '.join(f'v_{p} AS {pcol(p)}' for p in params)}, q.* FROM {' CROSS JOIN '.join(f'_dom_{p}_{own}' for p in params)}, LATERAL ({inner}) q"
        return BindingTable(self.tables.sql(text), params, list(n.cols), dict.fromkeys(n.cols, "computed") | {pcol(p): "domain" for p in params})


def with_empty(groups: DataFrame, rows: DataFrame, aggs: tuple, bindings: DataFrame) -> DataFrame:
    """Aggregates without grouping have a row for each binding, also where nothing is aggregated: what they give on no rows."""
    keys = bindings.columns
    nothing = rows.where(F.lit(False)).agg(*[F.expr(e).alias("_no_" + o) for o, e in aggs])
    every = bindings.join(groups.withColumn("_some", F.lit(True)), keys, "left").crossJoin(F.broadcast(nothing))
    return every.select(*keys, *[F.when(F.col("_some"), F.col(o)).otherwise(F.col("_no_" + o)).alias(o) for o, _ in aggs])


def padded(t: BindingTable, params: list[str]) -> DataFrame:
    """All of `params` as columns, missing ones any value, with wild_mask over their alphabetical order."""
    order = sorted(params)
    mask = sum(1 << order.index(p) for p in order if p not in t.params)
    df = t.df
    kinds = {}
    if "wild_mask" in df.columns:  # its own mask is over its own parameters
        own = F.col("wild_mask")
        new = F.lit(mask).cast("bigint")
        for i, p in enumerate(sorted(t.params)):
            new = new.bitwiseOR(F.when(own.bitwiseAND(F.lit(1 << i)) != 0, F.lit(1 << order.index(p)).cast("bigint")).otherwise(F.lit(0).cast("bigint")))
        df = df.withColumn("wild_mask", new)
    else:
        df = df.withColumn("wild_mask", F.lit(mask).cast("bigint"))
    for p in order:
        if p not in t.params:
            df = df.withColumn(pcol(p), F.lit(None).cast(kinds.get(p, "string")))
        else:
            df = df.withColumn(pcol(p), F.col(pcol(p)).cast("string"))
    return df


def binding_table(node: Node, tables: Tables, domains: dict[str, str] | None = None) -> BindingTable:
    return replace(Inverter(tables, domains).run(node), origin=(node, tables, domains))


def branches(node: Node) -> list[Node]:
    """The queries below the unions at the top of a tree: each is inverted by itself."""
    if isinstance(node, SetOp) and node.kind == "union":
        right = node.right
        names = dict(zip(node.left.columns(), right.columns(), strict=True))
        if any(a != b for a, b in names.items()):
            right = Project(right, tuple(names.items()))
        return branches(node.left) + branches(right)
    return [node]


def invert_form(form: Form, tables: Tables) -> list[BindingTable]:
    """One binding table for each query of the form, unions at the top taken apart."""
    return [binding_table(b, tables, form.domains) for q in form.queries for b in branches(q)]


def execute(node: Node, binding: dict[str, str], tables: Tables) -> DataFrame:
    """Run a query on one binding (SQL text of each value)."""
    return tables.sql(node.sql(binding))
