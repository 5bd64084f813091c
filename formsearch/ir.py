"""Form queries as immutable algebra trees.

Columns have flat, unique names: a relation used twice is given an alias, which becomes the prefix of its
columns. Terms and conditions are written as SQL fragments over these names, with parameters as `:name`; only
what inversion must know (which term equals which parameter, which columns meet in a join) is structured.
"""

from __future__ import annotations

import re
from dataclasses import dataclass, field, replace

_PARAM = re.compile(r":([A-Za-z_]\w*)")


class Unsafe(ValueError):
    """A parameter can't be recovered from the query's rows."""


def params_in(sql: str) -> list[str]:
    return list(dict.fromkeys(_PARAM.findall(sql)))


def put_params(sql: str, values: dict[str, str]) -> str:
    """The fragment with parameters replaced by SQL text; those without a value stay."""
    return _PARAM.sub(lambda m: values.get(m[1], m[0]), sql)


@dataclass(frozen=True)
class Node:
    def sql(self, values: dict[str, str]) -> str:
        """Plain SQL of the query with the parameters' values put in (common to Spark and DuckDB)."""
        raise NotImplementedError

    def children(self) -> tuple[Node, ...]:
        return ()

    def columns(self) -> list[str]:
        raise NotImplementedError

    def params(self) -> list[str]:
        out: list[str] = []
        for c in self.children():
            out += c.params()
        return list(dict.fromkeys(out + self.own_params()))

    def own_params(self) -> list[str]:
        return []

    # -- builders ---------------------------------------------------------------------------------
    def where(self, *conditions: str) -> Node:
        return Filter(self, tuple(conditions))

    def eq(self, **terms: str) -> Node:
        """Conditions term = :param, by parameter name."""
        return Filter(self, tuple(f"{t} = :{p}" for p, t in terms.items()))

    def select(self, *names: str, distinct: bool = False, **terms: str) -> Node:
        return Project(self, tuple((n, n) for n in names) + tuple(terms.items()), distinct)

    def join(self, other: Node, *on: tuple[str, str], extra: str = "") -> Node:
        return Join(self, other, on, "inner", extra)

    def group(self, *groups: str, **aggs: str) -> Node:
        return Agg(self, groups, tuple(aggs.items()))


@dataclass(frozen=True)
class Rel(Node):
    table: str
    cols: tuple[str, ...]
    alias: str = ""

    def columns(self) -> list[str]:
        return [f"{self.alias}_{c}" if self.alias else c for c in self.cols]

    def sql(self, values):
        return "SELECT " + ", ".join(f"{c} AS {n}" for c, n in zip(self.cols, self.columns(), strict=True)) + f" FROM {self.table}"


@dataclass(frozen=True)
class Filter(Node):
    child: Node
    conditions: tuple[str, ...]

    def children(self):
        return (self.child,)

    def columns(self):
        return self.child.columns()

    def own_params(self):
        return [p for c in self.conditions for p in params_in(c)]

    def sql(self, values):
        return f"SELECT * FROM ({self.child.sql(values)}) t WHERE " + " AND ".join(f"({put_params(c, values)})" for c in self.conditions)


@dataclass(frozen=True)
class Project(Node):
    child: Node
    exprs: tuple[tuple[str, str], ...]
    distinct: bool = False

    def children(self):
        return (self.child,)

    def columns(self):
        return [n for n, _ in self.exprs]

    def sql(self, values):
        return f"SELECT {'DISTINCT ' * self.distinct}" + ", ".join(f"{e} AS {n}" for n, e in self.exprs) + f" FROM ({self.child.sql(values)}) t"


@dataclass(frozen=True)
class Join(Node):
    """kind: inner, left, right, full, semi, anti, or not_in (null-aware anti on one column)."""

    left: Node
    right: Node
    on: tuple[tuple[str, str], ...]
    kind: str = "inner"
    extra: str = ""

    def children(self):
        return (self.left, self.right)

    def columns(self):
        return self.left.columns() + ([] if self.kind in ("semi", "anti", "not_in") else self.right.columns())

    def own_params(self):
        return params_in(self.extra)

    def sql(self, values):
        left, right = self.left.sql(values), self.right.sql(values)
        on = " AND ".join([f"l.{a} = r.{b}" for a, b in self.on] + ([f"({put_params(self.extra, values)})"] if self.extra else [])) or "TRUE"
        if self.kind in ("semi", "anti"):
            return f"SELECT * FROM ({left}) l WHERE {'NOT ' * (self.kind == 'anti')}EXISTS (SELECT 1 FROM ({right}) r WHERE {on})"
        if self.kind == "not_in":
            ((a, b),) = self.on
            return f"SELECT * FROM ({left}) l WHERE l.{a} NOT IN (SELECT {b} FROM ({right}) r)"
        return f"SELECT * FROM ({left}) l {self.kind.upper()} JOIN ({right}) r ON {on}"


@dataclass(frozen=True)
class Agg(Node):
    child: Node
    groups: tuple[str, ...]
    aggs: tuple[tuple[str, str], ...]

    def children(self):
        return (self.child,)

    def columns(self):
        return [*self.groups, *[n for n, _ in self.aggs]]

    def sql(self, values):
        out = ", ".join([*self.groups, *[f"{e} AS {n}" for n, e in self.aggs]])
        return f"SELECT {out} FROM ({self.child.sql(values)}) t" + (f" GROUP BY {', '.join(self.groups)}" if self.groups else "")


@dataclass(frozen=True)
class SetOp(Node):
    """kind: union, intersect or except; columns by place, names of the left input."""

    kind: str
    left: Node
    right: Node
    all: bool = False

    def children(self):
        return (self.left, self.right)

    def columns(self):
        return self.left.columns()

    def sql(self, values):
        a, b = self.left, self.right
        pick = lambda n: "SELECT " + ", ".join(f"{c} AS {o}" for c, o in zip(n.columns(), a.columns(), strict=True)) + f" FROM ({n.sql(values)}) t"
        return f"SELECT * FROM (({pick(a)}) {self.kind.upper()}{' ALL' * self.all} ({pick(b)})) t"


@dataclass(frozen=True)
class TopK(Node):
    child: Node
    order: str
    k: int

    def children(self):
        return (self.child,)

    def columns(self):
        return self.child.columns()

    def sql(self, values):
        return f"SELECT * FROM ({self.child.sql(values)}) t ORDER BY {self.order} LIMIT {self.k}"


@dataclass(frozen=True)
class WindowFn(Node):
    child: Node
    name: str
    function: str
    partition: tuple[str, ...]
    order: str

    def children(self):
        return (self.child,)

    def columns(self):
        return [*self.child.columns(), self.name]

    def sql(self, values):
        part = f"PARTITION BY {', '.join(self.partition)} " if self.partition else ""
        return f"SELECT *, {self.function} OVER ({part}ORDER BY {self.order}) AS {self.name} FROM ({self.child.sql(values)}) t"


@dataclass(frozen=True)
class Chain(Node):
    """The second query runs once for each row of the first, its parameter taking a column of that row.
    With one row it is a chain of dependent queries, with many a loop: the inversion is one join."""

    first: Node
    second: Node
    param: str
    column: str

    def children(self):
        return (self.first, self.second)

    def params(self):
        return list(dict.fromkeys(self.first.params() + [p for p in self.second.params() if p != self.param]))

    def columns(self):
        return self.second.columns()

    def sql(self, values):
        inner = self.second.sql(values | {self.param: f"c.{self.column}"})
        return f"SELECT q.* FROM ({self.first.sql(values)}) c, LATERAL ({inner}) q"


@dataclass(frozen=True)
class Opaque(Node):
    """A query that is only known as SQL text with parameters."""

    text: str
    cols: tuple[str, ...]

    def columns(self):
        return list(self.cols)

    def own_params(self):
        return params_in(self.text)

    def sql(self, values):
        return put_params(self.text, values)


@dataclass(frozen=True)
class Form:
    """Queries in the order they are shown, static words, and for parameters a domain as SQL with one column v."""

    form_id: str
    queries: tuple[Node, ...]
    title: str = ""
    static_text: str = ""
    domains: dict[str, str] = field(default_factory=dict, hash=False)
    session: tuple[str, ...] = ()

    def params(self) -> list[str]:
        return sorted({p for q in self.queries for p in q.params()})

    def relations(self) -> set[str]:
        out: set[str] = set()

        def walk(n: Node) -> None:
            if isinstance(n, Rel):
                out.add(n.table)
            if isinstance(n, Opaque):
                out.update(re.findall(r"(?:FROM|JOIN)\s+(\w+)", n.text, re.I))
            for c in n.children():
                walk(c)

        for q in self.queries:
            walk(q)
        return out


def bind_session(form: Form, values: dict[str, str]) -> Form:
    """Session parameters become constants (SQL text) before anything is inverted."""

    def walk(n: Node) -> Node:
        if isinstance(n, Filter):
            return Filter(walk(n.child), tuple(put_params(c, values) for c in n.conditions))
        if isinstance(n, Join):
            return replace(n, left=walk(n.left), right=walk(n.right), extra=put_params(n.extra, values))
        if isinstance(n, SetOp):
            return replace(n, left=walk(n.left), right=walk(n.right))
        if isinstance(n, Chain):
            return replace(n, first=walk(n.first), second=walk(n.second))
        if isinstance(n, Opaque):
            return replace(n, text=put_params(n.text, values))
        return replace(n, child=walk(n.child)) if n.children() else n

    return replace(form, queries=tuple(walk(q) for q in form.queries), session=())


def sql_literal(v) -> str:
    if v is None:
        return "NULL"
    return str(v) if isinstance(v, (int, float)) else "'" + str(v).replace("'", "''") + "'"
