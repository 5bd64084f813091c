"""Form queries given as SQL text with :parameters, read by Spark's own parser.

The parser's tree says what the clauses are; conditions and outputs are kept as SQL text. One SELECT block becomes an algebra tree whose
parameter conditions are lifted out, so that it is inverted like any other:

* the FROM list with all conditions that hold no parameter is one opaque relation below;
* conditions with parameters are taken apart at AND, never at OR: a disjunction stays whole (and needs domains);
* IN and EXISTS subqueries with parameters, also ones that refer to the outer query by equal columns, are semi- and anti-joins;
* GROUP BY, HAVING and any aggregate function that Spark knows make a grouping; DISTINCT is kept.

Whatever else has parameters is kept as opaque text, to be inverted over domains. `to_safe_form` rewrites forms with parameters that their
rows don't show into ones whose rows do, by joining their domains.
"""

from __future__ import annotations

import re
from dataclasses import replace

from pyspark.sql import SparkSession

from ..ir import Agg, Filter, Form, Join, Node, Opaque, Project, SetOp, Unsafe, params_in, put_params
from ..safety import split_equality
from .tables import SCHEMAS

_MARK = "formsearch_param_"


def _parser():
    spark = SparkSession.getActiveSession() or SparkSession.builder.getOrCreate()
    return spark._jsparkSession.sessionState().sqlParser()


def _seq(s) -> list:
    return [s.apply(i) for i in range(s.size())]


def _kind(node) -> str:
    return node.getClass().getSimpleName()


def _masked(text: str) -> str:
    """Parameters as plain names: what the parser gives back as text has them again."""
    return put_params(text, {p: _MARK + p for p in params_in(text)})


def _text(expression) -> str:
    """The expression as it was written; the tree's own text where the parser made it up (it would lose DISTINCT and FILTER)."""
    at = expression.origin()
    if at.sqlText().isDefined() and at.startIndex().isDefined() and at.stopIndex().isDefined():
        text = at.sqlText().get()[at.startIndex().get() : at.stopIndex().get() + 1]
    else:
        text = expression.sql().replace("`", "")
    return re.sub(_MARK + r"(\w+)", r":\1", text)


def _conjuncts(expression) -> list:
    return _conjuncts(expression.left()) + _conjuncts(expression.right()) if _kind(expression) == "And" else [expression]


def _walk(expression) -> list:
    return [expression] + [x for c in _seq(expression.children()) for x in _walk(c)]


def is_aggregate(name: str) -> bool:
    """Asked of Spark's function registry."""
    spark = SparkSession.getActiveSession()
    found = [r[0] for r in spark.sql(f"DESCRIBE FUNCTION {name}").collect()]
    return any(".aggregate." in line for line in found)


def _has_aggregate(expression) -> bool:
    return any(_kind(x) == "UnresolvedFunction" and is_aggregate(".".join(_seq(x.nameParts()))) for x in _walk(expression))


def _tables(plan) -> list[str]:
    """Names of the relations in a FROM list."""
    if _kind(plan) == "UnresolvedRelation":
        return [plan.tableName()]
    return [t for c in _seq(plan.children()) for t in _tables(c)]


def _columns(tables: list[str]) -> set[str]:
    return {c for t in tables if t in SCHEMAS for c in SCHEMAS[t][0]}


class _Block:
    """The clauses of one SELECT, as the parser sees them."""

    def __init__(self, text: str):
        plan = _parser().parsePlan(_masked(text))
        self.having = self.items = None
        self.distinct = self.grouped = False
        self.groups: list[str] = []
        self.where: list = []
        self.simple = True
        if _kind(plan) == "Distinct":
            self.distinct, plan = True, plan.child()
        if _kind(plan) == "UnresolvedHaving":
            self.having, plan = plan.havingCondition(), plan.child()
        if _kind(plan) == "Aggregate":
            self.groups, self.items, self.grouped, plan = [_text(e) for e in _seq(plan.groupingExpressions())], _seq(plan.aggregateExpressions()), True, plan.child()
        elif _kind(plan) == "Project":
            self.items, plan = _seq(plan.projectList()), plan.child()
        if _kind(plan) == "Filter":
            self.where, plan = _conjuncts(plan.condition()), plan.child()
        self.source = plan
        kinds = set()
        todo = [plan]
        while todo:
            x = todo.pop()
            kinds.add(_kind(x))
            todo += _seq(x.children())
        self.simple = self.items is not None and kinds <= {"UnresolvedRelation", "SubqueryAlias", "Join", "OneRowRelation"}
        self.tables = _tables(plan) if self.simple else []


def _item(e) -> tuple[str, str]:
    if _kind(e) == "Alias":
        return e.name(), _text(e.child())
    text = _text(e)
    return text.split(".")[-1], text


def _clause(text: str, start: str, ends: tuple[str, ...]) -> str:
    """The text of a clause of the outermost block (brackets and quotes skipped)."""
    spots, depth, quoted = [], 0, False
    words = {m.start(): m for m in re.finditer(r"\b(SELECT|FROM|WHERE|GROUP\s+BY|HAVING|ORDER\s+BY|LIMIT)\b", text, re.I)}
    for i, ch in enumerate(text):
        if ch == "'":
            quoted = not quoted
        elif not quoted:
            depth += (ch == "(") - (ch == ")")
            if depth == 0 and i in words:
                spots.append((i, words[i].end(), re.sub(r"\s+", " ", words[i][1]).upper()))
    for j, (_, b, name) in enumerate(spots):
        if name == start:
            return text[b : spots[j + 1][0] if j + 1 < len(spots) else len(text)].strip()
    return ""


_IN = re.compile(r"^\s*(.+?)\s+(NOT\s+)?IN\s*\(\s*(SELECT\b.*)\)\s*$", re.I | re.S)
_EXISTS = re.compile(r"^\s*(NOT\s+)?EXISTS\s*\(\s*(SELECT\b.*)\)\s*$", re.I | re.S)


def _pieces(text: str) -> list[str]:
    """AND-parts of a condition as written; a part with a top-level OR is never cut, nor the AND of a BETWEEN."""
    out, depth, quoted, at, between = [], 0, False, 0, 0
    spots = {m.start(): m for m in re.finditer(r"\b(AND|OR|BETWEEN|CASE|END)\b", text, re.I)}
    for i, ch in enumerate(text):
        if ch == "'":
            quoted = not quoted
        elif not quoted:
            depth += (ch == "(") - (ch == ")")
            word = spots[i][1].upper() if i in spots and depth == 0 else ""
            if word in ("OR", "CASE"):
                return [text.strip()]
            if word == "BETWEEN":
                between += 1
            elif word == "AND" and between:
                between -= 1
            elif word == "AND":
                out.append(text[at:i].strip())
                at = spots[i].end()
    return [p for p in [*out, text[at:].strip()] if p]


def _subquery(text: str, outer: list[str]) -> tuple[Node, list[tuple[str, str]]]:
    """The tree of a subquery in EXISTS, and its equalities (outer column, inner column) with the query around it."""
    block = _Block(text)
    if not block.simple or block.grouped or block.distinct:
        raise Unsafe("this subquery stays as it is")
    own, around = _columns(block.tables), _columns(outer)
    on, keep = [], []
    for c in _pieces(_clause(text, "WHERE", ())):
        m = re.fullmatch(r"\s*([\w.]+)\s*=\s*([\w.]+)\s*", c)
        sides = [x.split(".")[-1] for x in m.groups()] if m else []
        if m and not params_in(c) and sides[0] in own and sides[1] in around - own:
            on.append((sides[1], sides[0]))
        elif m and not params_in(c) and sides[1] in own and sides[0] in around - own:
            on.append((sides[0], sides[1]))
        else:
            keep.append(c)
    if not on:
        raise Unsafe("the subquery isn't tied to the outer query by equal columns")
    names = list(dict.fromkeys(i for _, i in on))
    inner = f"SELECT {', '.join(names)} FROM {_clause(text, 'FROM', ())}" + (" WHERE " + " AND ".join(f"({c})" for c in keep) if keep else "")
    return query_from_sql(inner), on


def _inner_names(node: Node, prefix: str) -> tuple[Node, dict[str, str]]:
    names = {c: f"{prefix}_{c}" for c in node.columns()}
    return Project(node, tuple((n, c) for c, n in names.items())), names


def query_from_sql(text: str, columns: tuple[str, ...] = ()) -> Node:
    """The query as a tree; `columns` are its output names if it must stay opaque."""
    text = text.strip().rstrip(";")
    block = _Block(text)
    if not block.simple:
        return Opaque(text, columns)
    items = [_item(e) for e in block.items]
    opaque = Opaque(text, columns or tuple(n for n, _ in items))
    source = _clause(text, "FROM", ())
    if params_in(source) or any(params_in(e) for _, e in items):
        return opaque
    lifted, rest, joins = [], [], []
    for c in _pieces(_clause(text, "WHERE", ())):
        if not params_in(c):
            rest.append(c)
            continue
        sub = _IN.match(c) or _EXISTS.match(c)
        if not sub and re.search(r"\bSELECT\b", c, re.I):
            return opaque
        if not sub:
            lifted.append(c)
            continue
        try:
            if len(sub.groups()) == 3:
                inner = query_from_sql(sub[3])
                if len(inner.columns()) != 1 or not re.fullmatch(r"[\w.]+", sub[1]) or isinstance(inner, Opaque):
                    return opaque
                inner, names = _inner_names(inner, f"in{len(joins)}")
                joins.append((inner, ((sub[1].split(".")[-1], next(iter(names.values()))),), "not_in" if sub[2] else "semi"))
            else:
                inner, on = _subquery(sub[2], block.tables)
                if isinstance(inner, Opaque):
                    return opaque
                inner, names = _inner_names(inner, f"ex{len(joins)}")
                joins.append((inner, tuple((a, names[b]) for a, b in on), "anti" if sub[1] else "semi"))
        except Unsafe:
            return opaque
    node: Node = Opaque(f"SELECT * FROM {source}" + (" WHERE " + " AND ".join(f"({c})" for c in rest) if rest else ""), ())
    if joins:  # a join needs to know the columns
        known = tuple(sorted(_columns(block.tables)))
        node = Project(node, tuple((c, c) for c in known))
    if lifted:
        node = Filter(node, tuple(lifted))
    for inner, on, kind in joins:
        node = Join(node, inner, on, kind)
    if block.grouped or any(_has_aggregate(e) for e in block.items):
        groups = tuple(block.groups)
        named = {e: n for n, e in items}
        aggs = [(n, e) for n, e in items if e not in groups]
        node = Agg(node, groups, tuple(aggs))
        if block.having is not None:
            # HAVING may use aggregates that aren't shown: each becomes a column of the grouping, then goes again.
            conditions, hidden = [], {}
            for c in _conjuncts(block.having):
                condition = _text(c)
                for x in sorted((x for x in _walk(c) if _kind(x) == "UnresolvedFunction" and _has_aggregate(x)), key=lambda x: -len(_text(x))):
                    call = _text(x)
                    if call in condition:
                        condition = condition.replace(call, named.get(call) or hidden.setdefault(call, f"having_{len(hidden)}"))
                conditions.append(condition)
            node = Agg(node.child, groups, (*aggs, *[(n, e) for e, n in hidden.items()]))
            node = Filter(node, tuple(conditions))
        if block.having is not None or [e for _, e in items] != [*groups, *[e for _, e in aggs]]:
            node = Project(node, tuple((n, e if e in groups else n) for n, e in items), block.distinct)
        return node
    return Project(node, tuple(items), block.distinct)


def to_safe_form(form: Form) -> Form:
    """The same form with a domain joined in for each parameter that a condition doesn't equate: the rows then show its
    value. Needs the domains; negated and outer sides get theirs when they are inverted."""

    def widened(child: Node, condition: str, names: set[str]) -> Node:
        done = condition
        for p in params_in(condition):
            if p in names:
                continue
            if p not in form.domains:
                raise Unsafe(f":{p} needs a domain")
            names.add(p)
            values = Opaque(f"SELECT DISTINCT v AS dom_{p} FROM ({form.domains[p]}) x WHERE v IS NOT NULL", (f"dom_{p}",))
            child = Filter(Join(child, values, ()), (f"dom_{p} = :{p}",))
        done = put_params(condition, {p: f"dom_{p}" for p in params_in(condition)})
        return Filter(child, (done,))

    def walk(n: Node) -> Node:
        if isinstance(n, Filter):
            child, columns = walk(n.child), n.columns()
            plain = tuple(c for c in n.conditions if not params_in(c) or split_equality(c))
            node: Node = Filter(child, plain) if plain else child
            names: set[str] = set()
            for c in n.conditions:
                if c not in plain:
                    node = widened(node, c, names)
            return Project(node, tuple((c, c) for c in columns)) if names else node
        if isinstance(n, Join) and n.kind == "inner" and params_in(n.extra):
            columns = n.columns()
            return Project(widened(replace(n, left=walk(n.left), right=walk(n.right), extra=""), n.extra, set()), tuple((c, c) for c in columns))
        if isinstance(n, (Join, SetOp)):
            return replace(n, left=walk(n.left), right=walk(n.right))
        return replace(n, child=walk(n.child)) if hasattr(n, "child") else n

    return replace(form, queries=tuple(walk(q) for q in form.queries))
