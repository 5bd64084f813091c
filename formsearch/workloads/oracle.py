"""Oracles as DuckDB SQL: forms are re-run for every binding of their domains. Nothing here inverts a query."""

from __future__ import annotations

from ..functions.text import sql_matches, sql_text
from ..ir import Form, Node


def _domains(params: list[str], domains: dict[str, str], as_text: bool = False) -> tuple[str, dict[str, str]]:
    """FROM list of one derived table a parameter, and the SQL of each parameter's value."""
    parts = [f"(SELECT v FROM ({domains[p]}) x WHERE v IS NOT NULL) d_{p}" for p in params]
    return ", ".join(parts), {p: f"d_{p}.v" for p in params}


def inversion(node: Node, domains: dict[str, str]) -> str:
    """p__ columns and the rows of the query run with them."""
    params = node.params()
    source, values = _domains(params, domains)
    cols = ", ".join([f"d_{p}.v AS p__{p}" for p in params] + [f"q.{c}" for c in node.columns()])
    return f"SELECT {cols} FROM {source}{', ' if source else ''}LATERAL ({node.sql(values)}) q" if params else f"SELECT {cols} FROM ({node.sql({})}) q"


def flags(form: Form, words: list[str], mode: str = "token") -> str:
    """Every concrete binding of the form's domains that shows a word, with a flag w<i> for each: for each query the rows with
    their bindings, grouped by its parameters, then one row for each combination of values."""
    params = form.params()
    rows = []
    for q in form.queries:
        for b in _top_unions(q):
            own = b.params()
            inner = inversion(b, form.domains)
            text = sql_text(b.columns() + [f"p__{p}" for p in own])
            seen = ", ".join(f"{sql_matches('txt', w, mode)} AS w{i}" for i, w in enumerate(words))
            keys = ", ".join([f"CAST(p__{p} AS VARCHAR) AS p__{p}" for p in own] + [seen])
            one = f"SELECT {keys} FROM (SELECT *, {text} AS txt FROM ({inner}) r) s"
            any_of = ", ".join(f"bool_or(w{i}) AS w{i}" for i in range(len(words)))
            group = ", ".join(f"p__{p}" for p in own)
            rows.append((own, f"SELECT {group + ', ' if group else ''}{any_of} FROM ({one}) o{' GROUP BY ' + group if group else ''}"))
    source = ", ".join(f"(SELECT DISTINCT CAST(v AS VARCHAR) AS p__{p} FROM ({form.domains[p]}) x WHERE v IS NOT NULL) d_{p}" for p in params)
    joins = ""
    for i, (own, sql) in enumerate(rows):
        on = " AND ".join(f"q{i}.p__{p} = d.p__{p}" for p in own) or "TRUE"
        joins += f" LEFT JOIN ({sql}) q{i} ON {on}"
    have = [" OR ".join(f"coalesce(q{i}.w{j}, FALSE)" for i in range(len(rows))) for j in range(len(words))]
    cols = ", ".join([f"d.p__{p}" for p in params] + [f"({h}) AS w{j}" for j, h in enumerate(have)])
    return f"SELECT DISTINCT {cols} FROM (SELECT {', '.join(f'd_{p}.p__{p}' for p in params)} FROM {source}) d{joins}"


def bindings(form: Form, words: list[str], mode: str = "token", *, min_match: int | None = None) -> str:
    """Concrete bindings of the form's domains whose results show the words (or min_match of them), over all queries of the form."""
    cols = ", ".join(f"p__{p}" for p in form.params())
    if min_match is None:
        cond = " AND ".join(f"w{j}" for j in range(len(words)))
    else:
        cond = " + ".join(f"CAST(w{j} AS INTEGER)" for j in range(len(words))) + f" >= {min_match}"
    return f"SELECT {cols} FROM ({flags(form, words, mode)}) f WHERE {cond}"


def counts(form: Form, tasks: dict[str, list[str]]) -> str:
    """task, form_id, n: number of the form's bindings for each task's words, from one reading of the form."""
    words = sorted({w for own in tasks.values() for w in own})
    shown = flags(form, words) if words else "SELECT 1 AS x WHERE FALSE"
    each = ", ".join(f"count(*) FILTER (WHERE {' AND '.join(f'w{words.index(w)}' for w in own) or 'TRUE'}) AS \"{name}\"" for name, own in tasks.items())
    rows = ", ".join(f"struct_pack(task := '{name}', n := \"{name}\")" for name in tasks)
    return f"SELECT r.task AS task, '{form.form_id}' AS form_id, r.n AS n FROM (SELECT unnest([{rows}]) AS r FROM (SELECT {each} FROM ({shown}) f) g) u"


def _top_unions(node: Node) -> list[Node]:
    from ..plans.invert import branches

    return branches(node)
