"""Can a parameter's values be read off the rows of its query?"""

from __future__ import annotations

import re
from dataclasses import dataclass

from .ir import Agg, Chain, Filter, Form, Join, Node, Opaque, SetOp, TopK, WindowFn, params_in

SAFE, WILDCARD = "SAFE", "ONE_BRANCH"
_EQ = re.compile(r"^\s*(.+?)\s*(?<![<>!=])=(?!=)\s*(.+?)\s*$")


def split_equality(condition: str) -> tuple[str, str] | None:
    """(term, parameter) if the condition equates a parameter-free term with a bare parameter."""
    m = _EQ.match(condition)
    if not m or re.search(r"\b(OR|AND|NOT)\b", condition, re.I):
        return None
    for term, param in ((m[1], m[2]), (m[2], m[1])):
        if re.fullmatch(r":\w+", param.strip()) and not params_in(term):
            return term.strip(), param.strip()[1:]
    return None


def _bad_reason(condition: str, param: str) -> str:
    if re.search(r"\bOR\b", condition, re.I):
        return "DISJUNCTION"
    if re.search(rf"\w+\([^()]*:{param}\b", condition):
        return "NON_INVERTIBLE_FN"
    return "INEQUALITY"


@dataclass(frozen=True)
class Verdict:
    param: str
    safe: bool
    reason: str


def _walk(n: Node) -> dict[str, str]:
    """Reason for each parameter of the tree; SAFE where an equality exposes it."""
    if isinstance(n, Filter):
        out = _walk(n.child)
        for c in n.conditions:
            hit = split_equality(c)
            for p in params_in(c):
                if hit and hit[1] == p:
                    out[p] = SAFE
                elif out.get(p) not in (SAFE, WILDCARD):
                    out[p] = _bad_reason(c, p)
        return out
    if isinstance(n, Join):
        left, right = _walk(n.left), _walk(n.right)
        lost = {"left": (set(), set(right)), "right": (set(left), set()), "full": (set(left), set(right)), "anti": (set(), set(right)), "not_in": (set(), set(right))}.get(n.kind, (set(), set()))
        why = "NEGATED_SIDE" if n.kind in ("anti", "not_in") else "OUTER_SIDE"
        out = {p: (why if p in lost[0] else r) for p, r in left.items()}
        for p, r in right.items():
            new = why if p in lost[1] else r
            out[p] = SAFE if SAFE in (new, out.get(p)) else new
        for p in params_in(n.extra):
            out.setdefault(p, "INEQUALITY" if n.kind == "inner" else why)
        return out
    if isinstance(n, SetOp):
        left, right = _walk(n.left), _walk(n.right)
        if n.kind == "except":
            return {p: "NEGATED_SIDE" for p in right} | left
        if n.kind == "union":
            out = {}
            for p in {*left, *right}:
                reasons = (left.get(p), right.get(p))
                out[p] = reasons[0] if reasons[0] == reasons[1] else next((r for r in reasons if r not in (None, SAFE, WILDCARD)), WILDCARD)
            return out
        return {p: SAFE if SAFE in (left.get(p), right.get(p)) else (left.get(p) or right.get(p)) for p in {*left, *right}}
    if isinstance(n, (Agg, TopK, WindowFn)):
        out = _walk(n.child)
        out = {p: "WILDCARD_UNDER_AGG" if r == WILDCARD else r for p, r in out.items()}
        if isinstance(n, Agg) and not n.groups:
            out = {p: "EMPTY_GLOBAL_AGG" if r == SAFE else r for p, r in out.items()}
        return out
    if isinstance(n, Chain):
        out = {p: r for p, r in _walk(n.second).items() if p != n.param}
        return out | _walk(n.first)
    if isinstance(n, Opaque):
        return dict.fromkeys(n.own_params(), "OPAQUE")
    out = {}
    for c in n.children():
        out |= _walk(c)
    return out


def classify(form: Form) -> list[Verdict]:
    """One verdict for each parameter of the form. ONE_BRANCH parameters are answered by wildcards, and
    EMPTY_GLOBAL_AGG ones for values with rows, or for all of a domain if there is one; others that are not SAFE need a domain."""
    reasons: dict[str, str] = {}
    for q in form.queries:
        own = _walk(q)
        for p, r in own.items():
            old = reasons.get(p)
            reasons[p] = r if old in (None, SAFE, WILDCARD) else old
    if len(form.queries) > 1:
        everywhere = set.intersection(*[set(q.params()) for q in form.queries])
        reasons = {p: WILDCARD if r == SAFE and p not in everywhere else r for p, r in reasons.items()}
    ok = {SAFE, WILDCARD, "EMPTY_GLOBAL_AGG"}
    return [Verdict(p, r in ok, r) for p, r in sorted(reasons.items())]
