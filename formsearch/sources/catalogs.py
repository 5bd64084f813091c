"""Form catalogs as tables: one row a form, with its queries as JSON trees and, for readers, as SQL."""

from __future__ import annotations

import json
from dataclasses import fields

from pyspark.sql import DataFrame, SparkSession

from .. import ir
from ..ir import Form, Node

SCHEMA = "form_id string, title string, static_text string, params array<string>, session array<string>, domains map<string,string>, trees array<string>, queries array<string>"
_KINDS = {c.__name__: c for c in (ir.Rel, ir.Filter, ir.Project, ir.Join, ir.Agg, ir.SetOp, ir.TopK, ir.WindowFn, ir.Chain, ir.Opaque)}


def _plain(value):
    if isinstance(value, Node):
        return {"node": type(value).__name__} | {f.name: _plain(getattr(value, f.name)) for f in fields(value)}
    return [_plain(v) for v in value] if isinstance(value, tuple) else value


def _tree(value):
    if isinstance(value, dict):
        return _KINDS[value["node"]](**{k: _tree(v) for k, v in value.items() if k != "node"})
    return tuple(_tree(v) for v in value) if isinstance(value, list) else value


def save_forms(spark: SparkSession, forms: list[Form], path: str) -> None:
    rows = [(f.form_id, f.title, f.static_text, f.params(), list(f.session), dict(f.domains), [json.dumps(_plain(q)) for q in f.queries], [q.sql({}) for q in f.queries]) for f in forms]
    spark.createDataFrame(rows, SCHEMA).write.mode("overwrite").parquet(path)


def load_forms(stored: DataFrame) -> list[Form]:
    """The forms of a stored catalog, by name; a catalog is a list of forms, which the driver holds."""
    return [Form(r["form_id"], tuple(_tree(json.loads(t)) for t in r["trees"]), r["title"], r["static_text"], dict(r["domains"]), tuple(r["session"])) for r in stored.orderBy("form_id").collect()]
