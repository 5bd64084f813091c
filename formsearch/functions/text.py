"""Text of columns, and keyword predicates over it. The same forms exist as DuckDB SQL for the oracles."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

TOKENS = r"[^\p{L}\p{N}]+"
MODES = ("token", "substring")


def text_of(df: DataFrame, column: str) -> Column:
    """Canonical text of a column: fractions with two decimals, everything else as cast; nested types have none."""
    kind = df.schema[column].dataType.simpleString()
    c = F.col(f"`{column}`")
    if kind in ("double", "float") or kind.startswith("decimal"):
        return F.round(c, 2).cast("decimal(18,2)").cast("string")
    if kind.startswith(("array", "map", "struct", "binary")):
        return F.lit(None).cast("string")
    return c.cast("string")


def row_text(df: DataFrame, columns: list[str]) -> Column:
    """Lower-case text of several columns; the separator is in no keyword, so no match runs across columns."""
    if not columns:
        return F.lit("")
    return F.lower(F.concat_ws("\u0001", *[text_of(df, c) for c in columns]))


def tokens_of(text: Column) -> Column:
    return F.array_distinct(F.split(text, TOKENS))


def matches(text: Column, word: str, mode: str) -> Column:
    """The text has the word, as a token or as a substring."""
    if mode == "token":
        return F.array_contains(F.split(text, TOKENS), word.lower())
    return F.contains(text, F.lit(word.lower()))


WHOLE_NUMBERS = ("tinyint", "smallint", "int", "bigint")


def _numbers(word: str) -> list[int]:
    """The whole numbers whose text has the word as a token: those with just its digits, which need no text."""
    if not (word.isascii() and word.isdigit()) or word != str(int(word)):
        return []
    return [v for v in {int(word), -int(word)} if -(2**63) <= v < 2**63]


def bits(df: DataFrame, columns: list[str], words: list[str], mode: str) -> Column:
    """One bit for each word that the row has (63 words at most); the text is put together once a row."""
    if len(words) > 63:
        raise ValueError("at most 63 words")
    if mode == "token":
        whole = [c for c in columns if df.schema[c].dataType.simpleString() in WHOLE_NUMBERS]
        texts = [c for c in columns if c not in whole]
        tokens = F.split(row_text(df, texts), TOKENS)
        found = []
        for w in words:
            tests = ([F.array_contains(tokens, w.lower())] if texts or not w else []) + [F.col(f"`{c}`").isin(values) for c in whole if (values := _numbers(w))]
            found.append(reduce(lambda a, b: a | b, [F.coalesce(x, F.lit(False)) for x in tests], F.lit(False)))
    else:
        text = row_text(df, columns)
        found = [F.contains(text, F.lit(w.lower())) for w in words]
    out = F.lit(0).cast("bigint")
    for i, f in enumerate(found):
        out = out.bitwiseOR(F.when(f, F.lit(1 << i).cast("bigint")).otherwise(F.lit(0).cast("bigint")))
    return out


def sql_text(columns: list[str]) -> str:
    """row_text as DuckDB SQL."""
    one = [f"(CASE WHEN typeof({c}) IN ('DOUBLE', 'FLOAT') OR typeof({c}) LIKE 'DECIMAL%' THEN CAST(CAST(round(try_cast(CAST({c} AS VARCHAR) AS DOUBLE), 2) AS DECIMAL(18, 2)) AS VARCHAR) WHEN typeof({c}) LIKE '%[]' THEN NULL ELSE CAST({c} AS VARCHAR) END)" for c in columns]
    return "lower(concat_ws(chr(1), " + ", ".join(one) + "))" if columns else "''"


def sql_matches(text: str, word: str, mode: str) -> str:
    w = word.lower().replace("'", "''")
    return f"list_contains(regexp_split_to_array({text}, '[^\\p{{L}}\\p{{N}}]+'), '{w}')" if mode == "token" else f"contains({text}, '{w}')"
