"""Pre-tokens of byte-level vocabularies, found the way their library finds them.

Special strings are taken out of a text first (the leftmost, of several there the longest); what lies between two
of them is pre-split on its own. Texts whose letters all lie below U+0250 are split by a pattern with these letters
written out, others by Unicode classes. Blanks are those of Unicode; x1C to x1F are none.
"""

from __future__ import annotations

import json
import os
import re

from .runtime import memo

_TAIL = r"'s|'t|'re|'ve|'m|'ll|'d| ?{L}+| ?{N}+| ?[^{S}{l}{n}]+|[{S}]+(?![^{S}])|[{S}]+"  # fixed value: the pre-split of byte-level vocabularies
_LETTERS, _NUMBERS, _BLANKS = r"A-Za-zªµºÀ-ÖØ-öø-ɏ", r"0-9²³¹¼½¾", r"\t-\r \x85\xa0"
_LOW = re.compile(
    _TAIL.replace("{L}", f"[{_LETTERS}]").replace("{N}", f"[{_NUMBERS}]").replace("{l}", _LETTERS).replace("{n}", _NUMBERS).replace("{S}", _BLANKS)
)
_HIGH = re.compile("[^\x00-ɏ]")
_ASCII = re.compile(_TAIL.replace("{L}", "[A-Za-z]").replace("{N}", "[0-9]").replace("{l}", "A-Za-z").replace("{n}", "0-9").replace("{S}", r"\t-\r "))


def _wide():
    kept = memo("pre-token pattern")
    if "wide" not in kept:
        import regex

        blanks = r"\t-\r \x85\xa0\u1680\u2000-\u200a\u2028\u2029\u202f\u205f\u3000"
        kept["wide"] = regex.compile(_TAIL.replace("{L}", r"\p{L}").replace("{N}", r"\p{N}").replace("{l}", r"\p{L}").replace("{n}", r"\p{N}").replace("{S}", blanks))
    return kept["wide"]


def split(text: str) -> list[str]:
    """Pre-tokens of a text without special strings; together they are the text."""
    if text.isascii():
        return _ASCII.findall(text)
    return (_wide() if _HIGH.search(text) else _LOW).findall(text)


class Specials:
    """The added tokens of a vocabulary file. Ones that swallow blanks or want whole words are refused."""

    def __init__(self, spec: dict):
        added = spec.get("added_tokens", [])
        if any(t.get("single_word") or t.get("lstrip") or t.get("rstrip") for t in added):
            raise ValueError("added tokens that look at their neighbours are not supported")
        self.ids = {t["content"]: t["id"] for t in added}
        longest = sorted(self.ids, key=len, reverse=True)
        self.pattern = re.compile("(" + "|".join(map(re.escape, longest)) + ")") if longest else None

    def inside(self, text: str) -> bool:
        return any(s in text for s in self.ids)

    def pre_tokens(self, text: str) -> list[str]:
        """Pre-tokens and special strings in order."""
        if not self.inside(text):
            return split(text)
        out: list[str] = []
        for i, part in enumerate(self.pattern.split(text)):
            out += [part] if i % 2 else split(part)
        return out


def vocabulary(path: str) -> dict:
    with open(path, encoding="utf-8") as f:
        return json.load(f)


def specials(path: str) -> Specials:
    kept = memo("specials")
    if path not in kept:
        kept[path] = Specials(vocabulary(path))
    return kept[path]


def byte_letters() -> dict[str, int]:
    """Letter of each byte in byte-level vocabularies: printable Latin-1 stands for itself, the rest follow from 256 on."""
    plain = [b for b in range(256) if 33 <= b <= 126 or 161 <= b <= 172 or 174 <= b <= 255]
    rest = [b for b in range(256) if b not in set(plain)]
    return {chr(b): b for b in plain} | {chr(256 + i): b for i, b in enumerate(rest)}


def load(path: str):
    """The library's tokenizer, without padding and truncation, once a worker."""
    kept = memo("tokenizers")
    if path not in kept:
        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")  # a task has one core
        from tokenizers import Tokenizer

        tokenizer = Tokenizer.from_file(path)
        tokenizer.no_padding()
        tokenizer.no_truncation()
        kept[path] = tokenizer
    return kept[path]
