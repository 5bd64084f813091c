"""Ids of texts in a lower-case word vocabulary, each distinct pre-token encoded once.

The library decides what a pre-token's ids are; this module finds the pre-tokens, hands new ones to the library many at a
time, and remembers their ids in arrays (`Book`, once a worker, bounded in bytes).

Texts of Latin letters (below U+0180, without U+0130) are cut up as arrays: each of their characters is known to be
a blank, a letter, a number or something else, keeps its kind in lower case and is left alone by normalising. A pre-token
is known by two 64-bit hashes of its characters. All other texts, and texts with special strings or with runs
of LONG and more, go word by word: blanks part words and give no ids, so the ids of a text are those of its words.
"""

from __future__ import annotations

import re
import struct

import numpy as np

from .pretokens import load, specials, vocabulary
from .runtime import ENTRY, memo
from .tokens import slices

_U = np.uint64
LONG = 256
BOOK_BYTES = 64 << 20
MEMO_BYTES = 32 << 20
TOGETHER = 1_000
BLANK, LETTER, NUMBER, OTHER = range(4)
TOP = 0x180


def _kinds() -> np.ndarray:
    """Kind of each character below TOP."""
    out = np.full(TOP, OTHER, dtype=np.uint8)
    for c in range(TOP):
        if chr(c).isalpha():
            out[c] = LETTER
        elif chr(c).isnumeric():
            out[c] = NUMBER
        elif chr(c).isspace() and not 0x1C <= c <= 0x1F:  # these four are no blanks to the vocabulary
            out[c] = BLANK
    return out


_KIND = _kinds()
_BASES = (0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F)
_POWERS: dict[int, tuple[np.ndarray, np.ndarray]] = {}
_ENDINGS = [np.array([ord(c) for c in e], dtype=np.uint16) for e in ("s", "t", "re", "ve", "m", "ll", "d")]  # fixed values: what may follow an apostrophe in one pre-token


def _hashes(codes: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Two polynomial hashes of each run of codes."""
    out, n = [], len(codes)
    values = codes.astype(_U) + _U(1)
    for base in _BASES:
        if base not in _POWERS or len(_POWERS[base][0]) <= n:
            size = max(1 << 20, n + 1)
            tables = []
            for b in (base, pow(base, -1, 1 << 64)):
                t = np.full(size, b, dtype=_U)
                t[0] = 1
                tables.append(np.cumprod(t, dtype=_U))
            _POWERS[base] = tuple(tables)
        up, down = _POWERS[base]
        sums = np.empty(n + 1, dtype=_U)
        sums[0] = 0
        np.cumsum(values * up[:n], out=sums[1:])
        h = (sums[ends] - sums[starts]) * down[starts]
        h = (h ^ (h >> _U(29)) ^ (ends - starts).astype(_U)) * _U(0xD6E8FEB86659FD93)
        out.append(h ^ (h >> _U(32)))
    return out[0], out[1]


def _cut(codes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Where the pre-tokens of lower-case Latin text start and end."""
    kind = _KIND[codes]
    edge = np.empty(len(kind) + 1, dtype=bool)
    edge[0] = edge[-1] = True
    np.not_equal(kind[1:], kind[:-1], out=edge[1:-1])
    edge[:-1] |= kind == NUMBER  # each number is one of its own
    at = np.flatnonzero(edge)
    starts, ends = at[:-1], at[1:]
    keep = kind[starts] != BLANK
    starts, ends = starts[keep], ends[keep]
    # A lone apostrophe takes an ending that follows from the letters after it.
    lone = np.flatnonzero((ends[:-1] - starts[:-1] == 1) & (codes[starts[:-1]] == 39) & (starts[1:] == ends[:-1])) if len(starts) else []
    drop = []
    for i in lone:
        after = codes[starts[i + 1] : starts[i + 1] + 2]
        if kind[starts[i + 1]] != LETTER:
            continue
        for e in _ENDINGS:
            if len(e) <= ends[i + 1] - starts[i + 1] and (after[: len(e)] == e).all():
                ends[i] += len(e)
                starts[i + 1] += len(e)
                if starts[i + 1] == ends[i + 1]:
                    drop.append(i + 1)
                break
    if drop:
        starts, ends = np.delete(starts, drop), np.delete(ends, drop)
    return starts, ends


class Book:
    """Pre-tokens by hash, and the ids of each. Entry 0 is the end id alone. New entries go to a short sorted table, which is
    merged into the long one now and then."""

    def __init__(self, end_id: int):
        self.end_id = end_id
        self.clear()

    def clear(self) -> None:
        none = np.empty(0, dtype=_U)
        self.tables = [(none, none, np.empty(0, dtype=np.int64))] * 2  # long, short: key, check, entry
        self.ids = np.array([self.end_id], dtype=np.uint32)
        self.first, self.count = np.zeros(1, dtype=np.int64), np.ones(1, dtype=np.int64)
        self.weight = 0

    def look(self, key: np.ndarray, check: np.ndarray) -> np.ndarray:
        """Entry of each key, or -1."""
        out = np.full(len(key), -1, dtype=np.int64)
        for keys, checks, entries in self.tables:
            if len(keys):
                at = np.minimum(np.searchsorted(keys, key), len(keys) - 1)
                hit = (keys[at] == key) & (checks[at] == check)
                out[hit] = entries[at[hit]]
        return out

    def add(self, key: np.ndarray, check: np.ndarray, ids: np.ndarray, count: np.ndarray) -> np.ndarray:
        """New keys (sorted) with their ids one after the other; their entries."""
        entries = np.arange(len(self.first), len(self.first) + len(key))
        self.first = np.concatenate([self.first, len(self.ids) + np.cumsum(count) - count])
        self.count = np.concatenate([self.count, count])
        self.ids = np.concatenate([self.ids, ids])
        short = [np.concatenate([a, b]) for a, b in zip(self.tables[1], (key, check, entries), strict=True)]
        order = np.argsort(short[0], kind="stable")
        self.tables[1] = tuple(x[order] for x in short)
        if len(order) > 100_000:
            whole = [np.concatenate([a, b]) for a, b in zip(*self.tables, strict=True)]
            order = np.argsort(whole[0], kind="stable")
            none = np.empty(0, dtype=_U)
            self.tables = [tuple(x[order] for x in whole), (none, none, np.empty(0, dtype=np.int64))]
        self.weight = 40 * len(self.first) + 4 * len(self.ids)
        return entries

    def spelled(self, entries: np.ndarray) -> np.ndarray:
        """The ids of the entries, one after the other."""
        count = self.count[entries]
        ends = np.cumsum(count)
        return self.ids[np.repeat(self.first[entries] - ends + count, count) + np.arange(ends[-1] if len(ends) else 0)]


def _word_ends(path: str) -> np.ndarray:
    """For each id: is it the last of a pre-token? Its spelling then ends in the vocabulary's mark for that."""
    kept = memo("word ends")
    if path not in kept:
        spec = vocabulary(path)
        mark, spelled = spec["model"].get("end_of_word_suffix"), spec["model"]["vocab"]
        ends = np.zeros(max([*spelled.values(), *[t["id"] for t in spec.get("added_tokens", [])]]) + 1, dtype=bool)
        if mark:
            ends[[i for w, i in spelled.items() if w.endswith(mark)]] = True
        kept[path] = ends
    return kept[path]


def _alone(words: list[str], path: str) -> list[list[int]]:
    return [e.ids for e in load(path).encode_batch_fast(words, add_special_tokens=False)]


def _encoded(words: list[str], path: str) -> tuple[np.ndarray, np.ndarray]:
    """Ids of pre-tokens and the number of each one's. The library encodes many as one text with blanks between them; the
    vocabulary marks where each ends. Should their number not agree, each is encoded alone."""
    ids, counts = [], []
    for at in range(0, len(words), TOGETHER):
        part = words[at : at + TOGETHER]
        (whole,) = load(path).encode_batch_fast([" ".join(part)], add_special_tokens=False)
        got = np.array(whole.ids, dtype=np.uint32)
        stops = np.flatnonzero(_word_ends(path)[got]) + 1
        if len(stops) != len(part) or stops[-1] != len(got):
            single = _alone(part, path)
            got, stops = np.array([i for s in single for i in s], dtype=np.uint32), np.cumsum([len(s) for s in single])
        ids.append(got)
        counts.append(np.diff(stops, prepend=0))
    return np.concatenate(ids), np.concatenate(counts)


def _latin(texts: list[str], path: str, book: Book) -> tuple[np.ndarray, np.ndarray]:
    """Ids with end ids of Latin texts, one after the other, and the number of each text's."""
    lower = "\n".join(texts).lower()
    codes = np.frombuffer(lower.encode("utf-16-le"), dtype=np.uint16)
    starts, ends = _cut(codes)
    if len(starts) and (ends - starts).max() >= LONG:
        raise ArithmeticError("a pre-token too long for its hash")  # the caller goes word by word
    key, check = _hashes(codes, starts, ends)
    distinct, place, back = np.unique(key, return_index=True, return_inverse=True)
    if not (check[place][back] == check).all():
        raise ArithmeticError("two pre-tokens with one hash")
    if book.weight > BOOK_BYTES:
        book.clear()
    entry = book.look(distinct, check[place])
    new = np.flatnonzero(entry < 0)
    if len(new):
        spots = place[new]
        words = [lower[a:b] for a, b in zip(starts[spots].tolist(), ends[spots].tolist(), strict=True)]
        entry[new] = book.add(distinct[new], check[place][new], *_encoded(words, path))
    every = entry[back]
    # The end id of each text after its pre-tokens.
    stops = np.cumsum([len(t) + 1 for t in texts])
    until = np.searchsorted(starts, stops)
    every = np.insert(every, until, 0)
    sizes = np.concatenate([[0], np.cumsum(book.count[every])])
    return book.spelled(every), np.diff(sizes[until + np.arange(1, len(texts) + 1)], prepend=0)


#: str.split() and Python's \s count these as blanks, the vocabulary's pattern doesn't: they have ids.
_SEPARATORS = "\x1c\x1d\x1e\x1f"
_WORD = re.compile(r"[\S\x1c-\x1f]+")


def words_of(text: str) -> list[str]:
    """Pieces between the vocabulary's blanks."""
    return _WORD.findall(text) if any(c in text for c in _SEPARATORS) else text.split()


def _by_words(texts: list[str], path: str, end_id: int) -> tuple[np.ndarray, np.ndarray]:
    """The same for texts of any kind: each distinct word goes to the library once and is remembered."""
    split = [words_of(t) for t in texts]
    known = memo(f"ids:{path}", MEMO_BYTES)
    fresh = [w for w in set().union(*split) if w not in known]
    packed = [np.array(i, dtype="<u4").tobytes() for i in _alone(fresh, path)] if fresh else []
    known.learn(zip(fresh, packed, strict=True), sum(map(len, fresh)) + sum(map(len, packed)) + ENTRY * len(fresh))
    end = struct.pack("<I", end_id)
    whole = [b"".join([*map(known.__getitem__, words), end]) for words in split]
    return np.frombuffer(b"".join(whole), dtype="<u4"), np.array([len(w) // 4 for w in whole], dtype=np.int64)


_WIDE = re.compile(f"[İ{chr(TOP)}-\U0010ffff]")


def _plain(text: str, special) -> bool:
    return not special.inside(text) and (text.isascii() or not _WIDE.search(text))


def encode_texts(texts: list[str], path: str, end_id: int) -> tuple[np.ndarray, np.ndarray]:
    """Ids of the texts, the end id after each, one after the other, and the number of each text's."""
    special = specials(path)
    kept = memo("word books")
    book = kept.setdefault((path, end_id), Book(end_id))
    out, counts = [], []
    for at, stop in slices(texts, 1_000_000):
        part = texts[at:stop]
        plain = [_plain(t, special) for t in part]
        edges = [0, *[i for i in range(1, len(part)) if plain[i] != plain[i - 1]], len(part)]
        for a, b in zip(edges, edges[1:]):  # runs of texts of one kind, in order
            try:
                ids, count = _latin(part[a:b], path, book) if plain[a] else _by_words(part[a:b], path, end_id)
            except ArithmeticError:
                ids, count = _by_words(part[a:b], path, end_id)
            out.append(ids)
            counts.append(count)
    if not out:
        return np.empty(0, dtype=np.uint32), np.empty(0, dtype=np.int64)
    return np.concatenate(out), np.concatenate(counts)
