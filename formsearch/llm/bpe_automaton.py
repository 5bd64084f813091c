"""BPE as a deterministic automaton, built by one gadget a merge.

The automaton reads tokens. It starts as one state with an arc for each byte, all leading back to it. The gadget of
merge (u, v) looks at the state q to which the arcs u lead. If q has an arc v, then u v is a path that must go:

* the arcs u lead to a copy of q without the arc v from now on;
* whatever state has an arc u gets an arc uv, which leads where v led from q.

After the last gadget the automaton accepts one path of tokens for each byte string, its encoding. All arcs
with one label lead to one state, so a state is a copy of an older one, less one arc, made at a known merge: four
numbers, and `Gadgets.arc` answers whether a state has an arc by walking back through the copies.

Encoding reads bytes. `ByteTable` spells each arc as a path of bytes (a trie of all arcs) and makes the result
deterministic: a table state is the set of (token state, place in the trie) that some reading of the bytes so far
has come to. Exactly one of these readings ends with a whole token after each byte; that token is the table entry's
label. So a word is one table step a byte, forwards and without going back, and then its labels read from the end:
the last label is its last token, the label at that token's start the one before. Entries are worked out when a
word first needs them, and the table is begun anew when it holds `limit` of them. Decoding emits the arcs' bytes.
"""

from __future__ import annotations

from collections.abc import Iterator
from hashlib import sha256


import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, IntegerType, StringType, StructField, StructType

from .pretokens import Specials, byte_letters, vocabulary
from .runtime import ENTRY, Memo, memo, pick, serve
from .tokens import slices

MEMO_BYTES = 96 << 20
#: For whole rows with ids and decoded texts, which need more memory besides.
ROWS_MEMO_BYTES = 64 << 20


class Gadgets:
    """The automaton over tokens. State 0 is the start; `to[t]` is where all arcs t lead, `live[t]` whether there are any."""

    def __init__(self, tokens: int, bytes_: list[int]):
        self.to = [0] * tokens
        self.live = [False] * tokens
        for t in bytes_:
            self.live[t] = True
        # Of each state: the one it copies, the arc it lacks, the merge that made it. Of each token: its merge, its left half.
        self.copied, self.without, self.since = [0], [-1], [-1]
        self.merged_at, self.left = [-1] * tokens, [-1] * tokens

    def arc(self, state: int, token: int) -> bool:
        """Does the state have an arc with this label?"""
        while state:
            # A label newer than the state came to it if its left half was an arc of the state.
            while self.merged_at[token] >= self.since[state]:
                token = self.left[token]
            if token == self.without[state]:
                return False
            state = self.copied[state]
        return True

    def apply(self, order: int, u: int, v: int, uv: int) -> None:
        """The gadget of one merge; nothing happens if no path u v is left to merge."""
        if not (self.live[u] and self.live[v] and self.arc(self.to[u], v)):
            return
        if self.merged_at[uv] >= 0:
            raise ValueError("a token made by two merges is not supported")
        self.merged_at[uv], self.left[uv], self.live[uv] = order, u, True
        self.to[uv] = self.to[v]
        self.copied.append(self.to[u])
        self.without.append(v)
        self.since.append(order)
        self.to[u] = len(self.copied) - 1


class ByteTable:
    """The deterministic table over bytes, filled as far as words have needed it."""

    def __init__(self, machine: Gadgets, label: dict[int, bytes], limit: int = 400_000):
        self.machine, self.limit = machine, limit
        self.children: list[dict[int, int]] = [{}]
        self.ends: list[int] = [-1]
        for t, spelled in label.items():
            if machine.live[t]:
                node = 0
                for b in spelled:
                    below = self.children[node].get(b)
                    if below is None:
                        below = self.children[node][b] = len(self.children)
                        self.children.append({})
                        self.ends.append(-1)
                    node = below
                self.ends[node] = t
        self.size = [len(label.get(t, b"")) for t in range(len(machine.to))]
        self.clear()

    def clear(self) -> None:
        self.states: list[tuple] = [((0, 0),)]
        self.number = {self.states[0]: 0}
        self.steps: dict[int, tuple[int, int]] = {}

    def _fill(self, state: int, byte: int) -> tuple[int, int]:
        """Work out the entry of a state and a byte: the next state, and the token that ends here."""
        machine, after, label = self.machine, [], -1
        for at, node in self.states[state]:
            below = self.children[node].get(byte)
            if below is None:
                continue
            if self.children[below]:
                after.append((at, below))
            token = self.ends[below]
            if token >= 0 and machine.arc(at, token):
                label = token
        after.append((machine.to[label], 0))
        key = tuple(after)
        entry = self.steps[state << 8 | byte] = (self.number.setdefault(key, len(self.states)), label)
        if entry[0] == len(self.states):
            self.states.append(key)
        return entry

    def encode(self, word: bytes) -> list[int]:
        if len(self.steps) > self.limit:
            self.clear()
        steps, state, labels = self.steps, 0, []
        for byte in word:
            entry = steps.get(state << 8 | byte)
            if entry is None:
                entry = self._fill(state, byte)
            state, label = entry
            labels.append(label)
        path, at, size = [], len(word), self.size
        while at:
            label = labels[at - 1]
            path.append(label)
            at -= size[label]
        path.reverse()
        return path


class Automaton:
    """A byte-level BPE vocabulary, compiled. encode(text) -> ids, decode(ids) -> bytes."""

    def __init__(self, path: str):
        spec = vocabulary(path)
        letters, model = byte_letters(), spec["model"]
        self.special = Specials(spec)
        self.label = {i: bytes(letters[c] for c in token) for token, i in model["vocab"].items() if token not in self.special.ids}
        number = {spelled: i for i, spelled in self.label.items()}
        self.machine = Gadgets(max(self.label) + 1, [number[bytes([b])] for b in range(256)])
        for order, merge in enumerate(model["merges"]):
            u, v = (bytes(letters[c] for c in half) for half in (merge if isinstance(merge, list) else merge.split(" ")))
            self.machine.apply(order, number[u], number[v], number[u + v])
        self.table = ByteTable(self.machine, self.label)
        for content, i in self.special.ids.items():
            self.label[i] = content.encode()

    def word(self, word: str) -> list[int]:
        """Ids of one pre-token or special string."""
        own = self.special.ids.get(word)
        return self.table.encode(word.encode("utf-8", "surrogatepass")) if own is None else [own]

    def encode(self, text: str) -> list[int]:
        return [i for w in self.special.pre_tokens(text) for i in self.word(w)]

    def decode(self, ids) -> bytes:
        return b"".join(map(self.label.__getitem__, ids))


def automaton(path: str) -> Automaton:
    kept = memo("automata")
    if path not in kept:
        kept[path] = Automaton(path)
    return kept[path]


def _learned(words: set[str], known: Memo, machine: Automaton, value) -> None:
    """Encode the words that aren't known yet; value(word, ids) is what is remembered of each."""
    fresh = list(words.difference(known))
    found = [value(w, machine.word(w)) for w in fresh]
    known.learn(zip(fresh, found, strict=True), sum(len(w) for w in fresh) + 3 * sum(map(len, found)) + ENTRY * len(fresh))


def _as_text(machine: Automaton):
    """Ids of a word as text; with the bytes they decode to, where these aren't the word's own."""

    def value(word: str, ids: list[int]):
        text, back = ",".join(map(str, ids)), machine.decode(ids)
        return text if back == word.encode("utf-8", "surrogatepass") else (text, back)

    return value


def digests(texts: list[str], path: str) -> list[tuple[int, str, str]]:
    """(token count, sha256 of the decimal ids joined by commas, sha256 of the decoded text) of each text."""
    out, machine = [], automaton(path)
    value = _as_text(machine)
    for at, stop in slices(texts):
        parts = [machine.special.pre_tokens(t) for t in texts[at:stop]]
        known = memo(f"id texts:{path}", MEMO_BYTES)
        _learned(set().union(*parts), known, machine, value)
        for text, words in zip(texts[at:stop], parts, strict=True):
            got = list(map(known.__getitem__, words))
            if tuple in set(map(type, got)):
                text = b"".join([g[1] if type(g) is tuple else w.encode("utf-8", "surrogatepass") for g, w in zip(got, words, strict=True)]).decode("utf-8", "replace")
                got = [g[0] if type(g) is tuple else g for g in got]
            ids = ",".join(got)
            out.append((ids.count(",") + 1 if ids else 0, sha256(ids.encode()).hexdigest(), sha256(text.encode()).hexdigest()))
    return out


def encode_digests(docs: DataFrame, tokenizer_path: str, *, key: str = "doc_id", text: str = "text") -> DataFrame:
    """doc_id, n_tokens, ids_sha256, decoded_sha256 of each row. Null and empty texts have no ids and the sha256 of
    nothing. Repeated rows stay, other columns are ignored, very long texts are walked pre-token by pre-token, an empty
    table gives an empty result."""
    narrow = pick(docs, key, text).select(F.col(key).cast("long").alias("doc_id"), F.coalesce(F.col(text).cast("string"), F.lit("")).alias("text"))

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        serve("tokens")
        for b in batches:
            n, ids, text = zip(*digests(list(b["text"]), tokenizer_path), strict=True) if len(b) else ((), (), ())
            yield pd.DataFrame({"doc_id": b["doc_id"], "n_tokens": n, "ids_sha256": ids, "decoded_sha256": text})

    return narrow.mapInPandas(run, "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string")


def encode_texts(texts: list[str], path: str) -> tuple[np.ndarray, np.ndarray]:
    """All ids of the texts, one after the other, and the places where each text's begin (with the end of the last)."""
    machine, known = automaton(path), memo(f"id bytes:{path}", ROWS_MEMO_BYTES)
    parts = [machine.special.pre_tokens(t) for t in texts]
    _learned(set().union(*parts), known, machine, lambda w, ids: np.array(ids, dtype="<i4").tobytes())
    packed = [b"".join(map(known.__getitem__, words)) for words in parts]
    ends = np.cumsum([0, *[len(p) // 4 for p in packed]])
    return np.frombuffer(b"".join(packed), dtype="<i4"), ends


def decode_texts(ids: np.ndarray, ends: np.ndarray, path: str) -> list[str]:
    """The text of each run of ids."""
    label = automaton(path).label
    spelled = list(map(label.__getitem__, ids.tolist()))
    return [b"".join(spelled[s:e]).decode("utf-8", "replace") for s, e in zip(ends[:-1], ends[1:], strict=True)]


def encode_decode(docs: DataFrame, tokenizer_path: str) -> DataFrame:
    """The columns of docs plus ids (array<int>), n_tokens and the text decoded from the ids; null and empty texts give no
    ids and an empty text. Columns of docs called ids, n_tokens or decoded give way to these. Rows come back one for one."""
    kept = [c for c in docs.columns if c not in ("ids", "n_tokens", "decoded")]

    narrow = docs.select(*[F.col(f"`{c}`") for c in kept])
    place = kept.index("text")

    def both(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        serve("tokens")
        for b in batches:
            texts = [t or "" for t in b.column(place).cast(pa.string()).to_pylist()]
            for at, stop in slices(texts, 1_000_000):  # ids of few texts at a time
                ids, ends = encode_texts(texts[at:stop], tokenizer_path)
                lists = pa.ListArray.from_arrays(pa.array(ends, pa.int32()), pa.array(ids, pa.int32()))
                part = b.slice(at, stop - at)
                yield pa.RecordBatch.from_arrays([*part.columns, lists, pa.array(decode_texts(ids, ends, tokenizer_path), pa.string())], names=[*kept, "ids", "decoded"])

    schema = StructType([*narrow.schema.fields, StructField("ids", ArrayType(IntegerType())), StructField("decoded", StringType())])
    out = narrow.mapInArrow(both, schema)
    return out.select(*[F.col(f"`{c}`") for c in kept], "ids", F.size("ids").cast("long").alias("n_tokens"), "decoded")
