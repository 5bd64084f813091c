"""Operators on documents against brute force, with nulls, empty and long texts, ties and clashing columns."""

import hashlib
import itertools
import random
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F

_tokenizer_assets = pytest.importorskip("formsearch._tokenizer_assets")
from tokenizers import Tokenizer  # noqa: E402

from formsearch.llm import bpe_automaton, contain, licenses, neardup, sharding, substring, textvec, tokens, toxicity, wavelet, wordbook  # noqa: E402
from formsearch.llm.components import components  # noqa: E402
from formsearch.llm.runtime import Stage  # noqa: E402
from formsearch.llm.runtime import table as corpus_pipeline_table  # noqa: E402

SCHEMA = "doc_id long, text string, lang string, key long, n int, score double, component_id string, n_chars int"


def _texts():
    rng = random.Random(5)
    words = [f"w{i}" for i in range(400)]
    base = [rng.choice(words) for _ in range(120)]
    near = list(base)
    near[60] = "changed"
    other = [rng.choice(words) for _ in range(90)]
    inside = other[:40] + base[10:70] + other[40:]
    long = " ".join(rng.choice(words) for _ in range(30_000))
    return [None, "", "   \n", "one", "two words", "Two WORDS", " ".join(base), " ".join(near), " ".join(base).upper(), "\t".join(base), " ".join(inside), long,
            "déjà <|endoftext|> vu  \n\n x", "日本語 テキスト", "a" * 3000, "it's we'll 12 345 ½", " ".join(other), " ".join(other)]


@pytest.fixture(scope="module")
def docs(spark):
    texts = _texts()
    rows = [(i, t, "en", 7, 1, 0.5, "x", 3) for i, t in enumerate(texts)]
    rows += [(3, "one", "en", 7, 1, 0.5, "x", 3), (None, "two words", None, None, None, None, None, None), (6, texts[6], "en", 7, 1, 0.5, "x", 3)]
    return spark.createDataFrame(rows, SCHEMA).repartition(3)


def _rows(df):
    return sorted((tuple(r) for r in df.collect()), key=repr)


def test_word_hashes_agree_with_split():
    rng = random.Random(1)
    for _ in range(200):
        t = "".join(rng.choice("ab \n\t\x0bé日") for _ in range(rng.randint(0, 60))).encode()
        assert len(textvec.words_of(t)) == len(t.split())
    big = b"word " * 500_000 + b"x" * (3 << 20)
    h = textvec.words_of(big)
    assert len(h) == 500_001 and len(set(h.tolist())) == 2
    assert (textvec.sliding(np.arange(20, dtype=np.uint64), 7, np.minimum) == np.arange(14)).all()


def test_token_counts(spark, docs):
    path = _tokenizer_assets.path("byte_bpe_50k.json")
    own = Tokenizer.from_file(path)
    want = sorted(((r.doc_id, len((r.text or "").encode()), len(own.encode(r.text or "", add_special_tokens=False).ids)) for r in docs.collect()), key=repr)
    got = tokens.token_counts(docs, path)
    assert _rows(got.drop("over_limit")) == want
    assert got.where((F.col("n_tokens") > 512) != F.col("over_limit")).isEmpty()
    assert tokens.token_counts(docs.limit(0), path).isEmpty()


def test_automaton_round_trip(spark, docs):
    path = _tokenizer_assets.path("byte_bpe_50k.json")
    own = Tokenizer.from_file(path)
    want = []
    for r in docs.collect():
        ids = own.encode(r.text or "", add_special_tokens=False).ids
        back = own.decode(ids, skip_special_tokens=False)
        want.append((r.doc_id, len(ids), hashlib.sha256(",".join(map(str, ids)).encode()).hexdigest(), hashlib.sha256(back.encode()).hexdigest()))
    assert _rows(bpe_automaton.encode_digests(docs, path)) == sorted(want, key=repr)
    both = bpe_automaton.encode_decode(docs, path).where("text IS NOT NULL AND decoded <> text")
    assert both.isEmpty()


def _ids(texts, path):
    ids, ends = bpe_automaton.encode_texts(texts, path)
    assert bpe_automaton.decode_texts(ids, ends, path) == texts
    return [ids[a:b].tolist() for a, b in zip(ends, ends[1:])]


ODD = "abeinrst .'\n 1é日🙂\t\x00\x1c\x1d\x1e\x1f\x85\xa0\u1680\u2003\u3000²½ªµ×÷İıßɐ\u0301ǅK\uff21ⅧΣς٣\u200b\ufeff\u180e|<>"


def test_automaton_on_random_strings():
    path = _tokenizer_assets.path("byte_bpe_50k.json")
    own, rng = Tokenizer.from_file(path), random.Random(3)
    texts = ["".join(rng.choice(ODD) for _ in range(rng.randint(0, 50))) for _ in range(2500)]
    texts += ["".join(chr(rng.choice([rng.randrange(0x250), rng.randrange(0xD800)])) for _ in range(30)) for _ in range(500)]
    want = [own.encode(t, add_special_tokens=False).ids for t in texts]
    assert _ids(texts, path) == want
    assert tokens.count_tokens(texts, path).tolist() == [len(w) for w in want]


def test_many_special_strings_in_one_text():
    path = _tokenizer_assets.path("byte_bpe_50k.json")
    own = Tokenizer.from_file(path)
    texts = ["<|endoftext|>" * 10_000, "a<|endoftext|> b<|endoftext|><|endoftext", "<|endoftext|>"]
    want = [own.encode(t, add_special_tokens=False).ids for t in texts]
    assert _ids(texts, path) == want and tokens.count_tokens(texts, path).tolist() == [len(w) for w in want]


def test_gadgets_leave_one_path_for_each_string():
    """On a toy vocabulary: of all ways to spell a string in tokens, the automaton accepts one, that of merging in order."""
    spelled = [b"a", b"b", b"c", b"ab", b"aa", b"abc", b"bc", b"aaa", b"cab"]
    merges = [(0, 1, 3), (0, 0, 4), (3, 2, 5), (1, 2, 6), (4, 0, 7), (2, 3, 8)]
    machine = bpe_automaton.Gadgets(len(spelled), [0, 1, 2])
    for order, (u, v, uv) in enumerate(merges):
        machine.apply(order, u, v, uv)
    table = bpe_automaton.ByteTable(machine, dict(enumerate(spelled)))

    def paths(text, state=0):
        if not text:
            return [[]]
        live = [t for t in range(len(spelled)) if machine.live[t] and text.startswith(spelled[t]) and machine.arc(state, t)]
        return [[t, *rest] for t in live for rest in paths(text[len(spelled[t]) :], machine.to[t])]

    for n in range(1, 8):
        for letters in itertools.product(range(3), repeat=n):
            want = list(letters)
            for u, v, uv in merges:
                i = 0
                while i < len(want) - 1:
                    if (want[i], want[i + 1]) == (u, v):
                        want[i : i + 2] = [uv]
                    i += 1
            text = b"".join(spelled[i] for i in letters)
            assert paths(text) == [want] and table.encode(text) == want
    small = bpe_automaton.ByteTable(machine, dict(enumerate(spelled)), limit=3)  # begins anew all the time
    assert small.encode(b"aabcabcaab") == table.encode(b"aabcabcaab") == small.encode(b"aabcabcaab")


def test_jump_sharding(spark, docs):
    out = sharding.assign_shards(docs, 5).collect()
    assert len(out) == docs.count()
    by = {}
    for r in out:
        by.setdefault(r.shard, []).append(r.slot)
        assert r.grown_shard in (r.shard, 5)
    assert all(sorted(s) == list(range(len(s))) for s in by.values())
    sizes = {(r.doc_id, r.size, r.text_crc32) for r in out}
    assert sizes == {(r.doc_id, len((r.text or "").encode()) + 16, zlib.crc32((r.text or "").encode())) for r in docs.collect()}
    keys = np.arange(20_000, dtype=np.uint64)
    before, after = sharding.jump_hash(keys, 40), sharding.jump_hash(keys, 41)
    assert set(after[before != after]) == {40} and 300 < (before != after).sum() < 700
    assert sharding.assign_shards(docs.limit(0), 5).isEmpty()


def test_licenses(spark):
    mit = licenses.KNOWN["MIT"]
    rows = [(1, "Copyright (c) 2020 Someone\n" + mit.upper().replace("SUBLICENSE", "sub-licence")), (2, "Licensed under CC BY-NC 4.0!"), (3, mit + " more"), (4, None), (5, ""), (1, mit)]
    got = licenses.scan(spark.createDataFrame(rows, "doc_id long, text string"), licenses.known_licenses(spark)).collect()
    assert sorted((r.doc_id, r.license_id) for r in got if r.license_id) == [(1, "MIT"), (1, "MIT"), (2, "CC-BY-NC-4.0-notice")]
    assert {r.doc_id for r in got if r.canon_sha256 is None} == {4, 5} and len(got) == 6


def test_licenses_of_odd_tables(spark):
    mit = licenses.KNOWN["MIT"]
    rows = [(1, mit, "x", "y"), (1, mit, "x", "y"), (2, mit + " " + "more words " * 200_000, None, None), (None, mit.lower(), "z", "z")]
    odd = spark.createDataFrame(rows, "doc_id long, text string, canon_sha256 string, license_id string")
    got = licenses.scan(odd, licenses.all_licenses(spark))
    assert sorted(((r.doc_id, r.license_id) for r in got.collect()), key=str) == [(1, "MIT"), (1, "MIT"), (2, None), (None, "MIT")]
    assert licenses.scan(odd.limit(0), licenses.all_licenses(spark)).isEmpty()
    assert licenses.scan(odd, licenses.all_licenses(spark).limit(0)).where("license_id IS NOT NULL").isEmpty()


def test_full_license_files(spark):
    files = {n: licenses.pkgutil.get_data("formsearch.llm", f"license_texts/{n}.txt").decode() for n in licenses.FILES}
    rows = [(i, n, files[n]) for i, n in enumerate(licenses.FILES)]
    rows += [(100 + i, n, " ".join(files[n].split("\n\n", 1)[1].split())) for i, n in enumerate(("Apache-2.0", "MPL-2.0"))]
    for at, (name, title) in enumerate([("MIT", "MIT License"), ("MIT", "The MIT License (MIT)"), ("ISC", "ISC License"), ("BSD-3-Clause", "BSD 3-Clause License"), ("BSD-2-Clause", "")]):
        body = licenses.KNOWN.get(name) or files[name].split("\n\n", 1)[1]
        rows.append((200 + at, name, f"{title}\n\nCopyright (c) 2020 X\nAll rights reserved.\n\n{body}\n"))
    rows.append((300, "Apache-2.0", files["Apache-2.0"].split("APPENDIX")[0]))
    rows.append((301, None, files["GPL-3.0"] + "and more"))
    got = licenses.scan(spark.createDataFrame(rows, "doc_id long, want string, text string").drop("want"), licenses.all_licenses(spark)).collect()
    assert {r.doc_id: r.license_id for r in got} == {i: w for i, w, _ in rows}


def _brute_near(rows, k, percent):
    sets = []
    for _, text in rows:
        w = ("" if text is None else "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in text)).encode().split()
        sets.append({tuple(w[i : i + k]) for i in range(len(w) - k + 1)} if len(w) >= k else ({tuple(w)} if w else set()))
    comp = list(range(len(rows)))
    for i in range(len(rows)):
        for j in range(i):
            s = len(sets[i] & sets[j])
            if sets[i] and sets[j] and 100 * s >= percent * len(sets[i] | sets[j]):
                a, b = comp[i], comp[j]
                comp = [min(a, b) if c in (a, b) else c for c in comp]
    return [(rows[i][0], len(sets[i]), rows[comp[i]][0]) for i in range(len(rows))]


def test_near_duplicates(spark):
    rng = random.Random(9)
    words = [f"v{i}" for i in range(300)]
    texts = _texts()[:12]
    seed = [rng.choice(words) for _ in range(80)]
    for _ in range(60):  # a chain of edits: many links near the threshold, several components
        seed = list(seed)
        seed[rng.randrange(80)] = rng.choice(words)
        texts.append(" ".join(seed))
    for _ in range(40):
        x = [rng.choice(words) for _ in range(60)]
        texts += [" ".join(x), " ".join(x[: rng.randint(50, 60)])]
    rows = list(enumerate(texts))
    df = spark.createDataFrame(rows, "doc_id long, text string").withColumns({"n": F.lit(1), "node": F.lit("x"), "component": F.lit(2)})
    for k, percent in ((3, 85), (5, 80)):
        got = neardup.near_duplicates(df, k=k, percent=percent)
        want = _brute_near(rows, k, percent)
        assert _rows(got.drop("kept")) == sorted(want, key=repr)
        assert got.where("kept <> (doc_id = component_id)").isEmpty()
    assert neardup.near_duplicates(df.limit(0)).isEmpty()


def test_near_duplicates_with_null_and_repeated_ids(spark, docs):
    got = {}
    for r in neardup.near_duplicates(docs, k=3, percent=85).collect():
        got.setdefault(r.doc_id, []).append(r)
    assert got[None][0].component_id is None and got[None][0].kept
    assert len(got[6]) == 2 and got[8][0].component_id == 6 and got[9][0].component_id == 6
    assert got[5][0].component_id == 4 and got[0][0].n_shingles == 0
    assert len(neardup.one_of_each(docs, k=3, percent=85).columns) == len(docs.columns)


def test_pipeline_keeps_one_whole_text_of_each_group(spark):
    import corpus_pipeline

    rng = random.Random(11)
    a, b, c, d, e, f, g = [[f"{p}{rng.randrange(500)}" for _ in range(80)] for p in "abcdefg"]
    near = [*b[:40], "changed", *b[41:]]
    rows = [(1, a), (1, a), (2, b), (None, b), (None, near), (None, c), (None, c), (4, d), (4, e), (5, f), (6, f), (6, f), (8, d), (7, g), (9, ["few"]), (9, ["few"])]
    rows = [(i, " ".join(w), "en") for i, w in rows] + [(10, None, "en"), (None, "", "en"), (10, None, "en"), (None, " \n", "en")]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string").repartition(3)
    comp = [c for _, _, c in _brute_near([(i, t) for i, (_, t, _) in enumerate(rows)], 5, 80)]
    groups = {}
    for (i, t, lang), at in zip(rows, comp, strict=True):
        groups.setdefault(at, []).append((i is None, i, t, lang))
    want = [min(g, key=lambda r: (r[0], r[1] or 0))[1:] for g in groups.values()]
    one = corpus_pipeline.drop_near_duplicates(spark, docs, "")
    assert _rows(one) == sorted(want, key=repr) and one.columns == docs.columns
    assert _rows(corpus_pipeline.cut_repeated_passages(spark, one, "")) == sorted(want, key=repr)


def test_sketch_fills_and_estimates():
    rng = np.random.default_rng(2)
    a = np.unique(rng.integers(0, 2**63, 900).astype(np.uint64))
    b = np.concatenate([a[:800], np.unique(rng.integers(0, 2**63, 100).astype(np.uint64))])
    same = [(neardup.sketch(a ^ np.uint64(s * 77)) == neardup.sketch(b ^ np.uint64(s * 77))).mean() for s in range(20)]
    assert abs(np.mean(same) - 0.8) < 0.04
    assert len(set(neardup.sketch(a[:1]).tolist())) == 128


def test_components(spark):
    rng = random.Random(4)
    edges = [(rng.randrange(300), rng.randrange(300)) for _ in range(220)] + [(1000 + i, 1001 + i) for i in range(60)]
    root = {}

    def find(x):
        while root.setdefault(x, x) != x:
            x = root[x]
        return x

    for a, b in edges:
        x, y = find(a), find(b)
        root[max(x, y)] = min(x, y)
    got = components(spark.createDataFrame(edges, "a long, b long"), Stage(spark, "t"))
    want = {n: find(n) for a, b in edges if a != b for n in (a, b)}
    assert {r.node: r.component for r in got.collect()} == want


def _brute_cut(rows, width):
    seen, split = {}, []
    for r, (_, text) in enumerate(rows):
        w = ("" if text is None else text).encode().split()
        split.append(w)
        for i in range(len(w) - width + 1):
            seen.setdefault(tuple(w[i : i + width]), []).append((r, i))
    gone = [set() for _ in rows]
    for places in seen.values():
        if len(places) > 1:
            for r, i in places:
                gone[r].update(range(i, i + width))
    out = []
    for (doc, _), w, g in zip(rows, split, gone, strict=True):
        out.append((doc, len(w), len(g), hashlib.sha256(b" ".join(x for i, x in enumerate(w) if i not in g)).hexdigest()))
    return sorted(out, key=repr)


@pytest.mark.parametrize("width", [35, 5])
def test_substring_dedup(spark, docs, width):
    rows = [(r.doc_id, r.text) for r in docs.collect()]
    assert _rows(substring.substring_dedup(docs, width=width)) == _brute_cut(rows, width)


def test_substring_self_repeats(spark):
    rng = random.Random(8)
    rows = [(i, " ".join(rng.choice("abc") for _ in range(rng.randint(0, 60)))) for i in range(80)] + [(99, "x " * 100)]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    assert _rows(substring.substring_dedup(df, width=6, batches=3)) == _brute_cut(rows, 6)
    assert substring.substring_dedup(df.limit(0), width=6).isEmpty()


def test_index_is_incremental(spark):
    a = " ".join(f"a{i}" for i in range(60))
    b = " ".join(f"b{i}" for i in range(60))
    index = substring.FingerprintIndex(spark, width=35)
    first = substring._keys(spark.createDataFrame([(a,)], "text string"))
    second = substring._keys(spark.createDataFrame([(b + " " + a,)], "text string"))
    third = substring._keys(spark.createDataFrame([(b,)], "text string"))
    assert index.append(first).isEmpty()
    assert not index.append(second).isEmpty() and len(index.runs) == 2
    assert not index.append(third).isEmpty() and len(index.runs) == 1
    assert index.repeated().count() >= 2
    index.append(first)  # the second run
    plan = index.runs[0].join(index.runs[1].hint("merge"), "fp", "full")._jdf.queryExecution().executedPlan().toString()
    assert "Bucketed: true" in plan and "Exchange" not in plan
    index.clear()


def test_a_batch_is_judged_against_the_history(spark):
    rng = random.Random(12)
    passage = [f"p{rng.randrange(900)}" for _ in range(40)]
    old = [[f"o{rng.randrange(900)}" for _ in range(70)] for _ in range(6)]
    old[2][10:10] = passage
    new = [[f"n{rng.randrange(900)}" for _ in range(70)] for _ in range(5)]
    new[1][5:5] = passage
    new[3] = list(old[4])
    history, batch = (spark.createDataFrame([(i, " ".join(w)) for i, w in enumerate(x)] + [(None, None)], "doc_id long, text string") for x in (old, new))
    index = substring.FingerprintIndex(spark, width=35)
    index.append(substring._keys(history))
    got = substring.repeats_of_batch(batch, history, index)
    named = batch.where("text IS NOT NULL").select("doc_id", substring.text_key(F.col("text")).alias("key"))
    found = {r.doc_id: sorted(r.starts) for r in got.join(named, "key").collect()}
    assert found == {1: [*range(5, 11)], 3: [*range(36)]}
    fresh = spark.createDataFrame([(1, "nothing new " * 40)], "doc_id long, text string")
    other = substring.FingerprintIndex(spark, width=35)
    assert substring.repeats_of_batch(spark.createDataFrame([(1, " ".join(old[0]))], "doc_id long, text string"), fresh.limit(0), other).isEmpty()


def _thue_morse(n, a, b):
    return "".join(b if bin(i).count("1") % 2 else a for i in range(n))


def test_words_that_a_polynomial_takes_for_one(spark):
    x, y = _thue_morse(2048, "a", "b"), _thue_morse(2048, "b", "a")
    assert textvec.words_of(x.encode())[0] != textvec.words_of(y.encode())[0]
    rows = [(1, " ".join([x] * 3 + [f"w{i}" for i in range(40)])), (2, " ".join([y] * 3 + [f"w{i}" for i in range(40)]))]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    assert _rows(substring.substring_dedup(df, width=35)) == _brute_cut(rows, 35)
    assert _rows(neardup.near_duplicates(df, k=3, percent=85).drop("kept")) == sorted(_brute_near(rows, 3, 85), key=repr)


def test_cut_passages_keep_columns(spark, docs):
    out = substring.without_repeats(docs, width=35)
    assert out.columns == docs.columns and out.count() == docs.count()
    rows = {r.doc_id: r for r in out.collect()}
    assert rows[0].text is None and rows[3].text == "one" and rows[16].text == ""
    assert rows[7].text == "changed" and rows[7].n_chars == 7
    assert substring.without_repeats(docs.limit(0), width=35).isEmpty()


def test_stages_hand_on_columns_of_any_name(spark, docs):
    import corpus_pipeline

    names = ["key", "starts", "copies", "score", "text_key", "node", "component_id", "_key", "model_score", "cut_starts", "ids"]
    named = docs.select("doc_id", "text", *[F.concat(F.lit(c + " of "), F.coalesce(F.col("doc_id").cast("string"), F.lit("none"))).alias(c) for c in names])
    marks = spark.createDataFrame([(3, 1), (4, 0)], "doc_id long, toxic int")
    tests = spark.createDataFrame([(1, "no such words at all here")], "item_id long, text string").withColumn("key", F.lit(1))
    corpus_pipeline.table = lambda spark, sf_dir, name: marks if name == "labels" else tests  # these two are all the stages read
    try:
        for name, step in corpus_pipeline.STAGES:
            out = step(spark, named, "")
            own = [c for c in names if c != "ids" or name != "tokens"]
            assert set(named.columns) <= set(out.columns) and out.count() > 10
            for r in out.collect():
                assert all(r[c] == f"{c} of {'none' if r.doc_id is None else r.doc_id}" for c in own), name
            none = step(spark, named.limit(0), "")
            assert none.isEmpty() and none.columns == out.columns
    finally:
        corpus_pipeline.table = corpus_pipeline_table


def test_nothing_is_rejected_without_evidence(spark, docs):
    marks = spark.createDataFrame([(3, 1), (4, 0)], "doc_id long, toxic int")
    assert toxicity.clean(docs, marks).count() == docs.count()


def test_containment(spark):
    rng = random.Random(6)
    words = [f"t{i}" for i in range(2000)]
    items = [(i, " ".join(rng.choice(words) for _ in range(rng.choice([2, 5, 6, 8, 20, 35, 60])))) for i in range(60)] + [(60, None), (61, "")]
    rows = []
    for d in range(150):
        body = [rng.choice(words) for _ in range(rng.choice([3, 50, 500, 8000]))]
        if d % 2:
            item = items[rng.randrange(60)][1].upper().split()
            if d % 4 == 1 and len(item) > 25:
                item[rng.randrange(len(item))] = "changed"
            body[len(body) // 2 : len(body) // 2] = item
        rows.append((d, ", ".join(body)))
    rows += [(200, None), (201, "")]

    def shingles(text, k):
        w = (text or "").lower().replace(",", " ").split()
        return {tuple(w[i : i + k]) for i in range(len(w) - k + 1)}

    want = []
    for i, t in items:
        k = min(5, len((t or "").split()))
        s = shingles(t, k) if k else set()
        for d, body in rows:
            got = len(s & shingles(body, k)) if s else 0
            if s and 100 * got >= 80 * len(s):
                want.append((d, i, got, len(s)))
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    bench = spark.createDataFrame(items, "item_id long, text string")
    assert len(want) > 50 and _rows(contain.contaminated(docs, bench)) == sorted(want, key=repr)
    assert _rows(contain.contaminated(docs, bench, block_shingles=50)) == sorted(want, key=repr)
    clean = contain.decontaminated(docs, bench)
    assert {r.doc_id for r in clean.collect()} == {d for d, _ in rows} - {w[0] for w in want}
    assert contain.contaminated(docs, bench.limit(0)).isEmpty() and contain.contaminated(docs.limit(0), bench).isEmpty()
    # Blanks, quotes and dashes beyond ASCII part words; repeated rows and clashing columns do no harm.
    item = "the quick brown fox jumps over eight lazy dogs tonight"
    hidden = "said \u201cThe\xa0quick\u2003brown\u2014fox\u2026jumps\u2009over eight, lazy-dogs \u2018tonight\u2019\u201d he"
    odd = spark.createDataFrame([(1, hidden, "x"), (1, hidden, "x"), (2, "nothing", "y"), (None, None, None)], "doc_id long, text string, item_id string")
    one = spark.createDataFrame([(5, item, 1)], "item_id long, text string, doc_id int")
    assert _rows(contain.contaminated(odd, one)) == [(1, 5, 6, 6)] * 2
    assert _rows(contain.decontaminated(odd, one)) == [(2, "nothing", "y"), (None, None, None)]


def test_wavelet_shards(spark, docs, tmp_path):
    path = _tokenizer_assets.path("word_bpe_49k.json")
    own = Tokenizer.from_file(path)
    rows = sorted(docs.collect(), key=lambda r: (r.doc_id is not None, r.doc_id or 0))
    shards = wavelet.write_shards(docs, path, shard_ids=500)
    got = sorted(wavelet.read_documents(shards).collect(), key=lambda r: r.start)
    at, want = 0, []
    for r in rows:
        ids = np.array(own.encode(r.text or "", add_special_tokens=False).ids + [1], dtype="<u4")
        want.append((r.doc_id, at, len(ids), zlib.crc32(ids.tobytes())))
        at += len(ids)
    assert [tuple(r) for r in got] == want
    assert len(wavelet.export(shards, str(tmp_path))) == shards.count()
    assert wavelet.read_documents(wavelet.write_shards(docs.limit(0), path)).isEmpty()


def _word_ids(texts, path):
    ids, counts = wordbook.encode_texts(texts, path, 1)
    return np.split(ids, np.cumsum(counts)[:-1])


def test_wavelet_ids_are_the_library_s():
    path = _tokenizer_assets.path("word_bpe_49k.json")
    own = Tokenizer.from_file(path)
    rng = random.Random(9)
    texts = ["a\x1cb", "\x1e", " \x1d ", "ab\x1f", "<|endoftext|>" * 300 + "a", "x <|EndOfText|> y"]
    texts += ["".join(rng.choice(ODD + "ÀÉé'sSVEvellLL ") for _ in range(rng.randint(0, 40))) for _ in range(3000)]
    texts += ["".join(rng.choice("abst19 .'!\n'éÉµªŸ\xadſ've'RE'll\x00\x1c\xa0") for _ in range(rng.randint(0, 40))) for _ in range(3000)] + ["x" * 600, "'" * 300 + "s", ""]
    want = [e.ids + [1] for e in own.encode_batch(texts, add_special_tokens=False)]
    for t, w, got in zip(texts, want, _word_ids(texts, path), strict=True):
        assert got.tolist() == w, repr(t)


def test_wavelet_matrix_queries():
    rng = np.random.default_rng(3)
    for n, top in ((3000, 50_000), (1, 3), (700_000, 70_000)):
        ids = rng.integers(0, top, n)
        ids[::7] = 2
        body = wavelet.WaveletMatrix.build(ids, np.array([1]), np.array([n])).dumps()
        m = wavelet.WaveletMatrix.loads(body)
        for at in rng.integers(0, n, 60):
            assert m.access(int(at)) == ids[at] and m.rank(2, int(at)) == (ids[:at] == 2).sum()
        where = np.flatnonzero(ids == 2)
        assert [m.select(2, i) for i in (0, len(where) // 2, len(where) - 1, len(where), -1)] == [where[0], where[len(where) // 2], where[-1], -1, -1]
        some = int(ids[n // 2])
        assert [m.select(some, i) for i in range(3)] == [*np.flatnonzero(ids == some)[:3].tolist(), -1, -1, -1][:3]
        assert m.rank(1 << 30, n) == 0 and m.rank(-1, n) == 0 and m.select(1 << 30, 0) == -1
        assert (m.ids() == ids).all()
    one = wavelet.WaveletMatrix.loads(body)
    assert one.access(123_456) == ids[123_456] and one.bytes_read < len(body) * 0.9


def test_near_duplicates_in_blocks(spark, monkeypatch):
    """Small limits send buckets of a few members through blocks of several chunks."""
    monkeypatch.setattr(neardup, "SMALL", 2)
    monkeypatch.setattr(neardup, "BLOCK", 1_500)
    rng = random.Random(3)
    words = [f"z{i}" for i in range(500)]
    base = [rng.choice(words) for _ in range(150)]
    rows = []
    for i in range(70):  # copies with few to many edits: some linked, some not
        copy = list(base)
        for _ in range(rng.randint(0, 14)):
            copy[rng.randrange(150)] = rng.choice(words)
        rows.append((i, " ".join(copy)))
    df = spark.createDataFrame(rows, "doc_id long, text string")
    want = _brute_near(rows, 3, 85)
    assert 3 < len({c for _, _, c in want}) < 60
    assert _rows(neardup.near_duplicates(df, k=3, percent=85).drop("kept")) == sorted(want, key=repr)


def test_pipeline_against_brute_force(spark, sf):
    """All stages but the first, whose classifier is taken as it is, by plain Python on the smallest table."""
    import corpus_pipeline
    import regex

    path = _tokenizer_assets.path("byte_bpe_50k.json")
    own, docs = Tokenizer.from_file(path), corpus_pipeline.table(spark, sf, "documents")
    kept = [(r.doc_id, r.text) for r in corpus_pipeline.drop_toxic(spark, docs, sf).orderBy("doc_id").collect()]
    assert 0 < len(kept) <= docs.count()
    kept = [row for row, (i, _, c) in zip(kept, _brute_near(kept, 5, 80), strict=True) if i == c]
    cut, seen = [], {}
    for r, (_, t) in enumerate(kept):
        w = (t or "").encode().split()
        for i in range(len(w) - 49):
            seen.setdefault(tuple(w[i : i + 50]), []).append((r, i))
    gone = [set() for _ in kept]
    for places in seen.values():
        for r, i in places if len(places) > 1 else []:
            gone[r].update(range(i, i + 50))
    for (d, t), g in zip(kept, gone, strict=True):
        cut.append((d, b" ".join(x for i, x in enumerate((t or "").encode().split()) if i not in g).decode() if g else t))

    def shingles(text, k):
        w = regex.findall(r"[\p{L}\p{N}]+", (text or "").lower())
        return {tuple(w[i : i + k]) for i in range(len(w) - k + 1)}, len(w)

    items = [r.text for r in corpus_pipeline.table(spark, sf, "benchmark").collect()]
    want = []
    for d, t in cut:
        hit = False
        for item in items:
            k = min(5, shingles(item, 1)[1])
            s = shingles(item, k)[0] if k else set()
            hit = hit or bool(s) and 100 * len(s & shingles(t, k)[0]) >= 80 * len(s)
        if not hit:
            want.append((d, t, own.encode(t or "", add_special_tokens=False).ids))
    got = corpus_pipeline.run(spark, sf)
    assert set(docs.columns) <= set(got.columns) and len(want) > 50
    assert _rows(got.select("doc_id", "text", "ids")) == sorted(want, key=repr)
    assert got.where("text IS NOT NULL AND decoded <> text OR n_tokens <> size(ids)").isEmpty()
