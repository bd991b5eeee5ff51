"""Training-data operators against brute force on small fixtures with nulls, empties, ties, repeats and long texts."""

import collections
import hashlib
import math
import random
import re
import zlib

import numpy as np
import pytest

from mendline.llm import bpe, decontaminate, hmm, html_layout, jaccard_join, licenses, pii, quality, sharding, suffix_dedup

WORDS = "lorem ipsum dolor sit amet consectetur adipiscing elit sed do eiusmod tempor incididunt ut labore et dolore magna aliqua enim".split()


def texts():
    rng = np.random.default_rng(5)
    line = lambda n: " ".join(rng.choice(WORDS, n))
    base, passage = line(120), line(60)
    near = base.split()
    near[50] = "changed"
    out = [None, "", "  \n\t ", "one", base, base, " ".join(near), base + " tail", line(200), passage + "\n" + line(80), line(40) + " " + passage, "a" * 700, "é" * 300 + line(30), line(3000)]
    return out + [line(int(n)) + "." for n in rng.integers(5, 150, 40)]


@pytest.fixture(scope="module")
def docs(spark):
    rows = [(i, t, "en", "extra") for i, t in enumerate(texts())]
    return spark.createDataFrame(rows, "doc_id long, text string, lang string, kept string")


@pytest.fixture(scope="module")
def empty(docs):
    return docs.limit(0)


def split(t):
    return (t or "").encode().lower().split()


def test_bpe_equals_library(docs, empty):
    from mendline import _tokenizer_assets as P
    from tokenizers import Tokenizer

    lib = Tokenizer.from_file(P.path("word_bpe_49k.json"))
    lib.no_truncation()
    lib.no_padding()
    for r in bpe.encode_documents(docs).collect():
        want = lib.encode(r.text or "", add_special_tokens=False).ids
        assert np.frombuffer(r.ids_le, "<u4").tolist() == want and r.decoded == lib.decode(want, skip_special_tokens=False)
    own = bpe.tokenizer(bpe.default_path())
    for t in ["<|startoftext|>a<|endoftext|>B", "ΑΣ ΟΔΟΣ İ", "x\x1cy　z", "é É", "don't we'LL", "ab" * 400, "👍🏽 !!!"]:
        want = lib.encode(t, add_special_tokens=False).ids
        assert np.frombuffer(own.encode(t)[0], "<u4").tolist() == want and own.decode(own.encode(t)[0]) == own.encode(t)[1]
    assert bpe.encode_documents(empty).count() == 0


def test_bpe_unknown_words_are_merged_together(monkeypatch):
    from mendline import _tokenizer_assets as P
    from tokenizers import Tokenizer

    lib = Tokenizer.from_file(P.path("word_bpe_49k.json"))
    lib.no_truncation()
    lib.no_padding()
    rng = random.Random(3)
    rare = [" ".join("".join(rng.choice("abcdeé'.1漢") for _ in range(rng.randint(1, 30))) for _ in range(40)) for _ in range(30)]
    given = [None, "", "<|endoftext|>The<|startoftext|> x\x1cy", "é" * 48 + " " + "z" * 97, *rare]
    want = [lib.encode(t or "", add_special_tokens=False).ids for t in given]
    for stretch, most in ((400_000, 1 << 25), (50, 1 << 25), (50, 4000), (1, 4000)):
        monkeypatch.setattr(bpe, "STRETCH", stretch)
        own = bpe.RankArrayBpe(bpe.default_path())
        own.chunks.most = most
        monkeypatch.setattr(own, "merge", lambda ids, one=own.merge: one(ids) if len(ids) > bpe.LONG_WORD else pytest.fail("a word merged by itself"))
        got = own.encode_many(given)
        assert [np.frombuffer(a, "<u4").tolist() for a, _ in got] == want
        assert [b for _, b in got] == [lib.decode(w, skip_special_tokens=False) for w in want]
        assert own.chunks.held <= most


def test_bpe_cache_keeps_repeated_words(monkeypatch):
    own, seen = bpe.RankArrayBpe(bpe.default_path()), []
    own.chunks.most = 20_000
    monkeypatch.setattr(own, "chunk_results", lambda texts, f=own.chunk_results: seen.extend(texts) or f(texts))
    for i in range(20):
        own.encode_many(["the cat the cat " + " ".join(f"w{i}x{j}" for j in range(50))])
    assert seen.count("the") == seen.count("cat") == 1 and len(seen) == 20 * 50 + 2


def test_hmm_base_and_total_probability(docs, empty):
    rows = {r.doc_id: r for r in hmm.score_documents(docs, states=3, rounds=2).collect()}
    seen = collections.Counter()
    for i, t in enumerate(texts()):
        if zlib.crc32(str(i).encode()) % 5 != 1:
            seen.update(split(t) + [b"\n"])
    n, v = sum(seen.values()), len(seen)
    for i, t in enumerate(texts()):
        toks = split(t) + [b"\n"]
        base = sum(math.log10((seen[w] + 0.5) / (n + 0.5 * (v + 1))) for w in toks)
        r = rows[i]
        assert r.base_score == pytest.approx(base, abs=1e-6) and (r.n_tokens, r.n_known, r.train_tokens) == (len(toks), sum(seen[w] > 0 for w in toks), n)
    assert hmm.score_documents(empty).count() == 0


def test_hmm_forward_equals_enumeration():
    import itertools

    rng = np.random.default_rng(0)
    m = hmm.Model(np.array([0.6, 0.4]), np.array([[0.7, 0.3], [0.2, 0.8]]), rng.dirichlet(np.ones(hmm.CLASSES), 2).T)
    seq = np.array([3, 1, 3, 7])
    total = sum(m.start[p[0]] * m.emit[seq[0], p[0]] * np.prod([m.move[a, b] * m.emit[s, b] for a, b, s in zip(p, p[1:], seq[1:])]) for p in itertools.product(range(2), repeat=4))
    assert hmm.forward_log10(seq, np.array([0]), np.array([4]), m)[0] == pytest.approx(math.log10(total))
    starts, moves, emits = hmm.expected_counts(seq, np.array([0]), np.array([4]), m)
    assert starts.sum() == pytest.approx(1) and moves.sum() == pytest.approx(3) and emits.sum() == pytest.approx(4)


def test_quality_measures(docs, empty):
    for r in quality.judge(docs).collect():
        w = split(r.text)
        wins = collections.Counter(tuple(w[i : i + 8]) for i in range(len(w) - 7))
        covered = {j for i in range(len(w) - 7) if wins[tuple(w[i : i + 8])] > 1 for j in range(i, i + 8)}
        assert (r.n_words, r.n_repeat_words) == (len(w), len(covered)) and r.base_failed == (len(w) < 20 or 100 * len(covered) > 30 * len(w))
        assert not (r.base_failed and r.kept)
    assert quality.judge(empty).count() == 0


def test_quality_line_rules(spark):
    good = "This is a perfectly normal sentence with words in it.\n" + "Another plain sentence follows here, as one would expect of prose."
    cases = {good: True, "Home | About | Contact | Login | Help\n" * 3 + "Menu | A | B | C | D | E | F | G | H": False, "THIS IS ALL SHOUTED TEXT!! BUY NOW!! " * 4: False, "w%%% x### y$$$ z*** " * 8 + ".": False}
    df = spark.createDataFrame([(i, t) for i, t in enumerate(cases)], "doc_id long, text string")
    assert [r.kept for r in quality.judge(df).orderBy("doc_id").collect()] == list(cases.values())


@pytest.mark.parametrize("k,t", [(3, 90), (5, 80), (2, 50)])
def test_jaccard_equals_brute_force(docs, empty, k, t):
    sets = {i: (frozenset(tuple(w[j : j + k]) for j in range(len(w) - k + 1)) if len(w) >= k else frozenset([tuple(w)] if w else [])) for i, w in enumerate(map(split, texts()))}
    parent = {i: i for i in sets}
    find = lambda a: a if parent[a] == a else find(parent[a])
    for a in sets:
        for b in range(a):
            if sets[a] and 100 * len(sets[a] & sets[b]) >= t * len(sets[a] | sets[b]):
                x, y = find(a), find(b)
                parent[max(x, y)] = min(x, y)
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in jaccard_join.jaccard_groups(docs, k, t).collect()}
    assert got == {i: (len(s), find(i)) for i, s in sets.items()}
    assert jaccard_join.jaccard_groups(empty, k, t).count() == 0


def test_jaccard_signatures_meet():
    """Similar sets always share a signature, whatever tokens are frequent."""
    rng = np.random.default_rng(2)
    for _ in range(300):
        n = int(rng.integers(1, 300))
        t = int(rng.choice([80, 90]))
        x = np.unique(rng.integers(0, 1 << 63, n).astype(np.uint64))
        cut = int(len(x) * (100 - t) / 250)
        y = np.unique(np.concatenate([x[rng.permutation(len(x))[cut:]], rng.integers(0, 1 << 63, cut).astype(np.uint64)]))
        inter = len(np.intersect1d(x, y))
        if 100 * inter < t * (len(x) + len(y) - inter) or np.array_equal(x, y):
            continue
        flags = rng.random(1 << jaccard_join.BITS) < rng.choice([0.0, 0.5, 0.95, 1.0])
        (ra, pa_, ma, da), (rb, pb, mb, db) = jaccard_join.signatures(x, flags, t), jaccard_join.signatures(y, flags, t)
        shared = len(np.intersect1d(ra, rb))
        assert len(np.intersect1d(pa_, pb)) or shared > max(da, db, 0) and shared >= max(ma, mb), (n, t, shared)


def test_spaced_seeds(spark, docs):
    passage = "alpha beta gamma delta epsilon zeta eta theta iota kappa lamda mu nu xi omicron pi rho sigma tau upsilon".split()
    swapped = passage.copy()
    swapped[9] = "changed"
    rows = [(0, "x y z " + " ".join(passage) + " q"), (1, "Before. " + ", ".join(swapped) + "!"), (2, "nothing of it here"), (3, None), (4, ""), (5, " ".join(passage[:8]))]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    bench = spark.createDataFrame([(7, " ".join(passage)), (8, None), (9, "too brief")], "item_id long, text string")
    got = {r.doc_id: [(l.item_id, l.n_match, l.n_aligned) for l in r.leaks] for r in decontaminate.mark(df, bench).collect()}
    assert got == {0: [(7, 20, 20)], 1: [(7, 19, 20)], 2: [], 3: [], 4: [], 5: []}
    assert all(not r.leaks for r in decontaminate.mark(df, bench.limit(0)).collect())


def test_sharding_laws(docs, empty):
    placed = sharding.place(sharding.document_sizes(docs), ["doc_id", "text_crc32", "size"], shards=5).collect()
    count = collections.Counter(r.shard for r in placed)
    assert len(placed) == len(texts()) and max(count.values()) - min(count.values()) <= 1
    for s in count:
        assert sorted(r.slot for r in placed if r.shard == s) == list(range(count[s]))
    for r in placed:
        raw = (texts()[r.doc_id] or "").encode()
        assert (r.size, r.text_crc32) == (len(raw) + 1, zlib.crc32(raw))
    assert sharding.place(sharding.document_sizes(empty), ["doc_id"]).count() == 0
    before = {(c, 0): 10 for c in range(0, 1 << 14, 7)}
    for slack, most in ((0.25, 0.35), (0.0, 0.2)):
        a, b = ({(c, i): s for c, lo, hi, s, _ in sharding.walk(before, n, slack) for i in range(lo, hi)} for n in (16, 17))
        assert sum(a[k] != b[k] for k in a) / len(a) < most


@pytest.mark.parametrize("hot", [20_000, 1])
def test_suffix_dedup_equals_brute_force(docs, empty, hot, monkeypatch):
    monkeypatch.setattr(suffix_dedup, "HOT", hot)
    raw = {i: (t or "").encode() for i, t in enumerate(texts())}
    seen = collections.Counter(t[i : i + 200] for t in raw.values() for i in range(len(t) - 199))
    for r in suffix_dedup.remove_repeats(docs).collect():
        t = raw[r.doc_id]
        gone = np.zeros(len(t), bool)
        for i in range(len(t) - 199):
            if seen[t[i : i + 200]] > 1:
                gone[i : i + 200] = True
        assert r.n_bytes == len(t) and [(s.first, s.end) for s in r.spans] == suffix_dedup.runs(gone)
        assert r.kept == bytes(b for b, g in zip(t, gone) if not g)
    assert suffix_dedup.remove_repeats(empty).count() == 0


def test_suffix_array_order():
    rng = np.random.default_rng(1)
    for trial in range(60):
        t = bytes(rng.integers(97, 97 + int(rng.choice([1, 2, 26])), int(rng.integers(1, 300))).astype(np.uint8)) * (1 + trial % 3)
        sa = suffix_dedup.suffix_array(t).tolist()
        assert sorted(sa) == list(range(len(t))) and all(t[a : a + 200] <= t[b : b + 200] for a, b in zip(sa, sa[1:]))


def test_license_scan(spark, docs):
    T = ["Licensed under CC BY-NC 4.0.", "Apache License, Version 2.0 and the Apache License version 2", "GNU General Public License, version 3.", "Under the MIT License; under the mit license", None, "", "mit freundlichen Grüßen", "SPDX-License-Identifier: GPL-2.0-or-later"]
    df = spark.createDataFrame(list(enumerate(T)), "doc_id long, text string")
    got = {r.doc_id: r for r in licenses.scan(df).collect()}
    for i, t in enumerate(T):
        w = re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))
        at = sorted(j for p in licenses.BASE for j in range(len(w)) if w[j : j + len(p.split())] == p.split())
        assert (got[i].n_words, got[i].n_base, got[i].first_word, got[i].last_word) == (len(w), len(at), at[0] if at else None, at[-1] if at else None)
    assert [got[i].labels for i in range(8)] == [["cc-by-nc", "cc-by-nc-4.0"], ["apache-2"], ["gpl-3.0"], ["mit"], [], [], [], ["gpl-2.0-or-later"]]
    assert len(licenses.RULES) >= 200 and licenses.scan(docs.limit(0)).count() == 0


def luhn(s):
    return sum(d if i % 2 == 0 else 2 * d - 9 * (d > 4) for i, d in enumerate(int(c) for c in reversed(s))) % 10 == 0


def test_pii_permutes_within_formats(spark, docs):
    T = ["card 4417744280351547 or 4417-7442-8035-1547", "bad 4417744280351548", None, "", "ip 10.2.3.4, not 999.1.1.1; on 2024-02-29 not 2023-02-30; a.b@x.org +1 (017) 555-7713", "again 4417744280351547 and 10.2.3.4"]
    df = spark.createDataFrame(list(enumerate(T)), "doc_id long, text string")
    got = [r for r in pii.pseudonymize(df).orderBy("doc_id").collect()]
    cards = [p.pseudonym for r in got for p in r.pii if p.kind == "card"]
    assert len(cards) == 3 and cards[0] == cards[2] == cards[1].replace("-", "") and luhn(cards[0]) and cards[0][0] == "4" and cards[0] != "4417744280351547"
    assert got[1].text == T[1] and got[2].text is None and got[3].text == "" and "999.1.1.1" in got[4].text and "2023-02-30" in got[4].text
    assert sorted(p.kind for p in got[4].pii) == ["date", "email", "ip", "phone"] and not any(x in got[4].text for x in ("10.2.3.4", "2024-02-29", "a.b@x", "555-7713"))
    ips = [p.pseudonym for r in got for p in r.pii if p.kind == "ip"]
    assert ips[0] == ips[1] and all(0 <= int(o) < 256 for o in ips[0].split("."))
    plain = docs.where("doc_id > 13")
    assert plain.exceptAll(pii.pseudonymize(plain).select(plain.columns)).count() == 0


def test_pii_feistel_is_a_bijection(spark):
    from pyspark.sql import functions as F

    n = spark.range(1000).select(pii.permuted_digits(F.lpad(F.col("id").cast("string"), 3, F.lit("0")), "key", "t").alias("p"))
    assert n.distinct().count() == 1000 and n.where("length(p) = 3").count() == 1000


def test_html_layout(spark):
    h = "<title>T</title><h1>Head</h1><p>one<p>two <b>bold</b><br>line<ul><li>a<li>b<ul><li>c</ul></ul><table><tr><th>Name<th>V<tr><td>x<td>100</table><div hidden>no</div><p style='display:none'>no</p><script>no</script>&amp;"
    assert html_layout.render(h) == "Head\n\none\n\ntwo bold\nline\n\n- a\n- b\n  - c\n\nName  V\nx     100\n\n&"
    assert html_layout.render(None) == "" and html_layout.render("<div>" * 5000 + "x") == "x" and html_layout.render("<![if x]>a<![endif") == "a"
    df = spark.createDataFrame([(1, h), (2, None)], "page_id long, html string")
    assert [r.text is not None for r in html_layout.extract(df).collect()] == [True, True] and html_layout.extract(df.limit(0)).count() == 0
