"""Each operator against a brute-force version on small tables: nulls, empty and long texts, ties, repeated rows, empty tables, clashing names."""

import collections
import hashlib
import math
import random
import re
import zlib

import numpy as np
import pytest
import xxhash

from chainrelay.llm import decontaminate, licences, lines, mixing, pii, simhash, substrings, topk, toxicity, warc

CLASH = "1 AS id;2 AS h;3 AS d;4 AS line;5 AS w;6 AS copies;7 AS _t"


def words_of(rng, n, vocabulary=400):
    return " ".join(f"w{rng.randrange(vocabulary)}" for _ in range(n))


def rows(df, *names):
    return sorted((tuple(r[n] for n in names) for r in df.collect()), key=repr)


# ---- 2
def brute_substrings(texts):
    ws = [(t or "").encode().split() for t in texts]
    seen = collections.Counter(tuple(w[i : i + 35]) for w in ws for i in range(len(w) - 34))
    out = []
    for w in ws:
        gone = {p for i in range(len(w) - 34) if seen[tuple(w[i : i + 35])] > 1 for p in range(i, i + 35)}
        kept = b" ".join(x for p, x in enumerate(w) if p not in gone)
        out.append((len(w), len(gone), hashlib.sha256(kept).hexdigest()))
    return out


def test_substrings(docs):
    rng = random.Random(2)
    a, b = words_of(rng, 120), words_of(rng, 60)
    texts = [a, a, f"{words_of(rng, 40)} {b} {words_of(rng, 50)}", f"{b[:200]} x {b}", f"q {b} z", None, "", "one", "the " * 90, b.upper(), " ".join(a.split()[:34]), a.replace(" ", "\t\n"), "é " * 50]
    got = substrings.repeats_removed(docs(*texts, extra="1 AS _d;2 AS marks;3 AS copies")).orderBy("doc_id").collect()
    assert [(r.n_words, r.n_removed, r.kept_sha256) for r in got] == brute_substrings(texts)
    assert substrings.repeats_removed(docs()).count() == 0


def test_word_hashes():
    """Equal words have equal hashes wherever they stand, others have others: short, long, with zero bytes, of any alignment."""
    rng, of_word, of_hash = random.Random(22), {}, {}
    for _ in range(1500):
        texts = ["".join(rng.choice(("a", "a", "b", "\x00", "é", " ", "\t", "\n", "\x0b", "\x1c", "z" * rng.randrange(90))) for _ in range(rng.randrange(60))).encode() for _ in range(rng.randrange(5))]
        hashes, bounds = substrings.chunk_words(texts)
        words = [re.findall(rb"[^\x20\x09-\x0D]+", t) for t in texts]
        assert np.diff(bounds).tolist() == [len(w) for w in words]
        for w, h in zip([x for ws in words for x in ws], hashes.tolist(), strict=True):
            assert of_word.setdefault(w, h) == h and of_hash.setdefault(h, w) == w
    assert max(map(len, of_word)) > substrings.LONG > 8


# ---- 3
def brute_lines(texts):
    seen, out = [], {}
    for d, t in texts:
        out[d] = []
        for i, x in enumerate((t or "").split("\n")):
            w = frozenset(x.encode().split())
            if w:
                if any(9 * len(w & s) >= 4 * (len(w) + len(s)) for s in seen):
                    out[d].append(i)
                seen.append(w)
    return out


def test_lines(docs):
    rng = random.Random(3)
    base = [words_of(rng, rng.randrange(1, 40), 60) for _ in range(30)]

    def near(x):
        w = x.split()
        w[rng.randrange(len(w))] = "new"
        return " ".join(w)

    texts = [(d, "\n".join(rng.choice((x, near(x))) for x in rng.sample(base, 6)) + "\n\n") for d in range(25)] + [(30, None), (31, ""), (32, "a b c d\na b c d e\nA b"), (33, "\n".join(["same line here"] * 50))]
    got = lines.lines_removed(docs(*texts, extra=CLASH)).orderBy("doc_id").collect()
    want = brute_lines(texts)
    for r, (d, t) in zip(got, texts, strict=True):
        assert r.text == (t if t is None else "\n".join(x for i, x in enumerate(t.split("\n")) if i not in want[d]))
    assert lines.lines_removed(docs()).count() == 0
    twice = lines.lines_removed(docs((1, "a b c d e f"), (1, "a b c d e f"), (None, "a b c d e f"))).collect()
    assert sorted(r.text for r in twice) == ["", "a b c d e f", "a b c d e f"]


def test_lines_in_groups_of_near_copies(docs):
    """Groups whose members differ in a word or three, of short and long lines, with every key hot."""
    rng = random.Random(33)
    texts = []
    for g in range(12):
        base = [f"g{g % 5}w{i}" for i in range((4, 6, 9, 20, 40, 90)[g % 6])]
        for _ in range(14):
            w = list(base)
            for _ in range(rng.randrange(0, 1 + len(w) // 8)):
                w[rng.randrange(len(w))] = f"x{rng.randrange(30)}"
            texts.append(" ".join(w))
    rng.shuffle(texts)
    texts = list(enumerate(texts)) + [(500, " ".join(f"z{i}" for i in range(5000))), (501, " ".join(f"z{i}" for i in range(600, 5300))), (502, " ".join(f"z{i}" for i in range(2000)))]
    want = brute_lines(texts)
    for hot, sampled in ((lines.HOT, lines.SAMPLED), (3, 1)):
        sets, _ = lines.removed_sets(docs(*texts), hot, sampled)
        first = {r["first"]["d"] for r in sets.where("near").collect()}
        equal, seen = set(), {}
        for d, t in texts:
            if seen.setdefault(frozenset(t.split()), d) != d:
                equal.add(d)
        assert first == {d for d in want if want[d]} - equal


@pytest.mark.parametrize("probes", [False, True])
def test_line_partners_by_rank(probes):
    """Windows of ranks together give every pair of a key that may be near, in small groups and in large ones."""
    rng = np.random.default_rng(30)
    n, key = rng.integers(4, 14, 400), np.sort(rng.integers(0, 30, 400))
    order = np.lexsort((n, key))
    bits = rng.integers(-(1 << 63), 1 << 63) ^ np.concatenate(([0, 0, 0], 1 << np.arange(8, 64, 14, dtype=np.int64)))
    rows = lines._Rows((key[order] << 24) | (n[order] << 12) | rng.integers(0, 3, 400), *(bits[rng.integers(0, len(bits), 400)] for _ in (0, 1)), rng.permutation(400))
    probe = rng.random(400) < 0.5 if probes else None
    i, j = np.array([(a, b) for a in range(400) for b in range(400) if rows.k[a] >> 24 == rows.k[b] >> 24 and rows.number[b] < rows.number[a]]).T
    i, j, _ = rows.near(i, j)
    want = {(int(a), int(rows.number[b])) for a, b in zip(i, j, strict=True) if probe is None or probe[a]}
    assert len(want) > 100

    def large(low, high):
        for k in np.unique(key):
            at = np.flatnonzero(rows.k >> 24 == k)
            one = lines._Rows(rows.k[at], rows.b0[at], rows.b1[at], rows.number[at])
            for a, b, off, more in lines._big(one, None if probe is None else probe[at], low, high):
                yield at[a], b, off, more

    for run in (lambda low, high: lines._small(rows, np.zeros(400, bool), probe, low, high), large):
        got, low, high = [], 0, 2
        open_ = None
        while low < 400:
            now = [(int(a), int(b), bool(m)) for x in run(low, high) for a, b, _, m in zip(*x, strict=True)]
            assert open_ is None or {a for a, _, _ in now} <= open_  # none but those told to have more
            got += [(a, b) for a, b, _ in now]
            open_ = {a for a, _, m in now if m}
            low, high = high, high + 8
        assert len(got) == len(set(got)) and set(got) == want and not open_


def test_lines_of_texts_that_share_a_doc_id(spark, docs, tmp_path):
    """A line that goes from one text stays in another text of the same doc_id, or of no doc_id."""
    old = "one two three four five"
    texts = [(1, f"{old}\nx y z"), (7, f"p q r\n{old}"), (7, "clean first line\nclean second line\nlast"), (None, f"{old}\nfree"), (None, "other\nwords here"), (None, None), (None, "other\nwords here")]
    want = [texts[0][1], "p q r", texts[2][1], "free", texts[4][1], None, texts[6][1]]
    got = lines.lines_removed(docs(*texts, extra="monotonically_increasing_id() AS at;3 AS d;4 AS t")).collect()
    assert rows(spark.createDataFrame([(r.doc_id, r.text) for r in got], "a long, b string"), "a", "b") == sorted([(d, w) for (d, _), w in zip(texts, want, strict=True)], key=repr)
    docs(*texts).write.parquet(f"file://{tmp_path}/documents.parquet")
    got = lines.op3_lines(spark, f"file://{tmp_path}")
    n = [(1, 2, 0, ""), (7, 2, 1, "1"), (7, 3, 0, ""), (None, 2, 1, "0"), (None, 2, 0, ""), (None, 0, 0, ""), (None, 2, 0, "")]
    assert rows(got, "doc_id", "n_lines", "n_removed", "removed") == sorted(n, key=repr)


# ---- 4
def test_topk(spark):
    rng = np.random.default_rng(4)
    v = [(i, [float(x) for x in rng.integers(-3, 4, 4) / 256]) for i in range(120)] + [(200, None), (201, [float("nan")] * 4), (202, [1.0, None, 0.0, 0.0]), (203, [1.0]), (204, [1.0] * 4), (204, [1.0] * 4)]
    df = spark.createDataFrame(v, "vec_id long, embedding array<double>").selectExpr("*", "1 AS score", "2 AS v", "3 AS d")
    ok = [(i, [int(np.floor(256 * x)) for x in e]) for i, e in v if e and all(x is not None and np.isfinite(x) for x in e)]
    want = []
    for q, e in {(i, tuple(e)) for i, e in ok if i % 10 == 0}:
        best = sorted((-int(np.dot(e, c)), i) for i, c in ok if i != q and len(c) == len(e))[:5]
        want += [(q, k + 1, i, -s) for k, (s, i) in enumerate(best)]
    assert rows(topk.top_products(df, every=10), "query_id", "rank", "vec_id", "score") == sorted(want, key=repr)
    assert topk.top_products(df.limit(0)).count() == 0
    few = df.where("vec_id < 3")
    assert rows(topk.top_products(few, every=2), "query_id", "rank")[:2] == [(0, 1), (0, 2)]


# ---- 5
def brute_fingerprint(text):
    w = (text or "").encode().lower().split()
    g = [b" ".join(w[i : i + 3]) for i in range(max(1, len(w) - 2))] if w else []
    h = [xxhash.xxh64_intdigest(x, 42) for x in g]
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))


def test_simhash(docs):
    rng = random.Random(5)
    base = words_of(rng, 300)
    near = [" ".join(w if rng.random() > 0.004 else "x" for w in base.split()) for _ in range(25)]
    texts = [base, base, *near, None, "", " \t", "one two", "Ünï Ödd Å", "the " * 700, *[words_of(rng, 50) for _ in range(10)]]
    fps = [brute_fingerprint(t) for t in texts]
    root = list(range(len(texts)))

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    for i in range(len(texts)):
        for j in range(i):
            if (fps[i] ^ fps[j]).bit_count() <= 3:
                a, b = sorted((find(i), find(j)))
                root[b] = a
    got = simhash.simhash_components(docs(*texts, extra=CLASH)).orderBy("doc_id").collect()
    assert [r.fp % (1 << 64) for r in got] == fps
    assert [r.component_id for r in got] == [find(i) for i in range(len(texts))]
    kept = simhash.keep_one_of_each(docs(*texts, (None, base), (0, base), extra=CLASH))
    assert sorted(r.doc_id for r in kept.collect()) == sorted({find(i) for i in range(len(texts))}) and "_t" in kept.columns
    assert simhash.simhash_components(docs()).count() == 0


@pytest.mark.parametrize("seed", [0, 1])
def test_bucket_links_find_every_near_pair(seed):
    rng = np.random.default_rng(seed)
    base = rng.integers(0, 1 << 63, 4, dtype=np.uint64)
    flips = [np.uint64(sum(1 << int(b) for b in rng.choice(64, rng.integers(0, 4), replace=False))) for _ in range(120)]
    own = [np.uint64(sum(1 << int(b) for b in rng.choice(16, 3, replace=False)) << 16) for _ in range(30)]
    fp = np.unique(np.array([b ^ f for b in base for f in flips + own], dtype=np.uint64))
    import pyarrow as pa

    out = list(simhash.variants([pa.RecordBatch.from_arrays([pa.array(fp.view(np.int64))], names=["fp"])]))
    bucket = np.concatenate([b.column(0).to_numpy().view(np.uint64) for b in out])
    member = np.concatenate([b.column(1).to_numpy().view(np.uint64) for b in out])
    order = np.argsort(bucket, kind="stable")
    a, b = simhash.bucket_links(bucket[order], member[order])
    root = {int(x): int(x) for x in fp}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for x, y in zip(a.tolist(), b.tolist(), strict=True):
        assert (x ^ y).bit_count() <= 3
        root[max(find(x), find(y))] = min(find(x), find(y))
    for i, x in enumerate(fp.tolist()):
        for y in fp[:i].tolist():
            if (x ^ y).bit_count() <= 3:
                assert find(x) == find(y)


# ---- 6
def test_decontamination(spark, docs):
    split = lambda t: re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", "".join(c.lower() if c.isascii() else c for c in t or ""))
    rng = random.Random(6)
    items = [words_of(rng, 30), words_of(rng, 13), "just four words here", "solo", "", None, "rep " * 40, words_of(rng, 30)]
    texts = [f"{words_of(rng, 20)} {items[0]} {words_of(rng, 9)}", f"A {items[1].upper()}! b", "x JUST four, words-here y", "solo", "SOLO solo", None, "", "rep " * 12, "rep " * 14, " ".join(items[0].split()[3:15]), words_of(rng, 700) + " " + items[7], items[0], items[0]]
    bench = spark.createDataFrame(list(enumerate(items)) + [(None, items[1])], "item_id long, text string")
    want = []
    for d, t in enumerate(texts):
        w, hit, found = split(t), set(), set()
        for i, x in enumerate([*items, items[1]]):
            g = split(x)
            n = min(13, len(g))
            own = {tuple(g[k : k + n]) for k in range(len(g) - n + 1)} if n else set()
            for k in range(len(w) - n + 1):
                if tuple(w[k : k + n]) in own:
                    hit |= set(range(k, k + n))
                    found |= {str(i)} if i < len(items) else set()
        want.append((d, len(w), len(hit), tuple(sorted(found)), len(hit) > 0 and 20 * len(hit) >= len(w)))
    got = [(r.doc_id, r.n_words, r.n_hit, tuple(r["items"] or ()), r.contaminated) for r in decontaminate.judged(docs(*texts).select("doc_id", "text"), bench).orderBy("doc_id").collect()]
    assert got == want
    kept = decontaminate.drop_contaminated(docs(*texts, extra=CLASH), bench)
    assert sorted(r.doc_id for r in kept.collect()) == [w[0] for w in want if not w[4]] and "_t" in kept.columns
    assert decontaminate.judged(docs("a b"), bench.limit(0)).first().contaminated is False and decontaminate.judged(docs(), bench).count() == 0


# ---- 7
def test_warc(spark, tmp_path):
    big = "<p>é</p>" * 40
    pages = [(1, "http://a/1", big), (2, "http://a/\r\n2", big), (0, None, big + "x"), (5, "u", None), (6, "u", ""), (7, "u", "short"), (8, "u", "short"), (None, "u", big), (1, "again", big)]
    df = spark.createDataFrame(pages, "page_id long, url string, html string").selectExpr("*", "1 AS digest", "2 AS path")
    index = warc.write_archives(df, f"file://{tmp_path}/w")
    got = warc.read_records(index)
    want = []
    for i, _, h in pages:
        p = (h or "").encode()
        again = h == big and i != 1
        want.append((i, len(p), hashlib.sha256(p).hexdigest(), "revisit" if again else "response", 1 if again else None))
    assert rows(got, "page_id", "payload_bytes", "payload_digest", "record_type", "refers_to") == sorted(want, key=repr)
    some = warc.read_records(index.where("page_id IN (0, 7)"))
    assert {(r.page_id, bytes(r.payload).decode()) for r in some.collect()} == {(0, big + "x"), (7, "short")}
    assert warc.read_records(warc.write_archives(df.limit(0), f"file://{tmp_path}/e")).count() == 0


# ---- 8
def test_licences(docs):
    sequences = [[1, 2, 1, 2, 3], [2, 3, 4, 1, 2], [5]]
    machine = licences.Automaton(sequences)
    rng = random.Random(8)
    asked = [rng.randrange(1, 7) for _ in range(300)]
    for i, (_, length) in enumerate(machine.statistics(asked)):
        best = max((n for n in range(8) if n <= i + 1 and any(asked[i + 1 - n : i + 1] == s[k : k + n] for s in sequences for k in range(len(s) - n + 1))), default=0)
        assert length == best
    texts = ["Under the MIT License, under the mit license", None, "", "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files to deal in the Software without restriction", "CC BY-NC and Apache License, Version 2.0", "permission granted", "the " * 5000]
    got = licences.scan(docs(*texts, extra=CLASH)).orderBy("doc_id").collect()
    assert [(r.n_words, r.n_base, r.first_word, r.last_word, r.base_labels) for r in got[:3]] == [(8, 2, 0, 4, "mit"), (0, 0, None, None, ""), (0, 0, None, None, "")]
    assert got[3].base_labels == "" and got[3].labels == "mit" and 0.3 <= got[3].score < 1
    assert (got[4].base_labels, got[4].n_base) == ("apache-2,cc-by-nc", 2) and got[5].labels == "" and got[6].score == 0
    assert licences.found_spans(docs(texts[3])).first().label == "mit" and licences.scan(docs()).count() == 0


def test_licences_of_one_family_are_told_apart():
    notice = "This {} is free software; you can redistribute it and/or modify it under the terms of the GNU {} as published by the Free Software Foundation; either version {} of the License, or (at your option) any later version."
    gnu = [("program", "General Public License", "2", "gpl-2"), ("program", "General Public License", "3", "gpl-3"), ("library", "Lesser General Public License", "2.1", "lgpl-2.1"), ("library", "Lesser General Public License", "3", "lgpl-3"), ("program", "Affero General Public License", "3", "agpl-3")]
    texts = {notice.format(*g[:3]): g[3] for g in gnu}
    texts |= {f"This work is licensed under the GNU General Public License version {v}": f"gpl-{v}" for v in "23"}
    cc = [("Attribution", "cc-by"), ("Attribution-ShareAlike", "cc-by-sa"), ("Attribution-NonCommercial", "cc-by-nc"), ("Attribution-NoDerivatives", "cc-by-nd"), ("Attribution-NonCommercial-ShareAlike", "cc-by-nc-sa"), ("Attribution-NonCommercial-NoDerivatives", "cc-by-nc-nd")]
    texts |= {f"This work is licensed under a Creative Commons {name} 4.0 International License": label for name, label in cc}
    texts |= {"To the extent possible under law, the author has waived all copyright and related or neighboring rights to this work.": "cc0"}
    texts |= {"This work is licensed under the terms of our shop": "", "This work is licensed under a private agreement": "", "licensed under the Apache License, Version 1.1": "", "licensed under the Apache License, Version 2.0": "apache-2"}
    assert {t: licences.scanned(t)[5] for t in texts} == texts


# ---- 9
def test_mixing(docs):
    df = docs(*[f"text {i}" for i in range(600)], (None, "no id"), extra="1 AS _s;2 AS n;3 AS rate")
    got = mixing.mixed(df, {"src0": 3.0, "src1": 1.0})
    share = collections.Counter(r.source for r in got.collect())
    assert 1.5 < share["src0"] / share["src1"] < 5 and 450 < sum(share.values()) < 750
    assert rows(got, "doc_id", "copy") == rows(mixing.mixed(df, {"src0": 3.0, "src1": 1.0}), "doc_id", "copy")
    assert {r.source for r in mixing.mixed(df, {"src1": 1.0}).collect()} == {"src1"} and mixing.mixed(docs()).count() == 0
    counts = collections.Counter(collections.Counter(r.doc_id for r in mixing.mixed(df, size=2.0).collect()).values())
    assert counts[2] > 100 and counts[4] > 20  # mean 2: a quarter has two, a tenth four


@pytest.mark.parametrize("rate", [499, 501, 700, 2000, 30000])
def test_mixing_inverts_large_rates(docs, rate):
    """Every document's count is the inverse of the Poisson distribution at its number, whatever the rate."""
    ids = [*range(11), None]
    got = collections.Counter(r.doc_id for r in mixing.mixed(docs(*[(i, "x") for i in ids]), size=float(rate)).select("doc_id").collect())
    for i in ids:
        u = (int(hashlib.md5(f"{mixing.SEED}:{'' if i is None else i}".encode()).hexdigest()[:12], 16) + 0.5) / 2**48
        k, below = 0, math.exp(-rate)
        while below <= u:
            k += 1
            below += math.exp(k * math.log(rate) - rate - math.lgamma(k + 1))
        assert got[i] == k


# ---- 10
PATTERNS = (r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", r"[0-9]([\x20-]?[0-9])+", r"\+[0-9][\x20().0-9-]+[0-9]")


def brute_spans(t):
    digits = lambda x: re.sub("[^0-9]", "", x)
    ok = (lambda x: True, lambda x: all(int(p) <= 255 for p in x.split(".")), lambda x: 14 <= len(digits(x)) <= 19 and pii.luhn(digits(x)), lambda x: 10 <= len(digits(x)) <= 15)
    return sorted((m.start(), k, m.end()) for k, p in enumerate(PATTERNS) for m in re.finditer(p, t) if ok[k](m.group()))


def test_pii_base_spans():
    rng = random.Random(10)
    for _ in range(8000):
        t = "".join(rng.choice("ab149.@@+- ()%é\n") for _ in range(rng.randrange(40)))
        assert pii.base_spans(t) == brute_spans(t)
    assert pii.base_spans("1" * 50_000 + "a" * 50_000 + "@ 4111 1111 1111 1111")[-1][1] == 2


def test_pii_model(docs):
    texts = [f"write to user{i}.x@mail{i % 5}.example.com or +1 ({200 + i}) 555-{1000 + i} from 10.0.{i}.{i + 1} with 4111 1111 1111 1111 now" for i in range(60)] + [None, "", "plain words only", "mail joe.x at mail dot example dot com now", "dated 12.5.2024 and 20240101"]
    got = pii.find(docs(*texts, extra=CLASH)).orderBy("doc_id").collect()
    for r, t in zip(got, texts, strict=True):
        base = brute_spans(t or "")
        assert r.base == pii.text_of(base) and set(r.base.split(",")) <= set(r.spans.split(",")) | {""}
        assert (r.n_email, r.n_ip, r.n_card, r.n_phone) == tuple(sum(k == i for _, k, _ in base) for i in range(4))
    assert got[63].spans.startswith("email:5:") and got[64].spans == "" and got[62].spans == ""
    assert pii.find(docs()).count() == 0


PII_TEXTS = [f"write to user{i}.x@mail{i % 5}.example.com or +1 ({200 + i}) 555-{1000 + i} from 10.0.{i}.{i + 1} with 4111 1111 1111 1111 now" for i in range(60)]


def pii_weights():
    return pii.fitted([w for t in PII_TEXTS for _, w in pii.windows(t)])


def test_pii_spellings_without_other_hints():
    weights = pii_weights()
    for a, d in [(" at ", " dot "), (" [at] ", " [dot] "), ("[at]", "."), (" (at) ", "."), (" at ", "."), (" [at] ", ".")]:
        name = f"jane{a}mail{d}example{d}com"
        text = f"please write to {name} today"
        assert [(16, 16 + len(name))] == [(s, e) for _, part in pii.stretches(text) for _, _, k, s, e in pii.candidates(part)[1] if k == 0]
        if (a, d) in ((" [at] ", "."), (" (at) ", "."), ("[at]", "."), (" at ", " dot ")):
            assert pii.all_spans(text, weights)[1] == [(16, 0, 16 + len(name))], name
    assert list(pii.stretches("look at that at the end. go")) == []
    assert list(pii.stretches("go at at x.com"))[0][1] == "go at at x.com"


def test_pii_dense_and_long_texts_are_not_cut():
    weights = pii_weights()
    long = "christopher.montgomery [at] engineering-dept [dot] example [dot] com"
    text = "x " * 40 + long
    assert pii.all_spans(text, weights)[1] == [(80, 0, 80 + len(long))]
    name = "jane [at] mail [dot] example [dot] com"
    text = "".join(f"{name} , " for _ in range(200))
    assert [(s, e) for s, _, e in pii.all_spans(text, weights)[1]] == [(i * (len(name) + 3), i * (len(name) + 3) + len(name)) for i in range(200)]
    assert pii.all_spans("1" * 50_000 + "a" * 50_000 + " at " + "5 " * 50_000, weights)[0] == []


def test_semi_markov_sums():
    """Probabilities of segments by the two-way sums are those of all segmentations, one by one."""
    import itertools
    import math

    segments = [(0, 2, 0), (1, 3, 1), (2, 4, 0), (3, 4, 2), (0, 1, 1)]
    scored = [(s, 0.3 * i - 0.5) for i, s in enumerate(segments)]
    sets = [c for n in range(6) for c in itertools.combinations(scored, n) if all(a[0][1] <= b[0][0] or b[0][1] <= a[0][0] for a, b in itertools.combinations(c, 2))]
    total = sum(math.exp(sum(s for _, s in c)) for c in sets)
    for (seg, _), p in zip(scored, pii._expectations(4, scored), strict=True):
        assert p == pytest.approx(sum(math.exp(sum(s for _, s in c)) for c in sets if any(x == seg for x, _ in c)) / total)


# ---- 1
def test_toxicity(spark, docs):
    rng = random.Random(1)
    bad = ["zorgle", "blimfet", "krasnok"]
    texts = [words_of(rng, 60) + (f" you {rng.choice(bad)} you {rng.choice(bad)}" if i % 3 == 0 else "") for i in range(700)]
    df = docs(*texts, (None, None), (9000, ""), (9001, "Zorgle BLIMFET you"), extra="1 AS score;2 AS h")
    labels = spark.createDataFrame([(i, 1, int(i % 3 == 0)) for i in range(700)] + [(None, 1, 1), (5, 1, None), (99999, 0, 1)], "doc_id long, quality int, toxic int")
    model = toxicity.trained(df, labels)
    assert {b.encode() for b in bad} <= set(model.lexicon)
    scored = {r.doc_id: r["p"] for r in toxicity.with_score(df, model, "p").collect()}
    out = [i for i in range(700) if zlib.crc32(str(i).encode()) % 5 == 0]
    assert sum((scored[i] >= 0.5) == (i % 3 == 0) for i in out) / len(out) > 0.97
    assert all(0 <= p <= 1 for p in scored.values()) and scored[9001] > scored[9000]
    none = toxicity.trained(df, labels.limit(0))
    assert {r["p"] for r in toxicity.with_score(df, none, "p").collect()} == {0.0} and toxicity.with_score(docs(), model, "p").count() == 0


def test_toxicity_features_of_long_runs_are_linear():
    import time

    older = re.compile(rb"[A-Za-z\x80-\xff]+(?:[0-9@$*!|+_.~^-]+[A-Za-z\x80-\xff]+)+|(?<![A-Za-z\x80-\xff0-9])[0-9@$]+[A-Za-z\x80-\xff]+(?:[0-9@$!]+[A-Za-z\x80-\xff]*)*")
    rng = random.Random(11)
    for _ in range(4000):  # the plain form of the pattern finds the same
        text = "".join(rng.choice("abé01@$!*. ") for _ in range(rng.randrange(25))).encode()
        assert toxicity._MASKED.findall(text) == older.findall(text), text
    for run in (b"a", b"@", b"1", b"!", b"a a ", b"A", b"a."):
        began = time.time()
        toxicity.features(run * (1_000_000 // len(run)), {b"zorgle": 1.0})
        assert time.time() - began < 10, run


def test_isotonic_pools():
    knots, values = toxicity.isotonic(np.array([3.0, 1.0, 2.0, 4.0, 2.0]), np.array([1.0, 0.0, 1.0, 0.0, 0.0]))
    assert list(values) == sorted(values) and knots[0] == 1.0 and values[-1] == pytest.approx(0.5)
