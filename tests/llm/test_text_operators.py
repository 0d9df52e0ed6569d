"""Small fixtures with nulls, empty texts, ties, repeated rows and clashing columns, against plain versions."""

from __future__ import annotations

import hashlib
import math
import re
import zlib
from collections import Counter
from itertools import combinations

import numpy as np
from kcds import _tokenizer_assets
import pytest
import tiktoken

from kcds.llm import bag_minhash, byte_bpe, exact_dedup, fair_mix, pitman_yor, repeated_bytes, robust_quality

ROWS = [
    (1, "one two three four five six", "en", "a"), (2, "one two three four five six", "en", "b"), (3, None, None, None), (4, "", "de", "a"), (5, "é ü 東京 🙂 a b", "de", None),
    (6, "w " * 3000, "en", "a"), (7, "x" * 30000, "en", "a"), (1, "one two three four five six", "en", "a"), (None, "alone", "en", "a"), (8, "Don't  stop\n\n\tnow 123 4567!?", "en", "b"),
]
SCHEMA = "doc_id long, text string, lang string, source string, kept boolean, size long, key string, part int"


@pytest.fixture(scope="module")
def docs(spark):
    return spark.createDataFrame([(*r, True, 1, "k", 0) for r in ROWS], SCHEMA)


@pytest.fixture(scope="module")
def none(spark):
    return spark.createDataFrame([], SCHEMA)


def test_exact_dedup(docs, none):
    for keep, pick in (("min", min), ("max", max)):
        got = exact_dedup.exact_dedup(docs, keep=keep).collect()
        assert len(got) == len(ROWS)
        groups = {}
        for i, t, *_ in ROWS:
            groups.setdefault(t or "", []).append(i)
        by_sha = {hashlib.sha256(t.encode()).hexdigest(): ids for t, ids in groups.items()}
        for r in got:
            ids = by_sha[r.text_sha256]
            best = pick((i for i in ids if i is not None), default=None)
            assert (r.keep_id, r.group_size, r.kept) == (best, len(ids), r.doc_id == best)
    assert exact_dedup.exact_dedup(none).count() == 0
    assert exact_dedup.drop_exact_copies(docs).columns == docs.columns


def test_fair_mix(spark, docs, none):
    rows = [(i, "w " * (i % 37 + 1), f"s{i % 5}" if i % 11 else None) for i in range(600)] + [(600 + i, "w " * 5, "tiny") for i in range(2)]
    df = spark.createDataFrame(rows, "doc_id long, text string, source string")
    got = fair_mix.fair_mix(df).collect()
    again = {r.doc_id: r.taken for r in fair_mix.fair_mix(df.repartition(7)).collect()}
    assert {r.doc_id: r.taken for r in got} == again
    source = {i: s for i, _, s in rows}
    sizes, taken, target = Counter(), Counter(), {}
    for r in got:
        assert r.taken % max(1, r.size) == 0 and r.taken <= 3 * r.size
        sizes[source[r.doc_id]] += r.size
        taken[source[r.doc_id]] += r.taken
        target[source[r.doc_id]] = r.target
    order = sorted((s for s in sizes if s is not None)) + [None]
    weight = {s: (5, 2, 1)[i % 3] for i, s in enumerate(order)}
    want, budget, open_ = {}, sum(sizes.values()), set(order)
    while True:
        share = {s: budget * weight[s] / sum(weight[x] for x in open_) for s in open_}
        full = [s for s in open_ if share[s] > 3 * sizes[s]]
        if not full:
            want |= share
            break
        for s in full:
            want[s] = 3 * sizes[s]
            budget -= want[s]
            open_.remove(s)
    for s in order:
        assert math.isclose(target[s], want[s], rel_tol=1e-9) and abs(taken[s] - want[s]) <= 3 * 38
    assert sum(taken.values()) <= sum(sizes.values())
    assert fair_mix.fair_mix(none).count() == 0 and len(fair_mix.fair_mix(docs).collect()) == len(ROWS)


def test_byte_bpe(docs, none):
    path = _tokenizer_assets.path("byte_bpe_multi_50k.tiktoken")
    ranks = byte_bpe.read_ranks(path)
    plain = tiktoken.Encoding("plain", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})
    got = byte_bpe.encode_documents(docs, path, _tokenizer_assets.PATTERN, with_ids=True).collect()
    want = Counter()
    for i, t, *_ in ROWS:
        ids = np.array(plain.encode_ordinary(t or ""), "<u4").tobytes()
        want[(i, len(ids) // 4, hashlib.sha256(ids).hexdigest(), hashlib.sha256((t or "").encode()).hexdigest())] += 1
    assert Counter(tuple(r)[:4] for r in got) == want
    assert byte_bpe.encode_documents(none, path, _tokenizer_assets.PATTERN).count() == 0
    table = byte_bpe.PerfectHash(ranks)
    assert all(table.get(k) == v for k, v in ranks.items()) and table.get(b"never a token of it") is None
    assert len(set(table.ids)) == table.n


def plain_counts(text):
    words = re.findall(r"[^\x20\x09-\x0D]+", text)
    grams = Counter(zip(words, words[1:], words[2:]))
    covered = {i + j for i in range(len(words) - 2) if grams[tuple(words[i : i + 3])] > 1 for j in range(3)}
    lines, seen, dup = text.split("\n"), set(), 0
    for line in lines:
        if re.search(r"[^\x20\x09-\x0D]", line):
            dup += line in seen
            seen.add(line)
    return len(words), sum(map(len, words)), len(re.findall(r"[#*$%&|<>]", text)), dup, len(covered)


def test_quality_counts_and_verdicts(spark, docs, none):
    got = robust_quality.judge_quality(docs).collect()
    assert Counter(tuple(r)[:6] for r in got) == Counter((i, *plain_counts(t or "")) for i, t, *_ in ROWS)
    rng = np.random.default_rng(0)
    vocab = ["".join(rng.choice(list("abcdefgh"), rng.integers(2, 9))) for _ in range(400)]
    rows = []
    for i in range(300):
        words = [str(w) for w in rng.choice(vocab, 120)]
        if i % 15 == 0:
            words = [w + "###" for w in words]
        rows.append((i, " ".join(words) + ("\nsame line here" * (i % 3)), "en", f"s{i % 2}"))
    judged = {r.doc_id: r for r in robust_quality.judge_quality(spark.createDataFrame(rows, "doc_id long, text string, lang string, source string")).collect()}
    assert all(judged[i].kept == (i % 15 != 0) and not judged[i].base_failed for i in range(300))
    assert robust_quality.judge_quality(none).count() == 0


def test_near_duplicates(spark, docs, none):
    rng = np.random.default_rng(1)
    base = [f"w{x}" for x in rng.integers(0, 900, 120)]
    texts = {}
    for i in range(90):
        w = list(base)
        for _ in range(int(rng.integers(0, 8))):
            w[int(rng.integers(len(w)))] = f"v{rng.integers(50)}"
        texts[i] = " ".join(w)
    texts |= {500: "a a a a a a a a a", 501: "a a a a a a a a", 502: "", 503: None, 504: "x y", 505: "x y", 506: "x z"}
    got = {r.doc_id: r.class_id for r in bag_minhash.near_duplicates(spark.createDataFrame(list(texts.items()), "doc_id long, text string")).collect()}
    shingle = bag_minhash.Shingler()
    bags, parent = {i: shingle(t or "") for i, t in texts.items()}, {i: i for i in texts}

    def find(u):
        while parent[u] != u:
            u = parent[u]
        return u

    for a, b in combinations(sorted(texts), 2):
        same = (texts[a] or "") == (texts[b] or "")
        if same or (len(bags[a][0]) and len(bags[b][0]) and bag_minhash.overlap(bags[a], bags[b]) >= 0.8):
            u, v = sorted((find(a), find(b)))
            parent[v] = u
    assert got == {i: find(i) for i in texts}
    assert len(bag_minhash.near_duplicates(docs).collect()) == len(ROWS)
    assert bag_minhash.near_duplicates(none).count() == 0


def test_signatures_are_unbiased():
    rng = np.random.default_rng(2)
    a = {int(x): int(c) for x, c in zip(rng.integers(0, 2**62, 200), rng.integers(1, 9, 200))}
    b = {k: max(1, c + int(rng.integers(-3, 4))) for k, c in a.items() if rng.random() < 0.9}
    bags = [(np.array(sorted(d), np.uint64), np.array([d[k] for k in sorted(d)], np.int64)) for d in (a, b)]
    s = bag_minhash.signatures(bags, 8192)
    assert abs((s[0] == s[1]).mean() - bag_minhash.overlap(*bags)) < 0.02


def test_repeated_bytes(spark, docs, none):
    rng = np.random.default_rng(3)
    base = "".join(rng.choice(list("abcdé "), 2000))
    rows = []
    for i in range(60):
        t = ""
        while len(t) < rng.integers(10, 500):
            at = int(rng.integers(0, 1900))
            t += base[at : at + int(rng.integers(5, 120))] if rng.random() < 0.7 else "".join(rng.choice(list("xyz"), 30))
        rows.append((int(i * 7 % 100), t))
    rows += [(2000, None), (2001, ""), (2002, "a" * 49), (2003, "a" * 50), (2004, "a" * 200)]
    first = {}
    for i, t in sorted(rows, key=lambda r: r[0]):
        raw = (t or "").encode()
        for p in range(len(raw) - 49):
            first.setdefault(raw[p : p + 50], i)
    got = {r.doc_id: r for r in repeated_bytes.remove_repeats(spark.createDataFrame(rows, "doc_id long, text string"), parts=3).collect()}
    for i, t in rows:
        raw = (t or "").encode()
        gone = np.zeros(len(raw), bool)
        for p in range(len(raw) - 49):
            if first[raw[p : p + 50]] < i:
                gone[p : p + 50] = True
        kept = bytes(np.frombuffer(raw, np.uint8)[~gone])
        spans = int(np.count_nonzero(np.diff(np.concatenate([[0], gone.astype(int)])) == 1))
        assert tuple(got[i])[1:5] == (len(raw), int(gone.sum()), spans, hashlib.sha256(kept).hexdigest())
    assert len(repeated_bytes.remove_repeats(docs).collect()) == len(ROWS) and repeated_bytes.remove_repeats(none).count() == 0


def test_pitman_yor(spark, docs, none):
    rng = np.random.default_rng(4)
    words = [f"w{i}" for i in range(300)]
    weights = 1 / np.arange(1, 301)
    rows = [(i, " ".join(rng.choice(words, 60, p=weights / weights.sum())) + (f" rare{i}" if i % 3 == 0 else "")) for i in range(400)]
    got = pitman_yor.score_documents(spark.createDataFrame(rows, "doc_id long, text string")).collect()
    out = lambda i: zlib.crc32(str(i).encode()) % 7 == 2
    tokens = {i: [*t.split(), ("end",)] for i, t in rows}
    c = Counter(w for i, t in tokens.items() if not out(i) for w in t)
    n, v = sum(c.values()), len(c)
    for r in got:
        t = tokens[r.doc_id]
        assert (r.held_out, r.n_tokens, r.n_known, r.train_tokens) == (out(r.doc_id), len(t), sum(c[w] > 0 for w in t), n)
        assert math.isclose(r.base_score, sum(math.log10((c[w] + 1) / (n + v + 1)) for w in t), rel_tol=1e-9)
    unseen = [r for r in got if r.held_out]
    assert sum(r.score for r in unseen) > sum(r.base_score for r in unseen)
    assert len(pitman_yor.score_documents(docs).collect()) == len(ROWS) and pitman_yor.score_documents(none).count() == 0
