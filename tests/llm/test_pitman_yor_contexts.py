"""Every context has a restaurant, however rare its word, and what it holds does not depend on the buckets."""

from __future__ import annotations

import math
from collections import Counter
from pathlib import Path

import numpy as np
import pyarrow as pa
import pytest

from kcds.llm import pitman_yor
from kcds.session import checkpoint_dir


def test_rare_contexts_have_restaurants(spark):
    # no pair but those of the end token occurs twice in 3000 two-word texts; ids that crc32 holds out repeat trained pairs
    ids = [i for i in range(4000) if not pitman_yor.held_out(i)][:3000]
    out = [i for i in range(4000) if pitman_yor.held_out(i)][:200]
    rows = [(i, f"a{k} b{k}") for k, i in enumerate(ids)] + [(i, f"a{k} b{k}") for k, i in enumerate(out)] + [(out[0] + 10**6, "never a0")]
    got = {r.doc_id: r for r in pitman_yor.score_documents(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    again = {r.doc_id: r for r in pitman_yor.score_documents(spark.createDataFrame(rows, "doc_id long, text string"), parts=1).collect()}
    trained = [(i, t) for i, t in rows if not pitman_yor.held_out(i)]
    pairs = Counter(p for _, t in trained for p in zip(["<end>", *t.split()], [*t.split(), "<end>"]))
    assert max(pairs.values()) == 1
    customers, served = Counter(c for c, _ in pairs), Counter(w for _, w in pairs)
    total, ones, twos = len(pairs), sum(v == 1 for v in served.values()), sum(v == 2 for v in served.values())
    d = min(0.95, max(0.05, ones / (ones + 2 * twos)))
    # every pair stands once, so leaving one out asks only how likely its context opens a new table
    fit = {
        (a, e): sum(n * (math.log(a + e * (n - 1)) - math.log(a + n - 1)) for n in customers.values())
        for a in pitman_yor.STRENGTHS for e in pitman_yor.DISCOUNTS
    }
    strength, discount = max(fit, key=lambda x: round(fit[x], 6))
    root = lambda w: (served[w] - d if served[w] else pitman_yor.ROOT_STRENGTH + d * len(served)) / (pitman_yor.ROOT_STRENGTH + total)
    for i, t in rows:
        want = 0.0
        for c, w in zip(["<end>", *t.split()], [*t.split(), "<end>"]):
            n = pairs[c, w]
            want += math.log10((n * (1 - discount) + (strength + discount * customers[c]) * root(w)) / (strength + customers[c]))
        assert math.isclose(got[i].score, want, rel_tol=1e-9) and math.isclose(again[i].score, want, rel_tol=1e-9)


def test_tables_of_a_context_are_those_of_all_buckets(spark):
    words = [f"w{i}" for i in range(40)]
    rows = [(i, " ".join(words[(i * 7 + j * j) % 40] for j in range(60))) for i in range(300)]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    one, many = ({r.doc_id: r.score for r in pitman_yor.score_documents(df, parts=k).collect()} for k in (1, 12))
    assert abs(sum(many.values()) / sum(one.values()) - 1) < 0.01


def exact_law(c, parent, elsewhere, strength, discount):
    """Law of the tables of one dish's customers, by summing over all seatings one customer after another."""
    ways = {1: 1.0}
    for i in range(1, c):
        grown = Counter()
        for t, w in ways.items():
            grown[t] += w * (i - discount * t)
            grown[t + 1] += w
        ways = grown
    law = {t: w * math.prod((strength + discount * (elsewhere + k)) * parent for k in range(t)) for t, w in ways.items()}
    return {t: w / sum(law.values()) for t, w in law.items()}


@pytest.mark.parametrize("c, parent, elsewhere, strength, discount", [(2, 0.3, 2, 5, 0.3), (12, 0.03, 7, 5, 0.6), (20, 0.001, 300, 20, 0.85)])
@pytest.mark.parametrize("exact, slack", [(24, 0.006), (1, 0.02)])
def test_parties_are_seated_by_their_conditional_law(c, parent, elsewhere, strength, discount, exact, slack):
    n = 60_000
    got = pitman_yor.seat(np.full(n, c), np.full(n, parent), np.full(n, elsewhere), strength, discount, np.random.default_rng(5), exact=exact)
    law = exact_law(c, parent, elsewhere, strength, discount)
    shares = np.bincount(got, minlength=c + 1) / n
    assert max(abs(shares[t] - p) for t, p in law.items()) < slack


def test_probabilities_sum_to_one():
    rng = np.random.default_rng(6)
    at_root = rng.integers(1, 9, 50)
    root = pitman_yor.root_probability(np.append(at_root, 0), at_root.sum(), 0.7, 50)
    assert math.isclose(root.sum(), 1)
    count = np.append(rng.integers(0, 5, 50), 0)
    tables = np.minimum(count, rng.integers(1, 3, 51))
    context = pitman_yor.context_probability(count, tables, count.sum(), tables.sum(), root, 12.0, 0.6)
    assert math.isclose(context.sum(), 1)


def test_only_the_replies_stay_stored(spark):
    """Restaurants and news are deleted before the texts cross the network a second time."""
    rows = [(i, f"some words {i % 7} and other words {i % 3}") for i in range(60)]
    folder = Path(checkpoint_dir(spark).removeprefix("file:"))
    before = set(folder.glob("seats-*"))
    out = pitman_yor.score_documents(spark.createDataFrame(rows, "doc_id long, text string"), parts=3)
    assert len(set(folder.glob("seats-*")) - before) == 1
    assert out.count() == 60


def test_words_of_arrays():
    """Arrow's splitting gives the words that cutting at white space gives."""
    raw = [b"", b" ", b"\x0b\x0cA\x1c\x85 b\xc2\xa0c\r\n", b" x", b"x ", b"\xff\xfe A", b"END", b"\x00 \x00a", b"a  b\t\tA"]
    words, held = pitman_yor._words(pa.array(raw, pa.binary()))
    assert held.tolist() == [len(pitman_yor.words_of(t)) for t in raw]
    distinct = words.dictionary.view(pa.binary()).to_pylist()
    assert [distinct[i] for i in words.indices.to_pylist()] == [w for t in raw for w in pitman_yor.words_of(t)]
