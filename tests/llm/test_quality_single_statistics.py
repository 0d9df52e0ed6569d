"""Each of the four statistics rejects a document that is odd in it alone."""

from __future__ import annotations

import numpy as np

from kcds.llm import robust_quality


def test_one_odd_statistic_is_enough(spark):
    rng = np.random.default_rng(6)
    vocab = ["".join(rng.choice(list("abcdefgh"), rng.integers(2, 9))) for _ in range(2000)]
    # every plain text repeats a passage of three words, so that the centre of the repeats is above zero
    plain = [[str(w) for w in rng.choice(vocab, 150)] for _ in range(200)]
    rows = [(i, " ".join(w + w[:3])) for i, w in enumerate(plain)]
    words = plain[0]
    rows += [(1000, " ".join("".join(words[i : i + 3]) for i in range(0, 150, 2))), (1001, " ".join(w[0] for w in words[:60]) + " " + " ".join(w[:2] for w in words))]
    rows += [(1002, " ".join(w + "#" * (i % 2) for i, w in enumerate(words))), (1003, "\n".join([" ".join(words), *["ab cd"] * 9])), (1004, " ".join(words[:120] + words[:40]))]
    got = {r.doc_id: r for r in robust_quality.judge_quality(spark.createDataFrame([(*r, "en", "a") for r in rows], "doc_id long, text string, lang string, source string")).collect()}
    assert not any(got[i].base_failed for i in got)
    assert all(got[i].kept for i in range(200))
    assert not any(got[i].kept for i in range(1000, 1005)), {i: (got[i].kept, got[i].distance) for i in range(1000, 1005)}


def test_every_step_lets_go_of_what_it_planned(spark, monkeypatch):
    """The driver kept the garbage of up to fifteen steps of a dozen stages each."""
    from kcds.llm import robust_quality

    steps, freed = [], []
    fit = robust_quality._estimate
    monkeypatch.setattr(robust_quality, "_estimate", lambda *a: steps.append(1) or fit(*a))
    monkeypatch.setattr(robust_quality, "release", lambda: freed.append(1))
    docs = spark.range(120).selectExpr("id AS doc_id", "concat_ws(' ', transform(sequence(1, 60 + id % 7), i -> concat('word', i * (id % 5 + 1), if(id % 11 = i % 11, '#', '')))) AS text", "'en' AS lang", "'web' AS source")
    assert robust_quality.judge_quality(docs).count() == 120
    assert len(freed) == len(steps) - 2 >= 1  # neither after the last step nor after the final fit


def test_a_step_is_one_pass(spark, monkeypatch):
    """A step's plan joined the rows to their groups, to the estimate and to the cut anew, by a dozen exchanges, and filled the driver."""
    from kcds.llm import robust_quality

    plans = []
    stored = robust_quality.durable
    monkeypatch.setattr(robust_quality, "durable", lambda df: plans.append(df._jdf.queryExecution().executedPlan().toString()) or stored(df))
    docs = spark.range(120).selectExpr("id AS doc_id", "concat_ws(' ', transform(sequence(1, 60 + id % 7), i -> concat('word', i * (id % 5 + 1), if(id % 11 = i % 11, '#', '')))) AS text", "'en' AS lang", "'web' AS source")
    assert robust_quality.judge_quality(docs).count() == 120
    steps = [p for p in plans if "moved" in p]
    assert steps and max(p.count("Exchange hashpartitioning") for p in steps) <= 4
    # the rows meet estimates of counted groups where they are
    assert not any("SortMergeJoin" in p for p in steps)
