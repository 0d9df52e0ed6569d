"""What the removal of repeated byte strings sends over the network."""

from __future__ import annotations

import time

import numpy as np

from kcds.llm import repeated_bytes


def _written(spark) -> int:
    time.sleep(1)  # the figures of the last tasks arrive a little later
    executors = spark.sparkContext._jsc.sc().statusStore().executorList(False)
    return sum(executors.apply(i).totalShuffleWrite() for i in range(executors.size()))


def test_many_copies_of_passages_send_few_windows(spark):
    """Passages held by many documents among different words: only the first document of equal surroundings has its windows compared."""
    rng = np.random.default_rng(5)
    words = np.array(["".join(rng.choice(list("abcdefghijklmnopqrstuvwxyz"), rng.integers(3, 9))) for _ in range(3000)])
    passages = [" ".join(rng.choice(words, 300)) for _ in range(20)]
    rows, size = [], 0
    for i in range(400):
        t = " ".join([*rng.choice(words, 30), passages[rng.integers(20)], *rng.choice(words, 30), passages[rng.integers(20)], *rng.choice(words, 30)])
        rows.append((i, t))
        size += len(t)
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    before = _written(spark)
    got = repeated_bytes.remove_repeats(docs, parts=4).collect()
    assert sum(r.n_removed for r in got) > size / 2
    assert _written(spark) - before < 0.7 * size
