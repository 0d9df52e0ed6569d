"""Parts and buckets take a bounded number of bytes a token or pair while they are built."""

from __future__ import annotations

import tracemalloc

import numpy as np
import pyarrow as pa
import pytest

from kcds.llm import exchange, pitman_yor


def packed_part(n_docs: int, words: int) -> pa.Table:
    rng = np.random.default_rng(3)
    texts = [b" ".join(b"w%d" % min(int(x), 50_000) for x in rng.zipf(1.3, words)) for _ in range(n_docs)]
    docs = pa.RecordBatch.from_arrays([pa.array([0] * n_docs, pa.int32()), pa.array(range(n_docs), pa.int64()), pa.array(texts, pa.binary())], names=["part", "doc_id", "text"])
    out = pa.Table.from_batches(list(exchange._packed(iter([docs]))))
    return out


def traced(run) -> tuple[object, int]:
    tracemalloc.start()
    try:
        out = run()
        return out, tracemalloc.get_traced_memory()[1]
    finally:
        tracemalloc.stop()


@pytest.fixture(scope="module")
def part() -> tuple[pa.Table, pitman_yor._Part]:
    table = packed_part(600, 1000)
    return table, pitman_yor._Part(table)


def test_a_part_while_it_is_built(part):
    table, built = part
    _, peak = traced(lambda: pitman_yor._Part(table))
    assert peak < 40 * len(built.pair)


def test_arrow_keeps_nothing_of_a_part(part):
    table, _ = part
    before = pa.total_allocated_bytes()
    built = pitman_yor._Part(table)
    assert pa.total_allocated_bytes() - before < 1 << 20 and len(built.pair) == 600 * 1001


def test_words_of_texts_with_empty_pieces():
    """Empty pieces are dropped without a copy of the words; a dictionary with them in the middle keeps its order."""
    words, held = pitman_yor._words(pa.array([b"a b", b" c a ", b"", b"b"], pa.binary()))
    assert held.tolist() == [2, 2, 0, 1]
    assert words.to_pylist() == ["a", "b", "c", "a", "b"] and words.dictionary.to_pylist() == ["a", "b", "c"]
    none, held = pitman_yor._words(pa.array([b"", b" "], pa.binary()))
    assert held.tolist() == [0, 0] and len(none) == 0 and not len(pitman_yor._hashes_of(none.dictionary))
