import pytest

import brute
from kcds.llm.pii import KINDS, find_pii

TEXTS = [
    "a.b@c.d@e.f.g", "x" * 5000 + "@", "1" * 30000, "1 2 " * 9000, "a@b.c_d@e.f", "4111 1111 1111 1111 and 4111-1111-1111-1112", "999.1.1.1 1.2.3.4.5.6.7.8 256.0.0.1 000255.1.1.1",
    "+1 (234) 567-8901 +12 +1234567890123456", "é😀 a@b.co 😀 10.0.0.1", None, "", "@ + . 1", "mail me: x@y.z, or 10.0.0.1:80", "a@b.c" * 50,
]


def test_base_spans_match_plain_expressions(spark):
    rows = [(i, t, "x") for i, t in enumerate(TEXTS)] + [(0, TEXTS[0], "again"), (None, "q@w.e", "x")]
    got = find_pii(spark.createDataFrame(rows, "doc_id long, text string, email string")).collect()
    assert len(got) == len(rows)
    for r in got:
        counts, digest = brute.pii_base(TEXTS[r.doc_id] or "" if r.doc_id is not None else "q@w.e")
        assert r.base_sha256 == digest
        assert {k: r[f"n_{k}"] for k in KINDS} == counts


def test_trusted_context_finds_unknown_identifiers(spark):
    rows = [(i, f"hello there my account code: AB{i}7{i}345{i} ok") for i in range(5)]
    rows += [(100 + i, f"word{i} my account code: user{i}@mail.example.com fine") for i in range(8)]
    rows += [(200 + i, f"of the number {i}12345 in the house of the 98765{i} year") for i in range(8)]
    got = {r.doc_id: r for r in find_pii(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert all(got[i].spans == "email:29:38" and got[i].n_added == 1 for i in range(5))
    assert all(got[200 + i].spans == "" for i in range(8))


def test_empty_table(spark):
    assert find_pii(spark.createDataFrame([], "doc_id long, text string")).count() == 0
