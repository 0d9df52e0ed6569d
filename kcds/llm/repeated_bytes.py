"""Removal of byte strings that an earlier document holds, by bucket-pointer refinement of sampled suffixes.

The suffixes of all texts are refined bucket by bucket, but only as far as the question asks:
does the 50-byte string at a position also start in a document with a smaller id?

* Bucket pointers.  The pointer of a position at depth 2q is a 64-bit name of the pair of its
  pointers at depth q and at offset q, from single bytes up to q = 20; equal pointers mean
  equal strings (up to a 64-bit collision, about n^2/2^65 for n compared strings).
* Initial buckets.  Every 50-byte window has one anchor, the smallest of its 31 20-gram
  pointers, chosen by content alone, so equal windows have equal anchors.  Only suffixes at
  anchors enter the first sort, about one in sixteen, by 40 bits of their pointers; a bucket in
  one document is done.
* Refinement by surroundings.  In the other buckets a suffix is named by the 80 bytes around it
  as well (30 before it, 50 from it on).  Of suffixes named alike all windows are alike,
  so all but those of the smallest id are settled; these are, too, if the bucket has no other name.
* Refinement of windows.  Only windows of the suffixes left, the first of their name in a bucket
  of several names, are sorted on their pointers at depth 50.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from kcds.llm.exchange import bucket_bounds, dealt_packed, mix, n_parts, pack, unpack, unpacked

SPAN, GRAM = 50, 20
REACH = SPAN - GRAM  # a window's anchor starts at most so far into it
_U = np.uint64
_BYTE = mix(np.arange(1, 257, dtype=np.uint64) * _U(0x9E3779B97F4A7C15))
_A, _B = _U(0x9FB21C651E98DF25), _U(0xD6E8FEB86659FD93)
#: Bytes of text worked on at a time, and windows per sliding-minimum pass (positions take 24 bits).
SLICE, PASS = 1 << 16, 1 << 23
#: Bits of an anchor's pointer that are not sent, and of the name of its surroundings.
KEY_CUT, CONTEXT_BITS = 24, 48
_NULL = -(2**63)
_MESSAGE = "part int, bucket int, keys binary, context binary, docs binary"
_ANSWER = "part int, bucket int, flags binary, state binary"


def _pair(first: np.ndarray, second: np.ndarray) -> np.ndarray:
    both = first * _A
    both += second * _B
    return mix(both)


def pointers(raw: np.ndarray) -> np.ndarray:
    """Bucket pointers at depth 20 of every position that has so many bytes after it."""
    p1 = _BYTE[raw]
    p2 = _pair(p1[:-1], p1[1:])
    p4 = _pair(p2[:-2], p2[2:])
    p8 = _pair(p4[:-4], p4[4:])
    p16 = _pair(p8[:-8], p8[8:])
    return _pair(p16[:-4], p4[16:])


def _name(p20: np.ndarray) -> np.ndarray:
    """Anchors have small pointers; named anew they spread evenly over the buckets."""
    return mix(p20 + _B)


def anchors(p20: np.ndarray) -> np.ndarray:
    """For every window the position of its anchor: the leftmost of the smallest 40-bit heads of its 20-gram pointers."""
    n = len(p20) - REACH
    out = np.empty(max(n, 0), np.int64)
    low = _U((1 << 24) - 1)
    for at in range(0, n, PASS):
        v = p20[at : at + PASS + REACH] & ~low
        v |= np.arange(len(v), dtype=_U)
        for step in (1, 2, 4, 8, 15):  # minima over 2, 4, 8, 16 and 31 positions
            v = np.minimum(v[:-step], v[step:])
        out[at : at + PASS] = (v & low).astype(np.int64) + at
    return out


class _Slice:
    """Some texts laid end to end, with the windows that share an anchor as runs (first window, length, anchor, document)."""

    def __init__(self, ids: np.ndarray, texts: list[bytes]):
        sizes = np.array([len(t) for t in texts], np.int64)
        starts = np.cumsum(sizes) - sizes
        raw = np.frombuffer(b"".join(texts), np.uint8)
        none = np.empty(0, np.int64)
        self.first = self.length = self.doc = none
        self.key = self.context = np.empty(0, _U)
        if len(raw) < SPAN:
            return
        p = pointers(raw)
        anchor = anchors(p)
        owner = np.repeat(np.arange(len(texts)), sizes)
        window = np.flatnonzero(owner[: len(anchor)] == owner[SPAN - 1 : SPAN - 1 + len(anchor)])
        if not len(window):
            return
        anchor = anchor[window]
        fresh = np.flatnonzero(np.concatenate([[True], anchor[1:] != anchor[:-1]]))
        a = anchor[fresh]
        self.first, self.length = window[fresh], np.diff(np.append(fresh, len(window)))
        own = owner[self.first]
        self.doc = ids[own]
        self.key = _name(p[a]) >> _U(KEY_CUT)
        # the name of the surroundings is 0 where a text ends within reach
        inside = (a - REACH >= starts[own]) & (a + SPAN <= starts[own] + sizes[own])
        x = a[inside]
        c = _pair(_pair(p[x - REACH], p[x - GRAM]), _pair(_pair(p[x], p[x + GRAM]), p[x + REACH]))
        self.context = np.zeros(len(a), _U)
        self.context[inside] = c >> _U(64 - CONTEXT_BITS) | _U(1 << CONTEXT_BITS)


def _streams(table: pa.Table):
    """(name, ids, texts) of every packed stream of a part; their order may differ from one reading to the next, so a stream is named by its content."""
    for raw, docs in zip(table.column("docs"), unpacked(table)):
        ids = docs.column("doc_id").fill_null(_NULL).to_numpy()
        yield xxhash.xxh3_128_digest(raw.as_buffer()), ids, [t.as_py() for t in docs.column("text")]


class _Part:
    """The anchors of a part, and which of its distinct pointers several of its documents hold."""

    def __init__(self, table: pa.Table):
        key, context, doc, first, length, stream = [], [], [], [], [], []
        self.names = []
        for name, ids, texts in _streams(table):
            i = at = 0
            while i < len(texts):
                j, held = i, 0
                while j < len(texts) and held < SLICE:
                    held += len(texts[j])
                    j += 1
                s = _Slice(ids[i:j], texts[i:j])
                for out, x in zip((key, context, doc, length), (s.key, s.context, s.doc, s.length.astype(np.uint8))):
                    out.append(x)
                first.append((s.first + at).astype(np.int32))
                stream.append(np.full(len(s.key), len(self.names), np.int32))
                i, at = j, at + held
            self.names.append(name)
        key, self.context, self.doc, self.length, self.first, self.stream = (np.concatenate(x) if x else np.empty(0, t) for x, t in ((key, _U), (context, _U), (doc, np.int64), (length, np.uint8), (first, np.int32), (stream, np.int32)))
        self.order = np.argsort(key)
        ordered = key[self.order]
        self.start = _starts(ordered)
        self.keys = ordered[self.start]
        self.several = _spread(self.doc[self.order], self.start)

    def shared(self, elsewhere: np.ndarray) -> np.ndarray:
        """Positions of the anchors whose pointers several documents hold, by pointer, context and document; and what then is distinct."""
        times = np.diff(np.append(self.start, len(self.order)))
        some = self.several | elsewhere
        at = self.order[np.repeat(some, times)]
        key = np.repeat(self.keys[some], times[some])
        by = np.lexsort((self.doc[at], self.context[at], key))
        self.at, key = at[by], key[by]
        context = self.context[self.at]
        self.new = np.ones(len(key), bool)
        self.new[1:] = (key[1:] != key[:-1]) | (context[1:] != context[:-1])
        return key[self.new], context[self.new], self.doc[self.at][self.new]

    def sorted_out(self, flags: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Positions of the anchors whose windows a smaller document holds, and of those whose windows must be compared."""
        group = np.cumsum(self.new) - 1
        named = self.context[self.at] > 0
        later = self.doc[self.at] > self.doc[self.at][self.new][group] if len(group) else named
        matched = named & (later | ((flags[group] & 2) > 0))
        return self.at[matched], self.at[~matched & ((flags[group] & 1) > 0)]


def _starts(ascending: np.ndarray) -> np.ndarray:
    return np.flatnonzero(np.concatenate([[True], ascending[1:] != ascending[:-1]])) if len(ascending) else np.empty(0, np.int64)


def _spread(values: np.ndarray, start: np.ndarray) -> np.ndarray:
    """Whether the values of a run differ."""
    return np.minimum.reduceat(values, start) != np.maximum.reduceat(values, start) if len(start) else np.empty(0, bool)


def _table(rows: list[tuple], layout: str) -> pa.Table:
    fields = [f.split() for f in layout.split(", ")]
    kinds = {"int": pa.int32(), "long": pa.int64(), "string": pa.string(), "binary": pa.binary()}
    return pa.Table.from_arrays([pa.array([r[i] for r in rows], kinds[t]) for i, (_, t) in enumerate(fields)], names=[n for n, _ in fields])


def _messages(part: int, buckets: int, cut: int, keys: np.ndarray, context: np.ndarray | None = None, docs: np.ndarray | None = None) -> list[tuple]:
    """What a part sends each bucket; ``cut`` bits of the keys are missing at the end."""
    bounds = bucket_bounds(keys << _U(cut), buckets)
    return [(part, b, pack(keys[i:j], True), *(pack(x[i:j]) if x is not None else None for x in (context, docs))) for b, (i, j) in enumerate(zip(bounds[:-1], bounds[1:])) if i < j]


def _received(table: pa.Table) -> tuple[list[int], list[np.ndarray]]:
    rows = [(p, k) for p, k in zip(table.column("part").to_pylist(), table.column("keys").to_pylist()) if k is not None]
    return [p for p, _ in rows], [unpack(k, _U, True) for _, k in rows]


def _column(table: pa.Table, name: str, dtype) -> np.ndarray:
    return np.concatenate([unpack(x, dtype) for x in table.column(name).to_pylist() if x is not None])


def _met(table: pa.Table) -> pa.Table:
    """A bit for each key of each part: whether another part holds it.  An id is in one part, so other parts have other documents."""
    parts, keys = _received(table)
    bucket = table.column("bucket")[0].as_py()
    key = np.concatenate(keys)
    order = np.argsort(key)
    start = _starts(key[order])
    times = np.diff(np.append(start, len(key)))
    met = np.empty(len(key), bool)
    met[order] = np.repeat(times > 1, times)
    cuts = np.cumsum([len(k) for k in keys])[:-1]
    return _table([(p, bucket, pack(np.packbits(m)), None) for p, m in zip(parts, np.split(met, cuts))], _ANSWER)


def _named(table: pa.Table) -> pa.Table:
    """For each pointer and context of each part: 1 the pointer has several contexts or an unnamed one, 2 a smaller document of another part has both."""
    parts, keys = _received(table)
    bucket = table.column("bucket")[0].as_py()
    key, context, doc = np.concatenate(keys), _column(table, "context", _U), _column(table, "docs", np.int64)
    order = np.lexsort((doc, context, key))
    k, c, d = key[order], context[order], doc[order]
    start = _starts(k)
    times = np.diff(np.append(start, len(k)))
    several = np.repeat(_spread(c, start) | (c[start] == 0), times)
    new = np.concatenate([[True], (k[1:] != k[:-1]) | (c[1:] != c[:-1])])
    later = d > d[new][np.cumsum(new) - 1]
    flags = np.empty(len(k), np.uint8)
    flags[order] = several + 2 * later.astype(np.uint8)
    cuts = np.cumsum([len(x) for x in keys])[:-1]
    return _table([(p, bucket, pack(f), None) for p, f in zip(parts, np.split(flags, cuts))], _ANSWER)


def _compared(table: pa.Table) -> pa.Table:
    """A bit for each window of each part: whether a smaller document of another part holds it.  What a part keeps for itself passes through."""
    bucket = table.column("bucket")[0].as_py()
    rows = [(p, bucket, None, s) for p, k, s in zip(*(table.column(x).to_pylist() for x in ("part", "keys", "context"))) if k is None]
    parts, keys = _received(table)
    if parts:
        key, doc = np.concatenate(keys), _column(table, "docs", np.int64)
        order = np.argsort(key)
        start = _starts(key[order])
        low = np.minimum.reduceat(doc[order], start)
        smaller = np.empty(len(key), bool)
        smaller[order] = np.repeat(low, np.diff(np.append(start, len(key)))) < doc[order]
        cuts = np.cumsum([len(k) for k in keys])[:-1]
        rows += [(p, bucket, pack(np.packbits(s)), None) for p, s in zip(parts, np.split(smaller, cuts))]
    return _table(rows, _ANSWER)


def _flags(answers: pa.Table, keys: np.ndarray, cut: int, buckets: int, bits: bool = True) -> np.ndarray:
    """The answers of all buckets in the order of the keys sent."""
    got = {b: f for b, f in zip(answers.column("bucket").to_pylist(), answers.column("flags").to_pylist()) if f is not None}
    bounds = bucket_bounds(keys << _U(cut), buckets)
    out = [np.empty(0, bool if bits else np.uint8)]
    for b, (i, j) in enumerate(zip(bounds[:-1], bounds[1:])):
        if i < j:
            f = unpack(got[b], np.uint8)
            out.append(np.unpackbits(f, count=int(j - i)).astype(bool) if bits else f)
    return np.concatenate(out)


def _names(raw: np.ndarray, first: np.ndarray, length: np.ndarray) -> np.ndarray:
    """Pointers at depth 50 of the windows of some runs, one run after another; only the bytes under them are looked at."""
    w = _windows(first, length)
    under = np.zeros(len(raw) + 1, np.int64)
    np.add.at(under, first, 1)
    np.subtract.at(under, first + length + SPAN - 1, 1)
    under = np.cumsum(under[:-1]) > 0
    p = pointers(raw[under])
    at = (np.cumsum(under) - 1)[w]
    return _pair(_pair(p[at], p[at + GRAM]), p[at + REACH])


def _windows(first: np.ndarray, length: np.ndarray) -> np.ndarray:
    ends = np.cumsum(length)
    return np.repeat(first - (ends - length), length) + np.arange(ends[-1] if len(ends) else 0)


def _joined(first: np.ndarray, length: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Runs in order of position, those that touch as one."""
    order = np.argsort(first)
    first, end = first[order], (first + length)[order]
    new = np.concatenate([[True], first[1:] != end[:-1]]) if len(first) else np.empty(0, bool)
    return first[new], end[np.append(new[1:], True)[: len(new)]] - first[new]


def _laid(ids: np.ndarray, texts: list[bytes]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    sizes = np.array([len(t) for t in texts], np.int64)
    return np.frombuffer(b"".join(texts), np.uint8), np.cumsum(sizes) - sizes, sizes


def _least(names: list[np.ndarray], docs: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    """Distinct names in order, each with its smallest document."""
    name, doc = (np.concatenate(x) if x else np.empty(0, t) for x, t in ((names, _U), (docs, np.int64)))
    order = np.argsort(name)
    name, doc = name[order], doc[order]
    start = _starts(name)
    return name[start], np.minimum.reduceat(doc, start) if len(start) else doc


def _pack_runs(runs: list[np.ndarray]) -> bytes:
    """Four arrays of positions and lengths as one."""
    return pack(np.concatenate([np.array([len(x) for x in runs], np.int64), *[np.diff(x, prepend=0) if i % 2 == 0 else x for i, x in enumerate(runs)]]).astype(np.int64))


def _unpack_runs(data: bytes) -> list[np.ndarray]:
    values = unpack(data, np.int64)
    runs = np.split(values[4:], np.cumsum(values[:3]))
    return [np.cumsum(x) if i % 2 == 0 else x for i, x in enumerate(runs)]


def remove_repeats(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", parts: int | None = None, with_kept: bool = False) -> DataFrame:
    """``doc_id, n_bytes, n_removed, n_spans, kept_sha256`` per row and, if asked for, the kept bytes.

    A byte goes if some 50-byte string over it also starts in a document with a smaller id;
    strings are judged on the input.

    * null and empty texts, and texts under 50 bytes, keep everything; a null id counts as smaller than all others;
    * rows that repeat an id are one document to each other (neither removes from the other);
    * an empty table gives an empty result; further columns are ignored.

    Texts cross the network once, packed, and are read from the same shuffle by four passes, the
    last of which looks only at what the third left open.  Between the passes go packed messages
    combined within a part, of about 3 bytes an anchor and 12 more for those in several documents,
    and answers of a bit or a byte.  No string, however common, gives more than one entry a part
    and surroundings.
    """
    n = parts or n_parts(docs.sparkSession)
    dealt_docs = dealt_packed(docs, n, id_col, text_col)

    def first(table: pa.Table) -> pa.Table:
        return _table(_messages(table.column("part")[0].as_py(), n, KEY_CUT, _Part(table).keys), _MESSAGE)

    def second(table: pa.Table, met: pa.Table) -> pa.Table:
        if not table.num_rows:
            return _table([], _MESSAGE)
        p = _Part(table)
        return _table(_messages(table.column("part")[0].as_py(), n, KEY_CUT, *p.shared(_flags(met, p.keys, KEY_CUT, n))), _MESSAGE)

    def third(table: pa.Table, answers: pa.Table) -> pa.Table:
        if not table.num_rows:
            return _table([], _MESSAGE)
        part = table.column("part")[0].as_py()
        p = _Part(table)
        kind = answers.column("kind").to_numpy()
        keys, _, _ = p.shared(_flags(answers.filter(pa.array(kind == 1)), p.keys, KEY_CUT, n))
        found = p.sorted_out(_flags(answers.filter(pa.array(kind == 2)), keys, KEY_CUT, n, bits=False))
        found = [x[np.argsort(p.stream[x], kind="stable")] for x in found]
        cuts = [np.searchsorted(p.stream[x], np.arange(len(p.names) + 1)) for x in found]
        kept, names, least = {}, [], []
        for i, (name, ids, texts) in enumerate(_streams(table)):
            matched, still = (x[c[i] : c[i + 1]] for x, c in zip(found, cuts))
            runs = [y for x in (matched, still) for y in _joined(p.first[x].astype(np.int64), p.length[x].astype(np.int64))]
            kept[name] = _pack_runs(runs)
            if len(still):
                raw, starts, _ = _laid(ids, texts)
                names.append(_names(raw, *runs[2:]))
                least.append(ids[np.searchsorted(starts, _windows(*runs[2:]), side="right") - 1])
        names, least = _least(names, least)
        rows = _messages(part, n, 0, names, docs=least)
        return _table([*rows, *[(part, part, None, name + runs, None) for name, runs in kept.items()]], _MESSAGE)

    layout = "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string" + ", kept binary" * with_kept

    def fourth(table: pa.Table, answers: pa.Table) -> pa.Table:
        rows: list[tuple] = []
        kept = {s[:16]: _unpack_runs(s[16:]) for s in answers.column("state").to_pylist() if s is not None}
        streams = []
        for name, ids, texts in _streams(table):
            if name not in kept:
                raise RuntimeError("the documents of a part were packed otherwise on being read again")
            first, length = kept[name][2:]
            raw, starts, _ = _laid(ids, texts)
            w = _windows(first, length)
            streams.append((_names(raw, first, length), ids[np.searchsorted(starts, w, side="right") - 1]) if len(w) else (np.empty(0, _U), np.empty(0, np.int64)))
        keys, low = _least(*map(list, zip(*streams))) if streams else (np.empty(0, _U), np.empty(0, np.int64))
        smaller = _flags(answers, keys, 0, n)
        for (name, ids, texts), (windows, docs) in zip(_streams(table), streams):
            at = np.searchsorted(keys, windows)
            hit = _windows(*kept[name][2:])[smaller[at] | (docs > low[at])] if len(windows) else np.empty(0, np.int64)
            raw, starts, sizes = _laid(ids, texts)
            covered = np.zeros(len(raw) + 1, np.int32)
            for a, size in (kept[name][:2], (hit, np.ones(len(hit), np.int64))):
                np.add.at(covered, a, 1)
                np.subtract.at(covered, a + size + SPAN - 1, 1)
            gone = np.cumsum(covered[:-1]) > 0
            for i, text, a, size in zip(ids.tolist(), texts, starts.tolist(), sizes.tolist()):
                g = gone[a : a + size]
                removed = int(np.count_nonzero(g))
                left = np.frombuffer(text, np.uint8)[~g].tobytes() if removed else text
                spans = int(np.count_nonzero(g[1:] & ~g[:-1]) + g[0]) if removed else 0
                rows.append((None if i == _NULL else i, size, removed, spans, hashlib.sha256(left).hexdigest()) + (left,) * with_kept)
        return _table(rows, layout)

    by_part = dealt_docs.groupBy("part")
    met = by_part.applyInArrow(first, _MESSAGE).groupBy("bucket").applyInArrow(_met, _ANSWER).repartition(n, "part")
    named = by_part.cogroup(met.groupBy("part")).applyInArrow(second, _MESSAGE).groupBy("bucket").applyInArrow(_named, _ANSWER)
    both = met.withColumn("kind", F.lit(1)).union(named.withColumn("kind", F.lit(2)))
    compared = by_part.cogroup(both.groupBy("part")).applyInArrow(third, _MESSAGE).groupBy("bucket").applyInArrow(_compared, _ANSWER)
    return by_part.cogroup(compared.groupBy("part")).applyInArrow(fourth, layout)


def op6_repeated_bytes(spark, sf_dir: str) -> DataFrame:
    return remove_repeats(spark.read.parquet(f"{sf_dir}/documents.parquet"))
