"""Language-model scores from a hierarchical Pitman-Yor model of words.

The root restaurant serves word types from a base without atoms: a new table is a new type, so
every dish has exactly one table there, nothing is left to sample, and all unseen words share
the probability of a new table.  Above it stands a context restaurant for every word that
precedes another in the training texts, however rare.  Customers of a context restaurant are
the words seen after its word, its tables are customers of the root.  Seating follows the Chinese restaurant process and is resampled by Gibbs
sweeps: all customers of a dish leave their restaurant and are seated again one after another.
Predictive probabilities are averaged over the sweeps kept.

Pairs of a word and its context are held in buckets by word, so a bucket knows the root's
customers of its dishes; what a context holds lies in many buckets and is summed by context
before each sweep.  A dish with a single customer always has one table, so only pairs seen
at least twice are seated again, and only they travel between sweeps.
"""

from __future__ import annotations

import zlib

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from kcds.llm.arrow import trim
from kcds.llm.exchange import bucket_bounds, dealt_packed, n_parts, pack, unpack, unpacked
from kcds.session import discard, release, stored

_LOWER = bytes(b + 32 if 65 <= b <= 90 else b for b in range(256))
#: Stands for the end token, which no word contains, and for what precedes the first word.
END = b"\x20end"
#: Strength of the root; its discount, and strength and discount of the context restaurants, are estimated.
ROOT_STRENGTH = 10.0
#: Values among which the likeliest strength and discount of the context restaurants are sought.
STRENGTHS, DISCOUNTS = np.geomspace(0.5, 2000.0, 13), np.linspace(0.05, 0.95, 13)
#: Gibbs sweeps over the seating, and how many of the last are kept for averaging.
SWEEPS, KEPT = 5, 2
#: Parties up to this size are seated by the exact law, of larger ones so many seatings are drawn.
EXACT, DRAWS = 24, 4
_U = np.uint64


def words_of(raw: bytes) -> list[bytes]:
    """Lower-case (A-Z) words of a UTF-8 text: what bytes.split() cuts at is space and the controls tab to carriage return."""
    return raw.translate(_LOWER).split()


def _words(texts: pa.Array) -> tuple[pa.DictionaryArray, np.ndarray]:
    """The words of all texts, as words_of gives them, by their distinct ones, and how many each text holds."""
    listed = pc.ascii_split_whitespace(pc.ascii_lower(texts.view(pa.string())))
    held, words = listed.value_lengths().to_numpy(), listed.flatten().dictionary_encode()
    # a text that begins or ends with white space has an empty piece there
    empty = words.dictionary.index(pa.scalar("", pa.string())).as_py()
    if empty < 0:
        return words, held
    codes = words.indices.to_numpy()
    some = codes != empty
    held = np.diff(np.concatenate([[0], np.cumsum(some)])[np.concatenate([[0], np.cumsum(held)])])
    codes = codes[some]
    codes -= codes > empty
    return pa.DictionaryArray.from_arrays(pa.array(codes), words.dictionary.filter(pc.not_equal(words.dictionary, ""))), held


def _hashes(words) -> np.ndarray:
    return np.fromiter(map(xxhash.xxh3_64_intdigest, words), _U, len(words))


def _hashes_of(words: pa.Array) -> np.ndarray:
    """_hashes of an Arrow array of strings, cut out of its bytes."""
    if not len(words):
        return np.empty(0, _U)
    _, ends, raw = words.buffers()
    ends = np.frombuffer(ends, np.int32)[words.offset : words.offset + len(words) + 1].tolist()
    raw = raw.to_pybytes() if raw else b""
    return _hashes([raw[i:j] for i, j in zip(ends, ends[1:])])


def held_out(doc_id: int | None) -> bool:
    """Whether crc32 of the id's text leaves 2 modulo 7; a null id is written as an empty text."""
    return zlib.crc32(b"" if doc_id is None else str(doc_id).encode()) % 7 == 2


class _Part:
    """A part's documents as (word, context) pairs, sorted by word; both are positions in ``vocabulary``, a context that of the word before."""

    def __init__(self, table: pa.Table):
        self.ids = []
        hashes, codes, sizes, n = [], [], [], 0
        for docs in unpacked(table):
            self.ids += docs.column("doc_id").to_pylist()
            for texts in docs.column("text").chunks:
                words, held = _words(texts)
                hashes += [_hashes_of(words.dictionary), _hashes([END])]
                codes.append(np.insert(words.indices.to_numpy(), np.cumsum(held), len(words.dictionary)) + np.int32(n))
                sizes.append(held + 1)
                n += len(words.dictionary) + 1
                del words
            del docs, texts
        trim()
        self.sizes = np.concatenate(sizes).astype(np.int64)
        self.vocabulary, rank = np.unique(np.concatenate(hashes), return_inverse=True)
        del hashes
        token = rank.astype(np.int32)[np.concatenate(codes)]
        del codes, rank
        end = np.searchsorted(self.vocabulary, _hashes([END])[0])
        width = len(self.vocabulary)
        key = token * np.int64(width)
        key[1:] += token[:-1]
        key[0] += end
        del token
        order = np.argsort(key)
        key = key[order]
        new = _runs(key)
        start = np.flatnonzero(new)
        train = np.repeat(np.array([not held_out(i) for i in self.ids]), self.sizes)
        self.count = np.add.reduceat(train[order], start, dtype=np.int32)
        self.pair = np.empty(len(key), np.int32)
        self.pair[order] = np.cumsum(new, dtype=np.int32) - np.int32(1)
        del order, new, train
        key = key[start]
        del start
        word = key // width
        self.word, self.context = word.astype(np.int32), (key - word * width).astype(np.int32)
        del key, word
        trim()

    def slices(self, buckets: int):
        """(bucket, slice of the pairs, slice of the vocabulary): every word of the vocabulary is that of some pairs."""
        bounds = bucket_bounds(self.vocabulary, buckets)
        at = np.searchsorted(self.word, bounds)
        for b in range(buckets):
            if bounds[b] < bounds[b + 1]:
                yield b, slice(at[b], at[b + 1]), slice(bounds[b], bounds[b + 1])

    def messages(self, buckets: int):
        """(bucket, its words, how many pairs each has, distinct contexts of the pairs, position of each pair's context in these, counts of the pairs)."""
        for b, at, words in self.slices(buckets):
            used, inverse = np.unique(self.context[at], return_inverse=True)
            runs = np.bincount(self.word[at] - np.int32(words.start)).astype(np.int32)
            yield b, self.vocabulary[words], runs, self.vocabulary[used], inverse.astype(np.int32), self.count[at]

    def per_document(self, values: np.ndarray) -> np.ndarray:
        return np.add.reduceat(values, np.concatenate([[0], np.cumsum(self.sizes)[:-1]]))


def log_gamma(x: np.ndarray) -> np.ndarray:
    """Logarithm of the gamma function of positive numbers: recurrence up to 8, then Stirling's series."""
    x = np.array(x, np.float64, ndmin=1)
    low = np.flatnonzero(x < 8)
    small = x[low]
    shift = small.copy()
    for i in range(1, 8):
        shift *= small + i
    x[low] = small + 8
    y = 1 / (x * x)
    out = (x - 0.5) * np.log(x) - x + 0.9189385332046727 + (1 / 12 - y * (1 / 360 - y / 1260)) / x
    out[low] -= np.log(shift)
    return out


def _seated_once(count, parent, elsewhere, strength, discount, rng) -> tuple[np.ndarray, np.ndarray]:
    """One seating of every party, customer after customer: (tables, log of its weight).

    With s customers at t tables the process opens a table with weight a = (strength + discount x
    all tables) x parent, against s - discount x t.  Each table makes it less likely that those
    still to come eat the same dish, by about (s / count) ** discount, so a is scaled by that
    here; the weight of the seating makes up for it exactly.  The scale is held while s grows by
    an eighth; how many sit down before the next table is then geometric with a
    Beta(a, s - discount x t) chance, so a step is a table or an eighth, not a customer.
    """
    tables = np.ones(len(count))
    seated = np.ones(len(count))
    weight = np.log((strength + discount * elsewhere) * parent)
    active = np.flatnonzero(count > 1)
    while len(active):
        s, t, c = seated[active], tables[active], count[active]
        rest = s - discount * t
        block = np.minimum(c, s + np.maximum(1.0, np.floor(s / 8)))
        scale = (((s + block) / 2 - discount * t + 0.5) / (c - discount * t + 0.5)) ** (discount * (1 - parent[active]))
        a = (strength + discount * (elsewhere[active] + t)) * parent[active] * scale
        chance = np.clip(rng.beta(a, rest), 1e-300, 1 - 1e-16)
        wait = np.floor(np.log(rng.random(len(active))) / np.log1p(-chance))
        opens = wait < block - s
        end = np.where(opens, s + wait + 1, block)
        weight[active] += log_gamma(a + end - discount * t) - log_gamma(a + rest) - np.where(opens, np.log(scale), 0.0)
        seated[active] = end
        tables[active] = t + opens
        active = active[end < c]
    return tables, weight


def _seatings(most: int, discount: float) -> np.ndarray:
    """Log weight of all ways to seat c customers of one dish at t tables, by (c, t)."""
    out = np.full((most + 1, most + 2), -np.inf)
    out[1, 1] = 0.0
    with np.errstate(divide="ignore"):
        for c in range(1, most):
            t = np.arange(1, c + 1)
            out[c + 1, 1 : c + 1] = out[c, 1 : c + 1] + np.log(c - discount * t)
            out[c + 1, 2 : c + 2] = np.logaddexp(out[c + 1, 2 : c + 2], out[c, 1 : c + 1])
    return out


def seat(count, parent, elsewhere, strength: float, discount: float, rng: np.random.Generator, draws: int = DRAWS, exact: int = EXACT) -> np.ndarray:
    """Tables of parties of ``count`` customers that eat one dish each, drawn from their conditional law.

    ``parent`` is the dish's probability in the parent restaurant, ``elsewhere`` the restaurant's
    tables with other dishes.  Up to ``exact`` customers the law is summed over all seatings.  Of a
    larger party's ``draws`` seatings one is kept with a chance in proportion to its weight; weights
    vary so little that this is the same law to a few per cent in the mean.
    """
    count, parent, elsewhere = (np.asarray(x, np.float64) for x in (count, parent, elsewhere))
    out = np.ones(len(count), np.int64)
    ways = _seatings(exact, discount)
    order = np.argsort(count, kind="stable")
    sizes = count[order]
    u = rng.random(len(count))
    for c in range(2, exact + 1):
        at = order[np.searchsorted(sizes, c) : np.searchsorted(sizes, c + 1)]
        if len(at):
            # each further table: its ways against the last, and the weight with which it opens
            step = np.exp(np.diff(ways[c, 1 : c + 1]))
            odds = (strength + discount * (elsewhere[at] + np.arange(1, c)[:, None])) * parent[at] * step[:, None]
            law = np.cumsum(np.concatenate([np.ones((1, len(at))), np.cumprod(odds, axis=0)]), axis=0)
            out[at] = 1 + (u[at] * law[-1] >= law[:-1]).sum(axis=0)
    big = order[np.searchsorted(sizes, exact + 1) :]
    if len(big):  # all draws step together; the largest of log weight + Gumbel noise is a draw in proportion to the weight
        tables, weight = _seated_once(*(np.tile(x[big], draws) for x in (count, parent, elsewhere)), strength, discount, rng)
        score = weight - np.log(-np.log(rng.random(len(weight))))
        best = np.argmax(score.reshape(draws, -1), axis=0)
        out[big] = tables.reshape(draws, -1)[best, np.arange(len(big))].astype(np.int64)
    return out


def root_probability(customers, all_customers, discount: float, types) -> np.ndarray:
    """The root's predictive probability of words with so many customers; 0 stands for the unseen words, which share that of a new type.  The sum over all types and the unseen is 1."""
    return np.where(customers > 0, customers - discount, ROOT_STRENGTH + discount * types) / (ROOT_STRENGTH + all_customers)


def context_probability(count, tables, customers, opened, parent, strength: float, discount: float) -> np.ndarray:
    """A context's predictive probability of words with ``count`` customers at ``tables``; it has ``customers`` at ``opened`` tables in all."""
    return (count - discount * tables + (strength + discount * opened) * parent) / (strength + customers)


def left_out_pairs(count, opened, parent) -> np.ndarray:
    """By strength and discount, the log probability that each context gives a word seen there at least twice when one sight is left out; see left_out_contexts for the divisor."""
    out = np.zeros((len(STRENGTHS), len(DISCOUNTS)), np.int64)
    for i, a in enumerate(STRENGTHS):
        for j, d in enumerate(DISCOUNTS):
            out[i, j] = np.rint(1000 * (count * np.log(count - 1 - d + (a + d * opened) * parent)).sum())
    return out


def left_out_contexts(customers: np.ndarray, opened: np.ndarray, once: np.ndarray) -> np.ndarray:
    """What left_out_pairs lacks: the divisor of all words, and the share of new tables for those seen once (their root probability is the same everywhere); in thousandths."""
    some = customers > 0
    (c, t, n), times = np.unique(np.stack([customers[some], opened[some], once[some]]), axis=1, return_counts=True)
    out = np.zeros((len(STRENGTHS), len(DISCOUNTS)), np.int64)
    for i, a in enumerate(STRENGTHS):
        for j, d in enumerate(DISCOUNTS):
            out[i, j] = np.rint(1000 * (times * (n * np.log(a + d * (t - 1)) - c * np.log(a + c - 1))).sum())
    return out


def _discount(ones: float, twos: float) -> float:
    """Leave-one-out estimate of a discount from the dishes with one and with two customers."""
    return float(min(0.95, max(0.05, ones / max(1.0, ones + 2 * twos))))


def _runs(ascending: np.ndarray) -> np.ndarray:
    """Whether a value of a sorted array is the first of its run."""
    return np.concatenate([[True], ascending[1:] != ascending[:-1]])


def _rows(rows: list[tuple], kinds: dict) -> pa.Table:
    return pa.Table.from_arrays([pa.array([r[i] for r in rows], t) for i, t in enumerate(kinds.values())], names=list(kinds))


_SENT = {"part": pa.int32(), "bucket": pa.int32(), "keys": pa.binary(), "runs": pa.binary(), "contexts": pa.binary(), "at": pa.binary(), "counts": pa.binary()}
_STATE = {"bucket": pa.int32(), "part": pa.int32(), "contexts": pa.binary(), "dish": pa.binary(), "at": pa.binary(), "counts": pa.binary(), "first": pa.binary()}
_NEWS = {"kind": pa.string(), "to": pa.int32(), "bucket": pa.int32(), "keys": pa.binary(), "payload": pa.binary()}
_REPLY = {"part": pa.int32(), "bucket": pa.int32(), "payload": pa.binary()}


def _ddl(kinds: dict) -> str:
    return ", ".join(f"{k} {({pa.int32(): 'int', pa.string(): 'string'}).get(t, 'binary')}" for k, t in kinds.items())


#: Rows of a bucket's state: all pairs, those that are seated again, and what part p asks of the bucket of contexts with the same number, as ASK - p.
ALL, AGAIN, ASK = -1, -2, -3


def _merged(table: pa.Table) -> pa.Table:
    """A bucket's distinct pairs with their counts, those to be seated again, and which pairs each part asked for; questions about contexts pass through."""
    bucket = table.column("bucket")[0].as_py()
    rows, sent = [], []
    for part, keys, runs, near, at, counts in zip(*(table.column(x).to_pylist() for x in list(_SENT) if x != "bucket")):
        if near is None:
            rows.append((bucket, ASK - part, keys, None, None, None, None))
        else:
            sent.append((part, unpack(keys, _U, True), unpack(runs, np.int32), unpack(near, _U, True), at, counts))
    if not sent:
        return _rows(rows, _STATE)
    words, contexts = (np.unique(np.concatenate([x[i] for x in sent])) for i in (1, 3))
    width = len(contexts)
    ends = np.cumsum([0] + [int(x[2].sum()) for x in sent])
    key = np.empty(ends[-1], np.int64)
    for (_, keys, runs, near, at, _), i, j in zip(sent, ends, ends[1:]):
        key[i:j] = np.repeat(np.searchsorted(words, keys) * width, runs)
        key[i:j] += np.searchsorted(contexts, near)[unpack(at, np.int32)]
    order = np.argsort(key)
    key = key[order]
    new = _runs(key)
    start = np.flatnonzero(new)
    pair = np.empty(len(key), np.int32)
    pair[order] = np.cumsum(new, dtype=np.int32) - np.int32(1)
    count = np.add.reduceat(np.concatenate([unpack(x[5], np.int32) for x in sent])[order], start, dtype=np.int64)
    del order, new
    key = key[start]
    del start
    dish = key // width
    dish, c = dish.astype(np.int32), (key - dish * width).astype(np.int32)
    del key
    rows.append((bucket, ALL, pack(contexts, True), pack(dish, True), pack(c), pack(count), None))
    again = np.flatnonzero(count > 1)
    mine, at = np.unique(c[again], return_inverse=True)
    dishes, dish_at = np.unique(dish[again], return_inverse=True)
    first = np.bincount(dish, weights=count > 0).astype(np.int64)
    rows.append((bucket, AGAIN, pack(contexts[mine], True), pack(dish_at.astype(np.int32)), pack(at.astype(np.int32)), pack(count[again]), pack(first[dishes])))
    for x, i, j in zip(sent, ends, ends[1:]):
        rows.append((bucket, x[0], None, None, pack(pair[i:j], True), None, None))
    return _rows(rows, _STATE)


def _told(news: pa.Table | None) -> dict[str, list[bytes]]:
    heard: dict[str, list[bytes]] = {}
    if news is not None:
        for kind, _, payload in sorted(zip(*(news.column(x).to_pylist() for x in ("kind", "to", "payload"))), key=lambda r: r[:2]):
            heard.setdefault(kind, []).append(payload)
    return heard


def _sums(heard: dict, kind: str, width: int) -> np.ndarray:
    """Sums by context over all buckets, one row each, in the order of the contexts sent."""
    return np.concatenate([unpack(x, np.int64).reshape(width, -1) for x in heard.get(kind, ())] or [np.zeros((width, 0), np.int64)], axis=1)


def _to_contexts(kind: str, bucket: int, keys: np.ndarray, sums: np.ndarray, buckets: int) -> list[tuple]:
    """Messages to the buckets of contexts, one row of sums each."""
    bounds = bucket_bounds(keys, buckets)
    return [(kind, b, bucket, pack(keys[i:j], True), pack(np.ascontiguousarray(sums[:, i:j]).reshape(-1))) for b, (i, j) in enumerate(zip(bounds[:-1], bounds[1:])) if i < j]


def _opened(buckets: int):
    """What holds before the first sweep: customers and distinct words of all contexts, and of the root and the pairs what the discounts need."""

    def run(state: pa.Table) -> pa.Table:
        number, _, contexts, dish, at, count, _ = next(zip(*(state.column(x).to_pylist() for x in _STATE)))
        contexts, dish, at, count = unpack(contexts, _U, True), unpack(dish, np.int32, True), unpack(at, np.int32), unpack(count, np.int64)
        sums = np.stack([np.bincount(at, weights=x, minlength=len(contexts)) for x in (count, count > 0, count == 1)]).astype(np.int64)
        rows = _to_contexts("base", number, contexts, sums, buckets)
        first = np.bincount(dish, weights=count > 0)
        again = np.unique(at[count > 1])
        rows += _to_contexts("mine", number, contexts[again], np.zeros((1, len(again)), np.int64), buckets)
        root = [count.sum(), (first > 0).sum(), first.sum(), (first == 1).sum(), (first == 2).sum()]
        return _rows([*rows, ("root", -1, number, None, pack(np.array(root, np.int64)))], _NEWS)

    return run


def _weighed(vocabulary: int, root: tuple):
    """The part of a bucket's pairs in the likelihood of strength and discount, every dish at one table."""
    all_customers, root_discount = root

    def run(state: pa.Table, news: pa.Table) -> pa.Table:
        _, _, _, dish, at, count, first = next(zip(*(state.column(x).to_pylist() for x in _STATE)))
        dish, at, count, first = unpack(dish, np.int32), unpack(at, np.int32), unpack(count, np.int64), unpack(first, np.int64)
        opened = _sums(_told(news), "base", 3)[1]
        parent = root_probability(first[dish], all_customers, root_discount, vocabulary)
        fit = left_out_pairs(count, opened[at], parent)
        return _rows([("fit", -1, None, None, pack(fit.reshape(-1)))], _NEWS)

    return run


def _swept(sweep: int, vocabulary: int, root: tuple, strength: float, discount: float, buckets: int):
    """One Gibbs sweep over a bucket's dishes, against the root and the tables of each context as the sweep before left them."""
    all_customers, root_discount = root

    def run(state: pa.Table, news: pa.Table) -> pa.Table:
        number, _, contexts, dish, at, count, first = next(zip(*(state.column(x).to_pylist() for x in _STATE)))
        contexts, dish, at, count, first = unpack(contexts, _U, True), unpack(dish, np.int32), unpack(at, np.int32), unpack(count, np.int64), unpack(first, np.int64)
        heard = _told(news)
        n, m = len(count), len(first)
        if sweep:
            fixed = unpack(heard["fixed"][0], np.int64)
            opened = fixed + _sums(heard, "more", 1)[0]
            kept = list(unpack(heard["tables"][0], np.int64).reshape(min(sweep, KEPT), n))
            last = kept[-1]
        else:
            opened = fixed = _sums(heard, "base", 3)[1]
            kept, last = [], np.ones(n, np.int64)

        def at_root(tables: np.ndarray) -> np.ndarray:
            return first + np.bincount(dish, weights=tables - 1, minlength=m).astype(np.int64)

        # a party leaves its restaurant, and its tables leave the root, before it is seated again
        served = at_root(last)[dish] - last
        parent = root_probability(served, all_customers - last, root_discount, vocabulary - (served == 0))
        tables = seat(count, parent, opened[at] - last, strength, discount, np.random.default_rng([number, sweep]))
        kept = [*kept, tables][-KEPT:]
        more = [np.bincount(at, weights=t - 1, minlength=len(contexts)).astype(np.int64) for t in kept]
        rows = _to_contexts("more", number, contexts, np.stack(more if sweep == SWEEPS - 1 else more[-1:]), buckets)
        rows.append(("tables", -1, number, None, pack(np.concatenate(kept))))
        rows.append(("fixed", -1, number, None, pack(fixed)))
        report = [[f(at_root(t)) - f(first) for f in (np.sum, lambda x: (x == 1).sum(), lambda x: (x == 2).sum())] for t in kept]
        report = report if sweep == SWEEPS - 1 else report[-1:]
        return _rows([*rows, ("root", -1, number, None, pack(np.array(report, np.int64).reshape(-1)))], _NEWS)

    return run


def _by_context(rows: list[tuple], kind: str) -> tuple[np.ndarray, np.ndarray]:
    """The distinct contexts that rows of a kind tell of, and the sums of what they tell, a row a figure."""
    told = [(unpack(r[3], _U, True), unpack(r[4], np.int64)) for r in rows if r[0] == kind]
    known, inverse = np.unique(np.concatenate([k for k, _ in told]), return_inverse=True)
    values = np.concatenate([v.reshape(-1, len(k)) for k, v in told], axis=1)
    return known, np.stack([np.bincount(inverse, weights=v) for v in values]).astype(np.int64)


def _looked_up(asked: np.ndarray, known: np.ndarray, sums: np.ndarray) -> np.ndarray:
    """The sums of the contexts asked for; 0 for those nobody told of."""
    at = np.minimum(np.searchsorted(known, asked), len(known) - 1)
    return np.where(known[at] == asked, sums[:, at], 0)


def _summed(table: pa.Table) -> pa.Table:
    """Sums by context over the messages of all buckets, returned to each for the keys it asks with: ``mine`` for the sums of ``base``, ``more`` for its own.

    The sums of ``base`` are also kept as they are, as ``total``.
    """
    rows = list(zip(*(table.column(x).to_pylist() for x in ("kind", "to", "bucket", "keys", "payload"))))
    out = []
    for kind, asker in (("base", "mine"), ("more", "more")):
        if not any(r[0] == kind for r in rows):
            continue
        known, sums = _by_context(rows, kind)
        if kind == "base":
            out.append(("fit", -1, None, None, pack(left_out_contexts(*sums).reshape(-1))))
            out.append(("total", rows[0][1], None, pack(known, True), pack(sums.reshape(-1))))
        for r in rows:
            if r[0] == asker:
                out.append((kind, r[1], r[2], None, pack(_looked_up(unpack(r[3], _U, True), known, sums).reshape(-1))))
    return _rows(out, _NEWS)


def _answered(table: pa.Table) -> pa.Table:
    """To each part that asks a bucket of contexts: customers of its contexts and their tables after each sweep kept; the bucket is given as -1 - its number."""
    rows = list(zip(*(table.column(x).to_pylist() for x in ("kind", "to", "bucket", "keys", "payload"))))
    known, (customers, opened, _) = _by_context(rows, "total")
    figures = np.stack([customers, *[opened] * KEPT])
    if any(r[0] == "more" for r in rows):
        moved, extra = _by_context(rows, "more")
        figures[1:] += _looked_up(known, moved, extra)
    return _rows([(r[2], -1 - r[1], pack(_steps(_looked_up(unpack(r[3], _U, True), known, figures)))) for r in rows if r[0] == "ask"], _REPLY)


def _steps(rows) -> np.ndarray:
    """Rows that differ little, as the first and the differences of each from the one before."""
    return np.concatenate([rows[0], *(b - a for a, b in zip(rows, rows[1:]))])


def _replied(state: pa.Table, news: pa.Table) -> pa.Table:
    """To each part: count and tables of its pairs, then count and root customers of its words."""
    rows = list(zip(*(state.column(x).to_pylist() for x in ("bucket", "part", "dish", "at", "counts"))))
    number, _, dish, _, count = next(r for r in rows if r[1] == ALL)
    dish, count = unpack(dish, np.int32, True), unpack(count, np.int64)
    again = np.flatnonzero(count > 1)
    pairs, dishes = [count], [np.bincount(dish, weights=count).astype(np.int64)]
    for t in unpack(news.column("payload")[0].as_py(), np.int64).reshape(KEPT, -1):
        tables = np.minimum(count, 1)
        tables[again] = t
        pairs.append(tables)
        dishes.append(np.bincount(dish, weights=tables).astype(np.int64))
    out = []
    for _, part, _, at, _ in rows:
        if part >= 0:
            theirs = unpack(at, np.int32, True)
            d = dish[theirs]
            d = d[_runs(d)]
            out.append((part, number, pack(np.concatenate([_steps([x[at] for x in table]) for table, at in ((pairs, theirs), (dishes, d))]))))
    return _rows(out, _REPLY)


def _total(batches):
    """Sum packed arrays of equal length."""
    total = None
    for b in batches:
        for x in b.column("payload").to_pylist():
            v = unpack(x, np.int64)
            total = v if total is None else total + v
    if total is not None:
        yield pa.RecordBatch.from_arrays([pa.array([pack(total)], pa.binary())], names=["payload"])


def _gathered(news: DataFrame, length: int, kind: str = "root") -> np.ndarray:
    """Sum over buckets of their reports of a kind; partial sums per task, so the driver sees one short array a task."""
    rows = news.where(F.col("kind") == kind).select("payload").repartition(min(8, n_parts(news.sparkSession))).mapInArrow(_total, "payload binary").collect()
    return sum((unpack(bytes(r.payload), np.int64) for r in rows), np.zeros(length, np.int64))


def score_documents(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", parts: int | None = None) -> DataFrame:
    """``doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score`` per row.

    Training texts are those whose crc32(id) mod 7 is not 2.  ``base_score`` is the add-one
    unigram log10 probability, ``score`` the model's; both treat all unseen words alike.

    * null and empty texts hold the end token only; a null id counts as an empty text in crc32;
    * repeated rows are trained on and scored each on their own; an empty table gives an empty
      result; without any training text nothing is known and the model gives unseen words probability 1;
      behind a word that no training text holds the root serves; further columns are ignored.

    For every context the probabilities of the training vocabulary and one unseen word sum to 1.

    Counts cross the network as packed (word, context) pairs, once a part, so a word or context
    held by a third of all rows costs one entry a part; restaurants meet by word, where a hot
    context is spread over all buckets, and sums by context meet by context, one entry a bucket.
    The driver sees sums of the root only.
    """
    spark = docs.sparkSession
    n = parts or n_parts(spark)
    m = -(-n // 2)  # buckets of contexts; they hold far less than those of words, and messages go from each to each

    def send(table: pa.Table) -> pa.Table:
        p = _Part(table)
        part = table.column("part")[0].as_py()
        rows = [(part, b, pack(words, True), pack(runs), pack(near, True), pack(at), pack(counts)) for b, words, runs, near, at, counts in p.messages(n)]
        bounds = bucket_bounds(p.vocabulary, m)  # every word precedes another or the end
        return _rows([*rows, *[(part, b, pack(p.vocabulary[i:j], True), None, None, None, None) for b, (i, j) in enumerate(zip(bounds[:-1], bounds[1:])) if i < j]], _SENT)

    dealt_docs = dealt_packed(docs, n, id_col, text_col)
    # what later steps read is written in the shared folder and deleted once nothing reads it any more
    state, state_at = stored(dealt_docs.groupBy("part").applyInArrow(send, _ddl(_SENT)).groupBy("bucket").applyInArrow(_merged, _ddl(_STATE)), "seats")
    release()
    again, again_at = stored(state.where(F.col("part") == AGAIN), "seats")
    opened, opened_at = stored(state.where(F.col("part") == ALL).groupBy("bucket").applyInArrow(_opened(m), _ddl(_NEWS)), "seats")
    # names of contexts serve the questions only from here on, and pairs no longer need theirs
    rest = state.where(F.col("part") != AGAIN).withColumn("contexts", F.when(F.col("part") <= ASK, F.col("contexts"))).withColumn("at", F.when(F.col("part") >= 0, F.col("at")))
    rest, rest_at = stored(rest, "seats")
    discard(spark, state_at)
    n_train, vocabulary, customers, ones, twos = _gathered(opened, 5).tolist()
    roots = [(customers, _discount(ones, twos))]
    heard, heard_at = stored(opened.where("kind IN ('base', 'mine')").groupBy("to").applyInArrow(_summed, _ddl(_NEWS)), "seats")
    discard(spark, opened_at)
    grid = len(STRENGTHS) * len(DISCOUNTS)
    by_context, (totals, totals_at) = _gathered(heard, grid, "fit"), stored(heard.where("kind = 'total'"), "seats")
    heard = heard.where("kind = 'base'")
    by_pair = _gathered(again.groupBy("bucket").cogroup(heard.groupBy("bucket")).applyInArrow(_weighed(vocabulary, roots[0]), _ddl(_NEWS)), grid, "fit")
    i, j = np.unravel_index(np.argmax(by_context + by_pair), (len(STRENGTHS), len(DISCOUNTS)))
    strength, discount = float(STRENGTHS[i]), float(DISCOUNTS[j])
    for sweep in range(SWEEPS):
        release()
        news, news_at = stored(again.groupBy("bucket").cogroup(heard.groupBy("bucket")).applyInArrow(_swept(sweep, vocabulary, roots[-1], strength, discount, m), _ddl(_NEWS)), "seats")
        discard(spark, heard_at)
        last = sweep == SWEEPS - 1
        reports = _gathered(news, 3 * (KEPT if last else 1)).reshape(-1, 3)
        roots = [(customers + int(c), _discount(ones + int(o), twos + int(w))) for c, o, w in reports]
        if not last:
            heard, heard_at = stored(news.where("kind IN ('tables', 'fixed')").union(news.where("kind = 'more'").groupBy("to").applyInArrow(_summed, _ddl(_NEWS))), "seats")
            discard(spark, news_at)
    discard(spark, again_at)
    release()
    # a few numbers of the root, however large the corpus
    model = (n_train, vocabulary, strength, discount, roots)

    def finish(table: pa.Table, replies: pa.Table) -> pa.Table:
        names = ["doc_id", "held_out", "n_tokens", "n_known", "train_tokens", "base_score", "score"]
        kinds = [pa.int64(), pa.bool_(), pa.int64(), pa.int64(), pa.int64(), pa.float64(), pa.float64()]
        if not table.num_rows:
            return pa.Table.from_arrays([pa.array([], t) for t in kinds], names=names)
        p = _Part(table)
        n_train, vocabulary, strength, discount, roots = model
        bounds = bucket_bounds(p.vocabulary, m)
        got = dict(zip(replies.column("bucket").to_pylist(), replies.column("payload").to_pylist()))
        contexts = np.concatenate([np.cumsum(unpack(got.pop(-1 - b), np.int64).reshape(1 + KEPT, -1), axis=0) for b in range(m) if bounds[b] < bounds[b + 1]], axis=1)
        probability, dish = np.zeros(len(p.word)), np.zeros(len(p.word), np.int64)
        for b, at, words in p.slices(n):
            size, w = at.stop - at.start, words.stop - words.start
            pairs, by_word = np.split(unpack(got.pop(b), np.int64), [(1 + KEPT) * size])
            count, *tables = np.cumsum(pairs.reshape(-1, size), axis=0)
            dish[at], *served = np.cumsum(by_word.reshape(-1, w), axis=0)[:, p.word[at] - words.start]
            customers, *opened = contexts[:, p.context[at]]
            for s, (all_customers, root_discount) in enumerate(roots):
                parent = root_probability(served[s], all_customers, root_discount, vocabulary)
                probability[at] += context_probability(count, tables[s], customers, opened[s], parent, strength, discount)
        del contexts, got
        trim()
        score = p.per_document(np.log10(probability / KEPT)[p.pair])
        del probability
        plain = p.per_document(np.log10((dish + 1) / (n_train + vocabulary + 1))[p.pair])
        known = p.per_document((dish > 0)[p.pair].astype(np.int64))
        values = [p.ids, [held_out(i) for i in p.ids], p.sizes, known, np.full(len(p.ids), n_train), plain, score]
        return pa.Table.from_arrays([pa.array(v, t) for v, t in zip(values, kinds)], names=names)

    asks = rest.where(F.col("part") <= ASK).select(F.lit("ask").alias("kind"), F.col("bucket").alias("to"), (ASK - F.col("part")).alias("bucket"), F.col("contexts").alias("keys"), F.lit(None).cast("binary").alias("payload"))
    answers = asks.union(totals).union(news.where("kind = 'more'")).groupBy("to").applyInArrow(_answered, _ddl(_REPLY))
    replies = rest.where(F.col("part") >= ALL).groupBy("bucket").cogroup(news.where("kind = 'tables'").groupBy("bucket")).applyInArrow(_replied, _ddl(_REPLY)).union(answers)
    replies, _ = stored(replies, "seats")
    for path in (rest_at, totals_at, news_at):
        discard(spark, path)
    release()
    return dealt_docs.groupBy("part").cogroup(replies.groupBy("part")).applyInArrow(
        finish, "doc_id long, held_out boolean, n_tokens long, n_known long, train_tokens long, base_score double, score double"
    )


def op8_pitman_yor(spark, sf_dir: str) -> DataFrame:
    return score_documents(spark.read.parquet(f"{sf_dir}/documents.parquet"))
