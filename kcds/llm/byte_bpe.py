"""Byte-level BPE encoding and decoding with a two-tier lookup.

A pre-token that is a vocabulary entry is resolved whole by a minimal perfect hash; any
other is merged over a linked list of its bytes with a heap of candidate merges.
"""

from __future__ import annotations

import base64
import hashlib
import heapq
from pathlib import Path

import numpy as np
import pyarrow as pa
import regex
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from kcds.llm.arrow import slices

_MASK = (1 << 64) - 1
#: Distinct short pre-tokens whose ids a worker remembers; beyond that it starts over.
MEMO_ENTRIES, MEMO_BYTES = 400_000, 48


def read_ranks(path: str) -> dict[bytes, int]:
    """The merge ranks of a ``.tiktoken`` file: base64 token and rank on each line."""
    lines = (line.split() for line in Path(path).read_bytes().splitlines() if line.strip())
    return {base64.b64decode(token): int(rank) for token, rank in lines}


def _slot(h: int, seed: int, n: int) -> int:
    x = (h ^ (seed * 0x9E3779B97F4A7C15)) & _MASK
    x = ((x ^ (x >> 32)) * 0xD6E8FEB86659FD93) & _MASK
    return (x ^ (x >> 32)) % n


class PerfectHash:
    """Minimal perfect hash by hash-and-displace: n keys in n slots, one seed per bucket of about three keys."""

    def __init__(self, ranks: dict[bytes, int]):
        keys = sorted(ranks)
        n = self.n = len(keys)
        self.n_buckets = n // 3 + 1
        buckets: list[list[tuple[int, bytes]]] = [[] for _ in range(self.n_buckets)]
        for k in keys:
            h = xxhash.xxh3_64_intdigest(k)
            buckets[(h >> 32) % self.n_buckets].append((h, k))
        self.seeds = [0] * self.n_buckets
        self.slots: list[bytes | None] = [None] * n
        self.ids = [0] * n
        free = bytearray(b"\1") * n
        order = sorted(range(self.n_buckets), key=lambda b: -len(buckets[b]))
        spare = iter(())
        for b in order:
            members = buckets[b]
            if len(members) > 1:
                seed = 1
                while True:
                    put = {_slot(h, seed, n) for h, _ in members}
                    if len(put) == len(members) and all(free[s] for s in put):
                        break
                    seed += 1
                self.seeds[b] = seed
                for h, k in members:
                    self._fill(_slot(h, seed, n), k, ranks[k], free)
            elif members:  # single keys take the slots that are left, named outright
                if self.seeds[b] == 0 and not isinstance(spare, filter):
                    spare = filter(free.__getitem__, range(n))
                s = next(spare)
                self.seeds[b] = -s - 1
                self._fill(s, members[0][1], ranks[members[0][1]], free)

    def _fill(self, slot: int, key: bytes, rank: int, free: bytearray) -> None:
        self.slots[slot], self.ids[slot] = key, rank
        free[slot] = 0

    def get(self, key: bytes) -> int | None:
        """The rank of key, or None: a key outside the vocabulary lands on a slot that holds other bytes."""
        h = xxhash.xxh3_64_intdigest(key)
        seed = self.seeds[(h >> 32) % self.n_buckets]
        slot = -seed - 1 if seed < 0 else _slot(h, seed, self.n)
        return self.ids[slot] if self.slots[slot] == key else None


def merge_bytes(piece: bytes, rank_of) -> list[int]:
    """Ids of a piece by repeatedly merging its lowest-ranked adjacent pair, the leftmost on ties.

    ``rank_of`` gives the rank of a byte string or None.
    The pieces form a linked list over byte positions; a heap holds candidate merges and
    stale entries are recognised by the end they were made for.  O(n log n) for n bytes.
    """
    n = len(piece)
    after, before = list(range(1, n + 1)), list(range(-1, n - 1))
    alive = bytearray(b"\1") * n
    heap: list[tuple[int, int, int, int]] = []

    def offer(i: int) -> None:
        j = after[i]
        if j < n:
            end = after[j]
            rank = rank_of(piece[i:end])
            if rank is not None:
                heapq.heappush(heap, (rank, i, j, end))

    for i in range(n - 1):
        offer(i)
    while heap:
        _, i, j, end = heapq.heappop(heap)
        if not (alive[i] and after[i] == j and j < n and alive[j] and after[j] == end):
            continue
        alive[j] = 0
        after[i] = end
        if end < n:
            before[end] = i
        offer(i)
        if before[i] >= 0:
            offer(before[i])
    out, i = [], 0
    while i < n:
        out.append(rank_of(piece[i : after[i]]))
        i = after[i]
    return out


class _Memo(dict):
    """Packed ids by pre-token; a miss goes through the two tiers."""

    def __init__(self, table: PerfectHash, ranks: dict[bytes, int]):
        super().__init__()
        self.table, self.rank_of = table, ranks.get

    def __missing__(self, token: str) -> bytes:
        raw = token.encode()
        whole = self.table.get(raw)
        ids = [whole] if whole is not None else merge_bytes(raw, self.rank_of)
        packed = np.array(ids, dtype="<u4").tobytes()
        if len(raw) <= MEMO_BYTES:
            if len(self) >= MEMO_ENTRIES:
                self.clear()
            self[token] = packed
        return packed


class ByteBPE:
    """Encoder and decoder for one vocabulary; small enough to broadcast (a fixed vocabulary, not corpus data)."""

    def __init__(self, ranks: dict[bytes, int], pattern: str):
        self.table, self.pattern = PerfectHash(ranks), pattern
        self.vocab = [b""] * (max(ranks.values()) + 1)
        for token, rank in ranks.items():
            self.vocab[rank] = token

        self.made: tuple | None = None

    def __getstate__(self):
        return self.__dict__ | {"made": None}

    def worker(self) -> tuple:
        """(encode to packed little-endian ids, decode packed ids); one memo serves all tasks of a worker process."""
        self.made = self.made or self._make()
        return self.made

    def _make(self) -> tuple:
        ranks = {token: rank for rank, token in enumerate(self.vocab) if token}
        memo, find, vocab = _Memo(self.table, ranks), regex.compile(self.pattern).findall, self.vocab

        def encode(text: str) -> bytes:
            return b"".join(map(memo.__getitem__, find(text)))

        def decode(packed: bytes) -> bytes:
            return b"".join(map(vocab.__getitem__, np.frombuffer(packed, dtype="<u4").tolist()))

        return encode, decode


def encode_documents(docs: DataFrame, vocabulary_path: str, pattern: str, id_col: str = "doc_id", text_col: str = "text", with_ids: bool = False) -> DataFrame:
    """``doc_id, n_tokens, ids_sha256, decoded_sha256`` and, if asked for, ``ids`` (packed little-endian uint32).

    Every pre-token (match of ``pattern``) of the whole text is encoded on its own, without
    special tokens; the ids are then decoded again and the bytes hashed.  Null and empty
    texts give no tokens; null ids stay null; repeated rows are encoded each on their own;
    an empty table gives an empty result; further columns are ignored.  No shuffle: each
    task streams its own rows, in slices of bounded size.
    """
    coder = docs.sparkSession.sparkContext.broadcast(ByteBPE(read_ranks(vocabulary_path), pattern))
    schema = "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string" + ", ids binary" * with_ids

    def run(batches):
        encode, decode = coder.value.worker()
        for whole in batches:
            for batch in slices(whole, "text"):
                packed = [encode(t) if t else b"" for t in batch.column("text").to_pylist()]
                cols = {
                    "doc_id": batch.column("doc_id"),
                    "n_tokens": pa.array([len(p) // 4 for p in packed], pa.int64()),
                    "ids_sha256": pa.array([hashlib.sha256(p).hexdigest() for p in packed]),
                    "decoded_sha256": pa.array([hashlib.sha256(decode(p)).hexdigest() for p in packed]),
                }
                if with_ids:
                    cols["ids"] = pa.array(packed, pa.binary())
                yield pa.RecordBatch.from_pydict(cols)

    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text")).mapInArrow(run, schema)


def op10_byte_bpe(spark, sf_dir: str) -> DataFrame:
    from kcds import _tokenizer_assets

    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    return encode_documents(docs, _tokenizer_assets.path("byte_bpe_multi_50k.tiktoken"), _tokenizer_assets.PATTERN)
