"""Graphs derived from the relational, event, vector, document and page tables, each with its SQL twin.

``GRAPHS[gid](spark, sf_dir)`` gives canonical edges (src, dst); ``SQL[gid]`` is the same rule
for DuckDB as a query with columns src and dst.
"""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from kcds.packing import pack, ranges, unpack
from kcds.session import durable, held, release

#: Vectors a block of the cosine graph holds.
BLOCK = 1024
#: Pairs of members, counted once for each list of members, that one task makes.
PART_PAIRS = 8_000_000
#: Pairs that are made before equal ones are merged.
STEP_PAIRS = 4_000_000
#: Edges up to which a graph is written as rows; beyond it the packed lists are unpacked whenever it is read.
ROW_EDGES = 2_000_000


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _sharing(rows: DataFrame, item: str, member: str, least: int) -> DataFrame:
    """Pairs of members that share at least ``least`` items."""
    d = rows.select(F.col(item).alias("i"), F.col(member).cast("long").alias("m")).where("i IS NOT NULL AND m IS NOT NULL").distinct()
    pairs = d.withColumnRenamed("m", "src").join(d.withColumnRenamed("m", "dst"), "i").where("src < dst")
    if least == 1:
        return pairs.select("src", "dst").distinct()
    return pairs.groupBy("src", "dst").agg(F.count("*").alias("n")).where(F.col("n") >= least).select("src", "dst")


def _home(members: np.ndarray, parts: int) -> np.ndarray:
    """The part that makes the pairs whose smaller end is a member."""
    return ((members.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(33)).astype(np.int64) % parts


def _to_parts(parts: int) -> Callable:
    """Batches of lists (members, n) of members as one row for each part that one of their members belongs to."""

    def run(batches):
        for b in batches:
            lists, times = b.column("members"), b.column("n").to_numpy()
            flat, sizes = lists.flatten().to_numpy(), lists.value_lengths().to_numpy().astype(np.int64)
            of = np.repeat(np.arange(len(sizes)), sizes)
            first = np.cumsum(sizes) - sizes
            # a list's largest member is the smaller end of no pair
            asks = np.unique((_home(flat, parts) * len(sizes) + of)[np.arange(len(flat)) < (first + sizes - 1)[of]])
            rows = []
            for of_part in np.split(asks, np.flatnonzero(np.diff(asks // len(sizes))) + 1) if len(asks) else []:
                part, of_part = int(of_part[0]) // len(sizes), of_part % len(sizes)
                rows.append((part, pack(flat[ranges(first[of_part], sizes[of_part])]), pack(sizes[of_part]), pack(times[of_part])))
            kinds = (pa.int64(), pa.binary(), pa.binary(), pa.binary())
            yield pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], t) for i, t in enumerate(kinds)], names=["part", "flat", "sizes", "times"])

    return run


def _merged(keys: np.ndarray, times: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Ascending distinct keys and how many times each occurs in all."""
    order = np.argsort(keys, kind="stable")
    keys, times = keys[order], times[order]
    at = np.flatnonzero(np.diff(keys, prepend=keys[0] - 1)) if len(keys) else np.empty(0, np.int64)
    return keys[at], np.add.reduceat(times, at) if len(at) else times


def _pairs_of(parts: int, least: int) -> Callable:
    """A part's lists as (u, outs): of each of its members the larger ones, packed, that share at least ``least`` lists with it."""

    def run(table: pa.Table) -> pa.Table:
        part = table.column("part")[0].as_py()
        flat, sizes, times = (np.concatenate([unpack(x) for x in table.column(c).to_pylist()]) for c in ("flat", "sizes", "times"))
        ids, at = np.unique(flat, return_inverse=True)
        ends = np.repeat(np.cumsum(sizes), sizes)
        own = np.flatnonzero(_home(flat, parts) == part)
        many = ends[own] - own - 1
        own, many = own[many > 0], many[many > 0]
        weight = np.repeat(times, sizes)[own]
        cuts = np.flatnonzero(np.diff(np.cumsum(many) // STEP_PAIRS, prepend=0))
        keys, counts = np.empty(0, np.int64), np.empty(0, np.int64)
        for x, n, w in zip(np.split(own, cuts), np.split(many, cuts), np.split(weight, cuts)):
            pairs = np.repeat(at[x], n) * len(ids) + at[ranges(x + 1, n)]
            if least == 1:
                keys = np.unique(np.concatenate([keys, np.unique(pairs)])) if len(keys) else np.unique(pairs)
            else:
                fresh, again = _merged(pairs, np.repeat(w, n))
                keys, counts = _merged(np.concatenate([keys, fresh]), np.concatenate([counts, again]))
        if least > 1:
            keys = keys[counts >= least]
        src, dst = keys // max(len(ids), 1), keys % max(len(ids), 1)
        first = np.flatnonzero(np.diff(src, prepend=-1))
        outs = [pack(ids[x]) for x in np.split(dst, first[1:])] if len(first) else []
        return pa.table({"u": pa.array(ids[src[first]], pa.int64()), "outs": pa.array(outs, pa.binary()), "n": pa.array(np.diff(np.append(first, len(src))), pa.int64())})

    return run


def _unpacked(batches):
    """Lists (u, outs) as edges, some 100,000 in a batch."""
    for b in batches:
        u, outs = b.column("u").to_numpy(), b.column("outs").to_pylist()
        begin, held_, size = 0, [], 0
        for i, x in enumerate(outs):
            held_.append(unpack(x))
            size += len(held_[-1])
            if size >= 100_000 or i == len(outs) - 1:
                src = np.repeat(u[begin : i + 1], [len(h) for h in held_])
                yield pa.RecordBatch.from_arrays([pa.array(src), pa.array(np.concatenate(held_))], names=["src", "dst"])
                begin, held_, size = i + 1, [], 0


def _sharing_packed(rows: DataFrame, item: str, member: str, least: int) -> DataFrame:
    """The pairs of _sharing, made inside tasks: members of an item go as packed lists, once to each part, and no pair is shuffled.

    Items with the same members count as one of as many.  The edges are kept as packed lists, sorted by both ends.
    """
    spark = rows.sparkSession
    d = rows.select(F.col(item).alias("i"), F.col(member).cast("long").alias("m")).where("i IS NOT NULL AND m IS NOT NULL").distinct()
    lists = d.groupBy("i").agg(F.sort_array(F.collect_list("m")).alias("members")).where("size(members) > 1").groupBy("members").agg(F.count("*").alias("n"))
    lists = durable(lists)
    size = F.size("members").cast("decimal(19,0)")
    parts = max(1, -(-int(lists.agg(F.sum(size * (size - 1) / 2)).first()[0] or 0) // PART_PAIRS))
    sent = lists.mapInArrow(_to_parts(parts), "part long, flat binary, sizes binary, times binary")
    packed = durable(sent.groupBy("part").applyInArrow(_pairs_of(parts, least), "u long, outs binary, n long"))
    del lists, sent
    release()
    edges = packed.select("u", "outs").mapInArrow(_unpacked, "src long, dst long")
    few = (packed.agg(F.sum("n")).first()[0] or 0) <= ROW_EDGES
    return held(durable(edges) if few else edges)


def _sharing_sql(rows: str, least: int) -> str:
    return f"SELECT a.m AS src, b.m AS dst FROM ({rows}) a JOIN ({rows}) b ON a.i = b.i AND a.m < b.m GROUP BY 1, 2 HAVING count(*) >= {least}"


def parts_in_orders(least: int) -> Callable:
    return lambda spark, d: _sharing(table(spark, d, "lineitem"), "l_orderkey", "l_partkey", least)


def suppliers_in_orders(least: int) -> Callable:
    return lambda spark, d: _sharing(table(spark, d, "lineitem"), "l_orderkey", "l_suppkey", least)


def nation_traffic(spark: SparkSession, d: str) -> DataFrame:
    """Nation pairs (supplier's, customer's) with at least 1.3 times the mean number of lines of all pairs that occur."""
    lines = table(spark, d, "lineitem").select("l_orderkey", "l_suppkey")
    lines = lines.join(table(spark, d, "orders").select("o_orderkey", "o_custkey"), F.col("l_orderkey") == F.col("o_orderkey"))
    lines = lines.join(table(spark, d, "supplier").select("s_suppkey", F.col("s_nationkey").cast("long").alias("sn")), F.col("l_suppkey") == F.col("s_suppkey"))
    lines = lines.join(table(spark, d, "customer").select("c_custkey", F.col("c_nationkey").cast("long").alias("cn")), F.col("o_custkey") == F.col("c_custkey"))
    pairs = lines.where("sn <> cn").groupBy(F.least("sn", "cn").alias("src"), F.greatest("sn", "cn").alias("dst")).agg(F.count("*").alias("n"))
    total = pairs.agg(F.sum("n"), F.count("*")).first()  # one row
    return pairs.where(F.col("n") * 10 * (total[1] or 1) >= 13 * (total[0] or 0)).select("src", "dst")


def customers_of_offer(spark: SparkSession, d: str) -> DataFrame:
    lines = table(spark, d, "lineitem").join(table(spark, d, "orders"), F.col("l_orderkey") == F.col("o_orderkey"))
    return _sharing(lines.select(F.struct("l_partkey", "l_suppkey").alias("offer"), "o_custkey"), "offer", "o_custkey", 1)


def supplier_part(spark: SparkSession, d: str) -> DataFrame:
    """Bipartite, so without triangles; parts are shifted by a million."""
    return table(spark, d, "lineitem").select(F.col("l_suppkey").cast("long").alias("src"), (F.col("l_partkey") + 1_000_000).cast("long").alias("dst")).distinct()


def users_at_once(seconds: int) -> Callable:
    def build(spark: SparkSession, d: str) -> DataFrame:
        e = table(spark, d, "events")
        bucket = F.floor(F.unix_micros(F.col("ts").cast("timestamp")) / F.lit(1_000_000 * seconds))
        return _sharing_packed(e.select(F.struct("event_type", bucket.alias("b")).alias("i"), "user_id"), "i", "user_id", 1)

    return build


def cosine_pairs(least: float) -> Callable:
    """Vector pairs with cosine >= ``least``: blocks of vectors meet pairwise, each pair of blocks is one matrix product."""

    def build(spark: SparkSession, d: str) -> DataFrame:
        v = table(spark, d, "embeddings").select(F.col("vec_id").cast("long").alias("id"), "embedding")
        n_blocks = max(1, -(-v.count() // BLOCK))
        v = v.withColumn("block", F.pmod(F.xxhash64("id"), F.lit(n_blocks)))
        ahead = v.withColumn("other", F.explode(F.sequence(F.col("block"), F.lit(n_blocks - 1)))).select(F.col("block").alias("x"), F.col("other").alias("y"), F.lit(0).alias("side"), "id", "embedding")
        behind = v.withColumn("other", F.explode(F.sequence(F.lit(0).cast("long"), F.col("block")))).select(F.col("other").alias("x"), F.col("block").alias("y"), F.lit(1).alias("side"), "id", "embedding")

        def run(t: pa.Table) -> pa.Table:
            ids, side = t.column("id").to_numpy(), t.column("side").to_numpy()
            m = np.stack([np.asarray(e, np.float64) for e in t.column("embedding").to_pylist()])
            m /= np.maximum(np.linalg.norm(m, axis=1, keepdims=True), 1e-300)
            a, b = side == 0, side == 1
            i, j = np.nonzero(m[a] @ m[b].T >= least) if a.any() and b.any() else (np.empty(0, int), np.empty(0, int))
            s, e = ids[a][i], ids[b][j]
            keep = s != e
            # a pair of ids always meets in the same pair of blocks, so copies are dropped here
            found = np.unique(np.stack([np.minimum(s, e)[keep], np.maximum(s, e)[keep]], axis=1).astype(np.int64), axis=0)
            return pa.table({"src": pa.array(found[:, 0]), "dst": pa.array(found[:, 1])})

        return ahead.union(behind).groupBy("x", "y").applyInArrow(run, "src long, dst long")

    return build


def equal_texts(spark: SparkSession, d: str) -> DataFrame:
    return _sharing(table(spark, d, "documents").select(F.sha2("text", 256).alias("i"), "doc_id"), "i", "doc_id", 1)


def shared_lines(spark: SparkSession, d: str) -> DataFrame:
    """Documents with at least two common trimmed lines of 30 characters or more that occur in 2 to 200 documents."""
    lines = table(spark, d, "documents").select("doc_id", F.explode(F.split("text", "\n")).alias("l")).select("doc_id", F.trim("l").alias("l")).where("length(l) >= 30").distinct()
    usual = lines.groupBy("l").agg(F.count("*").alias("n")).where("n BETWEEN 2 AND 200").select("l")
    return _sharing(lines.join(usual, "l"), "l", "doc_id", 2)


def shared_links(spark: SparkSession, d: str) -> DataFrame:
    hrefs = F.explode(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1)))
    return _sharing_packed(table(spark, d, "pages").select("page_id", hrefs.alias("h")), "h", "page_id", 2)


def same_turns(spark: SparkSession, d: str) -> DataFrame:
    return _sharing(table(spark, d, "conversations"), "text", "conv_id", 1)


GRAPHS: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "part_co1": parts_in_orders(1),
    "part_co2": parts_in_orders(2),
    "supp_1": suppliers_in_orders(1),
    "supp_30": suppliers_in_orders(30),
    "nation13": nation_traffic,
    "cust_ps": customers_of_offer,
    "bip_sp": supplier_part,
    "events_60s": users_at_once(60),
    "events_300s": users_at_once(300),
    "emb_30": cosine_pairs(0.30),
    "doc_exact": equal_texts,
    "doc_line2": shared_lines,
    "page_href2": shared_links,
    "conv_turn": same_turns,
}

_LINES = "SELECT DISTINCT doc_id AS m, trim(l) AS i FROM (SELECT doc_id, unnest(string_split(text, chr(10))) AS l FROM documents) WHERE length(trim(l)) >= 30"
_PAIRS = """SELECT least(s_nationkey, c_nationkey) AS src, greatest(s_nationkey, c_nationkey) AS dst, count(*) AS n
  FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN supplier ON l_suppkey = s_suppkey JOIN customer ON o_custkey = c_custkey
  WHERE s_nationkey <> c_nationkey GROUP BY 1, 2"""


def _users_sql(seconds: int) -> str:
    return _sharing_sql(f"SELECT DISTINCT user_id AS m, event_type || ':' || (epoch_us(ts) // {seconds * 1_000_000}) AS i FROM events", 1)


SQL: dict[str, str] = {
    "part_co1": _sharing_sql("SELECT DISTINCT l_partkey AS m, l_orderkey AS i FROM lineitem", 1),
    "part_co2": _sharing_sql("SELECT DISTINCT l_partkey AS m, l_orderkey AS i FROM lineitem", 2),
    "supp_1": _sharing_sql("SELECT DISTINCT l_suppkey AS m, l_orderkey AS i FROM lineitem", 1),
    "supp_30": _sharing_sql("SELECT DISTINCT l_suppkey AS m, l_orderkey AS i FROM lineitem", 30),
    "nation13": f"SELECT src::BIGINT AS src, dst::BIGINT AS dst FROM ({_PAIRS}) WHERE n * 10 * (SELECT count(*) FROM ({_PAIRS})) >= 13 * (SELECT sum(n) FROM ({_PAIRS}))",
    "cust_ps": _sharing_sql("SELECT DISTINCT o_custkey AS m, l_partkey || ':' || l_suppkey AS i FROM lineitem JOIN orders ON l_orderkey = o_orderkey", 1),
    "bip_sp": "SELECT DISTINCT l_suppkey AS src, l_partkey + 1000000 AS dst FROM lineitem",
    "events_60s": _users_sql(60),
    "events_300s": _users_sql(300),
    "emb_30": "SELECT a.vec_id AS src, b.vec_id AS dst FROM embeddings a JOIN embeddings b ON a.vec_id < b.vec_id WHERE list_cosine_similarity(a.embedding::DOUBLE[], b.embedding::DOUBLE[]) >= 0.30",
    "doc_exact": _sharing_sql("SELECT DISTINCT doc_id AS m, text AS i FROM documents", 1),
    "doc_line2": _sharing_sql(f"SELECT m, i FROM ({_LINES}) WHERE i IN (SELECT i FROM ({_LINES}) GROUP BY i HAVING count(*) BETWEEN 2 AND 200)", 2),
    "page_href2": _sharing_sql("SELECT DISTINCT page_id AS m, unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS i FROM pages", 2),
    "conv_turn": _sharing_sql("SELECT DISTINCT conv_id AS m, text AS i FROM conversations", 1),
}
