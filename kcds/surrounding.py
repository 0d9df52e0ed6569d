"""Queries for the operators around the engine: scans, joins, aggregates, windows, sets, functions, sources, streams.

``QUERIES[name] = (run(spark, sf_dir), SQL twin or None)``.
"""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from kcds.functions import sql as functions
from kcds.operators import cliques, components, core, graph, twins
from kcds.operators.components import both_ways
from kcds.plans import pipeline
from kcds.session import checkpoint_dir, durable
from kcds.sources import datasource, generators
from kcds.sources.graphs import GRAPHS, SQL, table
from kcds.streaming import windows

QUERIES: dict = {}


def query(name: str, sql: str | None = None):
    def register(run):
        QUERIES[name] = (run, sql)
        return run

    return register


_E = {g: f"e AS MATERIALIZED ({SQL[g]})" for g in SQL}
_TRI = "c AS MATERIALIZED (SELECT a.src AS c1, a.dst AS c2, b.dst AS c3 FROM e a JOIN e b ON a.src = b.src AND a.dst < b.dst JOIN e x ON x.src = a.dst AND x.dst = b.dst)"
_DEG = "d AS (SELECT v, count(*) AS deg FROM (SELECT src AS v FROM e UNION ALL SELECT dst FROM e) GROUP BY v)"
_TDEG = "t AS (SELECT v, count(*) AS cdeg FROM (SELECT c1 AS v FROM c UNION ALL SELECT c2 FROM c UNION ALL SELECT c3 FROM c) GROUP BY v)"


# scans and filters


@query("scan_pruned_lineitem", "SELECT l_orderkey, l_partkey, l_quantity FROM lineitem WHERE l_shipdate >= TIMESTAMP '1996-01-01' AND l_shipdate < TIMESTAMP '1997-01-01'")
def scan_pruned_lineitem(spark, d):
    in_1996 = (F.col("l_shipdate") >= F.lit("1996-01-01").cast("timestamp_ntz")) & (F.col("l_shipdate") < F.lit("1997-01-01").cast("timestamp_ntz"))
    return table(spark, d, "lineitem").where(in_1996).select("l_orderkey", "l_partkey", "l_quantity")


@query("filter_null_safe_types", "SELECT event_id, user_id FROM events WHERE event_type IN ('click', 'purchase') AND user_id IS NOT DISTINCT FROM user_id AND value BETWEEN 10 AND 60")
def filter_null_safe_types(spark, d):
    e = table(spark, d, "events")
    return e.where(F.col("event_type").isin("click", "purchase") & F.col("user_id").eqNullSafe(F.col("user_id")) & F.col("value").between(10, 60)).select("event_id", "user_id")


# joins


def _by_strategy(hint: str):
    def run(spark, d):
        rows = table(spark, d, "lineitem").select("l_orderkey", F.col("l_suppkey").alias("s")).distinct()
        if hint == "broadcast" and rows.count() > 2_000_000:  # beyond that, another way
            other = rows.hint("merge")
        else:
            other = rows.hint(hint)
        pairs = rows.withColumnRenamed("s", "src").join(other.withColumnRenamed("s", "dst"), "l_orderkey").where("src < dst")
        return pairs.groupBy("src", "dst").agg(F.count("*").alias("n_orders"))

    return run


for _name, _hint in (("hash", "shuffle_hash"), ("merge", "merge"), ("broadcast", "broadcast")):
    QUERIES[f"edges_from_orders_{_name}"] = (
        _by_strategy(_hint),
        "WITH r AS (SELECT DISTINCT l_orderkey, l_suppkey AS s FROM lineitem) SELECT a.s AS src, b.s AS dst, count(*) AS n_orders FROM r a JOIN r b USING (l_orderkey) WHERE a.s < b.s GROUP BY 1, 2",
    )

_COPIES = "SELECT doc_id FROM (SELECT doc_id, count(*) OVER (PARTITION BY text) AS n FROM documents) WHERE n > 1"


def _in_copies(spark, d) -> DataFrame:
    return graph.vertices(GRAPHS["doc_exact"](spark, d)).withColumnRenamed("v", "doc_id")


@query("semi_members_docs", f"SELECT doc_id, lang, source FROM documents WHERE doc_id IN ({_COPIES})")
def semi_members_docs(spark, d):
    return table(spark, d, "documents").select("doc_id", "lang", "source").join(_in_copies(spark, d), "doc_id", "left_semi")


@query("anti_nonmembers_docs", f"SELECT doc_id, lang, source FROM documents WHERE doc_id NOT IN ({_COPIES})")
def anti_nonmembers_docs(spark, d):
    return table(spark, d, "documents").select("doc_id", "lang", "source").join(_in_copies(spark, d), "doc_id", "left_anti")


@query("outer_isolated_users", f"WITH {_E['events_60s']}, {_DEG} SELECT u.user_id, coalesce(d.deg, 0) AS deg FROM (SELECT DISTINCT user_id FROM events) u LEFT JOIN d ON d.v = u.user_id WHERE coalesce(d.deg, 0) <= 1")
def outer_isolated_users(spark, d):
    users = table(spark, d, "events").select("user_id").distinct()
    deg = graph.degrees(GRAPHS["events_60s"](spark, d))
    return users.join(deg, F.col("user_id") == F.col("v"), "left").select("user_id", F.coalesce("deg", F.lit(0)).cast("long").alias("deg")).where("deg <= 1")


@query("full_diff_k3_k4")
def full_diff_k3_k4(spark, d):
    """Vertices in the densest set of triangles or of 4-cliques, but not in both."""
    e = durable(GRAPHS["supp_30"](spark, d))
    a, b = (pipeline.densest(e, k).members.select(F.col("v").alias(f"v{k}")) for k in (3, 4))
    return a.join(b, F.col("v3") == F.col("v4"), "full").where("v3 IS NULL OR v4 IS NULL").select(F.coalesce("v3", "v4").alias("v"), F.col("v3").isNotNull().alias("in_k3"))


@query("theta_core_thresholds", f"WITH {_E['supp_30']}, {_DEG}, t AS (SELECT DISTINCT deg AS tau FROM d) SELECT tau, count(*) AS n_at_least FROM t JOIN d ON d.deg >= tau GROUP BY tau")
def theta_core_thresholds(spark, d):
    deg = durable(graph.degrees(GRAPHS["supp_30"](spark, d)))
    taus = deg.select(F.col("deg").alias("tau")).distinct()
    return taus.join(deg, F.col("deg") >= F.col("tau")).groupBy("tau").agg(F.count("*").alias("n_at_least"))


@query(
    "range_event_pairs_300s",
    "WITH x AS (SELECT event_type, user_id, epoch_us(ts) AS t FROM events) SELECT least(a.user_id, b.user_id) AS src, greatest(a.user_id, b.user_id) AS dst, count(*) AS n "
    "FROM x a JOIN x b ON a.event_type = b.event_type AND a.user_id < b.user_id AND abs(a.t - b.t) <= 300000000 GROUP BY 1, 2",
)
def range_event_pairs_300s(spark, d):
    """Exact 300-second neighbours: an equi-join on the bucket and its two neighbours, then the distance itself."""
    e = table(spark, d, "events").select("event_type", "user_id", F.unix_micros(F.col("ts").cast("timestamp")).alias("t"))
    e = e.withColumn("b", F.floor(F.col("t") / 300_000_000))
    right = e.select("event_type", F.col("user_id").alias("u2"), F.col("t").alias("t2"), F.explode(F.array(F.col("b") - 1, F.col("b"), F.col("b") + 1)).alias("b"))
    near = e.join(right, ["event_type", "b"]).where((F.col("user_id") < F.col("u2")) & (F.abs(F.col("t") - F.col("t2")) <= 300_000_000))
    return near.groupBy(F.col("user_id").alias("src"), F.col("u2").alias("dst")).agg(F.count("*").alias("n"))


@query("asof_last_order", "SELECT o_orderkey, lag(o_orderkey) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey) AS previous FROM orders")
def asof_last_order(spark, d):
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
    return table(spark, d, "orders").select("o_orderkey", F.lag("o_orderkey").over(w).alias("previous"))


@query("lateral_top3_neighbors", f"WITH {_E['part_co2']}, {_DEG}, a AS (SELECT src, dst FROM e UNION ALL SELECT dst, src FROM e) SELECT src AS v, dst AS neighbor FROM (SELECT src, dst, row_number() OVER (PARTITION BY src ORDER BY deg DESC, dst) AS i FROM a JOIN d ON d.v = dst) WHERE i <= 3")
def lateral_top3_neighbors(spark, d):
    e = durable(GRAPHS["part_co2"](spark, d))
    arcs = both_ways(e).join(graph.degrees(e).withColumnRenamed("v", "dst"), "dst")
    w = Window.partitionBy("src").orderBy(F.desc("deg"), "dst")
    return arcs.withColumn("i", F.row_number().over(w)).where("i <= 3").select(F.col("src").alias("v"), F.col("dst").alias("neighbor"))


# aggregation


@query("agg_support_distinct", "WITH r AS (SELECT l_orderkey, l_suppkey AS s FROM lineitem) SELECT a.s AS src, b.s AS dst, count(DISTINCT a.l_orderkey) AS support FROM r a JOIN r b USING (l_orderkey) WHERE a.s < b.s GROUP BY 1, 2")
def agg_support_distinct(spark, d):
    r = table(spark, d, "lineitem").select("l_orderkey", F.col("l_suppkey").alias("s"))
    return r.withColumnRenamed("s", "src").join(r.withColumnRenamed("s", "dst"), "l_orderkey").where("src < dst").groupBy("src", "dst").agg(F.count_distinct("l_orderkey").alias("support"))


@query("agg_approx_users")
def agg_approx_users(spark, d):
    return table(spark, d, "events").groupBy("event_type").agg(F.approx_count_distinct("user_id", 0.02).alias("users"))


@query("agg_maxby_clique_degree", f"WITH {_E['doc_line2']}, {_TRI}, {_TDEG} SELECT max(cdeg) AS cdeg, min(v) FILTER (cdeg = (SELECT max(cdeg) FROM t)) AS v FROM t")
def agg_maxby_clique_degree(spark, d):
    t = core.clique_degree(cliques.enumerate_cliques(GRAPHS["doc_line2"](spark, d), 3))
    return t.agg(F.max("cdeg").alias("cdeg"), F.max_by("v", F.struct("cdeg", -F.col("v"))).alias("v"))


@query("agg_moment_udaf", f"WITH {_E['events_300s']}, {_TRI}, {_TDEG} SELECT sum(cdeg * cdeg)::BIGINT AS d2, round(sum(cdeg * cdeg)::DOUBLE / (3 * sum(cdeg)), 9) AS ub_moment FROM t")
def agg_moment_udaf(spark, d):
    t = cliques.degree_only(durable(GRAPHS["events_300s"](spark, d)), 3, "degree")
    d2, mass = F.col("moment"), F.col("mass")
    return functions.moments(t, "cdeg", "v").select(d2.cast("long").alias("d2"), F.round(d2.cast("double") / (3 * mass).cast("double"), 9).alias("ub_moment"))


@query("rollup_region_nation", f"WITH {_E['nation13']}, {_DEG} SELECT r_name, n_name, count(*) AS n, sum(deg)::BIGINT AS deg, grouping_id(r_name, n_name) AS gid FROM d JOIN nation ON n_nationkey = v JOIN region ON r_regionkey = n_regionkey GROUP BY ROLLUP (r_name, n_name)")
def rollup_region_nation(spark, d):
    deg = graph.degrees(GRAPHS["nation13"](spark, d))
    rows = deg.join(table(spark, d, "nation"), F.col("v") == F.col("n_nationkey")).join(table(spark, d, "region"), F.col("n_regionkey") == F.col("r_regionkey"))
    return with_total(rows, ["r_name", "n_name"])


def with_total(rows: DataFrame, keys: list[str]) -> DataFrame:
    """The rollup of the keys; Spark gives no grand total of no rows, SQL does, so the total is an aggregate of its own."""
    total = 2 ** len(keys) - 1
    groups = rows.rollup(*keys).agg(F.count("*").alias("n"), F.sum("deg").alias("deg"), F.grouping_id().alias("gid")).where(F.col("gid") < total)
    whole = rows.agg(F.count("*").alias("n"), F.sum("deg").alias("deg"))
    return groups.union(whole.select(*[F.lit(None).cast("string").alias(c) for c in keys], "n", "deg", F.lit(total).cast("long").alias("gid")))


@query("cube_lang_source", f"WITH {_E['doc_line2']}, {_DEG} SELECT lang, source, count(*) AS n, grouping_id(lang, source) AS gid FROM d JOIN documents ON doc_id = v GROUP BY CUBE (lang, source)")
def cube_lang_source(spark, d):
    deg = graph.degrees(GRAPHS["doc_line2"](spark, d))
    return deg.join(table(spark, d, "documents").select("doc_id", "lang", "source"), F.col("v") == F.col("doc_id")).cube("lang", "source").agg(F.count("*").alias("n"), F.grouping_id().alias("gid"))


@query("gsets_quality_toxic", f"SELECT quality, toxic, count(*) AS n FROM labels WHERE doc_id IN ({_COPIES}) GROUP BY GROUPING SETS ((quality), (toxic), ())")
def gsets_quality_toxic(spark, d):
    rows = table(spark, d, "labels").join(_in_copies(spark, d), "doc_id", "left_semi")
    return rows.groupingSets([["quality"], ["toxic"], []], "quality", "toxic").agg(F.count("*").alias("n")).select("quality", "toxic", "n")


@query("pivot_cliques_by_k", f"WITH {_E['page_href2']}, {_TRI} SELECT 'page_href2' AS graph, (SELECT count(*) FROM e) AS k2, (SELECT count(*) FROM c) AS k3")
def pivot_cliques_by_k(spark, d):
    e = durable(GRAPHS["page_href2"](spark, d))
    rows = None
    for k in (2, 3):
        r = cliques.count_cliques(e, k, "degree").select(F.lit("page_href2").alias("graph"), F.lit(f"k{k}").alias("k"), "n_cliques")
        rows = r if rows is None else rows.union(r)
    return rows.groupBy("graph").pivot("k", ["k2", "k3"]).agg(F.first("n_cliques"))


@query("unpivot_profile", f"WITH {_E['doc_exact']}, {_DEG} SELECT 'n_vertices' AS measure, count(*) AS value FROM d UNION ALL SELECT 'n_edges', count(*) FROM e UNION ALL SELECT 'max_degree', max(deg) FROM d")
def unpivot_profile(spark, d):
    return graph.profile(GRAPHS["doc_exact"](spark, d)).unpivot([], ["n_vertices", "n_edges", "max_degree"], "measure", "value")


# windows


@query("win_dense_rank_ids", "SELECT user_id AS key, dense_rank() OVER (ORDER BY user_id) - 1 AS id FROM (SELECT DISTINCT user_id FROM events)")
def win_dense_rank_ids(spark, d):
    """Contiguous ids in key order, from a range partitioning and per-partition counts instead of one global window."""
    u = table(spark, d, "events").select(F.col("user_id").alias("a")).withColumn("b", F.col("a") + 0)
    return graph.encode_ids(u, "a", "b")[1].select("key", "id")


@query("win_cumulative_core", f"WITH {_E['supp_30']}, {_DEG}, g AS (SELECT deg, count(*) AS m FROM d GROUP BY deg) SELECT deg, sum(m) OVER (ORDER BY deg DESC ROWS UNBOUNDED PRECEDING)::BIGINT AS running FROM g")
def win_cumulative_core(spark, d):
    g = graph.degrees(GRAPHS["supp_30"](spark, d)).groupBy("deg").agg(F.count("*").alias("m"))
    return g.select("deg", F.sum("m").over(Window.orderBy(F.desc("deg")).rowsBetween(Window.unboundedPreceding, 0)).alias("running"))


@query("win_range_frame_daily", "WITH x AS (SELECT event_type, epoch_us(ts) // 86400000000 AS day, count(*) AS n FROM events GROUP BY 1, 2) SELECT event_type, day, sum(n) OVER (PARTITION BY event_type ORDER BY day RANGE BETWEEN 6 PRECEDING AND CURRENT ROW)::BIGINT AS week FROM x")
def win_range_frame_daily(spark, d):
    x = table(spark, d, "events").groupBy("event_type", F.floor(F.unix_micros(F.col("ts").cast("timestamp")) / 86_400_000_000).alias("day")).agg(F.count("*").alias("n"))
    return x.select("event_type", "day", F.sum("n").over(Window.partitionBy("event_type").orderBy("day").rangeBetween(-6, 0)).alias("week"))


@query("win_lag_levels", f"WITH {_E['supp_30']}, {_DEG} SELECT deg, deg - lag(deg) OVER (ORDER BY deg) AS jump FROM (SELECT DISTINCT deg FROM d)")
def win_lag_levels(spark, d):
    levels = graph.degrees(GRAPHS["supp_30"](spark, d)).select("deg").distinct()
    return levels.select("deg", (F.col("deg") - F.lag("deg").over(Window.orderBy("deg"))).alias("jump"))


@query("win_ntile_skew", f"WITH {_E['supp_30']}, {_TRI}, {_TDEG}, q AS (SELECT v, cdeg, ntile(4) OVER (ORDER BY cdeg, v) AS quarter FROM t) SELECT quarter, count(*) AS n, sum(cdeg)::BIGINT AS cliques FROM q GROUP BY quarter")
def win_ntile_skew(spark, d):
    t = core.clique_degree(cliques.enumerate_cliques(GRAPHS["supp_30"](spark, d), 3))
    return t.withColumn("quarter", F.ntile(4).over(Window.orderBy("cdeg", "v"))).groupBy("quarter").agg(F.count("*").alias("n"), F.sum("cdeg").alias("cliques"))


@query("win_topk_degree", f"WITH RECURSIVE {_E['doc_exact']}, {_DEG}, a AS (SELECT src, dst FROM e UNION SELECT dst, src FROM e), r(v, u) AS (SELECT DISTINCT src, src FROM a UNION SELECT r.v, a.dst FROM r JOIN a ON a.src = r.u), k AS (SELECT v, min(u) AS comp FROM r GROUP BY v) SELECT comp, v, deg FROM (SELECT comp, k.v, deg, row_number() OVER (PARTITION BY comp ORDER BY deg DESC, k.v) AS i FROM k JOIN d ON d.v = k.v) WHERE i <= 2")
def win_topk_degree(spark, d):
    e = durable(GRAPHS["doc_exact"](spark, d))
    w = Window.partitionBy("comp").orderBy(F.desc("deg"), "v")
    return components.star_contract(e).join(graph.degrees(e), "v").withColumn("i", F.row_number().over(w)).where("i <= 2").select("comp", "v", "deg")


@query("topk_vertices", f"WITH {_E['part_co2']}, {_DEG} SELECT v, deg FROM d ORDER BY deg DESC, v LIMIT 5")
def topk_vertices(spark, d):
    return graph.degrees(GRAPHS["part_co2"](spark, d)).orderBy(F.desc("deg"), "v").limit(5)


@query("sort_limit_offset", f"WITH {_E['part_co2']}, {_DEG} SELECT v, deg FROM d ORDER BY deg DESC, v LIMIT 5 OFFSET 5")
def sort_limit_offset(spark, d):
    return graph.degrees(GRAPHS["part_co2"](spark, d)).orderBy(F.desc("deg"), "v").offset(5).limit(5)


# set operations and subqueries


@query("union_graphs", f"({SQL['events_60s']}) UNION ({SQL['doc_exact']})")
def union_graphs(spark, d):
    return GRAPHS["events_60s"](spark, d).union(GRAPHS["doc_exact"](spark, d)).distinct()


@query("intersect_graphs", f"({SQL['part_co1']}) INTERSECT ({SQL['part_co2']})")
def intersect_graphs(spark, d):
    return GRAPHS["part_co1"](spark, d).intersect(GRAPHS["part_co2"](spark, d))


@query("except_pruned", f"WITH {_E['emb_30']}, {_TRI} SELECT src, dst FROM e EXCEPT ALL (SELECT c1, c2 FROM c UNION SELECT c1, c3 FROM c UNION SELECT c2, c3 FROM c)")
def except_pruned(spark, d):
    e = durable(GRAPHS["emb_30"](spark, d))
    return e.exceptAll(core.prune_edges(e, cliques.enumerate_cliques(e, 3)))


@query("scalar_subquery_core", f"WITH {_E['supp_30']}, {_DEG} SELECT v, deg FROM d WHERE deg >= (SELECT avg(deg) FROM d)")
def scalar_subquery_core(spark, d):
    deg = durable(graph.degrees(GRAPHS["supp_30"](spark, d)))
    return deg.where(F.col("deg") >= deg.agg(F.avg("deg")).scalar())


@query("exists_clique_edge", f"WITH {_E['emb_30']}, {_TRI} SELECT src, dst FROM e WHERE EXISTS (SELECT 1 FROM c WHERE c1 = src AND c2 = dst)")
def exists_clique_edge(spark, d):
    e = durable(GRAPHS["emb_30"](spark, d))
    c = cliques.enumerate_cliques(e, 3).select(F.col("members")[0].alias("src"), F.col("members")[1].alias("dst"))
    return e.join(c, ["src", "dst"], "left_semi")


# scalar functions


@query("str_href_extract", "SELECT page_id, len(list_distinct(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)))::BIGINT AS n_links FROM pages")
def str_href_extract(spark, d):
    return table(spark, d, "pages").select("page_id", F.size(F.array_distinct(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1)))).cast("long").alias("n_links"))


@query("str_shared_lines", "WITH l AS (SELECT DISTINCT doc_id, trim(l) AS l FROM (SELECT doc_id, unnest(string_split(text, chr(10))) AS l FROM documents) WHERE length(trim(l)) >= 30) SELECT sha256(l) AS line, count(*) AS n FROM l GROUP BY l HAVING count(*) >= 2")
def str_shared_lines(spark, d):
    lines = table(spark, d, "documents").select("doc_id", F.explode(F.split("text", "\n")).alias("l")).select("doc_id", F.trim("l").alias("l")).where("length(l) >= 30").distinct()
    return lines.groupBy("l").agg(F.count("*").alias("n")).where("n >= 2").select(F.sha2("l", 256).alias("line"), "n")


@query("date_monthly_graph", "SELECT strftime(o_orderdate, '%Y-%m') AS month, count(*) AS n_lines, count(DISTINCT l_suppkey) AS suppliers FROM orders JOIN lineitem ON l_orderkey = o_orderkey GROUP BY 1")
def date_monthly_graph(spark, d):
    rows = table(spark, d, "orders").join(table(spark, d, "lineitem"), F.col("l_orderkey") == F.col("o_orderkey"))
    return rows.groupBy(F.date_format("o_orderdate", "yyyy-MM").alias("month")).agg(F.count("*").alias("n_lines"), F.count_distinct("l_suppkey").alias("suppliers"))


_LINES_OF_PART = "SELECT l_partkey, count(*) AS n FROM lineitem GROUP BY l_partkey"


def _lines_of_part(spark, d) -> DataFrame:
    return table(spark, d, "lineitem").groupBy("l_partkey").agg(F.count("*").alias("n"))


@query("math_binomial", f"SELECT l_partkey, n, (n * (n - 1) * (n - 2) // 6)::BIGINT AS c3, (n * (n - 1) // 2)::BIGINT AS c2 FROM ({_LINES_OF_PART})")
def math_binomial(spark, d):
    """Triples and pairs of each part's order lines."""
    n = F.col("n")
    return _lines_of_part(spark, d).select("l_partkey", "n", functions.binomial(n, 3).cast("long").alias("c3"), functions.binomial(n, 2).cast("long").alias("c2"))


@query("math_binomial_udf", f"SELECT l_partkey, n, (n * (n - 1) * (n - 2) // 6)::BIGINT AS c3 FROM ({_LINES_OF_PART})")
def math_binomial_udf(spark, d):
    functions.register(spark)
    _lines_of_part(spark, d).createOrReplaceTempView("kcds_n")
    return spark.sql("SELECT l_partkey, n, CAST(binom(n, 3) AS BIGINT) AS c3 FROM kcds_n")


@query("arr_intersect_neighbors", f"WITH {_E['page_href2']}, a AS (SELECT src, dst FROM e UNION SELECT dst, src FROM e) SELECT e.src, e.dst, count(y.dst) AS common FROM e LEFT JOIN (SELECT x.src, z.src AS other, x.dst FROM a x JOIN a z ON x.dst = z.dst) y ON y.src = e.src AND y.other = e.dst GROUP BY e.src, e.dst")
def arr_intersect_neighbors(spark, d):
    e = durable(GRAPHS["page_href2"](spark, d))
    adj = durable(graph.adjacency(e))
    both = e.join(adj.select(F.col("v").alias("src"), F.col("nbrs").alias("na")), "src").join(adj.select(F.col("v").alias("dst"), F.col("nbrs").alias("nb")), "dst")
    return both.select("src", "dst", F.size(F.array_intersect("na", "nb")).cast("long").alias("common"))


@query("arr_pairs_of_clique", f"WITH {_E['doc_line2']}, {_TRI} SELECT c1 AS src, c2 AS dst FROM c UNION SELECT c1, c3 FROM c UNION SELECT c2, c3 FROM c")
def arr_pairs_of_clique(spark, d):
    return core.clique_pairs(cliques.enumerate_cliques(GRAPHS["doc_line2"](spark, d), 3))


@query("arr_hof_min_level", f"WITH {_E['doc_line2']}, {_DEG}, {_TRI} SELECT c1, c2, c3, (SELECT min(deg) FROM d WHERE v IN (c1, c2, c3)) AS least FROM c")
def arr_hof_min_level(spark, d):
    e = durable(GRAPHS["doc_line2"](spark, d))
    c = core.with_ids(cliques.enumerate_cliques(e, 3))
    low = core.clique_levels(c, graph.degrees(e).withColumnRenamed("deg", "kappa"))
    return low.select(*[F.col("members")[i].alias(f"c{i + 1}") for i in range(3)], F.col("level").alias("least"))


@query("json_props_graph", "SELECT json_extract_string(props, '$.k') AS k, count(*) AS n, count(DISTINCT user_id) AS users FROM events GROUP BY 1")
def json_props_graph(spark, d):
    return table(spark, d, "events").groupBy(F.get_json_object("props", "$.k").alias("k")).agg(F.count("*").alias("n"), F.count_distinct("user_id").alias("users"))


@query("map_degree_by_type", "SELECT user_id, string_agg(event_type || '=' || n, ',' ORDER BY event_type) AS by_type FROM (SELECT user_id, event_type, count(*) AS n FROM events GROUP BY 1, 2) GROUP BY user_id")
def map_degree_by_type(spark, d):
    n = table(spark, d, "events").groupBy("user_id", "event_type").agg(F.count("*").alias("n"))
    m = n.groupBy("user_id").agg(F.map_from_entries(F.array_sort(F.collect_list(F.struct("event_type", "n")))).alias("m"))
    return m.select("user_id", F.array_join(F.transform(F.map_entries("m"), lambda x: F.concat(x["key"], F.lit("="), x["value"].cast("string"))), ",").alias("by_type"))


@query("bit_mask_cliques", f"WITH {_E['nation13']}, {_TRI} SELECT (1::BIGINT << c1::INT) | (1::BIGINT << c2::INT) | (1::BIGINT << c3::INT) AS mask, 3 AS bits FROM c")
def bit_mask_cliques(spark, d):
    c = cliques.enumerate_cliques(GRAPHS["nation13"](spark, d), 3)
    mask = F.aggregate(F.transform("members", lambda v: F.call_function("shiftleft", F.lit(1).cast("long"), v.cast("int"))), F.lit(0).cast("long"), lambda a, b: a.bitwiseOR(b))
    return c.select(mask.alias("mask"), F.bit_count(mask).alias("bits"))


# SQL table functions


@query("udtf_kcliques", f"WITH {_E['doc_line2']}, {_TRI} SELECT c1, c2, c3 FROM c")
def udtf_kcliques(spark, d):
    functions.register(spark)
    arcs = durable(graph.orient(GRAPHS["doc_line2"](spark, d), "id"))
    inner = arcs.select(F.col("u").alias("root"), F.col("v").alias("a")).join(arcs.select(F.col("u").alias("a"), F.col("v").alias("b")), "a", "left")
    outs = arcs.select(F.col("u").alias("root"), F.col("v").alias("b"))
    inner = inner.join(outs, ["root", "b"], "left_semi").select("root", "a", "b").union(arcs.select(F.col("u").alias("root"), F.col("v").alias("a"), F.col("v").alias("b")))
    inner.createOrReplaceTempView("kcds_arcs")
    out = spark.sql("SELECT * FROM kcliques(TABLE(kcds_arcs) PARTITION BY (root), 3)")
    return out.select(*[F.col("members")[i].alias(f"c{i + 1}") for i in range(3)])


@query("udtf_densest")
def udtf_densest(spark, d):
    functions.register(spark)
    whole, rest = twins.split_complete(durable(GRAPHS["page_href2"](spark, d)), 4)
    c = core.with_ids(cliques.enumerate_cliques(rest, 4))
    components.assign_cliques(c, components.of_cliques(c)).select("comp", "members").createOrReplaceTempView("kcds_cliques")
    out = spark.sql("SELECT * FROM densest(TABLE(kcds_cliques) PARTITION BY (comp))")
    return out if whole is None else out.union(twins.settled(whole, 4).select("comp", "num", "den", F.explode("members").alias("v")))


# sources and sinks


@query("ds_edgelist_roundtrip", SQL["part_co2"])
def ds_edgelist_roundtrip(spark, d):
    datasource.register(spark)
    path = f"{checkpoint_dir(spark)}/edges-{uuid.uuid4().hex}"
    GRAPHS["part_co2"](spark, d).write.format("kcds_edgelist").mode("append").save(path)
    return spark.read.format("kcds_edgelist").load(path)


def _draws(spark: SparkSession, d: str, name: str, key: str) -> DataFrame:
    """A draw for each row of a table, named by its key."""
    return table(spark, d, name).select(F.col(key).cast("long").alias("id"))


def _as_profile(spark: SparkSession, edges: DataFrame) -> DataFrame:
    """The edges written and read as text by the Python data source, and their profile."""
    datasource.register(spark)
    path = f"{checkpoint_dir(spark)}/synth-{uuid.uuid4().hex}"
    edges.write.format("kcds_edgelist").mode("append").save(path)
    return graph.profile(graph.canonical_edges(spark.read.format("kcds_edgelist").load(path)))


def _profile_sql(edges: str) -> str:
    return f"WITH e AS MATERIALIZED ({edges}), {_DEG} SELECT count(*) AS n_vertices, (SELECT count(*) FROM e) AS n_edges, coalesce(max(deg), 0)::BIGINT AS max_degree FROM d"


_CUSTOMERS = "SELECT c_custkey AS id FROM customer"


def _scale(n: int) -> int:
    """Bits of a vertex when there are about 16 draws a vertex."""
    return max(1, (n // 16).bit_length())


@query("ds_synth_er", _profile_sql(generators.er_sql(_CUSTOMERS, "(SELECT greatest(count(*) // 12, 1) FROM customer)", 7)))
def ds_synth_er(spark, d):
    """A uniform graph with a draw for each customer among a twelfth as many vertices."""
    ids = _draws(spark, d, "customer", "c_custkey")
    return _as_profile(spark, generators.er_by_rows(ids, max(ids.count() // 12, 1), 7))


@query("ds_synth_rmat", _profile_sql(generators.rmat_sql(_CUSTOMERS, "(SELECT greatest(length(ltrim(bin(count(*) // 16), '0')), 1) FROM customer)", 7)))
def ds_synth_rmat(spark, d):
    """A recursive-matrix graph with a draw for each customer."""
    ids = _draws(spark, d, "customer", "c_custkey")
    return _as_profile(spark, generators.rmat_by_rows(ids, _scale(ids.count()), 7))


@query("gen_er_densest")
def gen_er_densest(spark, d):
    """A uniform graph with a draw for each customer among a twelfth as many vertices."""
    ids = _draws(spark, d, "customer", "c_custkey")
    return pipeline.densest(generators.er_by_rows(ids, max(ids.count() // 12, 1), 1), 3).summary().select("k", "num", "den", "size")


@query("gen_rmat_densest")
def gen_rmat_densest(spark, d):
    """A recursive-matrix graph with a draw for each supplier, as hubs make cliques many."""
    ids = _draws(spark, d, "supplier", "s_suppkey")
    return pipeline.densest(generators.rmat_by_rows(ids, _scale(ids.count()), 1), 3).summary().select("k", "num", "den", "size")


@query("sink_partitioned_roundtrip", f"SELECT src, dst FROM ({SQL['part_co2']}) WHERE src % 4 = 1")
def sink_partitioned_roundtrip(spark, d):
    path = f"{checkpoint_dir(spark)}/parts-{uuid.uuid4().hex}"
    GRAPHS["part_co2"](spark, d).withColumn("slot", F.col("src") % 4).write.partitionBy("slot").parquet(path)
    return spark.read.parquet(path).where("slot = 1").select("src", "dst")


@query("recursive_components", f"WITH RECURSIVE {_E['doc_exact']}, a AS (SELECT src, dst FROM e UNION SELECT dst, src FROM e), r(v, u) AS (SELECT DISTINCT src, src FROM a UNION SELECT r.v, a.dst FROM r JOIN a ON a.src = r.u) SELECT v, min(u) AS comp FROM r GROUP BY v")
def recursive_components(spark, d):
    """Components of a small graph by recursive SQL, hop by hop; hops are doubled until no edge joins two components."""
    e = durable(GRAPHS["doc_exact"](spark, d))
    return components_by_recursion(spark, e)


def components_by_recursion(spark: SparkSession, edges):
    durable(both_ways(edges)).createOrReplaceTempView("kcds_both")
    hops = 2
    while True:
        walk = f"WITH RECURSIVE r(v, u, n) AS (SELECT src, src, 0 FROM (SELECT DISTINCT src FROM kcds_both) UNION ALL SELECT r.v, b.dst, n + 1 FROM r JOIN kcds_both b ON b.src = r.u WHERE n < {hops})"
        comp = durable(spark.sql(f"{walk} SELECT v, min(u) AS comp FROM r GROUP BY v"))
        ends = edges.join(comp.select(F.col("v").alias("src"), F.col("comp").alias("ca")), "src").join(comp.select(F.col("v").alias("dst"), F.col("comp").alias("cb")), "dst")
        if ends.where("ca <> cb").isEmpty():
            return comp
        hops *= 2


# streams



def _stream(spark: SparkSession, d: str) -> DataFrame:
    return windows.event_stream(spark, f"{d}/events.parquet")


_TUMBLE = "(epoch_us(ts) // 300000000) * 300"


@query("stream_cooccur_tumbling", f"WITH x AS (SELECT DISTINCT {_TUMBLE} AS s, event_type, user_id FROM events) SELECT a.s AS start_s, a.event_type, a.user_id AS src, b.user_id AS dst FROM x a JOIN x b ON a.s = b.s AND a.event_type = b.event_type AND a.user_id < b.user_id")
def stream_cooccur_tumbling(spark, d):
    """Update mode over all input: the last state of each window is complete, closed or not."""
    members = windows.drain(windows.windowed_members(_stream(spark, d)), mode="update")
    last = members.groupBy("start", "event_type").agg(F.max_by("users", F.struct(F.size("users"), "batch")).alias("users"))
    return windows.pairs_of(last).select(F.unix_seconds("start").alias("start_s"), "event_type", "src", "dst")


@query("stream_dedup", "SELECT event_id, user_id FROM events")
def stream_dedup(spark, d):
    twice = _stream(spark, d)
    twice = twice.withColumn("copy", F.explode(F.array(F.lit(1), F.lit(2)))).drop("copy")
    return windows.drain(windows.without_repeats(twice)).select("event_id", "user_id")


@query("stream_session", None)
def stream_session(spark, d):
    return windows.drain(windows.session_sizes(_stream(spark, d))).groupBy("user_id").agg(F.count("*").alias("sessions"), F.sum("n").alias("events"))


@query("stream_sliding", "WITH x AS (SELECT user_id, event_type, epoch_us(ts) // 300000000 AS b FROM events), y AS (SELECT b AS w, event_type, user_id FROM x UNION SELECT b - 1, event_type, user_id FROM x) SELECT w * 300 AS start_s, event_type, count(DISTINCT user_id) AS n_users FROM y GROUP BY w, event_type")
def stream_sliding(spark, d):
    """Update mode over all input: the last state of each window, closed or not."""
    members = windows.drain(windows.windowed_members(_stream(spark, d), "600 seconds", "300 seconds"), mode="update")
    return members.groupBy(F.unix_seconds("start").alias("start_s"), "event_type").agg(F.max(F.size("users")).cast("long").alias("n_users"))


@query("stream_interval_join", "WITH x AS (SELECT event_type, user_id, epoch_us(ts) AS t FROM events) SELECT a.user_id AS src, b.user_id AS dst, a.event_type FROM x a JOIN x b ON a.event_type = b.event_type AND a.user_id < b.user_id AND abs(a.t - b.t) <= 60000000")
def stream_interval_join(spark, d):
    return windows.drain(windows.interval_pairs(_stream(spark, d), _stream(spark, d), 60)).select("src", "dst", "event_type")


@query("stream_state_degree", "SELECT user_id, count(*) AS n FROM events GROUP BY user_id")
def stream_state_degree(spark, d):
    provider = "spark.sql.streaming.stateStore.providerClass"
    before = spark.conf.get(provider, None)
    spark.conf.set(provider, "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    try:
        return windows.drain(windows.running_degrees(_stream(spark, d)), mode="update").groupBy("user_id").agg(F.max("n").alias("n"))
    finally:
        spark.conf.set(provider, before) if before else spark.conf.unset(provider)


@query("stream_densest_foreachbatch", None)
def stream_densest_foreachbatch(spark, d):
    members = windows.windowed_members(_stream(spark, d), "2 hours")
    return windows.drain(members, lambda batch, _: windows.densest_per_window(batch)).select("start", "num", "den", "size")
