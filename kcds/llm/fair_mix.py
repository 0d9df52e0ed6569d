"""Mixing sources to target weights by weighted fair queueing, in DataFrame operations only."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from kcds.llm.rows import row_identity
from kcds.session import durable, release

#: Words are runs of anything but space and the ASCII controls tab to carriage return.
WORD = r"[^\x20\x09-\x0D]+"
#: Rows that one running-sum window handles; bucket counts follow from it, so no window grows with the input.
WINDOW_ROWS = 20_000


def word_count(text: Column) -> Column:
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long")


def source_targets(sizes: DataFrame, weights: tuple[int, ...], max_epochs: int) -> DataFrame:
    """(source, source_size, target) from (source, source_size): budget = all sizes, shared by weight.

    A target stops at ``max_epochs`` times its source; the excess is shared again by weight.
    That is water filling: in order of cap per weight, a source is capped exactly if its cap
    does not exceed the share it would get of what the sources before it leave.  From the first
    source that is not capped on, that share only falls, so the largest one is the common level.
    """
    rank = Window.orderBy(F.col("source").asc_nulls_last())
    ratio = Window.orderBy("cap_per_weight", F.col("source").asc_nulls_last())
    before, after = ratio.rowsBetween(Window.unboundedPreceding, -1), ratio.rowsBetween(0, Window.unboundedFollowing)
    level = (F.col("budget") - F.coalesce(F.sum("cap").over(before), F.lit(0))) / F.sum("weight").over(after)
    ranked = (
        sizes.withColumn("weight", F.element_at(F.array(*map(F.lit, weights)), ((F.row_number().over(rank) - 1) % len(weights) + 1).cast("int")))
        .withColumn("cap", F.col("source_size") * max_epochs)
        .withColumn("cap_per_weight", F.col("cap") / F.col("weight"))
        .withColumn("budget", F.sum("source_size").over(Window.partitionBy()))
        .withColumn("level", level)
        .withColumn("open_level", F.when(F.col("cap_per_weight") > F.col("level"), F.col("level")))
        .withColumn("open_level", F.max("open_level").over(Window.partitionBy()))
    )
    share = F.col("open_level") * F.col("weight")
    return ranked.select(
        "source",
        "source_size",
        F.when(F.col("cap_per_weight") > F.col("level"), share).otherwise(F.col("cap").cast("double")).alias("target"),
    )


def fair_mix(
    docs: DataFrame,
    id_col: str = "doc_id",
    text_col: str = "text",
    source_col: str = "source",
    weights: tuple[int, ...] = (5, 2, 1),
    max_epochs: int = 3,
    seed: str = "mix",
    row_key: Column | None = None,
) -> DataFrame:
    """One row per document: ``doc_id, size, source_size, target, taken`` and, if given, ``row_key``.

    Documents of a source queue in the order of md5(seed:id), up to ``max_epochs`` times over.
    An entry's virtual finish time is its source's cumulative words divided by the source's
    target.  All entries are then ordered by finish time and taken while their running total
    stays within the budget; ``taken`` counts a document's words with repeats.

    * null text is empty (size 0); null sources form one source, ranked last; null ids queue
      by the empty id; ties of the shuffle key fall back to id and size, so reruns agree;
    * every row queues on its own, whether or not others repeat its id or all of it, and none is
      taken more than ``max_epochs`` times;
    * documents of size 0, and empty tables, take nothing.

    Running sums are two-level: words per hash-prefix bucket, a prefix sum over buckets, and
    a window inside one bucket.  Bucket counts follow the row counts, so a source with a third
    of all rows is spread over as many tasks as its size asks for.
    """
    extra = [] if row_key is None else ["row_key"]
    slim = durable(
        docs.select(
            F.col(id_col).cast("long").alias("doc_id"),
            F.col(source_col).cast("string").alias("source"),
            word_count(F.col(text_col)).alias("size"),
            F.md5(F.concat(F.lit(f"{seed}:"), F.coalesce(F.col(id_col).cast("string"), F.lit("")))).alias("key"),
            F.monotonically_increasing_id().alias("row"),
            *([] if row_key is None else [row_key.alias("row_key")]),
        )
    )
    sizes = slim.groupBy("source").agg(F.sum("size").alias("source_size"), F.count("*").alias("n_rows"))
    targets = durable(source_targets(sizes.select("source", "source_size"), weights, max_epochs).join(sizes.select(F.col("source").alias("s2"), "n_rows"), F.col("source").eqNullSafe(F.col("s2"))).drop("s2"))

    # cumulative words inside each source
    unit = F.conv(F.substring("key", 1, 8), 16, 10).cast("long") / F.lit(float(2**32))
    placed = slim.join(targets.withColumnRenamed("source", "s2"), F.col("source").eqNullSafe(F.col("s2"))).drop("s2")
    placed = placed.withColumn("bucket", F.floor(unit * F.ceil(F.col("n_rows") / WINDOW_ROWS)))
    of_bucket = placed.groupBy("source", "bucket").agg(F.sum("size").alias("bucket_size"))
    upto = Window.partitionBy("source").orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)
    offsets = of_bucket.select(F.col("source").alias("s2"), F.col("bucket").alias("b2"), F.coalesce(F.sum("bucket_size").over(upto), F.lit(0)).alias("offset"))
    inside = Window.partitionBy("source", "bucket").orderBy("key", "doc_id", "size", "row").rowsBetween(Window.unboundedPreceding, 0)
    queued = (
        placed.withColumn("cum", F.sum("size").over(inside))
        .join(offsets, F.col("source").eqNullSafe(F.col("s2")) & (F.col("bucket") == F.col("b2")))
        .withColumn("cum", F.col("cum") + F.col("offset"))
        .drop("s2", "b2", "offset", "bucket")
    )

    # entries of all sources in order of virtual finish time
    entries = durable(
        queued.where("size > 0")
        .withColumn("epoch", F.explode(F.sequence(F.lit(0), F.lit(max_epochs - 1))))
        .withColumn("finish", (F.col("epoch") * F.col("source_size") + F.col("cum")) / F.col("target"))
        .select("row", "doc_id", "source", "size", "key", "epoch", "finish")
    )
    n_entries = entries.count()
    release()  # the plans so far are done with
    slices = max(1, -(-n_entries // WINDOW_ROWS))
    # finish times up to 2 in equal slices, later ones in geometric slices
    slot = F.floor(F.when(F.col("finish") < 2, F.col("finish") * slices).otherwise((F.log2("finish") + 1) * slices))
    sliced = entries.withColumn("slot", slot)
    of_slot = sliced.groupBy("slot").agg(F.sum("size").alias("slot_size"))
    slots = of_slot.select(F.col("slot").alias("slot2"), F.coalesce(F.sum("slot_size").over(Window.orderBy("slot").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("offset"))
    order = Window.partitionBy("slot").orderBy("finish", F.col("source").asc_nulls_last(), "key", "doc_id", "epoch", "size", "row").rowsBetween(Window.unboundedPreceding, 0)
    budget = targets.agg(F.sum("source_size")).first()[0] or 0
    taken = (
        sliced.withColumn("running", F.sum("size").over(order))
        .join(slots, F.col("slot") == F.col("slot2"))
        .where(F.col("running") + F.col("offset") <= budget)
        .groupBy("row")
        .agg(F.sum("size").alias("taken"))
    )
    out = queued.alias("q").join(taken.alias("t"), F.col("q.row") == F.col("t.row"), "left")
    return out.select("q.doc_id", "q.size", "q.source_size", "q.target", F.coalesce("t.taken", F.lit(0)).alias("taken"), *extra)


def op3_fair_mix(spark, sf_dir: str) -> DataFrame:
    return fair_mix(spark.read.parquet(f"{sf_dir}/documents.parquet"))


ORACLE = r"""
WITH d AS (
  SELECT doc_id, source, len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+'))::BIGINT AS size,
         md5(concat('mix:', doc_id)) AS key, row_number() OVER () AS n
  FROM documents),
s AS (SELECT source, sum(size)::BIGINT AS source_size FROM d GROUP BY source),
w AS (SELECT *, [5, 2, 1][((row_number() OVER (ORDER BY source NULLS LAST) - 1) % 3 + 1)::INT] AS weight, source_size * 3 AS cap FROM s),
l AS (SELECT *, cap / weight AS cpw,
        ((SELECT sum(source_size) FROM s) - coalesce(sum(cap) OVER (ORDER BY cap / weight, source NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0))
        / sum(weight) OVER (ORDER BY cap / weight, source NULLS LAST ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS level
      FROM w),
t AS (SELECT source, source_size,
        CASE WHEN cpw > level THEN (SELECT max(level) FROM l WHERE cpw > level) * weight ELSE cap::DOUBLE END AS target
      FROM l),
q AS (SELECT d.*, t.source_size, t.target,
        sum(size) OVER (PARTITION BY d.source ORDER BY key, doc_id, size, n ROWS UNBOUNDED PRECEDING) AS cum
      FROM d JOIN t ON d.source IS NOT DISTINCT FROM t.source),
e AS (SELECT n, doc_id, source, size, key, epoch, (epoch * source_size + cum) / target AS finish
      FROM q, (SELECT unnest([0, 1, 2]) AS epoch) WHERE size > 0),
r AS (SELECT *, sum(size) OVER (ORDER BY finish, source NULLS LAST, key, doc_id, epoch, size, n ROWS UNBOUNDED PRECEDING) AS running FROM e),
k AS (SELECT n, sum(size)::BIGINT AS taken FROM r WHERE running <= (SELECT sum(size) FROM d) GROUP BY n)
SELECT q.doc_id, q.size, q.source_size, q.target, coalesce(k.taken, 0)::BIGINT AS taken
FROM q LEFT JOIN k ON q.n = k.n
"""


def mixed_documents(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", **options) -> DataFrame:
    """``docs`` as the mix takes them: each row as many times as its words are taken, none left out of it; columns unchanged.

    Rows are told apart by a name of the whole row, so null ids and ids on several texts are no
    special case; rows equal in every column are merged before the shuffle and come out as often as all of them are taken.
    """
    key = row_identity(docs, text_col)
    taken = fair_mix(docs, id_col, text_col, row_key=key, **options).where("taken > 0")
    times = taken.groupBy("row_key").agg(F.sum(F.col("taken") / F.col("size")).cast("long").alias("times")).withColumnRenamed("row_key", "key")
    rows = docs.select(F.struct(*[docs[c] for c in docs.columns]).alias("row"), key.alias("row_key"))
    alone = rows.withColumn("place", F.row_number().over(Window.partitionBy("row_key").orderBy("row_key"))).where("place = 1")
    out = alone.join(times, F.col("row_key") == F.col("key"))
    return out.withColumn("turn", F.explode(F.sequence(F.lit(1), F.col("times")))).select("row.*")
