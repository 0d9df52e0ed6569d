"""Quality rules and robust multivariate outliers by minimum-covariance-determinant estimates per language and source."""

from __future__ import annotations

import re

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from kcds.llm.arrow import slices
from kcds.llm.rows import BROADCAST_ROWS, few, row_identity
from kcds.session import durable, release

_WORD = re.compile(r"[^\x20\x09-\x0D]+")
_SYMBOL = re.compile(r"[#*$%&|<>]")
_SPACE = "".join(map(chr, [0x20, *range(0x09, 0x0E)]))

#: The statistic vector; most are exactly 0 in clean prose, so a spread below its floor is raised to it (regularised MCD).
FEATURES = ("f_word_len", "f_symbols", "f_dup_lines", "f_repeats")
FLOORS = (0.06, 0.05, 0.15, 0.1)
#: Share of a group that the estimate rests on.
SUPPORT = 0.75
#: Chi-square quantiles with 4 degrees of freedom at 0.975 and 0.999.  Each statistic alone can exceed the
#: latter: repeats reach sqrt(1/2) before the base rule fires, about seven floors.
CHI2_REWEIGHT, CHI2_TAIL = 11.143, 18.467
#: Groups with fewer passing documents borrow the estimate of their language, then of all documents.
MIN_GROUP = 60
#: Concentration steps end when no determinant falls any more, at the latest after so many (they converge in a few).
MAX_STEPS = 15
#: Statistics are whole multiples of 1/GRID, so their sums are exact and do not depend on how rows are dealt out.
GRID = 1 << 16
#: Groups that one partition of the estimates holds.
PARTITION_ROWS = 50_000
#: Low part of a product; both parts are summed as whole numbers.
_LOW = 1 << 20


def repeated_words(words: list[str]) -> int:
    """How many words lie in a 3-word window that occurs at least twice."""
    n = len(words)
    if n < 4:
        return 0
    ids: dict[str, int] = {}
    w = np.fromiter((ids.setdefault(x, len(ids)) for x in words), np.int64, n)
    v = len(ids)
    _, pair = np.unique(w[:-1] * v + w[1:], return_inverse=True)
    _, inverse, counts = np.unique(pair[:-1].astype(np.int64) * v + w[2:], return_inverse=True, return_counts=True)
    hit = counts[inverse] > 1
    covered = np.zeros(n, bool)
    covered[:-2] |= hit
    covered[1:-1] |= hit
    covered[2:] |= hit
    return int(covered.sum())


def text_counts(text: str) -> tuple[int, int, int, int, int]:
    """(n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words) of a whole text."""
    words = _WORD.findall(text)
    seen: set[str] = set()
    dup = 0
    if "\n" in text:
        for line in text.split("\n"):
            if line.strip(_SPACE):
                if line in seen:
                    dup += 1
                seen.add(line)
    return len(words), sum(map(len, words)), len(_SYMBOL.findall(text)), dup, repeated_words(words)


def base_statistics(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", source_col: str = "source") -> DataFrame:
    """doc_id, lang, source, a name of the row and the five counts of every whole text; null text has no words."""

    def run(batches):
        for whole in batches:
            for batch in slices(whole, "text"):
                counts = np.array([text_counts(t) if t else (0,) * 5 for t in batch.column("text").to_pylist()], np.int64).reshape(-1, 5)
                yield pa.RecordBatch.from_arrays(
                    [batch.column(c) for c in ("doc_id", "lang", "source", "row_key")] + [pa.array(counts[:, i]) for i in range(5)],
                    names=["doc_id", "lang", "source", "row_key", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words"],
                )

    rows = docs.select(
        F.col(id_col).cast("long").alias("doc_id"), F.col(lang_col).cast("string").alias("lang"), F.col(source_col).cast("string").alias("source"),
        row_identity(docs, text_col).alias("row_key"), F.col(text_col).cast("string").alias("text"),
    )
    return rows.mapInArrow(run, "doc_id long, lang string, source string, row_key binary, n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long")


def _features() -> dict[str, Column]:
    words = F.greatest(F.col("n_words"), F.lit(1)).cast("double")
    return {
        "f_word_len": F.log(F.greatest(F.col("word_chars"), F.lit(1)) / words),
        "f_symbols": F.log1p(F.col("n_symbols") / words),
        "f_dup_lines": F.sqrt(F.col("n_dup_lines") / F.sqrt(words)),
        "f_repeats": F.sqrt(F.col("n_repeat_words") / words),
    }


def _whole(name: str) -> Column:
    return F.round(F.col(name) * GRID).cast("long")


def _whole_sums() -> dict[str, Column]:
    """Sums and sums of products in whole numbers, a product in a low and a high part."""
    p = range(len(FEATURES))
    out = {f"s{i}": F.sum(_whole(FEATURES[i])) for i in p}
    for i, j in ((i, j) for i in p for j in p if i <= j):
        product = _whole(FEATURES[i]) * _whole(FEATURES[j])
        out |= {f"low{i}{j}": F.sum(F.pmod(product, F.lit(_LOW))), f"high{i}{j}": F.sum(F.floor(product / _LOW))}
    return out


def _summed(rows: DataFrame, by: list[str]) -> DataFrame:
    """Counts and whole sums per group."""
    return rows.groupBy(*by).agg(F.count("*").alias("n"), *[c.alias(name) for name, c in _whole_sums().items()])


def _moments(sums: DataFrame, by: list[str]) -> DataFrame:
    """Counts, sums and sums of products per group from those of its parts, in whole numbers up to the last step."""
    p = range(len(FEATURES))
    out = [(F.sum(f"s{i}") / GRID).alias(f"s{i}") for i in p]
    out += [((F.sum(f"high{i}{j}").cast("double") * _LOW + F.sum(f"low{i}{j}")) / GRID / GRID).alias(f"s{i}{j}") for i in p for j in p if i <= j]
    return sums.groupBy(*by).agg(F.sum("n").alias("n"), *out)


def _medians(rows: DataFrame, by: list[str]) -> DataFrame:
    """Per group the medians of all statistics, from counts of bins of 1/256; exact to a bin, whatever the size."""
    bins = rows.select(*by, F.posexplode(F.array(*[F.floor(F.col(c) * 256) for c in FEATURES])).alias("at", "bin"))
    bins = bins.groupBy(*by, "at", "bin").agg(F.count("*").alias("n"))
    over = Window.partitionBy(*by, "at").orderBy("bin")
    upto = F.sum("n").over(over.rowsBetween(Window.unboundedPreceding, Window.currentRow))
    half = bins.withColumn("upto", upto).withColumn("all", F.sum("n").over(Window.partitionBy(*by, "at"))).where(F.col("upto") * 2 >= F.col("all"))
    first = half.groupBy(*by, "at").agg(F.min("bin").alias("bin"))
    return first.groupBy(*by).agg(F.array(*[F.max(F.when(F.col("at") == i, (F.col("bin") + 0.5) / 256)) for i in range(len(FEATURES))]).alias("c0"))


def _estimate(moments: DataFrame, by: list[str], scale: float) -> DataFrame:
    """Per group: centre, inverse covariance (scaled for consistency, spreads raised to their floors) and log determinant."""
    p = len(FEATURES)
    pairs = [(i, j) for i in range(p) for j in range(p) if i <= j]
    floor = np.square(FLOORS)

    def run(batches):
        for b in batches:
            n = np.asarray(b.column("n"), float)
            mean = np.stack([np.asarray(b.column(f"s{i}"), float) for i in range(p)], 1) / n[:, None]
            cov = np.empty((len(n), p, p))
            for i, j in pairs:
                cov[:, i, j] = cov[:, j, i] = np.asarray(b.column(f"s{i}{j}"), float) / n - mean[:, i] * mean[:, j]
            cov = cov * scale
            at = np.arange(p)
            cov[:, at, at] += np.maximum(0.0, floor - cov[:, at, at])
            inverse = np.linalg.inv(cov) if len(n) else cov
            logdet = np.linalg.slogdet(cov)[1] if len(n) else n
            cols = [b.column(c) for c in by] + [b.column("n"), pa.array(list(mean), pa.list_(pa.float64())), pa.array([list(m.ravel()) for m in inverse], pa.list_(pa.float64())), pa.array(logdet, pa.float64())]
            yield pa.RecordBatch.from_arrays(cols, names=[*by, "n", "centre", "inverse", "logdet"])

    kinds = {"start": "int"}
    return moments.mapInArrow(run, ", ".join(f"{c} {kinds.get(c, 'string')}" for c in by) + ", n long, centre array<double>, inverse array<double>, logdet double")


def _distance() -> Column:
    p = len(FEATURES)
    d = [F.col(FEATURES[i]) - F.col("centre")[i] for i in range(p)]
    terms = [d[i] * d[j] * F.col("inverse")[i * p + j] for i in range(p) for j in range(p)]
    return sum(terms[1:], terms[0])


def _on(left: DataFrame, right: DataFrame, keys: list[str]) -> DataFrame:
    renamed = right.select(*[F.col(k).alias(f"{k}__r") if k in keys else F.col(k) for k in right.columns])
    cond = None
    for k in keys:
        c = F.col(k).eqNullSafe(F.col(f"{k}__r"))
        cond = c if cond is None else cond & c
    return left.join(renamed, cond).drop(*[f"{k}__r" for k in keys])


def mcd_estimates(rows: DataFrame, by: list[str]) -> DataFrame:
    """Minimum-covariance-determinant estimates of all groups at once.

    Two deterministic starts per group (distance from the medians in spread floors, and from
    the mean) are concentrated until no determinant falls any more: fit centre and covariance to
    the SUPPORT share with the smallest distances, measure again, refit.  Every step is one
    grouped sum over all rows in whole numbers; the cut is read from a histogram of log
    distances, so it is exact to a bin and does not depend on how rows are dealt out.  The start
    with the smaller determinant wins and is reweighted by its inner rows.  No row is sampled
    and no group is gathered anywhere.
    """
    p = len(FEATURES)
    keys = ["start", *by]
    means = rows.groupBy(*by).agg(F.array(*[F.sum(_whole(c)) / F.count("*") / GRID for c in FEATURES]).alias("c1"))
    middle = _on(_medians(rows, by), means, by)
    sphere = F.array(*[F.lit(1.0 / FLOORS[i] ** 2 if i == j else 0.0) for i in range(p) for j in range(p)])
    fit = _sized(middle.select(*by, F.posexplode(F.array("c0", "c1")).alias("start", "centre")).withColumn("inverse", sphere).withColumn("logdet", F.lit(float("inf"))))
    order = Window.partitionBy(*keys).orderBy("bin")
    upto = F.sum("n").over(order.rowsBetween(Window.unboundedPreceding, -1))
    for _ in range(MAX_STEPS):
        measured = _on(rows, fit.select(*keys, "centre", "inverse"), by).withColumn("bin", F.floor(F.log(_distance() + 1e-6) * 50))
        # whole sums of every bin, so the rows of a group are measured and added up in one pass
        bins = _summed(measured, [*keys, "bin"]).withColumns({"before": F.coalesce(upto, F.lit(0)), "all": F.sum("n").over(Window.partitionBy(*keys))})
        fresh = _estimate(_moments(bins.where(F.col("before") < F.col("all") * SUPPORT), keys), keys, 1.0)
        # a start whose determinant no longer falls keeps its estimate
        both = _on(fit, fresh.select(*keys, F.struct("centre", "inverse", "logdet").alias("fresh")), keys)
        better = F.col("fresh.logdet") < F.col("logdet") - 1e-9
        pick = {c: F.when(better, F.col(f"fresh.{c}")).otherwise(F.col(c)).alias(c) for c in ("centre", "inverse", "logdet")}
        fit = _sized(both.select(*keys, *pick.values(), better.alias("moved")))
        if fit.where("moved").isEmpty():
            break
        del measured, bins, fresh, both
        release()  # each step is planned anew; the driver keeps its garbage otherwise
    best = Window.partitionBy(*by).orderBy("logdet", "start")
    raw = fit.withColumn("place", F.row_number().over(best)).where("place = 1").select(*by, "centre", "inverse")
    inner = _on(rows, raw, by).where(_distance() <= CHI2_REWEIGHT)
    return _sized(_estimate(_moments(_summed(inner, by), by), by, 1.1).select(*by, "centre", "inverse"))


def _sized(df: DataFrame) -> DataFrame:
    """A frame of one row a group in the shared folder, in as many partitions as its counted rows ask for, and marked for broadcast while these stay within BROADCAST_ROWS."""
    df = durable(df)
    n = df.count()
    df = df.coalesce(-(-n // PARTITION_ROWS) or 1)
    return F.broadcast(df) if n <= BROADCAST_ROWS else df


def judge_quality(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", source_col: str = "source") -> DataFrame:
    """``doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, kept, distance`` per row.

    A document fails the base rules with fewer than 50 words or with more than half of its
    words in repeated 3-word windows.  Of the others, one is rejected if the squared
    Mahalanobis distance of its transformed statistics (word length, symbols, duplicate lines,
    repeated words) from the robust centre of its language and source exceeds the chi-square
    quantile at 0.999 and it lies on a bad side: symbols, duplicate lines or repeated words above
    the centre, or a word length so far above or below it that it exceeds the quantile alone.

    * null text has no words and fails; null languages and sources are groups of their own;
    * groups with fewer than MIN_GROUP passing documents use the estimate of their language,
      then of all documents; where even that is missing the document is kept (distance null);
    * repeated rows are judged alike; an empty table gives an empty result; other columns are ignored.
    """
    return _judged(docs, id_col, text_col, lang_col, source_col).drop("row_key")


def _judged(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", source_col: str = "source") -> DataFrame:
    """judge_quality with the name of each row."""
    stats = durable(
        base_statistics(docs, id_col, text_col, lang_col, source_col)
        .withColumns(_features())
        .withColumn("base_failed", (F.col("n_words") < 50) | (100 * F.col("n_repeat_words") > 50 * F.col("n_words")))
    )
    cells = stats.groupBy("lang", "source").agg(F.count_if(~F.col("base_failed")).alias("n_cell"))
    cells = _sized(cells.withColumn("n_lang", F.sum("n_cell").over(Window.partitionBy("lang"))))
    level = F.when(F.col("n_cell") >= MIN_GROUP, "cell").when(F.col("n_lang") >= MIN_GROUP, "lang").otherwise("all")
    at = {"level": level, "g_lang": F.when(level != "all", F.col("lang")), "g_source": F.when(level == "cell", F.col("source"))}
    by = ["level", "g_lang", "g_source"]
    used = _sized(cells.withColumns(at).select(*by).distinct())

    # every passing document counts for its cell, its language and the whole, as far as someone is judged by them
    levels = F.array(F.lit("cell"), F.lit("lang"), F.lit("all"))
    passed = stats.where("NOT base_failed").select(F.explode(levels).alias("level"), "lang", "source", *FEATURES)
    passed = passed.select("level", F.when(F.col("level") != "all", F.col("lang")).alias("g_lang"), F.when(F.col("level") == "cell", F.col("source")).alias("g_source"), *FEATURES)
    fitted = mcd_estimates(_on(passed, used, by), by)

    renamed = fitted.select(*[F.col(k).alias(f"{k}__r") for k in by], "centre", "inverse")
    same = F.col("level") == F.col("level__r")
    for k in by[1:]:
        same = same & F.col(k).eqNullSafe(F.col(f"{k}__r"))
    worse = [F.col(c) > F.col("centre")[i] for i, c in enumerate(FEATURES[1:], 1)]
    judged = _on(stats, cells, ["lang", "source"]).withColumns(at).join(renamed, same, "left").withColumn("distance", _distance())
    odd_words = F.pow(F.col(FEATURES[0]) - F.col("centre")[0], 2) * F.col("inverse")[0] > CHI2_TAIL
    outlier = (F.col("distance") > CHI2_TAIL) & (odd_words | worse[0] | worse[1] | worse[2])
    return judged.select(
        "doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed",
        (~F.col("base_failed") & ~F.coalesce(outlier, F.lit(False))).alias("kept"),
        "distance", "row_key",
    )


def keep_good(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", **columns) -> DataFrame:
    """``docs`` without the rows that judge_quality rejects; its columns are unchanged.  Rows are told apart by all their columns, not by id."""
    bad = durable(_judged(docs, id_col, text_col, **columns).where("NOT kept").select(F.col("row_key").alias("bad")).distinct())
    release()
    return docs.join(few(bad), row_identity(docs, text_col) == F.col("bad"), "left_anti")


def op2_robust_quality(spark, sf_dir: str) -> DataFrame:
    return judge_quality(spark.read.parquet(f"{sf_dir}/documents.parquet"))
