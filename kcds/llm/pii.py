"""Personal data: pattern matches as seeds, and contextual extraction bootstrapped from them.

Everything here is DataFrame expressions: regular expressions give the seeds with their
offsets, two words before a seed make a lexical pattern, patterns and instances score each
other over grouped rounds until no instance is new, and confident patterns mark identifiers no expression knows.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from kcds.session import durable

KINDS = ("email", "ip", "card", "phone")
#: The base expressions.  Possessive loops neither recurse nor backtrack on long runs; the
#: look-behinds start a match only where a leftmost one can start, so failing runs cost linear time.
PATTERNS = {
    "email": r"(?:\G|(?<![A-Za-z0-9._%+-]))[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++",
    "ip": r"(?<![0-9])[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++",
    "card": r"[0-9](?:[\x20-]?[0-9]){11,}+",
    "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
}
#: What a text must contain for an expression to be tried.
NEEDS = {"email": "@", "ip": ".", "card": "", "phone": "+"}
#: Identifier-like words outside the base spans: an @ with text around it, or at least five digits.
CANDIDATE = r"(?<![^\x20\x09-\x0D])[\x22'(\[<]*+(?:[^\x20\x09-\x0D@]++@[^\x20\x09-\x0D@]++|(?:[^\x20\x09-\x0D0-9]*+[0-9]){5}[^\x20\x09-\x0D]*+)"
#: The two words that end a piece of text; possessive, and started at word starts only, so runs of any length cost linear time.
LEFT = r"(?<![^\x20\x09-\x0D])[^\x20\x09-\x0D]++[\x20\x09-\x0D]++[^\x20\x09-\x0D]++[\x20\x09-\x0D]*+$"
#: A pattern needs so many distinct known instances, so large a share of its uses followed by a
#: known instance; an instance needs so high a score.
MIN_KNOWN, MIN_CONFIDENCE, MIN_SCORE = 3, 0.5, 0.5
#: Patterns are broadcast to the corpus count only while they are so few; else they are joined by shuffle.
BROADCAST_PATTERNS = 50_000


def _digits(x: Column) -> Column:
    return F.regexp_replace(x, "[^0-9]", "")


def _luhn(digits: Column) -> Column:
    n = F.length(digits)
    total = F.aggregate(
        F.sequence(F.lit(1), n),
        F.lit(0),
        lambda acc, i: acc
        + F.when(
            (n - i) % 2 == 1,
            F.substring(digits, i, F.lit(1)).cast("int") * 2 - F.when(F.substring(digits, i, F.lit(1)).cast("int") > 4, 9).otherwise(0),
        ).otherwise(F.substring(digits, i, F.lit(1)).cast("int")),
    )
    return total % 10 == 0


def _valid(kind: str, x: Column) -> Column:
    if kind == "email":
        return F.lit(True)
    if kind == "ip":
        small = lambda part: F.length(F.ltrim(F.lit("0"), part)) <= 3
        return F.forall(F.split(x, r"\."), lambda p: small(p) & (F.coalesce(F.when(small(p), p).try_cast("int"), F.lit(0)) <= 255))
    digits = _digits(x)
    n = F.length(digits)
    if kind == "card":
        return F.when(n.between(12, 19), _luhn(digits)).otherwise(False)
    return n.between(9, 15)


def _checker(kind: str):
    return lambda s: _valid(kind, s["value"])


def _labelled(kind: str):
    k = F.lit(KINDS.index(kind))
    return lambda s: F.struct(s["start"].alias("start"), k.alias("k"), s["end"].alias("end"), F.lit(kind).alias("kind"))


def let(value: Column, body) -> Column:
    """body(value), where value is worked out once however often body uses it."""
    return F.element_at(F.transform(F.array(value), body), 1)


def running(values: Column, op, start: int) -> Column:
    """All prefixes of an array folded by an associative ``op``, the last one included.

    Two levels of blocks of the square root of its length: an array grown item by item is copied
    each time, so one level alone would be quadratic.
    """
    last = lambda acc, x: F.concat(acc, F.array(op(F.element_at(acc, -1), x)))
    grow = lambda head, items: F.slice(F.aggregate(items, F.array(head), last), 2, F.size(items))
    totals = lambda blocks: F.transform(blocks, lambda block: F.aggregate(block, F.lit(start), op))
    heads = lambda blocks: F.slice(F.aggregate(totals(blocks), F.array(F.lit(start)), last), 1, F.size(blocks))
    cut = lambda v, step: F.transform(F.sequence(F.lit(0), F.size(v) - 1, step), lambda i: F.slice(v, i + 1, step))
    whole = lambda blocks: F.flatten(F.zip_with(heads(blocks), blocks, grow))
    scan = lambda v: let(F.ceil(F.sqrt(F.size(v))).cast("int"), lambda step: let(cut(v, step), whole))
    return let(values, lambda v: F.when(F.size(v) > 0, scan(v)).otherwise(F.array().cast("array<int>")))


def located(text: Column, pattern: str, needs: str = "") -> Column:
    """array<struct<start, end, value, before>> of the leftmost non-overlapping matches; offsets in code points.

    ``before`` is the text since the match before the last one, that match included.
    """
    none = F.array().cast("array<struct<start:int,end:int,value:string,before:string>>")
    ends = lambda m, p: running(F.zip_with(p, m, lambda x, y: F.length(x) + F.length(y)), lambda a, b: a + b, 0)

    def walked(m: Column, p: Column) -> Column:
        behind = lambda i: F.when(i > 0, F.concat(F.get(p, i - 1), F.get(m, i - 1), F.get(p, i))).otherwise(F.get(p, i))
        span = lambda e, i: F.struct((e - F.length(F.get(m, i))).alias("start"), e.alias("end"), F.get(m, i).alias("value"), behind(i).alias("before"))
        return F.transform(ends(m, p), span)

    pieces = lambda m: F.slice(F.split(text, pattern, -1), 1, F.size(m))
    found = let(F.regexp_extract_all(text, F.lit(pattern), F.lit(0)), lambda m: F.when(F.size(m) > 0, let(pieces(m), lambda p: walked(m, p))))
    found = F.coalesce(found, none)
    return F.when(F.contains(text, F.lit(needs)), found).otherwise(none) if needs else found


def apart(spans: Column, base: Column) -> Column:
    """The spans that overlap none of ``base``: in order of start, no earlier base span ends behind a span's start, no later one starts before its end."""
    far = 2**31 - 1
    names = ("start", "end", "value", "before")
    item = lambda s, own: F.struct(*[s[c].alias(c) for c in names], F.lit(own).alias("own"))
    line = F.sort_array(F.concat(F.transform(spans, lambda s: item(s, True)), F.transform(base, lambda s: item(s, False))))

    def free(x: Column) -> Column:
        reach = running(F.transform(x, lambda s: F.when(s["own"], 0).otherwise(s["end"])), lambda a, b: F.greatest(a, b), 0)
        ahead = F.reverse(running(F.reverse(F.transform(x, lambda s: F.when(s["own"], far).otherwise(s["start"]))), lambda a, b: F.least(a, b), far))
        zipped = F.arrays_zip(x.alias("s"), reach.alias("r"), ahead.alias("a"))
        kept = F.filter(zipped, lambda y: y["s"]["own"] & (y["r"] <= y["s"]["start"]) & (y["a"] >= y["s"]["end"]))
        return F.transform(kept, lambda y: F.struct(*[y["s"][c].alias(c) for c in names]))

    return F.when(F.size(base) == 0, spans).otherwise(let(line, free))


def _left(before: Column) -> Column:
    """The pattern of a place: its last two words, in lower case, digits made alike; null where fewer words precede."""
    words = F.regexp_extract(before, LEFT, 0)
    tidy = F.regexp_replace(F.regexp_replace(F.lower(F.trim(F.regexp_replace(words, r"[\x20\x09-\x0D]+", " "))), "[0-9]", "0"), r"[\x22'(\[<]+$", "")
    return F.when(tidy != "", tidy)


def find_base(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, a key of the row, the base spans of each kind, and candidate words outside them; one row per document."""
    text = F.coalesce(F.col(text_col).cast("string"), F.lit(""))
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), text.alias("text"), F.md5(text).alias("row_key"))
    for kind in KINDS:
        rows = rows.withColumn(kind, located(F.col("text"), PATTERNS[kind], NEEDS[kind]))
        rows = rows.withColumn(kind, F.filter(kind, _checker(kind)))
    rows = rows.withColumn("candidate", F.when(F.col("text").rlike(r"@|[0-9]"), located(F.col("text"), CANDIDATE)))
    rows = rows.withColumn("candidate", F.when(F.size("candidate") > 0, apart(F.col("candidate"), F.concat(*KINDS))))
    slim = lambda c: F.transform(c, lambda s: F.struct(s["start"].alias("start"), s["end"].alias("end"), s["value"].alias("value"), _left(s["before"]).alias("left")))
    return rows.select("doc_id", "row_key", *[slim(k).alias(k) for k in (*KINDS, "candidate")])


def corpus_counts(docs: DataFrame, lefts: DataFrame, text_col: str = "text") -> DataFrame:
    """(left, uses): how often each of the given two-word patterns occurs before another word, over all documents."""
    words = F.split(F.regexp_replace(F.lower(F.trim(F.regexp_replace(F.coalesce(F.col(text_col).cast("string"), F.lit("")), r"[\x20\x09-\x0D]+", " "))), "[0-9]", "0"), " ")
    tokens = docs.select(words.alias("w")).where("size(w) > 2")
    pairs = F.transform(F.sequence(F.lit(1), F.size("w") - 2), lambda i: F.concat(F.element_at("w", i), F.lit(" "), F.element_at("w", i + 1)))
    pairs = tokens.select(F.explode(pairs).alias("left"))
    few = lefts.count() <= BROADCAST_PATTERNS
    return pairs.join(F.broadcast(lefts) if few else lefts, "left", "left_semi").groupBy("left").agg(F.count("*").alias("uses"))


def bootstrap(docs: DataFrame, found: DataFrame, text_col: str = "text") -> DataFrame:
    """(kind, left) of the patterns that the bootstrap trusts.

    The graph joins patterns to the instances that follow them.  A pattern's confidence is the
    share of all its uses in the corpus that are followed by a known instance; an unknown
    instance scores by noisy-or over its patterns and becomes known once it scores enough,
    which may lift further patterns in the next round; rounds end when nothing is new.
    """
    seeds = reduce(
        DataFrame.union,
        [found.select(F.lit(k).alias("kind"), F.explode(k).alias("s")).select("kind", "s.left", "s.value") for k in KINDS],
    )
    seeds = seeds.where("left IS NOT NULL").groupBy("kind", "left", "value").agg(F.count("*").alias("n"))
    cands = found.select(F.explode("candidate").alias("s")).select("s.left", "s.value").where("left IS NOT NULL").groupBy("left", "value").agg(F.count("*").alias("n"))
    known = durable(seeds)
    cands = durable(cands)
    supported = known.groupBy("kind", "left").agg(F.count("*").alias("known"), F.sum("n").alias("hits")).where(F.col("known") >= MIN_KNOWN)
    if supported.isEmpty():
        return supported.select("kind", "left")
    # a pattern can gain known instances from candidates, so what counts is how many of both it has
    either = known.select("left", "value").union(cands.select("left", "value")).distinct()
    lefts = durable(either.groupBy("left").agg(F.count("*").alias("c")).where(F.col("c") >= MIN_KNOWN).select("left"))
    # a pattern whose possible hits are too few for its uses in any part of the corpus alone can
    # never be trusted, so the count over the whole corpus is left to those that pass in one part
    possible = seeds.select("left", "n").union(cands.select("left", "n")).groupBy("left").agg(F.sum("n").alias("possible"))
    part = docs.where(F.contains(F.col(text_col).cast("string"), F.lit("@")) | F.contains(F.col(text_col).cast("string"), F.lit("+")))
    there = corpus_counts(part, lefts, text_col).join(possible, "left").where(F.col("possible") < MIN_CONFIDENCE * F.col("uses"))
    lefts = durable(lefts.join(there, "left", "left_anti"))
    uses = durable(corpus_counts(docs, lefts, text_col))
    trusted, before = None, -1
    while True:  # known instances and so trusted patterns only ever grow
        scored = known.groupBy("kind", "left").agg(F.count("*").alias("known"), F.sum("n").alias("hits")).where(F.col("known") >= MIN_KNOWN)
        scored = scored.join(uses, "left").withColumn("confidence", F.least(F.lit(1.0), F.col("hits") / F.col("uses")))
        trusted = durable(scored.where(F.col("confidence") >= MIN_CONFIDENCE).select("kind", "left", "confidence"))
        doubt = F.exp(F.sum(F.log(F.greatest(1 - F.col("confidence"), F.lit(1e-9)))))
        fresh = cands.join(trusted, "left").groupBy("kind", "value").agg((1 - doubt).alias("score")).where(F.col("score") >= MIN_SCORE)
        grown = cands.join(fresh.select("kind", "value"), "value").select("kind", "left", "value", "n")
        known = durable(seeds.union(grown))
        size = known.count()
        if size == before:
            return trusted.select("kind", "left")
        before = size


def find_pii(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``doc_id, n_email, n_ip, n_card, n_phone, base_sha256, spans, n_added`` per row.

    ``base_sha256`` hashes the base spans as kind:start:end (code points, end exclusive) in
    order of start, then kind; ``spans`` lists them with the spans that trusted patterns add,
    which carry the kind of their pattern and never overlap a base span.

    * null and empty texts have no spans; null ids stay null; repeated rows are judged alike;
      an empty table gives an empty result; further columns are ignored;
    * a run of any length is matched in linear time and without recursion; so many matches n in one
      text cost n to the power 1.5 small steps for their offsets.
    """
    found = durable(find_base(docs, id_col, text_col))
    trusted = bootstrap(docs, found, text_col)
    rank = F.create_map(*[F.lit(x) for i, k in enumerate(KINDS) for x in (k, i)])
    added = (
        found.select("doc_id", "row_key", F.explode("candidate").alias("s"))
        .select("doc_id", "row_key", "s.start", "s.end", "s.left")
        .join(trusted, "left")
        .groupBy("doc_id", "row_key")
        .agg(F.collect_set(F.struct("start", rank[F.col("kind")].alias("k"), "end", "kind")).alias("added"))
        .select(F.col("doc_id").alias("id2"), F.col("row_key").alias("key2"), "added")
    )
    spans = F.concat(*[F.transform(k, _labelled(k)) for k in KINDS])
    none = F.array().cast("array<struct<start:int,k:int,end:int,kind:string>>")
    listed = lambda c: F.concat_ws(",", F.transform(F.array_sort(c), lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["end"].cast("string"))))
    joined = found.join(added, F.col("doc_id").eqNullSafe(F.col("id2")) & (F.col("row_key") == F.col("key2")), "left")
    return joined.select(
        "doc_id",
        *[F.size(k).cast("long").alias(f"n_{k}") for k in KINDS],
        F.sha2(listed(spans), 256).alias("base_sha256"),
        listed(F.concat(spans, F.coalesce("added", none))).alias("spans"),
        F.coalesce(F.size("added"), F.lit(0)).cast("long").alias("n_added"),
    )


def op9_pii(spark, sf_dir: str) -> DataFrame:
    return find_pii(spark.read.parquet(f"{sf_dir}/documents.parquet"))
