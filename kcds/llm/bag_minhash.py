"""Near-duplicate documents by BagMinHash signatures of their 5-word shingles, banded and verified exactly."""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from kcds.llm.arrow import slices
from kcds.llm.exact_dedup import drop_exact_copies
from kcds.llm.rows import few
from kcds.operators.components import star_contract
from kcds.session import discard, durable, release, stored

SHINGLE, SIMILARITY = 5, 0.8
#: 24 bands of 5 values: a pair at similarity 0.8 shares a band with probability 0.99993.
BANDS, ROWS = 24, 5
#: Rows that one partition of a frame without texts holds.
PARTITION_ROWS = 200_000
#: Buckets up to this size are compared pair by pair, larger ones through differences from their leader.
SMALL_BUCKET = 12
#: Words of parity marks of a difference.
MARKS = 8
_U = np.uint64
_MEMO = 500_000


def _mix(x: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser (splitmix)."""
    x = (x ^ (x >> _U(30))) * _U(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> _U(27))) * _U(0x94D049BB133111EB)
    return x ^ (x >> _U(31))


class _WordHashes(dict):
    """Hashes of words, remembered."""

    def __missing__(self, word: bytes) -> int:
        self[word] = h = xxhash.xxh3_64_intdigest(word)
        return h


class Shingler:
    """Multisets of 64-bit shingle hashes; word hashes are remembered within a bound."""

    def __init__(self, width: int = SHINGLE):
        self.width, self.memo = width, _WordHashes()

    def __call__(self, text: str) -> tuple[np.ndarray, np.ndarray]:
        """(sorted distinct shingle hashes, counts); shorter texts give one shingle of all their words, empty ones none."""
        words = text.encode().split()  # of bytes: at space and the controls tab to carriage return
        n = len(words)
        if not n:
            return np.empty(0, _U), np.empty(0, np.int64)
        if len(self.memo) > _MEMO:
            self.memo.clear()
        h = np.fromiter(map(self.memo.__getitem__, words), _U, n)
        k = min(self.width, n)
        out = np.full(n - k + 1, n if n < self.width else self.width, _U)
        for i in range(k):
            out = _mix(out * _U(0x9E3779B97F4A7C15) + h[i : n - k + 1 + i])
        return np.unique(out, return_counts=True)


def _uniform(x: np.ndarray) -> np.ndarray:
    return ((x >> _U(11)).astype(np.float64) + 0.5) * 2.0**-53


def signatures(bags: list[tuple[np.ndarray, np.ndarray]], size: int = BANDS * ROWS) -> np.ndarray:
    """BagMinHash signatures of weighted sets with whole weights; all of ``bags`` advance together.

    The weight axis is cut into dyadic levels [0,1), [1,2), [2,4), ...  Each element runs one
    Poisson process per level that its weight reaches, at a rate equal to the level's length.
    A point carries a slot and a height within its level and counts only where the height lies
    below the element's weight, so bags that hold the element with different weights share
    exactly the points below the smaller weight.  Points come in order of time and a process
    stops once it passes the largest value its bag still holds, which keeps the work near one
    point an element plus what fills the slots.  A slot keeps the identity of its earliest point.
    """
    m = len(bags)
    best = np.full((m, size), np.inf)
    ident = np.zeros((m, size), _U)
    owner, seed, weight, low, span = [], [], [], [], []
    for b, (h, c) in enumerate(bags):
        level = 0
        while len(h):
            lo = 0 if level == 0 else 1 << (level - 1)
            keep = c > lo
            if not keep.any():
                break
            h, c = h[keep], c[keep]
            owner.append(np.full(len(h), b))
            seed.append(_mix(h + _U(0x632BE59BD9B4E019 * (level + 1) % 2**64)))
            weight.append(c)
            low.append(np.full(len(h), lo))
            span.append(np.full(len(h), max(1, lo)))
            level += 1
    if not owner:
        return ident
    owner, seed, weight, low, span = map(np.concatenate, (owner, seed, weight, low, span))
    time = np.zeros(len(owner))
    step = 0
    while len(owner):
        step += 1
        r1 = _mix(seed + _U((step * 0x9E3779B97F4A7C15) & (2**64 - 1)))
        r2 = _mix(r1 ^ _U(0xD1B54A32D192ED03))
        time = time - np.log(_uniform(r1)) / span
        slot = (r2 % _U(size)).astype(np.int64)
        height = low + np.floor(_uniform(_mix(r2)) * span)
        ok = height < weight
        at = owner[ok] * size + slot[ok]
        t, ids = time[ok], r1[ok]
        order = np.lexsort((ids, t))[::-1]  # earlier points are written last and so win
        at, t, ids = at[order], t[order], ids[order]
        flat, names = best.reshape(-1), ident.reshape(-1)
        win = t < flat[at]
        flat[at[win]] = t[win]
        names[at[win]] = ids[win]
        going = time < best.max(axis=1)[owner]
        owner, seed, weight, low, span, time = (x[going] for x in (owner, seed, weight, low, span, time))
    return ident


def band_keys(ident: np.ndarray, bands: int = BANDS, rows: int = ROWS) -> np.ndarray:
    """One 64-bit key per document and band."""
    parts = ident.reshape(len(ident), bands, rows)
    key = np.broadcast_to(np.arange(bands, dtype=_U) + _U(1), parts.shape[:2]).copy()
    for i in range(rows):
        key = _mix(key * _U(0x9E3779B97F4A7C15) + parts[:, :, i])
    return key.view(np.int64)


def overlap(a: tuple[np.ndarray, np.ndarray], b: tuple[np.ndarray, np.ndarray]) -> float:
    """Weighted Jaccard similarity of two bags; of two empty ones 1."""
    both, i, j = np.intersect1d(a[0], b[0], assume_unique=True, return_indices=True)
    shared = int(np.minimum(a[1][i], b[1][j]).sum())
    total = int(a[1].sum() + b[1].sum()) - shared
    return shared / total if total else 1.0


def _signed(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """(doc, sha, bag, keys): identity of the text, size of its bag and its band keys; no shuffle, equal texts of a slice are worked out once."""

    def run(batches):
        shingle = Shingler()
        for whole in batches:
            for batch in slices(whole, "text", 2 << 20):
                texts = batch.column("text").to_pylist()
                distinct: dict[str, int] = {}
                place = np.array([distinct.setdefault(t, len(distinct)) for t in texts], np.int64)
                bags = [shingle(t) for t in distinct]
                keys = band_keys(signatures(bags))
                sizes = np.array([int(c.sum()) for _, c in bags], np.int64)
                shas = [hashlib.sha256(t.encode()).digest() for t in distinct]
                lists = [k if n else None for k, n in zip(keys, sizes)]
                yield pa.RecordBatch.from_arrays(
                    [batch.column("doc"), pa.array([shas[i] for i in place]), pa.array(sizes[place]), pa.array([lists[i] for i in place], pa.list_(pa.int64()))], names=["doc", "sha", "bag", "keys"]
                )

    text = F.coalesce(F.col(text_col).cast("string"), F.lit(""))
    return docs.select(F.col(id_col).cast("long").alias("doc"), text.alias("text")).mapInArrow(run, "doc long, sha binary, bag long, keys array<long>")


def _sized(df: DataFrame) -> DataFrame:
    """df in the shared folder, in as many partitions as its counted rows ask for."""
    df = durable(df)
    return df.coalesce(-(-df.count() // PARTITION_ROWS) or 1)


def _with_texts(pairs: DataFrame, texts: DataFrame) -> DataFrame:
    """(a, b, text_a, text_b); only texts of the pairs move."""
    left = texts.select(F.col("doc").alias("a"), F.col("text").alias("text_a")).join(few(pairs), "a")
    needed = few(_sized(pairs.select(F.col("b").alias("doc")).distinct()))
    right = texts.join(needed, "doc", "left_semi").select(F.col("doc").alias("b"), F.col("text").alias("text_b"))
    return left.join(right, "b").select("a", "b", "text_a", "text_b")


def _verified(pairs: DataFrame, texts: DataFrame, threshold: float) -> DataFrame:
    """The pairs (a, b) whose bags reach the threshold, decided on the whole texts."""

    def run(batches):
        shingle = Shingler()
        for whole in batches:
            for batch in slices(whole, "text_a", 2 << 20):
                keep, last, bag = [], None, None
                for x, tx, ty in zip(batch.column("a").to_pylist(), batch.column("text_a").to_pylist(), batch.column("text_b").to_pylist()):
                    if x != last:
                        last, bag = x, shingle(tx)
                    keep.append(overlap(bag, shingle(ty)) >= threshold)
                yield batch.select(["a", "b"]).filter(pa.array(keep, pa.bool_()))

    return _with_texts(pairs, texts).mapInArrow(run, "a long, b long")


def near_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", threshold: float = SIMILARITY) -> DataFrame:
    """``doc_id, class_id, class_size`` for every row; class_id is the smallest id of the class.

    Two texts are linked if the weighted Jaccard similarity of their multisets of 5-word
    shingles is at least ``threshold``; classes are the connected components of the links.

    1. One pass over the texts gives every document a BagMinHash signature; equal texts
       collapse to one node by SHA-256; equal bands make candidate buckets.
    2. A bucket proposes its most central member (whose bands are shared most) as leader; every
       member of another component is verified against it by exact multiset overlap.  Links
       between members that a leader leaves in different components are found by an exact filter
       on their differences from the leader (pair by pair in small buckets), so none is lost to a
       failed leader.  A pair is verified once.
    3. Components by star contraction.

    * null and empty texts have no shingles and are equal to each other only; texts under five
      words are one shingle of all their words; the class of rows with null ids only has the id null;
    * an id may stand on several texts, each is judged on its own; repeated rows are copies of each
      other; an empty table gives an empty result; further columns are ignored.

    Texts are not shuffled to find candidates; those of documents in a shared bucket are written
    once, and a verification moves one text a pair.
    """
    rows, groups, comp = _found(docs, id_col, text_col, threshold)
    classed = _classed(groups, comp)
    sizes = classed.groupBy(F.col("class").alias("class2")).agg(F.sum("copies").alias("class_size"), F.min("id").alias("class_id"))
    classed = durable(classed.join(sizes, F.col("class") == F.col("class2")).select(F.col("sha").alias("sha2"), "class_id", "class_size"))
    return rows.join(classed, F.col("sha") == F.col("sha2")).select(F.col("doc").alias("doc_id"), "class_id", "class_size")


def _classed(groups: DataFrame, comp: DataFrame) -> DataFrame:
    """(sha, id, copies, class) of every distinct text; a class is named by a node."""
    joined = groups.join(comp.withColumnRenamed("v", "doc2"), F.col("doc") == F.col("doc2"), "left")
    return joined.select("sha", "id", "copies", F.coalesce("comp", "doc").alias("class"))


def _found(docs: DataFrame, id_col: str, text_col: str, threshold: float) -> tuple[DataFrame, DataFrame, DataFrame]:
    """Rows (doc, sha), distinct texts (sha, id, copies and the node that stands for them, ``doc``) and components (v, comp) of the nodes with links."""
    rows = durable(_signed(docs, id_col, text_col))
    nodes = rows.groupBy("sha").agg(F.min("doc").alias("id"), F.count("*").alias("copies"), F.first("bag").alias("bag"), F.first("keys").alias("keys"))
    nodes = durable(nodes.withColumn("doc", F.monotonically_increasing_id()))
    rows, groups = rows.select("doc", "sha"), nodes.select("sha", "id", "copies", "doc")
    members = nodes.select("doc", "bag", F.explode("keys").alias("key"))
    shared = members.groupBy("key").agg(F.count("*").alias("n")).where("n > 1")
    members = _sized(members.join(shared, "key"))
    central = members.groupBy("doc").agg(F.sum("n").alias("centrality")).withColumnRenamed("doc", "doc2")
    members = _sized(members.join(central, F.col("doc") == F.col("doc2")).select("key", "doc", "bag", "centrality"))
    order = Window.partitionBy("key").orderBy(F.desc("centrality"), "doc")
    leaders = _sized(members.withColumn("place", F.row_number().over(order)).where("place = 1").select("key", F.col("doc").alias("leader"), F.col("centrality").alias("rank")))
    involved = _sized(members.select("doc").distinct())
    release()

    # one row of each involved text: that of the node's id, and of rows that repeat id and text the first
    owner = few(_sized(groups.join(involved, "doc", "left_semi").select(F.col("doc").alias("node"), F.col("id").alias("owner"), F.col("sha").alias("owner_sha"))))
    text = F.coalesce(F.col(text_col).cast("string"), F.lit(""))
    texts = docs.select(F.col(id_col).cast("long").alias("id"), text.alias("text"), F.unhex(F.sha2(text, 256)).alias("sha"))
    texts = texts.join(owner, (F.col("sha") == F.col("owner_sha")) & F.col("id").eqNullSafe(F.col("owner"))).select(F.col("node").alias("doc"), "text")
    texts = texts.withColumn("place", F.row_number().over(Window.partitionBy("doc").orderBy("doc"))).where("place = 1").select("doc", "text")
    texts, folder = stored(texts, "near-texts")

    led = _sized(_led(members, leaders, threshold))
    comp = _merged(None, _verified(led, texts, threshold))
    at = _sized(_mixed(_placed(members, comp)))
    pairs = _sized(_small_pairs(at, threshold).join(led, ["a", "b"], "left_anti"))
    comp = _merged(comp, _verified(pairs, texts, threshold))
    comp = _across(at, leaders, texts, comp, threshold)
    discard(docs.sparkSession, folder)
    del members, leaders, involved, owner, texts, led, at, pairs
    release()
    return rows, groups, comp


def _placed(members: DataFrame, comp: DataFrame) -> DataFrame:
    """Members with their present component."""
    return members.join(comp.select(F.col("v").alias("doc2"), "comp"), F.col("doc") == F.col("doc2"), "left").drop("doc2").withColumn("comp", F.coalesce("comp", "doc"))


def _led(members: DataFrame, leaders: DataFrame, threshold: float) -> DataFrame:
    """Pairs (a, b) of a bucket's leader with its other members of fitting size."""
    lead = members.select(F.col("key").alias("key2"), F.col("doc").alias("leader"), F.col("bag").alias("leader_bag")).join(leaders.select(F.col("key").alias("key2"), "leader"), ["key2", "leader"])
    # similarity t needs bag sizes within a factor t of each other
    close = (F.col("bag") >= F.col("leader_bag") * threshold) & (F.col("leader_bag") >= F.col("bag") * threshold)
    pairs = members.join(lead, F.col("key") == F.col("key2")).where((F.col("doc") != F.col("leader")) & close)
    return pairs.select(F.least("doc", "leader").alias("a"), F.greatest("doc", "leader").alias("b")).distinct()


def _mixed(at: DataFrame) -> DataFrame:
    """Members of buckets with more than two members that are not one component yet, with the bucket's size."""
    sized = at.groupBy("key").agg(F.min("comp").alias("c0"), F.max("comp").alias("c1"), F.count("*").alias("n")).where("c0 <> c1 AND n > 2").select("key", "n")
    return at.join(sized, "key")


def _small_pairs(at: DataFrame, threshold: float) -> DataFrame:
    """Pairs (a, b) of different components and fitting sizes in small buckets: at most SMALL_BUCKET a member and bucket."""
    small = at.where(F.col("n") <= SMALL_BUCKET)
    x, y = (small.select("key", *[F.col(c).alias(f"{c}_{side}") for c in ("doc", "bag", "comp")]) for side in "ab")
    close = (F.col("bag_a") >= F.col("bag_b") * threshold) & (F.col("bag_b") >= F.col("bag_a") * threshold)
    pairs = x.join(y, "key").where((F.col("doc_a") < F.col("doc_b")) & (F.col("comp_a") != F.col("comp_b")) & close)
    return pairs.select(F.col("doc_a").alias("a"), F.col("doc_b").alias("b")).distinct()


def _across(at: DataFrame, leaders: DataFrame, texts: DataFrame, comp: DataFrame, threshold: float) -> DataFrame:
    """Components after the links left in large buckets.

    Every member is compared with a reference document once.  Let D be the difference of a
    member's bag from the reference's.  A link between two members of which one is not linked to
    the reference implies that their D overlap in more than half of the other's D (sizes
    considered), so the two share an element of the prefixes that ``_differences`` keeps.  Each
    element first proposes its member with the smallest D; then members that still stand in
    different components and share an element are compared.  |D_x| + |D_y| - 2 |common| is the
    difference of the two bags, so no text is needed again.
    """
    r = (1 - threshold) / (1 + threshold)
    large = at.where(F.col("n") > SMALL_BUCKET).join(leaders, "key").groupBy("doc", "leader").agg(F.max("rank").alias("rank"))
    large = _sized(large)
    # any document serves as reference: take the most central one that the leader meets, so overlapping buckets agree on one
    known = large.select(F.col("leader").alias("own")).distinct()
    top = few(_sized(large.join(few(_sized(known)), F.col("doc") == F.col("own")).groupBy("own").agg(F.max_by("leader", F.struct("rank", -F.col("leader"))).alias("reference"))))
    led = large.join(top, F.col("leader") == F.col("own")).where("doc <> reference")
    led = _sized(led.select(F.col("reference").alias("a"), F.col("doc").alias("b")).distinct())
    if led.isEmpty():
        return comp
    marked = _sized(_with_texts(led, texts).mapInArrow(_differences(threshold), "leader long, doc long, bag long, stray boolean, n_prefix int, n_probe int, d array<long>, " + ", ".join(f"m{i} long" for i in range(MARKS))))
    linked = marked.where("NOT stray").select(F.col("leader").alias("a"), F.col("doc").alias("b"))
    comp = _merged(comp, linked)
    for star in (True, False):
        placed = _placed(marked, comp)
        index = placed.select("leader", F.col("doc").alias("i"), F.col("comp").alias("ic"), F.col("bag").alias("ib"), F.size("d").alias("isize"), *[F.col(f"m{w}").alias(f"im{w}") for w in range(MARKS)], F.posexplode(F.slice("d", 1, F.col("n_prefix"))).alias("iat", "element"))
        if star:
            index = index.groupBy("leader", "element").agg(F.min_by(F.struct("i", "ic", "ib", "isize", "iat", *[f"im{w}" for w in range(MARKS)]), F.struct("isize", "i")).alias("x")).select("leader", "element", "x.*")
        probes = placed.where("stray").select("leader", F.col("doc").alias("p"), F.col("comp").alias("pc"), F.col("bag").alias("pb"), F.size("d").alias("psize"), *[F.col(f"m{w}").alias(f"pm{w}") for w in range(MARKS)], F.posexplode(F.slice("d", 1, F.col("n_probe"))).alias("pat", "element"))
        # so many elements the two must share; then they share one among the first |D| - needed + 1 of either
        needed = F.ceil((F.col("psize") + F.col("isize") - r * (F.col("pb") + F.col("ib"))) / 2 - 1e-9)
        close = (F.col("pat") <= F.col("psize") - needed) & (F.col("iat") <= F.col("isize") - needed)
        cells = sum((F.bit_count(F.col(f"pm{w}").bitwiseXOR(F.col(f"im{w}"))) for w in range(1, MARKS)), F.bit_count(F.col("pm0").bitwiseXOR(F.col("im0"))))
        close = close & (cells <= r * (F.col("pb") + F.col("ib")) + 1e-9)
        met = probes.join(index, ["leader", "element"]).where((F.col("pc") != F.col("ic")) & close).select("leader", F.least("p", "i").alias("a"), F.greatest("p", "i").alias("b")).distinct()
        x, y = (marked.select("leader", F.col("doc").alias(side), F.col("bag").alias(f"bag_{side}"), F.col("d").alias(f"d_{side}")) for side in "ab")
        apart = F.size("d_a") + F.size("d_b") - 2 * F.size(F.array_intersect("d_a", "d_b"))
        comp = _merged(comp, met.join(x, ["leader", "a"]).join(y, ["leader", "b"]).where(apart <= r * (F.col("bag_a") + F.col("bag_b")) + 1e-9).select("a", "b"))
    return comp


def _copies(bag: tuple[np.ndarray, np.ndarray]) -> np.ndarray:
    """A bag as a set: the i-th copy of an element is an element of its own."""
    h, c = bag
    if not len(c) or c.max() == 1:
        return h
    first = np.repeat(np.cumsum(c) - c, c)
    turn = (np.arange(int(c.sum())) - first).astype(_U)
    return np.sort(np.where(turn == 0, np.repeat(h, c), _mix(np.repeat(h, c) + turn * _U(0x9E3779B97F4A7C15))))


def _marks(d: np.ndarray) -> list[int]:
    """Parities of a set's elements in 64 cells a word: two sets differ in at least as many elements as cells."""
    cells = np.bincount((_mix(d.view(_U)) % _U(64 * MARKS)).astype(np.int64), minlength=64 * MARKS) & 1
    return np.packbits(cells.astype(np.uint8)).view(np.int64).tolist()


def _differences(threshold: float):
    """For pairs (leader, member): whether the member is a stray, and prefixes of its difference D from the leader.

    Elements that the leader lacks come first, then those the member lacks, each in hash order;
    for one leader that is one order for all members.  With r = (1 - t) / (1 + t), members x and y
    are linked only if |D_x| + |D_y| - 2 |common| <= r (|x| + |y|).  If x is a stray, |D_x| > r (|x| +
    |leader|), so common > (|D_y| + r (|leader| - |y|)) / 2, which bounds the prefix of y; and from the
    sizes alone common >= |D_x| - |x| (1 - t) / t, which bounds the probe of x.
    """
    r = (1 - threshold) / (1 + threshold)

    def run(batches):
        shingle = Shingler()
        for whole in batches:
            for batch in slices(whole, "text_a", 2 << 20):
                rows, last, leader = [], None, None
                for a, b, ta, tb in zip(*(batch.column(c).to_pylist() for c in ("a", "b", "text_a", "text_b"))):
                    if a != last:
                        last, leader = a, _copies(shingle(ta))
                    mine = _copies(shingle(tb))
                    more, less = np.setdiff1d(mine, leader, assume_unique=True), np.setdiff1d(leader, mine, assume_unique=True)
                    d = np.concatenate([more, less]).view(np.int64)
                    stray = len(d) > r * (len(mine) + len(leader)) + 1e-9
                    common = max(1, int(np.floor((len(d) + r * (len(leader) - len(mine))) / 2 - 1e-9)))
                    probe = int(len(mine) * (1 - threshold) / threshold + 1e-9) + 1
                    rows.append((a, b, len(mine), bool(stray), max(0, len(d) - common + 1), min(probe, len(d)), d, *_marks(d)))
                cols = list(zip(*rows)) if rows else [[]] * (7 + MARKS)
                kinds = (pa.int64(), pa.int64(), pa.int64(), pa.bool_(), pa.int32(), pa.int32(), pa.list_(pa.int64()), *[pa.int64()] * MARKS)
                yield pa.RecordBatch.from_arrays([pa.array(list(c), t) for c, t in zip(cols, kinds)], names=["leader", "doc", "bag", "stray", "n_prefix", "n_probe", "d", *[f"m{i}" for i in range(MARKS)]])

    return run


def _merged(comp: DataFrame | None, fresh: DataFrame) -> DataFrame:
    """Components after fresh links; components only ever merge, so the older ones enter as stars."""
    edges = fresh.select(F.col("a").alias("src"), F.col("b").alias("dst"))
    if comp is not None:
        edges = edges.union(comp.where("v <> comp").select(F.col("comp").alias("src"), F.col("v").alias("dst")))
    merged = durable(star_contract(edges))
    release()  # the rounds are planned anew; the driver keeps their garbage otherwise
    return merged


def keep_one_of_each(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", threshold: float = SIMILARITY) -> DataFrame:
    """``docs`` with one row of each class, that with the smallest id (null ids last); columns unchanged.

    Where a class has several texts with that id, the one whose SHA-256 is smallest stays; rows that repeat a text are told apart as in exact deduplication.
    """
    _, groups, comp = _found(docs, id_col, text_col, threshold)
    classed = _classed(groups, comp)
    best = classed.groupBy(F.col("class").alias("class2")).agg(F.min(F.struct(F.col("id").isNull(), "id", "sha")).alias("best"), F.count("*").alias("texts")).where("texts > 1")
    lost = classed.join(best, F.col("class") == F.col("class2")).where(F.col("sha") != F.col("best.sha")).select(F.col("sha").alias("lost"))
    text = F.coalesce(docs[text_col].cast("string"), F.lit(""))
    kept = docs.join(few(_sized(lost)), F.unhex(F.sha2(text, 256)) == F.col("lost"), "left_anti")
    return kept if groups.where("copies > 1").isEmpty() else drop_exact_copies(kept, id_col, text_col)


def op4_bag_minhash(spark, sf_dir: str) -> DataFrame:
    return near_duplicates(spark.read.parquet(f"{sf_dir}/documents.parquet"))
