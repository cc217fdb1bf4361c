"""Groups of near copies: every pair of texts whose five-word shingle sets have Jaccard 0.8 or more.

1. A text is the set of its distinct shingles (64-bit hashes). Equal sets are one class; only classes meet.
2. A class has a SimHash fingerprint of its shingles. The index of ``simhash`` gives the classes whose
   fingerprints differ in at most three bits; those of them that reach 4/5 are joined first.
3. At 4/5 about ten bits are expected to differ, which the index cannot reach, so the rest comes from lists. All shingles are in one fixed order. Two sets of Jaccard 4/5 or more share a shingle among the first
   ``n // 5 + 1`` of each, so posting those finds every such pair. Shingles that a fixed share of the texts
   shows more than once come last, the most frequent ones at the end; a wrong guess there costs time, never a
   pair. So what is a text's own is posted before what it has in common with its group, and a text with a
   fifth of its own shingles meets none. The share does not shrink as the table grows; of the shingles, the
   ``MOST_HOT`` most frequent are told apart, which bounds the broadcast.
4. Sizes, and the places where two sets meet first, bound what they can have in common. So do sketches:
   counts of the shingles by the low bits of their hashes, of which no more than the smaller ones can be
   shared. Only pairs that can still reach 4/5 are verified on the whole sets.
5. Only members that are not yet in one component are paired, and not again in a list if one shortly before
   it has both. A list longer than ``list_limit`` first holds its members against one of them of like size,
   up to ``STAR_ROUNDS`` times: first the one with the fewest shingles before the list's, which is nearest to
   what the group has in common, later any.
"""

from __future__ import annotations

from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ballgraph.llm import simhash
from ballgraph.llm.texts import WordHashes, first_of_groups, gram_hashes, words_of
from ballgraph.operators.hooking import hook_and_shrink
from ballgraph.plans.state import Scratch

SHINGLE, SAMPLE, SHARE, OFTEN, MOST_HOT = 5, 4_096, 0.25, 3, 1 << 20
STAR_ROUNDS, BACK = 6, 4


def shingle_set(words: list[bytes], hashes: WordHashes, shingle: int = SHINGLE) -> np.ndarray:
    """Sorted distinct hashes of the word shingles; a shorter text is one shingle, one without words none."""
    if not words:
        return np.zeros(0, np.uint64)
    return np.unique(gram_hashes(hashes(words), min(shingle, len(words))))


def _each_set(columns, make):
    """An Arrow function (column 0, text) -> ``make(value, set)`` tuples under ``columns``."""

    def run(batches):
        hashes = WordHashes()
        for b in batches:
            rows = [make(x, shingle_set(words_of(t.as_py()), hashes)) for x, t in zip(b.column(0).to_pylist(), b.column(1))]
            if rows:
                yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, (_, k) in zip(zip(*rows), columns)], [n for n, _ in columns])

    return run


def _hot(keyed: DataFrame, scratch: Scratch, sample: int) -> tuple[np.ndarray, np.ndarray]:
    """Shingles that ``OFTEN`` or more of a share of the different texts have, and how many of them: those with the smallest hashes, at least ``sample`` or so."""
    n = keyed.agg(F.count_distinct("h")).first()[0]
    last = int(max(SHARE, min(1.0, sample / max(n, 1))) * ((1 << 64) - 1)) - (1 << 63)
    few = keyed.where(F.col("h") <= min(last, (1 << 63) - 1)).dropDuplicates(["h"]).select("h", "text")
    sets = few.mapInArrow(_each_set([("s", pa.list_(pa.int64()))], lambda h, s: (s.view(np.int64),)), "s array<long>")
    seen = sets.select(F.explode("s").alias("s")).groupBy("s").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") >= OFTEN)
    seen = scratch.write(seen, "hot")
    room, least = MOST_HOT, OFTEN
    for r in sorted(seen.groupBy("n").count().collect(), reverse=True):
        room -= r["count"]
        if room < 0:
            least = r["n"] + 1
            break
    rows = seen.where(F.col("n") >= least).toArrow()
    scratch.drop("hot")
    hot, often = rows.column("s").to_numpy().view(np.uint64), rows.column("n").to_numpy()
    order = np.argsort(hot)
    return hot[order], often[order]


def rarest_first(s: np.ndarray, hot: np.ndarray, often: np.ndarray) -> np.ndarray:
    """The sorted shingles ``s`` in the common order: by how often the sample had them, then by hash."""
    if not len(hot) or not len(s):
        return s
    at = np.minimum(np.searchsorted(hot, s), len(hot) - 1)
    return s[np.argsort(np.where(hot[at] == s, often[at], 0), kind="stable")]


def sketch(shingles: np.ndarray) -> bytes:
    """How many shingles there are for each value of the low bits of the hash, up to 255; two or fewer on average."""
    buckets = 64
    while buckets * 2 < len(shingles):
        buckets *= 2
    counts = np.bincount((shingles & np.uint64(buckets - 1)).astype(np.int64), minlength=buckets)
    return np.minimum(counts, 255).astype(np.uint8).tobytes()


def can_be_near(x: bytes, y: bytes) -> bool:
    """Whether sketches leave it open that 4/5 is reached; a full count is no bound and leaves it open."""
    a, b = np.frombuffer(x, np.uint8), np.frombuffer(y, np.uint8)
    if a.max() == 255 or b.max() == 255:
        return True
    if len(a) < len(b):
        a, b = b, a
    a = a.reshape(-1, len(b)).sum(axis=0, dtype=np.int64)  # low bits: the buckets of the coarser sketch
    return 9 * int(np.minimum(a, b).sum()) >= 4 * int(a.sum() + b.sum(dtype=np.int64))


def _described(hot):
    """(h, text) -> (h, class, number of shingles, first ones in the common order, sketch, fingerprint)."""

    def make(h, s):
        import xxhash

        first = rarest_first(s, *hot.value)[: len(s) // 5 + 1]
        return h, int(np.uint64(xxhash.xxh64_intdigest(s.tobytes())).view(np.int64)), len(s), first.view(np.int64), sketch(s), int(np.uint64(simhash.majority(s)).view(np.int64))

    return _each_set([("h", pa.int64()), ("cls", pa.int64()), ("n", pa.int32()), ("first", pa.list_(pa.int64())), ("sketch", pa.binary()), ("fp", pa.int64())], make)


def _may_link() -> Column:
    """Like sizes, and no component yet that holds both."""
    return (F.least("a.n", "b.n") * 5 >= F.greatest("a.n", "b.n") * 4) & (F.col("a.root") != F.col("b.root"))


def _met(rows: DataFrame) -> DataFrame:
    """Pairs of classes in one list that can still have 4/5 in common if this is where they meet first.

    ``back`` has the last lists before this one that hold the class. A pair with one of them in common has
    met there: both had more shingles left, and sizes and components are the same.
    """
    rest = F.least(F.col("a.n") - F.col("a.pos"), F.col("b.n") - F.col("b.pos"))
    first = rest * 9 >= (F.col("a.n") + F.col("b.n")) * 4
    pairs = rows.alias("a").join(rows.alias("b"), (F.col("a.s") == F.col("b.s")) & (F.col("a.cls") < F.col("b.cls")) & _may_link() & first & ~F.arrays_overlap("a.back", "b.back"))
    return pairs.select(F.col("a.cls").alias("src"), F.col("b.cls").alias("dst"))


def _starred(rows: DataFrame, k: int) -> DataFrame:
    """Members of each list against one of like size: the most central one at first, another one for each further ``k``."""
    choice = F.struct(F.col("pos") if k == 0 else F.lit(0), F.xxhash64("cls", F.lit(k)))
    rows = rows.withColumn("band", F.floor(F.log(1.1, F.col("n"))))
    stars = rows.groupBy("s", "band").agg(F.min_by(F.struct("cls", "n", "root"), choice).alias("star")).select("s", "band", "star.*")
    pairs = rows.alias("a").join(stars.alias("b"), (F.col("a.s") == F.col("b.s")) & (F.col("a.band") == F.col("b.band")) & _may_link())
    return pairs.select(F.col("b.cls").alias("src"), F.col("a.cls").alias("dst"))


def _by_fingerprint(classes: DataFrame) -> DataFrame:
    """Pairs of classes by the index: of one fingerprint, or the smallest ones of two that differ in at most three bits."""
    least = classes.groupBy("fp").agg(F.min("cls").alias("rep"))
    same = classes.select("fp", F.col("cls").alias("dst")).join(least, "fp").where("rep <> dst").select(F.col("rep").alias("src"), "dst")
    ends = [least.select(F.col("fp").alias(e), F.col("rep").alias(f"{e}_rep")) for e in ("src", "dst")]
    near = simhash.links(classes.select("fp")).join(ends[0], "src").join(ends[1], "dst")
    return same.unionByName(near.select(F.col("src_rep").alias("src"), F.col("dst_rep").alias("dst")))


def _kept(pairs: DataFrame, values: DataFrame, value: str, judge) -> DataFrame:
    """``pairs(src, dst)`` of which ``judge`` accepts the ``value`` (bytes) that ``values(cls, value)`` has for both ends."""

    def near(batches):
        for b in batches:
            keep = [judge(x.as_buffer(), y.as_buffer()) for x, y in zip(b.column("x"), b.column("y"))]
            yield b.select(["src", "dst"]).filter(pa.array(keep, pa.bool_()))

    left = values.select(F.col("cls").alias("src"), F.col(value).alias("x"))
    right = values.select(F.col("cls").alias("dst"), F.col(value).alias("y"))
    return pairs.join(left, "src").join(right, "dst").select("src", "dst", "x", "y").mapInArrow(near, "src long, dst long")


def _near(x, y) -> bool:
    a, z = np.frombuffer(x, np.uint64), np.frombuffer(y, np.uint64)
    both = len(np.intersect1d(a, z, assume_unique=True))
    return 5 * both >= 4 * (len(a) + len(z) - both)


def _verified(pairs: DataFrame, keyed: DataFrame, classes: DataFrame, scratch: Scratch, name: str) -> DataFrame:
    """The pairs of ``classes`` whose sets have Jaccard 4/5 or more; a set is made again from one text of its class."""
    pairs = scratch.write(pairs.select(F.least("src", "dst").alias("src"), F.greatest("src", "dst").alias("dst")).distinct(), f"{name}_met")
    pairs = scratch.write(_kept(pairs, classes, "sketch", can_be_near), f"{name}_pairs")
    ends = pairs.select(F.explode(F.array("src", "dst")).alias("cls")).distinct()
    wanted = classes.select("cls", "h").join(ends, "cls", "left_semi")
    texts = keyed.join(wanted, "h").dropDuplicates(["h"]).select("cls", "text")
    make = _each_set([("cls", pa.int64()), ("bytes", pa.binary())], lambda c, s: (c, s.tobytes()))
    sets = scratch.write(texts.mapInArrow(make, "cls long, bytes binary"), f"{name}_sets")
    found = scratch.write(_kept(pairs, sets, "bytes", _near), f"{name}_links")
    for gone in ("met", "pairs", "sets"):
        scratch.drop(f"{name}_{gone}")
    return found


def near_copy_links(keyed: DataFrame, scratch: Scratch, list_limit: int = 64, sample: int = SAMPLE) -> tuple[DataFrame, DataFrame]:
    """``(classes, links)`` of ``keyed(h, text)``: the class of each text, and pairs that join classes into components."""
    hot = keyed.sparkSession.sparkContext.broadcast(_hot(keyed, scratch, sample))
    described = keyed.select("h", "text").mapInArrow(_described(hot), "h long, cls long, n int, first array<long>, sketch binary, fp long")
    described = scratch.write(described, "described")
    classes = described.groupBy("cls").agg(F.min("h").alias("h"), F.first("n").alias("n"), F.first("first").alias("first"), *(F.first(c).alias(c) for c in ("sketch", "fp")))
    members, classes = scratch.write(described.select("h", "cls"), "members"), scratch.write(classes, "classes")
    scratch.drop("described")
    found = [_verified(_by_fingerprint(classes), keyed, classes, scratch, "simhash")]
    posted = classes.select("cls", "n", F.posexplode("first").alias("pos", "s"))
    used = posted.groupBy("s").agg(F.count(F.lit(1)).alias("size")).where("size > 1")
    used = scratch.write(used, "used")
    lists = scratch.write(posted.join(used, "s"), "lists", long=F.count_if(F.col("size") > list_limit))
    has_long = scratch.observed["long"] > 0

    def rooted(rows: DataFrame, name: str) -> DataFrame:
        """``rows`` of lists with the components that the links found so far make."""
        roots = hook_and_shrink(reduce(DataFrame.unionByName, found)).select(F.col("id").alias("cls"), "component")
        named = classes.select("cls").join(roots, "cls", "left").select("cls", F.coalesce("component", "cls").alias("root"))
        return scratch.write(rows.join(named, "cls"), name)

    for k in range(STAR_ROUNDS if has_long else 0):
        long = rooted(lists.where(F.col("size") > list_limit).select("s", "cls", "n", "pos"), f"long{k}")
        found.append(_verified(_starred(long, k), keyed, classes, scratch, f"star{k}"))
        some = scratch.observed["rows"]
        scratch.drop(f"long{k}")
        if not some:
            break
    before = F.collect_list("s").over(Window.partitionBy("cls").orderBy("pos").rowsBetween(-BACK, -1))
    found.append(_verified(_met(rooted(lists.select("s", "cls", "n", "pos", before.alias("back")), "apart")), keyed, classes, scratch, "near"))
    return members, reduce(DataFrame.unionByName, found)


def one_of_each_group(docs: DataFrame, id_column: str = "doc_id", text_column: str = "text", list_limit: int = 64) -> DataFrame:
    """The rows of ``docs`` that have the smallest id of their group of near copies.

    Groups are the components of the links at Jaccard 0.8 or more; texts without a word are one group.
    Rows are told apart by id and text; of repeated rows one stays. A group of null ids only is kept whole.
    """
    scratch = Scratch(docs.sparkSession, "near")
    keyed = docs.select(F.xxhash64(text_column).alias("h"), F.col(text_column).alias("text"))
    classes, links = near_copy_links(keyed, scratch, list_limit)
    roots = hook_and_shrink(links).select(F.col("id").alias("cls"), "component")
    group = classes.distinct().join(roots, "cls", "left").select("h", F.coalesce("component", "cls").alias("group"))
    return first_of_groups(docs, group, scratch, id_column, text_column)
