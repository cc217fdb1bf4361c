"""SimHash near-duplicates by an inverted index over fingerprint bytes.

A 64-bit fingerprint is eight bytes, each with its position. Two fingerprints with at most three
differing bits agree in at least five of the eight positional bytes. The index posts every
distinct fingerprint under positional bytes taken three at a time, inside each half of the
fingerprint: five common bytes put at least three into one half, so a pair to be linked always
meets in a posting list. For a pair that meets, the common positional bytes are tallied; pairs
below five go, and the others are verified bit by bit.

Copies never meet: equal fingerprints are one row of the index. A posting list longer than
``list_limit`` is not paired; its rows move to finer lists that add two of the five other bytes
(any linked pair has them in common), and a list that is still long probes the at most 2,324
fingerprints within three bits in the 24 bits left. So the work of a row is bounded, whatever the
sizes of the groups are, and no link is lost.
"""

from __future__ import annotations

from functools import reduce
from itertools import combinations, repeat

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ballgraph.llm.texts import first_of_groups, words_of
from ballgraph.operators.hooking import hook_and_shrink
from ballgraph.plans.state import Scratch

BYTES, MOST_BITS, NEEDED = 8, 3, 5
TRIPLES = [*combinations(range(4), 3), *combinations(range(4, 8), 3)]
BLOCK = 1 << 16


def majority(hashes) -> int:
    """The bits that are 1 in more than half of ``hashes``."""
    counts = np.zeros(64, np.int64)
    for at in range(0, len(hashes), BLOCK):
        block = np.array(hashes[at : at + BLOCK], ">u8").view(np.uint8).reshape(-1, 8)
        counts += np.unpackbits(block, axis=1).sum(axis=0, dtype=np.int64)
    bits = counts * 2 > len(hashes)
    return int.from_bytes(np.packbits(bits).tobytes(), "big")


def fingerprint(text: str | None, shingle: int = 3) -> int:
    """The 64-bit SimHash of the word shingles of ``text``; 0 without a word."""
    import xxhash

    words = words_of(text)
    if not words:
        return 0
    joined = b" ".join(words)
    if len(words) <= shingle:
        hashes = [xxhash.xxh64_intdigest(joined, 42)]
    else:
        lengths = np.fromiter(map(len, words), np.int64, len(words))
        ends = np.cumsum(lengths + 1) - 1
        starts = ends - lengths
        cut = map(slice, starts[: 1 - shingle].tolist(), ends[shingle - 1 :].tolist())
        hashes = list(map(xxhash.xxh64_intdigest, map(joined.__getitem__, cut), repeat(42)))
    return majority(hashes)


def fingerprints(docs: DataFrame, id_column: str = "doc_id", text_column: str = "text", shingle: int = 3) -> DataFrame:
    """``(id, fp)`` for each row; ``fp`` is the fingerprint as a signed 64-bit integer."""

    def run(batches):
        for b in batches:
            fps = np.array([fingerprint(t.as_py(), shingle) for t in b.column(1)], np.uint64).view(np.int64)
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(fps, pa.int64())], ["id", "fp"])

    return docs.select(F.col(id_column).cast("long").alias("id"), F.col(text_column).alias("t")).mapInArrow(run, "id long, fp long")


def _byte(fp: Column, position: int) -> Column:
    return F.shiftrightunsigned(fp, 8 * position).bitwiseAND(F.lit(255))


def _tally(a: Column, b: Column) -> Column:
    """How many positional bytes two fingerprints have in common."""
    return reduce(lambda x, y: x + y, [(_byte(a.bitwiseXOR(b), i) == 0).cast("int") for i in range(BYTES)])


def _masked(fp: Column, positions: tuple[int, ...]) -> Column:
    mask = sum(255 << (8 * p) for p in positions)
    return fp.bitwiseAND(F.lit(mask - (1 << 64) if mask >> 63 else mask))


def _postings(fps: DataFrame, families: list[tuple[int, ...]]) -> DataFrame:
    lists = [F.struct(F.lit(k).alias("family"), _masked(F.col("fp"), f).alias("key")) for k, f in enumerate(families)]
    return fps.select("fp", F.explode(F.array(*lists)).alias("l")).select("l.family", "l.key", "fp")


def _paired(postings: DataFrame) -> DataFrame:
    a, b = postings.alias("a"), postings.alias("b")
    met = a.join(b, (F.col("a.family") == F.col("b.family")) & (F.col("a.key") == F.col("b.key")) & (F.col("a.fp") < F.col("b.fp")))
    return met.select(F.col("a.fp").alias("src"), F.col("b.fp").alias("dst"))


def _probed(postings: DataFrame, families: list[tuple[int, ...]]) -> DataFrame:
    """Links inside long lists: look every fingerprint within three bits up among the list's rows."""
    open_bits = [[b for b in range(64) if b // 8 not in f] for f in families]
    flips = [[sum(1 << b for b in c) for n in (1, 2, 3) for c in combinations(o, n)] for o in open_bits]

    def run(batches):
        for b in batches:
            fp = b.column("fp").to_numpy(zero_copy_only=False).view(np.uint64)
            family = b.column("family").to_numpy(zero_copy_only=False)
            for at in range(0, len(fp), 32):
                part = [(x, np.uint64(x) ^ np.array(flips[f], np.uint64)) for x, f in zip(fp[at : at + 32].tolist(), family[at : at + 32])]
                src = np.concatenate([np.full(len(y), x, np.uint64) for x, y in part]).view(np.int64)
                dst = np.concatenate([y for _, y in part]).view(np.int64)
                up = src < dst
                yield pa.RecordBatch.from_arrays([pa.array(src[up]), pa.array(dst[up])], ["src", "dst"])

    probes = postings.select("family", "fp").mapInArrow(run, "src long, dst long")
    known = postings.select(F.col("fp").alias("dst")).distinct()
    return probes.distinct().join(known, "dst", "left_semi").select("src", "dst")


def _verified(pairs: DataFrame) -> DataFrame:
    near = (_tally(F.col("src"), F.col("dst")) >= NEEDED) & (F.bit_count(F.col("src").bitwiseXOR(F.col("dst"))) <= MOST_BITS)
    return pairs.where(near)


def links(fps: DataFrame, list_limit: int = 64, probe_limit: int = 2400) -> DataFrame:
    """All pairs ``(src, dst)`` of distinct fingerprints that differ in at most three bits."""
    scratch = Scratch(fps.sparkSession, "simhash")
    distinct = scratch.write(fps.select("fp").distinct(), "distinct")
    postings = _postings(distinct, TRIPLES)
    sizes = postings.groupBy("family", "key").agg(F.count(F.lit(1)).alias("n"))
    used = scratch.write(sizes.where("n > 1"), "sizes", long=F.count_if(F.col("n") > list_limit))
    has_long = scratch.observed["long"] > 0
    found = _verified(_paired(postings.join(used.where(F.col("n") <= list_limit), ["family", "key"]).select("family", "key", "fp")))
    if has_long:
        finer = sorted({tuple(sorted((*t, *p))) for t in TRIPLES for p in combinations([i for i in range(BYTES) if i not in t], 2)})
        rows = postings.join(used.where(F.col("n") > list_limit), ["family", "key"], "left_semi").select("fp").distinct()
        deep = _postings(rows, finer)
        deep_sizes = deep.groupBy("family", "key").agg(F.count(F.lit(1)).alias("n")).where("n > 1")
        deep_used = scratch.write(deep_sizes, "deep_sizes", longest=F.max("n"))
        found = found.unionByName(_verified(_paired(deep.join(deep_used.where(F.col("n") <= probe_limit), ["family", "key"]).select("family", "key", "fp"))))
        if scratch.observed["longest"] > probe_limit:
            longest = deep.join(deep_used.where(F.col("n") > probe_limit), ["family", "key"], "left_semi").select("family", "key", "fp")
            found = found.unionByName(_verified(_probed(longest, finer)))
    return found.distinct()


def near_duplicates(docs: DataFrame, id_column: str = "doc_id", text_column: str = "text", shingle: int = 3) -> DataFrame:
    """One row for each document: ``(doc_id, fingerprint, component_id)``.

    Fingerprints link at three or fewer differing bits; ``component_id`` is the smallest id
    reachable over links, the own one included. A null or empty text and a text of white space
    have fingerprint zero and link like any other. Repeated rows give repeated rows. A null id is
    kept and never names a component (the component is null if it holds null ids only). An empty
    table gives an empty one; further columns are ignored.
    """
    scratch = Scratch(docs.sparkSession, "simhash")
    fps = scratch.write(fingerprints(docs, id_column, text_column, shingle), "fps")
    roots = hook_and_shrink(links(fps))
    first = fps.groupBy("fp").agg(F.min("id").alias("least"))
    grouped = first.join(roots.withColumnRenamed("id", "fp"), "fp", "left").select("fp", "least", F.coalesce("component", "fp").alias("root"))
    named = grouped.groupBy("root").agg(F.min("least").alias("component_id"))
    classes = grouped.join(named, "root").select("fp", "component_id")
    out = fps.join(classes, "fp").select(
        F.col("id").alias("doc_id"),
        F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"),
        "component_id",
    )
    return out


def one_of_each_group(docs: DataFrame, id_column: str = "doc_id", text_column: str = "text", shingle: int = 3) -> DataFrame:
    """The rows of ``docs`` that have the smallest id of their group of linked fingerprints.

    Rows are told apart by id and text; of repeated rows one stays. A group of null ids only is kept whole.
    """
    scratch = Scratch(docs.sparkSession, "simhash")
    texts = docs.select(F.xxhash64(text_column).alias("h"), F.col(text_column).alias("t")).dropDuplicates(["h"])
    fps = scratch.write(fingerprints(texts, "h", "t", shingle).withColumnRenamed("id", "h"), "fps")
    roots = hook_and_shrink(links(fps)).withColumnRenamed("id", "fp")
    groups = fps.join(roots, "fp", "left").select("h", F.coalesce("component", "fp").alias("group"))
    return first_of_groups(docs, groups, scratch, id_column, text_column)
