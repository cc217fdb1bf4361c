"""Text pieces that several operators share."""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

MULTIPLIER = np.uint64(0x9E3779B97F4A7C15)


def words_of(text: str | None) -> list[bytes]:
    """Words ``[^\\x20\\x09-\\x0D]+`` of the text with A-Z lower-cased, as UTF-8."""
    return text.encode("utf-8", "surrogatepass").lower().split() if text else []


def mixed(x: np.ndarray) -> np.ndarray:
    """A bijective mix of 64-bit values, so that low bits depend on all bits."""
    x = x ^ (x >> np.uint64(31))
    x = x * np.uint64(0x7FB5D329728EA185)
    x = x ^ (x >> np.uint64(27))
    x = x * np.uint64(0x81DADEF4BC2DD44D)
    return x ^ (x >> np.uint64(33))


def powers(n: int) -> np.ndarray:
    """MULTIPLIER ** 0 .. n-1 modulo 2**64."""
    out = np.ones(n, np.uint64)
    if n > 1:
        out[1:] = MULTIPLIER
        np.multiply.accumulate(out, out=out)
    return out


def gram_hashes(word_hash: np.ndarray, n: int) -> np.ndarray:
    """A 64-bit hash of every run of ``n`` consecutive words."""
    if len(word_hash) < n:
        return np.zeros(0, np.uint64)
    out = word_hash[: len(word_hash) - n + 1].copy()
    for k in range(1, n):
        out *= MULTIPLIER
        out += word_hash[k : len(word_hash) - n + 1 + k]
    return mixed(out)


class Stretches:
    """Hashes of any stretches of a word sequence, from sums of words times powers."""

    INVERSE = np.uint64(pow(0x9E3779B97F4A7C15, -1, 1 << 64))

    def __init__(self, word_hash: np.ndarray):
        n = len(word_hash)
        self.sums = np.zeros(n + 1, np.uint64)
        np.cumsum(word_hash * powers(n), out=self.sums[1:])
        self.back = np.ones(n + 1, np.uint64)
        self.back[1:] = self.INVERSE
        np.multiply.accumulate(self.back, out=self.back)

    def __call__(self, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        return mixed((self.sums[end] - self.sums[start]) * self.back[start])


class WordHashes:
    """xxHash of words, remembered while the vocabulary is below a fixed size."""

    def __init__(self, most: int = 200_000):
        import xxhash

        self.one, self.most, self.seen = xxhash.xxh64_intdigest, most, {}

    def __call__(self, words: list[bytes]) -> np.ndarray:
        seen, one = self.seen, self.one
        if len(seen) > self.most:
            seen.clear()
        out = []
        for w in words:
            h = seen.get(w)
            if h is None:
                h = seen[w] = one(w)
            out.append(h)
        return np.array(out, np.uint64)


def doc_key(id_column: str = "doc_id", text_column: str = "text") -> Column:
    """Names a document by id and content, so that rows that repeat an id stay apart."""
    return F.struct(F.col(id_column).alias("id"), F.xxhash64(F.col(text_column)).alias("h"))


def smallest_by(df: DataFrame, keys: list[str], column: str) -> DataFrame:
    return df.groupBy(*keys).agg(F.min(column).alias(column))


def fresh(taken: list[str], *names: str) -> list[str]:
    """``names``, each with as many underscores in front as keep it apart from ``taken``, whatever the case."""
    known = {c.lower() for c in taken}
    out = []
    for name in names:
        while name.lower() in known:
            name = f"_{name}"
        known.add(name.lower())
        out.append(name)
    return out


def first_of_groups(docs: DataFrame, groups: DataFrame, scratch, id_column: str, text_column: str) -> DataFrame:
    """The rows of ``docs`` with the smallest id of their group; ``groups(h, group)`` has the group of each ``xxhash64`` of a text.

    Rows are told apart by id and text; of repeated rows one stays. A group of null ids only is kept whole.
    """
    mark, keep_id, keep_mark = fresh(docs.columns, "__h", "__keep", "__k")
    named = docs.withColumn(mark, F.xxhash64(text_column))
    rows = named.select(F.col(id_column).alias("id"), F.col(mark).alias("h")).join(groups, "h")
    least = rows.groupBy("group").agg(F.min(F.when(F.col("id").isNotNull(), F.struct("id", "h"))).alias("m"))
    least = scratch.write(least, "least")
    keep = least.where("m is not null").select(F.col("m.id").alias(keep_id), F.col("m.h").alias(keep_mark))
    kept = named.join(keep, (F.col(id_column) == F.col(keep_id)) & (F.col(mark) == F.col(keep_mark)), "left_semi").dropDuplicates([id_column, mark])
    nameless = groups.join(least.where("m is null"), "group", "left_semi").select(F.col("h").alias(keep_mark))
    nulls = named.where(F.col(id_column).isNull()).join(nameless, F.col(mark) == F.col(keep_mark), "left_semi")
    return kept.unionByName(nulls).select(*docs.columns)
