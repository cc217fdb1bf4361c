"""Best-fit packing of documents into bins of a token capacity, under conflicts.

A bin takes at most one document of a source and one of a duplicate cluster; it carries a bitmap of
each. Open bins are ordered by what is left in them. For a piece the search starts at the tightest
bin that has room and goes on to its successors until one has neither the piece's source bit nor its
cluster bit set. Residuals with several bins keep the intersection of their bitmaps, so a residual
whose bins all conflict is passed in one step.

Shards of at most ``shard_rows`` pieces are packed apart, in memory, largest piece first. Rows are
dealt to shards by a hash of their place in the input, so no source, cluster or id makes a hot shard.
"""

from __future__ import annotations

from bisect import bisect_left, insort

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

CAPACITY, SHARD_ROWS = 2048, 4096


class Bins:
    """Open bins by residual, with conflict bitmaps."""

    def __init__(self, capacity: int):
        self.capacity, self.count = capacity, 0
        self.order: list[int] = []
        self.at: dict[int, list[list]] = {}
        self.all: dict[int, int] = {}

    def place(self, size: int, bits: int) -> tuple[int, int]:
        """(bin, offset in the bin) for a piece of ``size`` whose conflicts are ``bits``."""
        k = bisect_left(self.order, size)
        while k < len(self.order):
            left = self.order[k]
            if not self.all[left] & bits:
                stack = self.at[left]
                for n, (number, used) in enumerate(stack):
                    if not used & bits:
                        del stack[n]
                        self._settle(left)
                        self._open(number, used | bits, left - size)
                        return number, self.capacity - left
            k += 1
        number = self.count
        self.count += 1
        self._open(number, bits, self.capacity - size)
        return number, 0

    def _open(self, number: int, bits: int, left: int) -> None:
        if left <= 0:
            return
        if left in self.at:
            self.at[left].append([number, bits])
            self.all[left] &= bits
        else:
            insort(self.order, left)
            self.at[left], self.all[left] = [[number, bits]], bits

    def _settle(self, left: int) -> None:
        stack = self.at[left]
        if stack:
            common = stack[0][1]
            for _, bits in stack[1:]:
                common &= bits
            self.all[left] = common
        else:
            del self.at[left], self.all[left]
            self.order.pop(bisect_left(self.order, left))


def pack_shard(sizes: list[int], sources: list, clusters: list, capacity: int) -> list[tuple[int, int]]:
    """(bin, offset) for each piece, in the given order; None in ``sources`` or ``clusters`` conflicts with nothing."""
    seen: dict = {}
    names = [[("s", x) for x in sources], [("c", x) for x in clusters]]
    for column in names:
        for x in column:
            if x[1] is not None:
                seen[x] = seen.get(x, 0) + 1
    bit = {x: 1 << k for k, x in enumerate(x for x, n in seen.items() if n > 1)}
    bins = Bins(capacity)
    return [bins.place(n, bit.get(s, 0) | bit.get(c, 0)) for n, s, c in zip(sizes, *names)]


def token_count(text: str = "text") -> Column:
    """Words of a text, as its length in tokens: 0 for null and for white space only."""
    trimmed = F.trim(F.translate(F.col(text), "\t\n\x0b\x0c\r", "     "))
    squeezed = F.regexp_replace(trimmed, " +", " ")
    return F.when(F.length(trimmed) > 0, F.length(squeezed) - F.length(F.replace(squeezed, F.lit(" "), F.lit(""))) + 1).otherwise(0)


def best_fit(
    docs: DataFrame,
    id_column: str = "doc_id",
    source: str | Column = "source",
    cluster: str | Column | None = None,
    size: Column | None = None,
    capacity: int = CAPACITY,
    shard_rows: int = SHARD_ROWS,
) -> DataFrame:
    """``(doc_id, piece, first_token, n_tokens, shard, bin, bin_offset)``; every token is in one bin.

    ``cluster`` defaults to the hash of the text, so that copies part. A document longer than
    ``capacity`` is cut into pieces; full ones fill a bin alone, the last one is packed like any
    document. Documents without a token give one piece of length 0 in bin null. Null sources,
    clusters and ids are carried and conflict with nothing; repeated rows are packed each.
    """
    cluster = F.md5(F.col("text").cast("binary")) if cluster is None else cluster
    length = token_count() if size is None else size
    rows = docs.select(
        F.col(id_column).cast("long").alias("doc_id"),
        (F.col(source) if isinstance(source, str) else source).cast("string").alias("source"),
        F.xxhash64(F.col(cluster) if isinstance(cluster, str) else cluster).alias("cluster"),
        (F.col(cluster) if isinstance(cluster, str) else cluster).isNull().alias("lone"),
        length.cast("long").alias("n"),
        F.monotonically_increasing_id().alias("place"),
    )
    rows = rows.select("doc_id", "source", F.when(~F.col("lone"), F.col("cluster")).alias("cluster"), "n", "place")
    total = docs.select(F.lit(1)).count()
    shards = max(1, -(-2 * total // shard_rows))
    dealt = rows.withColumn("shard", F.pmod(F.xxhash64("place"), F.lit(shards)).cast("long"))
    dealt = dealt.repartition("shard").sortWithinPartitions("shard", "place")

    def flush(out):
        kinds = [pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.int64()]
        names = ["doc_id", "piece", "first_token", "n_tokens", "shard", "bin", "bin_offset"]
        return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out), kinds)], names)

    def packed(shard: int, rows: list[tuple]) -> list[tuple]:
        whole, rest, out = 0, [], []
        for ident, source, cluster, n in rows:
            full, last = divmod(n, capacity)
            for k in range(full):
                out.append((ident, k, k * capacity, capacity, shard, whole, 0))
                whole += 1
            if last:
                rest.append((last, ident, full, source, cluster))
            elif not full:
                out.append((ident, 0, 0, 0, shard, None, None))
        rest.sort(key=lambda r: -r[0])
        spots = pack_shard([r[0] for r in rest], [r[3] for r in rest], [r[4] for r in rest], capacity)
        out += [(i, k, k * capacity, n, shard, whole + b, o) for (n, i, k, _, _), (b, o) in zip(rest, spots)]
        return out

    def run(batches):
        shard, held = None, []
        for b in batches:
            columns = [b.column(k).to_pylist() for k in range(5)]
            for now, *row in zip(columns[0], *columns[1:]):
                if now != shard and held:
                    yield flush(packed(shard, held))
                    held = []
                shard = now
                held.append(tuple(row))
        if held:
            yield flush(packed(shard, held))

    slim = dealt.select("shard", "doc_id", "source", "cluster", "n")
    return slim.mapInArrow(run, "doc_id long, piece int, first_token long, n_tokens long, shard long, bin long, bin_offset long")
