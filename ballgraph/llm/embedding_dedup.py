"""Near-duplicate vectors through a pivot-permutation index.

A vector is described by its ``nearest`` pivots in the order of similarity, a prefix of the permutation
of all pivots. It is posted under pairs of them, those of the foremost ranks (smallest product of ranks)
first: an inverted list holds the vectors that have both pivots of its key, so two vectors meet exactly if
they share a posted pair, a shared-pivot count of two. A pair that meets is verified by its cosine in
double precision, and counted in one list only, that of the smallest key both are posted under.

How many ranks and pairs are posted is fitted: on pairs of a bounded sample (``SAMPLE`` or four times the
pivots, by hash) that are at the threshold (made by turning sample vectors by just that angle) or above it,
the share that meets must reach ``RECALL``. The number of pivots grows with the square root of the vectors,
so the share of all pairs that meet falls as the table grows, up to ``MOST_PIVOTS`` (a broadcast of 4 MB at
64 components); every vector is posted.

Equal vectors are one row of the index with a count. Lists are cut into blocks of at most ``block`` vectors,
and each pair of blocks is a unit of work of bounded size for any task. From a unit come link counts and a
spanning forest of its links, so the output is linear in the vectors and no link between groups is lost.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import FloatType

from ballgraph.operators.hooking import hook_and_shrink
from ballgraph.plans.state import Scratch

COSINE, RECALL, BLOCK, SAMPLE = 0.9, 0.96, 512, 4096
LEAST_PIVOTS, MOST_PIVOTS = 512, 8192
#: Lists up to this length are verified many at a time.
SMALL = 48
#: Components that the sample holds in all (16 MB), however wide the vectors are.
MOST_SAMPLED = 1 << 21
#: Ranks that are tried in the fit, and how close pivots may be: the next value is tried when too few are found.
RANKS, APART = (8, 12, 16), (0.6, 0.8, 0.9, 0.97, 0.995)


def unit_rows(column: pa.Array, width: int) -> tuple[np.ndarray, np.ndarray]:
    """Places of usable vectors and their unit rows; a usable one has ``width`` components, is finite, not null and not zero."""
    rows = column.to_pylist()
    sizes = [len(r) if r is not None and None not in r else 0 for r in rows]
    good = [k for k, n in enumerate(sizes) if n and n == width]
    fine, x = _units(np.array([rows[k] for k in good], np.float64).reshape(len(good), width))
    return np.array(good, np.int64)[fine], x


def _units(x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Which rows have a direction, and those rows at length one."""
    with np.errstate(all="ignore"):
        size = np.abs(x).max(axis=1, initial=0)
        fine = np.isfinite(x).all(axis=1) & (size > 0)
        x = x[fine] / size[fine, None]
        return fine, x / np.sqrt((x * x).sum(axis=1, keepdims=True))


def usable(v: Column) -> Column:
    """Whether a vector has a direction: components that are all finite, one of them not zero."""
    finite = F.forall(v, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf")))
    return F.coalesce(finite & F.exists(v, lambda x: x != 0), F.lit(False))


def common_width(vectors: DataFrame) -> int:
    """The number of components that most usable vectors have, the smaller one of equally common ones; 0 without any."""
    widths = vectors.where(usable(F.col("v"))).groupBy(F.size("v").alias("width")).agg(F.count(F.lit(1)).alias("n"))
    most = widths.orderBy(F.desc("n"), "width").first()
    return most["width"] if most else 0


def pivot_count(n: int) -> int:
    """A power of two near four times the square root of the number of vectors."""
    return min(MOST_PIVOTS, max(LEAST_PIVOTS, 1 << math.ceil(math.log2(4 * math.sqrt(max(n, 1))))))


def sampled(vectors: DataFrame, rows: int) -> np.ndarray:
    """Unit rows of the ``rows`` distinct vectors ``v`` (of one width) with the smallest hashes."""
    taken = vectors.select("v").distinct().orderBy(F.xxhash64("v"), "v").limit(rows).collect()
    return _units(np.array([r["v"] for r in taken], np.float64))[1] if taken else np.zeros((0, 0))


def choose_pivots(x: np.ndarray, pivots: int) -> np.ndarray:
    """Places of at most ``pivots`` rows of ``x``, none closer than the first value of ``APART`` that finds enough.

    Among pivots that copy each other the order of the nearest would be chance.
    """
    out: list[int] = []
    for apart in APART:
        free = (x @ x[out].T < apart).all(axis=1) if out else np.ones(len(x), bool)
        while free.any() and len(out) < pivots:
            out.append(int(free.argmax()))
            free &= x @ x[out[-1]] < apart
        if len(out) == pivots:
            break
    return np.array(out, np.int64)


def rank_pairs(nearest: int) -> np.ndarray:
    """All pairs of ranks, the foremost first."""
    pairs = [(i, j) for j in range(nearest) for i in range(j)]
    return np.array(sorted(pairs, key=lambda r: ((r[0] + 1) * (r[1] + 1), r)), np.int64).reshape(-1, 2)


def permutation(x: np.ndarray, pivots: np.ndarray, nearest: int) -> np.ndarray:
    """The ``nearest`` pivots of each row, the most similar first; equally similar ones by number."""
    return np.argsort(-(x @ pivots.T), axis=1, kind="stable")[:, :nearest]


def posted_keys(order: np.ndarray, pairs: np.ndarray, pivots: int) -> np.ndarray:
    """The keys (smaller pivot * pivots + larger pivot) that each row is posted under; one list for all without pairs."""
    if not len(pairs):
        return np.zeros((len(order), 1), np.int64)
    a, b = order[:, pairs[:, 0]], order[:, pairs[:, 1]]
    return np.minimum(a, b) * pivots + np.maximum(a, b)


def fit(x: np.ndarray, chosen: np.ndarray, cosine: float, recall: float, seed: int = 4) -> tuple[int, np.ndarray]:
    """Ranks and rank pairs that let ``recall`` of the sample's trial pairs meet; no pairs where none do.

    Half of the trial pairs are vectors that are no pivots and copies of them turned to ``cosine``; the
    others are pairs of the sample above it.
    """
    rng, pivots = np.random.default_rng(seed), x[chosen]
    rest = np.setdiff1d(np.arange(len(x)), chosen)
    base = x[rest[:2000]] if len(rest) >= 200 else x[:2000]
    turned = rng.normal(size=base.shape)
    turned -= (turned * base).sum(axis=1, keepdims=True) * base
    turned /= np.maximum(np.linalg.norm(turned, axis=1, keepdims=True), 1e-300)
    trials = [(base, cosine * base + math.sqrt(1 - cosine * cosine) * turned)] if x.shape[1] > 1 else []
    a, b = np.nonzero(np.triu(x[:SAMPLE] @ x[:SAMPLE].T >= cosine, 1))
    if len(a):
        take = np.linspace(0, len(a) - 1, min(len(a), 2000)).astype(np.int64)
        trials.append((x[a[take]], x[b[take]]))
    for nearest in RANKS:
        if nearest > len(pivots):
            break
        pairs, enough = rank_pairs(nearest), 0
        for left, right in trials:
            one, two = (posted_keys(permutation(v, pivots, nearest), pairs, len(pivots)) for v in (left, right))
            need = np.full(len(one), len(pairs) + 1)
            for at in range(0, len(one), 256):
                row, p, q = np.nonzero(one[at : at + 256, :, None] == two[at : at + 256, None, :])
                np.minimum.at(need, at + row, np.maximum(p, q) + 1)
            enough = max(enough, int(np.sort(need)[math.ceil(recall * len(need)) - 1]))
        if enough <= len(pairs):
            return nearest, pairs[: max(enough, 1)]
    return 0, np.zeros((0, 2), np.int64)


def _describe(shared, narrow: bool):
    """(id, copies, v) -> (keys, id, copies, packed vector): the lists that each vector is posted in."""

    def run(batches):
        pivots, nearest, pairs = shared.value
        for b in batches:
            x = np.array(b.column(2).flatten().to_numpy(zero_copy_only=False), np.float64).reshape(b.num_rows, -1)
            if not len(x):
                continue
            keys = posted_keys(permutation(_units(x)[1], pivots, nearest), pairs, len(pivots))
            packed = x.astype(np.float32 if narrow else np.float64)
            yield pa.RecordBatch.from_arrays(
                [_lists(keys), b.column(0), b.column(1), _packed(packed)], ["keys", "id", "copies", "vector"]
            )

    return run


def _lists(rows: np.ndarray) -> pa.ListArray:
    return pa.ListArray.from_arrays(pa.array(np.arange(len(rows) + 1) * rows.shape[1], pa.int32()), pa.array(rows.ravel()))


def _packed(rows: np.ndarray) -> pa.Array:
    """The bytes of each row as a binary value."""
    rows = np.ascontiguousarray(rows)
    ends = pa.array(np.arange(len(rows) + 1) * (rows.itemsize * rows.shape[1]), pa.int32())
    return pa.Array.from_buffers(pa.binary(), len(rows), [None, ends.buffers()[1], pa.py_buffer(rows)])


def _unpacked(values: pa.Array, kind, width: int) -> np.ndarray:
    return np.frombuffer(b"".join(v.as_buffer() for v in values), kind).reshape(-1, width)


def _forest(adjacent: np.ndarray) -> list[tuple[int, int]]:
    """Edges of a spanning forest of a symmetric boolean matrix."""
    todo, out = adjacent.any(axis=1), []
    while todo.any():
        front = [int(todo.argmax())]
        todo[front[0]] = False
        while front:
            a = front.pop()
            near = np.nonzero(adjacent[a] & todo)[0]
            todo[near] = False
            out += [(a, int(n)) for n in near]
            front += near.tolist()
    return out


def _here_first(key: int, one: np.ndarray, two: np.ndarray) -> np.ndarray:
    """Whether ``key`` is the smallest key that a row of ``one`` and a row of ``two`` share (both hold it): a matrix.

    Rows are sorted. Vectors posted alike are one row here, so the work follows the number of different postings.
    """
    a, of = np.unique(np.where(one < key, one, -1), axis=0, return_inverse=True)
    b, by = np.unique(np.where(two < key, two, -1), axis=0, return_inverse=True)
    earlier = np.unique(np.concatenate([a.ravel(), b.ravel()]))

    def holds(rows: np.ndarray) -> np.ndarray:
        out = np.zeros((len(rows), len(earlier)), np.float32)
        np.put_along_axis(out, np.searchsorted(earlier, rows), 1, axis=1)
        return out * (earlier >= 0)

    met = holds(a) @ holds(b).T > 0
    return ~met[of.ravel()][:, by.ravel()]


def _links_of(key: int, left, right, cosine: float):
    """Links inside a block or between two: (ids, counts), forest edges."""
    ids, copies, x, keys = left
    other_ids, other_copies, y, other_keys = left if right is None else right
    near = x @ y.T >= cosine
    if right is None:
        np.fill_diagonal(near, False)
    rows, cols = near.any(axis=1), near.any(axis=0)
    if not rows.any():
        return [], []
    near[np.ix_(rows, cols)] &= _here_first(key, keys[rows], other_keys[cols])
    if right is None:
        return [(ids, near @ copies)], [(ids[a], ids[b]) for a, b in _forest(near)]
    n = len(ids)
    whole = np.zeros((n + len(other_ids),) * 2, bool)
    whole[:n, n:], whole[n:, :n] = near, near.T
    every = np.concatenate([ids, other_ids])
    return [(ids, near @ other_copies), (other_ids, copies @ near)], [(every[a], every[b]) for a, b in _forest(whole)]


def _small_links(rows: pa.RecordBatch, group: np.ndarray, cosine: float, kind, width: int):
    """Links inside many short lists at once (``group`` numbers them, ascending): places a, b of the linked rows."""
    x = _units(_unpacked(rows.column("vector"), kind, width).astype(np.float64))[1]
    a, b = [], []
    for step in range(1, SMALL):
        one = np.nonzero(group[step:] == group[:-step])[0]
        if not len(one):
            break
        for at in range(0, len(one), 1 << 15):
            p = one[at : at + (1 << 15)]
            p = p[np.einsum("ij,ij->i", x[p], x[p + step]) >= cosine]
            a.append(p)
            b.append(p + step)
    a, b = (np.concatenate(v) if v else np.zeros(0, np.int64) for v in (a, b))
    keys, here = rows.column("keys").flatten().to_numpy().reshape(rows.num_rows, -1), rows.column("key").to_numpy()
    first = np.ones(len(a), bool)
    for at in range(0, len(a), 4096):
        p, q = a[at : at + 4096], b[at : at + 4096]
        earlier = np.where(keys[p] < here[p, None], keys[p], -1)
        first[at : at + 4096] = ~(earlier[:, :, None] == keys[q][:, None, :]).any(axis=(1, 2))
    return a[first], b[first]


def _verify(cosine: float, kind, width: int):
    """Sorted units (key, i, j, side, id, copies, vector, keys) -> rows (src, dst or null, n)."""

    def part(rows: pa.Table, mine: np.ndarray):
        if not mine.any():
            return None
        some = rows.filter(pa.array(mine))
        keys = some.column("keys").combine_chunks()
        ids, copies = (some.column(c).to_numpy().astype(np.int64) for c in ("id", "copies"))
        vectors = _units(_unpacked(some.column("vector"), kind, width).astype(np.float64))[1]
        return ids, copies, vectors, np.sort(keys.flatten().to_numpy().reshape(len(ids), -1), axis=1)

    def unit(rows: pa.Table):
        key, i, j = (rows.column(c)[0].as_py() for c in ("key", "i", "j"))
        side = rows.column("side").to_numpy()
        if i == j:
            return _links_of(key, part(rows, side == 0), None, cosine)
        left, right = part(rows, side == 0), part(rows, side == 1)
        return _links_of(key, left, right, cosine) if left and right else ([], [])

    def out(src: list[np.ndarray], found: list[np.ndarray], ends: list[tuple[np.ndarray, np.ndarray]]):
        """Rows of links counted (null ``dst``), then edges."""
        ids, n = (np.concatenate(v).astype(np.int64) if v else np.zeros(0, np.int64) for v in (src, found))
        a, b = (np.concatenate(v).astype(np.int64) if v else np.zeros(0, np.int64) for v in ([e[0] for e in ends], [e[1] for e in ends]))
        ids, n = ids[n > 0], n[n > 0]
        dst = pa.array(np.concatenate([np.zeros(len(ids), np.int64), b]), mask=np.arange(len(ids) + len(a)) < len(ids))
        return pa.RecordBatch.from_arrays([pa.array(np.concatenate([ids, a])), dst, pa.array(np.concatenate([n, np.zeros(len(a), np.int64)]))], ["src", "dst", "n"])

    def large(pieces: list[pa.RecordBatch]):
        counts, edges = unit(pa.Table.from_batches(pieces))
        pairs = [np.array(edges, np.int64).reshape(-1, 2).T] if edges else []
        return out([c[0] for c in counts], [c[1] for c in counts], [(p[0], p[1]) for p in pairs])

    def small(rows: pa.RecordBatch, group: np.ndarray):
        a, b = _small_links(rows, group, cosine, kind, width)
        ids, copies = (rows.column(c).to_numpy() for c in ("id", "copies"))
        n = np.bincount(a, copies[b], rows.num_rows) + np.bincount(b, copies[a], rows.num_rows)
        return out([ids], [n], [(ids[a], ids[b])])

    def run(batches):
        held: list[pa.RecordBatch] = []  # what is there of the last unit
        for b in batches:
            if not b.num_rows:
                continue
            marks = [b.column(c).to_numpy() for c in ("key", "i", "j")]
            same = held and all(held[-1].column(c)[-1].as_py() == m[0] for c, m in zip(("key", "i", "j"), marks))
            starts = np.concatenate([[0], np.nonzero(np.any([m[1:] != m[:-1] for m in marks], axis=0))[0] + 1])
            sizes = np.diff(np.append(starts, b.num_rows))
            if held and not same:
                if sum(p.num_rows for p in held) > 1:
                    yield large(held)
                held = []
            if same and len(starts) > 1:
                yield large([*held, b.slice(0, int(sizes[0]))])
                held = []
            inner = np.arange(len(starts))[(1 if same else 0) : -1]  # units that lie in this batch whole
            short = inner[(sizes[inner] > 1) & (sizes[inner] <= SMALL) & (marks[1][starts[inner]] == marks[2][starts[inner]])]
            if len(short):
                places = np.repeat(starts[short] - (np.cumsum(sizes[short]) - sizes[short]), sizes[short]) + np.arange(sizes[short].sum())
                yield small(b.take(pa.array(places)), np.repeat(np.arange(len(short)), sizes[short]))
            for k in np.setdiff1d(inner[sizes[inner] > 1], short):
                yield large([b.slice(int(starts[k]), int(sizes[k]))])
            if len(starts) > 1 or not same:
                held = [b.slice(int(starts[-1]), int(sizes[-1]))]
            else:
                held.append(b)
        if sum(p.num_rows for p in held) > 1:
            yield large(held)

    return run


def near_vectors(
    vectors: DataFrame,
    id_column: str = "vec_id",
    vector_column: str = "embedding",
    cosine: float = COSINE,
    recall: float = RECALL,
    block: int = BLOCK,
) -> DataFrame:
    """``(vec_id, n_links, component_id, kept)`` for each vector.

    Vectors that are null, zero, or hold null or not finite components link with nothing, nor do
    vectors of another width than most usable ones. Ids name vectors: of rows that repeat an id the first usable
    vector (in the order of its components) counts, and each row gets the result of its id. Rows with
    a null id link with nothing and get null ``component_id`` and ``kept`` true. An empty table gives
    an empty result; other columns are ignored.
    """
    spark = vectors.sparkSession
    scratch = Scratch(spark, "pivots")
    narrow = isinstance(vectors.schema[vector_column].dataType.elementType, FloatType)
    rows = vectors.select(F.col(id_column).cast("long").alias("id"), F.col(vector_column).cast("array<double>").alias("v"))
    width = common_width(rows)
    all_ids = rows.select("id")
    if not width:
        return all_ids.select(F.col("id").alias("vec_id"), F.lit(0).cast("long").alias("n_links"), F.col("id").alias("component_id"), F.lit(True).alias("kept"))
    named = rows.where(F.col("id").isNotNull() & usable(F.col("v")) & (F.size("v") == width)).groupBy("id").agg(F.min("v").alias("v"))
    named = scratch.write(named, "named")
    classes = scratch.write(named.groupBy("v").agg(F.min("id").alias("id"), F.count(F.lit(1)).alias("copies")), "classes")
    pivots = pivot_count(scratch.observed["rows"])
    x = sampled(classes, min(max(SAMPLE, 4 * pivots), max(64, MOST_SAMPLED // width)))
    chosen = choose_pivots(x, min(pivots, max(len(x) // 2, LEAST_PIVOTS)))
    nearest, pairs = fit(x, chosen, cosine, recall)
    shared = spark.sparkContext.broadcast((x[chosen], nearest, pairs))
    described = classes.select("id", "copies", "v").mapInArrow(_describe(shared, narrow), "keys array<long>, id long, copies long, vector binary")
    described = scratch.write(described, "described")
    postings = described.select("id", F.explode("keys").alias("key"))
    sizes = scratch.write(postings.groupBy("key").agg(F.count(F.lit(1)).alias("size")).where("size > 1"), "sizes")  # a join with a table can split a hot key
    met = postings.join(sizes, "key").withColumn("blocks", F.ceil(F.col("size") / block).cast("int"))
    met = met.withColumn("mine", F.pmod(F.xxhash64("id"), F.col("blocks")).cast("int"))
    i, j = F.least("mine", "b"), F.greatest("mine", "b")
    units = met.select("key", "id", "mine", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)).alias("b"))
    units = units.select("key", i.alias("i"), j.alias("j"), F.when(F.col("mine") == i, 0).otherwise(1).alias("side"), "id")
    units = units.join(described, "id").select("key", "i", "j", "side", "id", "copies", "vector", "keys")
    dealt = units.repartition("key", "i", "j").sortWithinPartitions("key", "i", "j")
    found = scratch.write(dealt.mapInArrow(_verify(cosine, np.float32 if narrow else np.float64, width), "src long, dst long, n long"), "found")
    links = found.where("dst is null").groupBy(F.col("src").alias("first")).agg(F.sum("n").alias("more"))
    roots = hook_and_shrink(found.where("dst is not null").select("src", "dst")).withColumnRenamed("id", "first")
    grouped = classes.withColumnRenamed("id", "first").join(links, "first", "left").join(roots, "first", "left")
    grouped = grouped.select("v", (F.coalesce("more", F.lit(0)) + F.col("copies") - 1).alias("n_links"), F.coalesce("component", "first").alias("component"))
    out = all_ids.join(named.join(grouped, "v").drop("v"), "id", "left")
    component = F.coalesce("component", "id")
    return out.select(
        F.col("id").alias("vec_id"),
        F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"),
        component.alias("component_id"),
        F.coalesce(component == F.col("id"), F.lit(True)).alias("kept"),
    )
