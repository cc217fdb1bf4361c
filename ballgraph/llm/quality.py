"""Text quality by nearest-neighbour voting among labelled latent-semantic vectors.

A text is a bag of terms: word shapes, words, and counts of repetition (a word that follows itself,
word pairs met before, lines met before). Term frequencies are weighted by inverse document
frequency and projected on the leading singular directions of a labelled sample. For each text the
cosines to all labelled vectors are computed exactly, block by block, and the nearest ones vote with
their similarity as weight.

Whole texts of all documents become term vectors once, in a written table. Document frequencies are
counted over all of it, each task adding its own counts before they meet. The labelled sample is
bounded: at most about ``fit_rows`` documents of each label, by hash, and only their term vectors (up
to ``TERMS`` pairs of place and weight) reach the driver.
"""

from __future__ import annotations

from collections import Counter
from dataclasses import dataclass
from operator import eq

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ballgraph.llm.language import held_out
from ballgraph.llm.texts import fresh
from ballgraph.plans.state import Scratch

TERMS, LATENT, NEIGHBOURS, POWER, BLOCK = 4096, 48, 25, 8, 512
WORD_WEIGHT = 0.2
SHAPES = bytes(65 if 65 <= c <= 90 else 97 if 97 <= c <= 122 or c >= 128 else 57 if 48 <= c <= 57 else c for c in range(256))


class Terms:
    """Hashed term ids, remembered up to a fixed number."""

    def __init__(self, most: int = 200_000):
        import xxhash

        self.hash, self.most, self.known = xxhash.xxh64_intdigest, most, {}

    def _place(self, kind: bytes, term: bytes) -> int:
        key = (kind, term)
        place = self.known.get(key)
        if place is None:
            if len(self.known) >= self.most:
                self.known.clear()
            if kind == b"s":
                squeezed = bytes(c for k, c in enumerate(term) if not k or c != term[k - 1])
                place = self.hash(b"s" + squeezed[:16]) % TERMS
            else:
                place = self.hash(kind + term) % TERMS
            self.known[key] = place
        return place

    def __call__(self, text: str | None) -> tuple[np.ndarray, np.ndarray]:
        """Term places and their weights; nothing for a text without a word."""
        data = (text or "").encode("utf-8", "surrogatepass")
        words = data.split()
        if not words:
            return np.zeros(0, np.int64), np.zeros(0)
        n, pairs = len(words), set(zip(words, words[1:]))
        lines = data.split(b"\n")
        counts: dict[int, float] = {}

        def add(place: int, value: float) -> None:
            counts[place] = counts.get(place, 0.0) + value

        for shape, c in Counter(data.translate(SHAPES).split()).items():
            add(self._place(b"s", shape), c / n)
        for word, c in Counter(data.lower().split()).items():
            add(self._place(b"w", word), WORD_WEIGHT**2 * c / n)
        add(self._place(b"r", b"self"), sum(map(eq, words, words[1:])) / n)
        add(self._place(b"r", b"pair"), (n - 1 - len(pairs)) / n if n > 1 else 0.0)
        add(self._place(b"r", b"line"), 1 - len(set(lines)) / len(lines))
        places = np.fromiter(counts, np.int64, len(counts))
        return places, np.sqrt(np.fromiter(counts.values(), np.float64, len(counts)))


@dataclass
class Voters:
    """Projection with idf folded in, labelled vectors, their labels, and the share of label 1."""

    project: np.ndarray
    vectors: np.ndarray
    labels: np.ndarray
    prior: float

    def latent(self, bags: list[tuple[np.ndarray, np.ndarray]]) -> np.ndarray:
        out = np.zeros((len(bags), self.project.shape[1]))
        for k, (places, values) in enumerate(bags):
            if len(places):
                out[k] = values @ self.project[places]
        size = np.linalg.norm(out, axis=1, keepdims=True)
        return np.divide(out, size, out=out, where=size > 0)

    def score(self, bags: list[tuple[np.ndarray, np.ndarray]]) -> np.ndarray:
        out = np.full(len(bags), self.prior)
        if not len(self.labels):
            return out
        k = min(NEIGHBOURS, len(self.labels))
        for at in range(0, len(bags), BLOCK):
            x = self.latent(bags[at : at + BLOCK])
            cosines = x @ self.vectors.T
            near = np.argpartition(-cosines, k - 1, axis=1)[:, :k]
            weight = np.clip(np.take_along_axis(cosines, near, 1), 0, None) ** POWER
            total = weight.sum(axis=1)
            votes = (weight * self.labels[near]).sum(axis=1)
            known = (total > 0) & (np.abs(x).sum(axis=1) > 0)
            out[at : at + BLOCK][known] = votes[known] / total[known]
        return np.clip(out, 0.0, 1.0)


def build(bags: list[tuple[np.ndarray, np.ndarray]], labels: list[int], prior: float, seen: np.ndarray, total: int, latent: int = LATENT, seed: int = 3) -> Voters:
    """Voters from labelled term vectors; ``seen`` of ``total`` documents have each term."""
    x = np.zeros((len(bags), TERMS), np.float32)
    for k, (places, values) in enumerate(bags):
        x[k, places] = values
    idf = np.log((1 + total) / (1 + seen)) + 0.3
    x *= idf.astype(np.float32)
    width = min(latent, *x.shape)
    base = np.random.default_rng(seed).normal(size=(x.shape[0], width + 16)).astype(np.float32)
    for _ in range(3):  # power iterations of a randomised decomposition
        q, _ = np.linalg.qr(x.T @ base)
        base, _ = np.linalg.qr(x @ q)
    _, _, right = np.linalg.svd(base.T @ x, full_matrices=False)
    project = (idf[:, None] * right[:width].T).astype(np.float64)
    out = Voters(project, np.zeros((0, width)), np.array(labels, np.float64), prior)
    out.vectors = out.latent(bags)
    return out


VECTORS = ("places", "weights", "seen")


def describe(docs: DataFrame, carry: list[str], text_column: str = "text") -> DataFrame:
    """``carry`` columns with ``places`` and ``weights`` of the terms (16-bit and 32-bit values packed).

    Each task adds a row of nulls with ``seen``: how many of its texts have each term, and last how many
    have any.
    """
    named = docs.select(*carry, F.col(text_column).alias("__text"))
    names = fresh(carry, *VECTORS)
    schema = ", ".join([*(f"`{f.name}` {f.dataType.simpleString()}" for f in named.schema[:-1]), *(f"{n} {k}" for n, k in zip(names, ("binary", "binary", "array<long>")))])

    def run(batches):
        terms, seen, kinds = Terms(), np.zeros(TERMS + 1, np.int64), None
        for b in batches:
            kinds = [b.column(k).type for k in range(len(carry))]
            places, weights = [], []
            for t in b.column(len(carry)):
                found, values = terms(t.as_py())
                seen[found] += 1
                seen[TERMS] += len(found) > 0
                places.append(found.astype(np.uint16).tobytes())
                weights.append(values.astype(np.float32).tobytes())
            columns = [*(b.column(k) for k in range(len(carry))), pa.array(places, pa.binary()), pa.array(weights, pa.binary()), pa.nulls(b.num_rows, pa.list_(pa.int64()))]
            yield pa.RecordBatch.from_arrays(columns, [*carry, *names])
        if kinds is not None:
            columns = [*(pa.nulls(1, k) for k in kinds), pa.nulls(1, pa.binary()), pa.nulls(1, pa.binary()), pa.array([seen.tolist()], pa.list_(pa.int64()))]
            yield pa.RecordBatch.from_arrays(columns, [*carry, *names])

    return named.mapInArrow(run, schema)


def _bags(places, weights) -> list[tuple[np.ndarray, np.ndarray]]:
    return [(np.frombuffer(p, np.uint16).astype(np.int64), np.frombuffer(w, np.float32).astype(np.float64)) for p, w in zip(places, weights)]


def fit(described: DataFrame, labels: DataFrame, label: str = "quality", fit_rows: int = 1500, id_column: str = "doc_id") -> Voters:
    """Voters from a sample of ``labels`` rows with label 0 or 1; without any, all texts score 0.5.

    ``described`` is a written ``describe`` with ``id_column`` among the carried columns.
    """
    places, weights, seen = described.columns[-3:]
    marks = labels.select(F.col(id_column).alias("__id"), F.col(label).cast("int").alias("__y")).where("__id is not null and __y in (0, 1)").distinct()
    counts = {r["__y"]: r["n"] for r in marks.groupBy("__y").agg(F.count(F.lit(1)).alias("n")).collect()}
    if not counts:
        return Voters(np.zeros((TERMS, 1)), np.zeros((0, 1)), np.zeros(0), 0.5)
    share = F.create_map(*[F.lit(x) for y, n in counts.items() for x in (y, min(1.0, fit_rows / n))])
    draw = F.pmod(F.xxhash64("__id", F.lit(11)), F.lit(1 << 31)) / float(1 << 31)
    chosen = marks.where(draw < F.element_at(share, F.col("__y"))).orderBy(draw, "__id", "__y").limit(3 * fit_rows)
    rows = described.where(F.col(places).isNotNull()).select(F.col(id_column).alias("__id"), F.col(places).alias("__p"), F.col(weights).alias("__w"))
    sample = rows.join(F.broadcast(chosen), "__id").orderBy("__id", "__y", "__p", "__w").limit(3 * fit_rows).collect()  # at most 3 * fit_rows ids are sent out
    prior = counts.get(1, 0) / sum(counts.values())
    if not sample:
        return Voters(np.zeros((TERMS, 1)), np.zeros((0, 1)), np.zeros(0), prior)
    tally = described.where(F.col(seen).isNotNull()).select(F.posexplode(seen).alias("k", "c")).groupBy("k").agg(F.sum("c").alias("c")).collect()
    count = np.zeros(TERMS + 1, np.int64)
    for r in tally:
        count[r["k"]] = r["c"]
    return build(_bags((r["__p"] for r in sample), (r["__w"] for r in sample)), [r["__y"] for r in sample], prior, count[:TERMS], int(count[TERMS]))


def score(described: DataFrame, voters: Voters, names: tuple[str, str] = ("score", "predicted")) -> DataFrame:
    """The carried columns of ``described`` with ``score`` (0 to 1) and ``predicted`` (1 from score 0.5 on).

    Null texts, empty ones and texts without any known term get the share of label 1 among the
    labelled rows. Rows stay as they are, repeated ones too; carried columns with one of ``names`` give way.
    """
    shared = described.sparkSession.sparkContext.broadcast(vars(voters))
    places, weights, _ = described.columns[-3:]
    carry = [c for c in described.columns[:-3] if c.lower() not in {x.lower() for x in names}]
    rows = described.where(F.col(places).isNotNull()).select(*carry, places, weights)
    schema = ", ".join([*(f"`{f.name}` {f.dataType.simpleString()}" for f in rows.schema[:-2]), f"`{names[0]}` double", f"`{names[1]}` int"])

    def run(batches):
        own = Voters(**shared.value)
        for b in batches:
            found = own.score(_bags(*(b.column(k).to_pylist() for k in (len(carry), len(carry) + 1))))
            columns = [b.column(k) for k in range(len(carry))]
            yield pa.RecordBatch.from_arrays([*columns, pa.array(found), pa.array((found >= 0.5).astype(np.int32))], [*carry, *names])

    return rows.mapInArrow(run, schema)


def score_documents(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """``(doc_id, held_out, score, predicted)`` of all documents, learned from labels not held out."""
    marked = docs.withColumn("held_out", held_out("doc_id", 3, 1))
    described = Scratch(docs.sparkSession, "terms").write(describe(marked, ["doc_id", "held_out"]), "vectors")
    return score(described, fit(described, labels.where(~held_out("doc_id", 3, 1))))
