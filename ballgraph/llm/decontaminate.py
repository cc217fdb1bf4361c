"""Benchmark passages in documents: random-walk embedding, bit sampling, exact edit check.

Texts are word sequences. A window of a document has the length of the item it is held against. The
random walk reads a sequence with a pointer that stays or moves by a random bit for each (step,
word), so sequences at a small edit distance give outputs at a small Hamming distance. Each
repetition has a walk of its own and hashes a few sampled output places; a window that meets an item
in any repetition is a candidate. The number of repetitions is fitted on the items themselves: they
are perturbed by as many edits as are allowed, substitutions, deletions, insertions or all of them,
with other words behind, and cut to the item's length as a window of a document is. The least of the
four measured chances to meet sets it so that ``recall`` is reached; where ``MOST_REPEATS`` are not
enough, every window is verified. Candidates are verified by exact edit distance over words, with
free ends in the document.

Windows are placed where a document has ``q`` consecutive words of the item, at the same offset. By
the pigeonhole rule a passage within the allowed edits has such a run, so no window is lost by it.
Items of more than ``LONG`` words are not embedded, as a walk over them costs more than it saves:
their windows, joined where they overlap by more than the allowed edits, are verified if they share
as many runs with the item as that number of edits must leave.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ballgraph.llm.texts import WordHashes, gram_hashes, mixed, words_of

SIMILARITY, RECALL, SAMPLED, MOST_REPEATS = 0.8, 0.96, 3, 128
#: Items for the fit of each kind of edit and repetitions tried at a time, words of an item from which on it is not embedded, and words held in one array of windows.
TRIALS, STEP, LONG, CELLS = 240, 8, 4096, 1 << 20
TABLE = 1 << 22
#: Text bytes held as words at a time; bytes of items that travel to the executors at once.
PIECE, ITEM_BYTES = 3_000_000, 32_000_000


def allowed(n: int, similarity: float) -> int:
    return int(math.floor((1 - similarity) * n + 1e-9))


def seed_length(n: int, similarity: float) -> int:
    k = allowed(n, similarity)
    return max(1, min(3, (n - k) // (k + 1)))


def signatures(rows: np.ndarray, lengths: np.ndarray, repeats: int, sampled: int, first: int = 0) -> np.ndarray:
    """(rows, repeats) hashes of sampled places of the random-walk embedding of zero-padded rows, from repetition ``first`` on."""
    m, width = rows.shape
    padded = np.concatenate([rows, np.zeros((m, 1), np.uint64)], axis=1)
    at = np.arange(m)
    out = np.zeros((m, repeats), np.uint64)
    for r in range(repeats):
        rng = np.random.default_rng(1000 + first + r)
        picks = np.sort((rng.random(sampled)[None] * 3 * lengths[:, None]).astype(np.int64), axis=1)
        salts = rng.integers(0, 1 << 63, 3 * width, dtype=np.uint64)
        place = np.zeros(m, np.int64)
        last = int(picks.max()) + 1 if m else 0
        for t in range(last):
            word = padded[at, place]
            for s in range(sampled):
                hit = picks[:, s] == t
                if hit.any():
                    out[hit, r] = mixed(out[hit, r] * np.uint64(31) + word[hit] + np.uint64(s + 1))
            step = ((word ^ salts[t]) * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(63)
            place = np.minimum(place + step.astype(np.int64), lengths)
    return out


def edit_distance_inside(item: np.ndarray, text: np.ndarray) -> tuple[int, int]:
    """Least edit distance of ``item`` to any stretch of ``text``, and where that stretch ends."""
    j = np.arange(len(text) + 1)
    row = np.zeros(len(text) + 1, np.int64)
    for w in item:
        new = row + 1
        new[1:] = np.minimum(new[1:], row[:-1] + (text != w))
        row = np.minimum.accumulate(new - j) + j
    end = int(row.argmin())
    return int(row[end]), end


@dataclass
class Index:
    """Items ready to be met: words, seeds and signatures."""

    ids: list
    words: list[np.ndarray]
    lengths: np.ndarray
    seeds: dict[int, tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]]
    repeats: int
    sampled: int
    signs: np.ndarray
    similarity: float


KINDS = ("substitute", "delete", "insert", "mixed")


def _perturbed(words: np.ndarray, edits: int, kind: str, rng) -> np.ndarray:
    """``words`` after ``edits`` edits of a kind at places drawn anew each time."""
    out = words.tolist()
    for _ in range(edits):
        now = KINDS[int(rng.integers(0, 3))] if kind == "mixed" else kind
        at, other = int(rng.integers(0, max(1, len(out)))), int(rng.integers(1, 1 << 62))
        if now == "substitute" and out:
            out[at] = other
        elif now == "delete" and len(out) > 1:
            del out[at]
        else:
            out.insert(at, other)
    return np.array(out, np.uint64)


def _rows(sequences: list[np.ndarray], lengths: np.ndarray) -> np.ndarray:
    rows = np.zeros((len(sequences), int(lengths.max()) if len(lengths) else 0), np.uint64)
    for k, (s, n) in enumerate(zip(sequences, lengths)):
        rows[k, : min(len(s), n)] = s[:n]
    return rows


def _slices(lengths: np.ndarray):
    """(begin, end) of runs of ascending ``lengths`` that hold at most ``CELLS`` words when padded, or one row."""
    at = 0
    while at < len(lengths):
        most = min(len(lengths), at + max(1, CELLS // int(lengths[at])))
        end = min(most, at + max(1, CELLS // int(lengths[most - 1])))
        yield at, end
        at = end


def _signs(sequences: list[np.ndarray], lengths: np.ndarray, repeats: int, sampled: int, first: int = 0) -> np.ndarray:
    """``signatures`` of sequences of any lengths, in bounded memory; nothing for those above ``LONG``."""
    out = np.zeros((len(sequences), repeats), np.uint64)
    order = np.argsort(lengths, kind="stable")
    order = order[lengths[order] <= LONG]
    for a, z in _slices(lengths[order]):
        part = order[a:z]
        out[part] = signatures(_rows([sequences[k] for k in part], lengths[part]), lengths[part], repeats, sampled, first)
    return out


def fit_repeats(index: Index, recall: float) -> int:
    """Repetitions that let ``recall`` of perturbed items meet their item in a window, whatever the kind of edit; 0 if none do."""
    rng = np.random.default_rng(5)
    short = np.nonzero(index.lengths <= LONG)[0]
    if not len(short):
        return 1
    chosen = np.resize(rng.permutation(short), min(TRIALS, 40 * len(short)))
    missed = math.floor((1 - recall) * len(chosen))
    open_windows = []
    for kind in KINDS:
        texts = []
        for k in chosen:
            w = index.words[k]
            strange = rng.integers(1, 1 << 62, (2, len(w)), dtype=np.uint64)
            texts.append(np.concatenate([strange[0], _perturbed(w, allowed(len(w), index.similarity), kind, rng), strange[1]]))
        sizes = np.array([len(t) for t in texts])
        flat, starts = np.concatenate(texts), np.concatenate([[0], np.cumsum(sizes)])
        rows = _windows(index, flat, np.repeat(np.arange(len(texts)), sizes), starts)
        rows = rows[rows[:, 1] == chosen[rows[:, 0]]]
        open_windows.append((flat, starts, rows[np.argsort(index.lengths[rows[:, 1]], kind="stable")]))
    done = np.zeros((len(KINDS), STEP), np.int64)  # trials met after each repetition
    for first in range(0, MOST_REPEATS, STEP):
        signs = _signs(index.words, index.lengths, STEP, index.sampled, first)
        for k, (flat, starts, rows) in enumerate(open_windows):
            own, met = index.lengths[rows[:, 1]], np.zeros((len(chosen), STEP), bool)
            for a, z in _slices(own):
                np.logical_or.at(met, rows[a:z, 0], _same(index, flat, starts, rows[a:z], own[a:z], signs, STEP, first))
            done[k] = done[k, -1] + np.logical_or.accumulate(met, axis=1).sum(axis=0)
            open_windows[k] = (flat, starts, rows[~met.any(axis=1)[rows[:, 0]]])
        enough = np.nonzero((len(chosen) - done <= missed).all(axis=0))[0]
        if len(enough):
            return first + int(enough[0]) + 1
    return 0


def build(items: list[tuple[object, str | None]], similarity: float = SIMILARITY, recall: float = RECALL, sampled: int = SAMPLED) -> Index | None:
    """Index of the items that have a word; None if there is none."""
    hashes = WordHashes()
    pairs = [(i, hashes(w)) for i, t in items if (w := words_of(t))]
    if not pairs:
        return None
    ids, words = [p[0] for p in pairs], [p[1] for p in pairs]
    lengths = np.array([len(w) for w in words])
    seeds = {}
    for q in {seed_length(int(n), similarity) for n in lengths}:
        grams, of, at = [], [], []
        for k, w in enumerate(words):
            if seed_length(len(w), similarity) == q:
                g = gram_hashes(w, q)
                grams.append(g)
                of.append(np.full(len(g), k))
                at.append(np.arange(len(g)))
        g, o, a = np.concatenate(grams), np.concatenate(of), np.concatenate(at)
        order = np.argsort(g, kind="stable")
        table = np.zeros(TABLE, bool)
        table[(g & np.uint64(TABLE - 1)).astype(np.int64)] = True
        seeds[q] = (g[order], o[order], a[order], table)
    index = Index(ids, words, lengths, seeds, 0, sampled, np.zeros((len(words), 0), np.uint64), similarity)
    index.repeats = fit_repeats(index, recall)
    index.signs = _signs(words, lengths, index.repeats, sampled)
    return index


def _windows(index: Index, flat: np.ndarray, doc_of: np.ndarray, starts: np.ndarray):
    """(document, item, start, runs) of windows placed by seeds: the start in the document and how many runs place it there."""
    docs, items, at = [], [], []
    for q, (grams, of, offset, table) in index.seeds.items():
        g = gram_hashes(flat, q)
        spot = np.nonzero(table[(g & np.uint64(TABLE - 1)).astype(np.int64)])[0]
        spot = spot[doc_of[spot] == doc_of[spot + q - 1]]
        lo, hi = np.searchsorted(grams, g[spot], "left"), np.searchsorted(grams, g[spot], "right")
        n = hi - lo
        spot, lo, n = spot[n > 0], lo[n > 0], n[n > 0]
        which = np.repeat(lo, n) + np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n)
        spot = np.repeat(spot, n)
        d = doc_of[spot]
        docs.append(d)
        items.append(of[which])
        at.append(np.maximum(spot - starts[d] - offset[which], 0))
    rows = np.stack([np.concatenate(docs), np.concatenate(items), np.concatenate(at)], axis=1)
    rows, runs = np.unique(rows, axis=0, return_counts=True)
    return np.concatenate([rows, runs[:, None]], axis=1)


def _joined(index: Index, rows: np.ndarray):
    """(document, item, first start, last start) of windows of long items that hold runs enough for a match.

    ``k`` edits spoil at most ``k * q`` of the runs of ``q`` words, so a passage keeps the others; all of them
    start within ``k`` words of each other.
    """
    for d, i in np.unique(rows[:, :2], axis=0).tolist():
        own = rows[(rows[:, 0] == d) & (rows[:, 1] == i)]
        n = int(index.lengths[i])
        q, most = seed_length(n, index.similarity), allowed(n, index.similarity)
        needed = max(1, n - q + 1 - most * q)
        cuts = np.nonzero(np.diff(own[:, 2]) > most)[0] + 1
        for group in np.split(own, cuts):
            if group[:, 3].sum() >= needed:
                yield d, i, int(group[0, 2]), int(group[-1, 2])


def _same(index: Index, flat, starts, part, own, signs, repeats: int, first: int = 0) -> np.ndarray:
    """(windows, repeats): whether a window has its item's signature."""
    cols = np.arange(int(own.max()))
    take = (starts[part[:, 0]] + part[:, 2])[:, None] + cols[None]
    inside = (cols[None] < own[:, None]) & (take < starts[part[:, 0] + 1][:, None])
    window = np.where(inside, flat[np.minimum(take, len(flat) - 1)], np.uint64(0))
    return signatures(window, own, repeats, index.sampled, first) == signs[part[:, 1]]


def find(index: Index, texts: list[str | None], hashes: WordHashes) -> list[tuple[int, int, int, int]]:
    """(place of text, place of item, distance, first word) of all items found in ``texts``."""
    found: dict[tuple[int, int], tuple[int, int]] = {}
    at = 0
    while at < len(texts):
        size, end = 0, at
        while end < len(texts) and (size < PIECE or end == at):
            size += len(texts[end] or "")
            end += 1
        words = [words_of(t) for t in texts[at:end]]
        sizes = np.array([len(w) for w in words])
        starts = np.concatenate([[0], np.cumsum(sizes)])
        flat = hashes([w for ws in words for w in ws])
        doc_of = np.repeat(np.arange(len(words)), sizes)
        rows = _windows(index, flat, doc_of, starts) if len(flat) else np.zeros((0, 4), np.int64)
        rows = rows[np.argsort(index.lengths[rows[:, 1]], kind="stable")]
        own = index.lengths[rows[:, 1]]
        spots = list(_joined(index, rows[own > LONG]))
        rows, own = rows[own <= LONG], own[own <= LONG]
        for a, z in _slices(own):
            part = rows[a:z]
            if index.repeats:
                part = part[_same(index, flat, starts, part, own[a:z], index.signs, index.repeats).any(axis=1)]
            spots += [(d, i, s, s) for d, i, s, _ in part.tolist()]
        for d, i, s, last in spots:
            n = int(index.lengths[i])
            most = allowed(n, index.similarity)
            low = max(0, s - most)
            text = flat[starts[d] + low : min(starts[d + 1], starts[d] + last + n + most)]
            distance, stop = edit_distance_inside(index.words[i], text)
            if distance <= most:
                best = (distance, low + max(0, stop - n))
                found[at + d, i] = min(found.get((at + d, i), best), best)
        at = end
    return [(d, i, *x) for (d, i), x in sorted(found.items())]


def contaminated(
    docs: DataFrame,
    benchmark: DataFrame,
    id_column: str = "doc_id",
    text_column: str = "text",
    item_column: str = "item_id",
    similarity: float = SIMILARITY,
    recall: float = RECALL,
) -> DataFrame:
    """``(doc_id, item_id, distance, first_word, n_words)`` of every benchmark item in a document.

    ``distance`` is the least word edit distance found, at most ``1 - similarity`` of the item's
    words. Items and documents without a word match nothing. Repeated document rows give repeated
    rows; items that repeat are found under each of their ids. Null ids are carried. The items are
    sent out in blocks of at most ``ITEM_BYTES``; each block scans the documents once.
    """
    slim = docs.select(F.col(id_column).cast("long").alias("doc_id"), F.col(text_column).alias("text"))
    schema = "doc_id long, item_id long, distance int, first_word int, n_words int"
    out = None
    for shared in _blocks(benchmark, item_column, similarity, recall):

        def run(batches, shared=shared):
            index, hashes = shared.value and Index(**shared.value), WordHashes()
            for b in batches:
                hits = find(index, b.column(1).to_pylist(), hashes) if index else []
                ids = b.column(0).to_pylist()
                columns = [[ids[d] for d, *_ in hits], [index.ids[i] for _, i, *_ in hits] if hits else [], [x for _, _, x, _ in hits], [s for *_, s in hits], [int(index.lengths[i]) for _, i, *_ in hits] if hits else []]
                kinds = (pa.int64(), pa.int64(), pa.int32(), pa.int32(), pa.int32())
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, kinds)], ["doc_id", "item_id", "distance", "first_word", "n_words"])

        part = slim.mapInArrow(run, schema)
        out = part if out is None else out.unionByName(part)
    return out


def _blocks(benchmark: DataFrame, item_column: str, similarity: float, recall: float):
    """Broadcast indexes of the items, each over at most about ``ITEM_BYTES`` of text."""
    items = benchmark.select(F.col(item_column).cast("long").alias("item_id"), F.col("text")).where("text is not null")
    size = items.agg(F.sum(F.octet_length("text")).alias("n")).first()["n"] or 0
    blocks = 1 + size // ITEM_BYTES
    for k in range(blocks):
        rows = items.where(F.pmod(F.xxhash64("item_id", "text"), F.lit(blocks)) == k).collect()
        index = build([(r["item_id"], r["text"]) for r in rows], similarity, recall)
        yield benchmark.sparkSession.sparkContext.broadcast(index and vars(index))


def clean_documents(docs: DataFrame, benchmark: DataFrame, text_column: str = "text", item_column: str = "item_id", similarity: float = SIMILARITY, recall: float = RECALL) -> DataFrame:
    """``docs`` without the documents in which a benchmark item was found; all columns stay.

    Rows pass through one after the other, without a shuffle; null and empty texts stay.
    """
    place = docs.columns.index(text_column)
    for shared in _blocks(benchmark, item_column, similarity, recall):

        def run(batches, shared=shared):
            index, hashes = shared.value and Index(**shared.value), WordHashes()
            for b in batches:
                hits = find(index, b.column(place).to_pylist(), hashes) if index else []
                keep = np.ones(b.num_rows, bool)
                keep[[d for d, *_ in hits]] = False
                yield b.filter(pa.array(keep))

        docs = docs.mapInArrow(run, docs.schema)
    return docs
