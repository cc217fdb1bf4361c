"""Language identification by a linear-chain conditional random field over words.

Each word of a text is a position of the chain and gets a label. A word's score for a label sums
learned weights of its features: byte n-grams, affixes (n-grams that touch the marked word ends)
and the word itself as a lexicon entry. Learned transition weights join neighbours, and
forward-backward gives each word's label probabilities, so switches inside a text are found. A
text's language is the label with the largest sum of probabilities over words that have a letter.

The field is trained by gradient ascent on the log-likelihood of sequences that switch languages,
put together from word windows of a bounded, documented sample of labelled documents
(``fit_rows`` for each language). Prediction reads whole texts.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ballgraph.llm.texts import mixed, words_of

BUCKETS = 1 << 16
GRAMS = (1, 2, 3, 4)
UNKNOWN = "und"
#: Words that one forward-backward pass holds at a time, and text bytes held as words.
CELLS, PIECE = 150_000, 3_000_000
MOST_LABELS = 1024


def feature_ids(words: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """Feature buckets of ``words`` and, for each, the place of its word."""
    import xxhash

    lengths = np.fromiter(map(len, words), np.int64, len(words)) + 2
    text = np.frombuffer(b"".join([b"\x02%b\x03" % w for w in words]), np.uint8).astype(np.uint64)
    owner = np.repeat(np.arange(len(words)), lengths)
    ids, of = [], []
    code = np.zeros(len(text), np.uint64)
    for n in range(1, max(GRAMS) + 1):
        code = (code[: len(text) - n + 1] << np.uint64(8)) | text[n - 1 :]
        if n in GRAMS:
            inside = owner[: len(code)] == owner[n - 1 :]
            ids.append(mixed(code[inside] + np.uint64(n << 40)) & np.uint64(BUCKETS - 1))
            of.append(owner[: len(code)][inside])
    ids.append(np.array([xxhash.xxh64_intdigest(w, 9) & (BUCKETS - 1) for w in words], np.uint64))
    of.append(np.arange(len(words)))
    return np.concatenate(ids).astype(np.int64), np.concatenate(of)


def forward_backward(scores: np.ndarray, trans: np.ndarray, lengths: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Label probabilities (B, T, L) for padded chains, and summed pair probabilities (L, L)."""
    b, t, n = scores.shape
    e = np.exp(scores - scores.max(axis=2, keepdims=True))
    a = np.exp(trans)
    alpha = np.empty_like(e)
    alpha[:, 0] = e[:, 0] / e[:, 0].sum(axis=1, keepdims=True)
    for k in range(1, t):
        x = (alpha[:, k - 1] @ a) * e[:, k]
        alpha[:, k] = x / x.sum(axis=1, keepdims=True)
    pairs = np.zeros((n, n))
    out, beta = alpha.copy(), np.ones((b, n))
    for k in range(t - 1, 0, -1):
        live = (lengths > k)[:, None]
        right = e[:, k] * beta
        step = right @ a.T
        step /= step.sum(axis=1, keepdims=True)
        joint = alpha[:, k - 1, :, None] * a[None] * right[:, None, :]
        if b <= 256:
            joint /= joint.sum(axis=(1, 2), keepdims=True)
            pairs += (joint * live[:, :, None]).sum(axis=0)
        beta = np.where(live, step, 1.0)
        x = alpha[:, k - 1] * beta
        out[:, k - 1] = x / x.sum(axis=1, keepdims=True)
    return out, pairs


def posteriors(scores: np.ndarray, trans: np.ndarray, lengths: np.ndarray) -> np.ndarray:
    """Label probabilities only, for chains padded to one length."""
    b, t, n = scores.shape
    e = np.ascontiguousarray(np.exp(scores - scores.max(axis=2, keepdims=True)).transpose(1, 0, 2))
    a, back = np.exp(trans), np.ascontiguousarray(np.exp(trans).T)
    alpha = e
    alpha[0] /= alpha[0].sum(axis=1, keepdims=True)
    own = e.copy()
    for k in range(1, t):
        x = alpha[k - 1] @ a
        x *= own[k]
        x /= x.sum(axis=1, keepdims=True)
        alpha[k] = x
    beta = np.ones((b, n))
    for k in range(t - 1, 0, -1):
        step = (own[k] * beta) @ back
        step /= step.sum(axis=1, keepdims=True)
        beta = np.where((lengths > k)[:, None], step, 1.0)
        alpha[k - 1] *= beta
    alpha /= alpha.sum(axis=2, keepdims=True)
    return alpha.transpose(1, 0, 2)


@dataclass
class Field:
    """A fitted field: labels, feature weights (BUCKETS, L) and transitions (L, L)."""

    labels: list[str]
    weights: np.ndarray
    trans: np.ndarray

    def scores(self, words: list[bytes]) -> np.ndarray:
        ids, of = feature_ids(words)
        out = np.empty((len(words), len(self.labels)))
        for k in range(len(self.labels)):
            out[:, k] = np.bincount(of, self.weights[ids, k], len(words))
        return out


def train(samples: dict[str, list[list[bytes]]], rounds: int = 3, batch: int = 64, rate: float = 0.3, decay: float = 1e-5, seed: int = 1) -> Field:
    """Fit a field on word windows by language."""
    labels = sorted(samples)
    rng = np.random.default_rng(seed)
    field = Field(labels, np.zeros((BUCKETS, len(labels)), np.float32), np.zeros((len(labels), len(labels))))
    windows = [(k, w) for k, x in enumerate(labels) for w in samples[x] if w]
    squares, trans_squares = np.full(field.weights.shape, 1e-2, np.float32), np.full(field.trans.shape, 1.0)
    for _ in range(rounds):
        order = rng.permutation(len(windows))
        chains = []
        while len(order):
            n = int(rng.integers(1, 5))
            chains.append([windows[i] for i in order[:n]])
            order = order[n:]
        for at in range(0, len(chains), batch):
            part = chains[at : at + batch]
            words = [w for c in part for _, ws in c for w in ws]
            truth = np.array([k for c in part for k, ws in c for _ in ws])
            lengths = np.array([sum(len(ws) for _, ws in c) for c in part])
            ids, of = feature_ids(words)
            flat = np.stack([np.bincount(of, field.weights[ids, k], len(words)) for k in range(len(labels))], axis=1)
            row, col = np.repeat(np.arange(len(part)), lengths), np.concatenate([np.arange(n) for n in lengths])
            scores = np.zeros((len(part), lengths.max(), len(labels)))
            scores[row, col] = flat
            prob, pairs = forward_backward(scores, field.trans, lengths)
            miss = -prob[row, col]
            miss[np.arange(len(words)), truth] += 1
            inner = row[1:] == row[:-1]
            seen = np.zeros_like(pairs)
            np.add.at(seen, (truth[:-1][inner], truth[1:][inner]), 1)
            for k in range(len(labels)):
                g = np.bincount(ids, miss[of, k], BUCKETS).astype(np.float32) / len(part) - decay * field.weights[:, k]
                squares[:, k] += g * g
                field.weights[:, k] += rate * g / np.sqrt(squares[:, k])
            g = (seen - pairs) / len(part)
            trans_squares += g * g
            field.trans += rate * g / np.sqrt(trans_squares)
    return field


def fit(labelled: DataFrame, text_column: str = "text", lang_column: str = "lang", fit_rows: int = 1000, window: int = 30, most_labels: int = MOST_LABELS) -> Field | None:
    """Train on at most about ``fit_rows`` documents of each language, chosen by a hash of their content.

    Of a column with more values than ``most_labels`` the most frequent ones are learned.

    From each chosen document come up to three windows of ``window`` words, spread over the whole
    text. Null or empty texts and null languages teach nothing; None without any labelled row.
    """
    rows = labelled.select(F.col(text_column).alias("text"), F.col(lang_column).alias("lang"), *([F.col("doc_id").alias("id")] if "doc_id" in labelled.columns else [F.lit(0).alias("id")]))
    rows = rows.where("text is not null and lang is not null")
    found = rows.groupBy("lang").agg(F.count(F.lit(1)).alias("n")).orderBy(F.desc("n"), "lang").limit(most_labels)
    counts = {r["lang"]: r["n"] for r in found.collect()}
    if not counts:
        return None
    share = F.create_map(*[F.lit(x) for k, n in counts.items() for x in (k, min(1.0, fit_rows / n))])
    draw = F.pmod(F.xxhash64("text", "id"), F.lit(1 << 31)) / float(1 << 31)

    def cut(batches):
        for b in batches:
            langs, texts = [], []
            for lang, text in zip(b.column("lang").to_pylist(), b.column("text").to_pylist()):
                words = words_of(text)
                for k in range(min(3, -(-len(words) // window))):
                    start = k * max(0, len(words) - window) // 2
                    langs.append(lang)
                    texts.append(b" ".join(words[start : start + window]))
            yield pa.RecordBatch.from_arrays([pa.array(langs, pa.string()), pa.array(texts, pa.binary())], ["lang", "words"])

    sample = rows.where(draw < F.element_at(share, F.col("lang"))).mapInArrow(cut, "lang string, words binary")
    samples: dict[str, list[list[bytes]]] = {k: [] for k in counts}
    for r in sample.limit(8 * fit_rows * len(counts)).collect():
        samples[r["lang"]].append(bytes(r["words"]).split())
    samples = {k: sorted(v) for k, v in samples.items() if v}
    return train(samples) if samples else None


class Labeller:
    """Runs a field over texts; keeps scores of words it has met, up to a fixed number."""

    def __init__(self, field: Field, most: int = 250_000):
        self.field, self.most = field, most
        self._clear()

    def _clear(self) -> None:
        self.place: dict[bytes, int] = {}
        self.table = np.zeros((0, len(self.field.labels)), np.float32)
        self.letter = np.zeros(0, bool)

    def _places(self, words: list[bytes]) -> np.ndarray:
        place = self.place
        new = [w for w in dict.fromkeys(words) if w not in place]
        if len(place) + len(new) > self.most and place:
            self._clear()
            place = self.place
            new = list(dict.fromkeys(words))
        for at in range(0, len(new), 50_000):
            part = new[at : at + 50_000]
            place.update(zip(part, range(len(place), len(place) + len(part))))
            self.table = np.concatenate([self.table, self.field.scores(part).astype(np.float32)])
            has = [any(map(str.isalpha, w.decode("utf-8", "replace"))) for w in part]
            self.letter = np.concatenate([self.letter, np.array(has, bool)])
        return np.fromiter(map(place.__getitem__, words), np.int64, len(words))

    def __call__(self, texts: list[str | None], spans: bool = False):
        """For each text (best label or None, score[, runs of equally labelled words])."""
        out: list = [None] * len(texts)
        at = 0
        while at < len(texts):
            size, end = 0, at
            while end < len(texts) and (size < PIECE or end == at):
                size += len(texts[end] or "")
                end += 1
            self._piece(texts, at, end, out, spans)
            at = end
        return out

    def _piece(self, texts, at, end, out, spans) -> None:
        words = [words_of(t) for t in texts[at:end]]
        lengths = np.array([len(w) for w in words])
        offsets = np.concatenate([[0], np.cumsum(lengths)])
        places = self._places([w for ws in words for w in ws])
        order = np.argsort(lengths, kind="stable")
        order = order[lengths[order] > 0]
        for i in np.nonzero(lengths == 0)[0]:
            out[at + i] = (None, 0.0, [])
        k = 0
        while k < len(order):
            n = k + 1
            while n < len(order) and (n + 1 - k) * lengths[order[n]] <= CELLS and lengths[order[n]] <= 1.5 * lengths[order[k]] + 16:
                n += 1
            self._chains(order[k:n], lengths, offsets, places, at, out, spans)
            k = n

    def _chains(self, docs, lengths, offsets, places, at, out, spans) -> None:
        own = lengths[docs]
        longest = int(own.max())
        cols = np.arange(longest)
        inside = cols[None] < own[:, None]
        take = places[np.minimum(offsets[docs][:, None] + cols[None], len(places) - 1)]
        scores = self.table[take].astype(np.float64)
        scores[~inside] = 0
        prob = posteriors(scores, self.field.trans, own)
        spoken = inside & self.letter[take]
        mass = np.einsum("btl,bt->bl", prob, spoken.astype(np.float64))
        total = spoken.sum(axis=1)
        best = mass.argmax(axis=1)
        for i, d in enumerate(docs):
            runs = []
            if spans and total[i]:
                label = prob[i, : own[i]].argmax(axis=1)
                cuts = np.concatenate([[0], np.nonzero(np.diff(label))[0] + 1, [own[i]]])
                runs = [(int(x), int(y), self.field.labels[label[x]]) for x, y in zip(cuts[:-1], cuts[1:])]
            if total[i]:
                out[at + d] = (self.field.labels[best[i]], float(mass[i, best[i]] / total[i]), runs)
            else:
                out[at + d] = (None, 0.0, [])


SPANS = "array<struct<first_word:int,end_word:int,lang:string>>"


def label_languages(docs: DataFrame, field: Field | None, text_column: str = "text", carry: list[str] | None = None, spans: bool = False, names: tuple[str, str, str] = ("lang_pred", "score", "spans")) -> DataFrame:
    """``carry`` columns of ``docs`` with ``lang_pred``, ``score`` and, if asked, word ``spans``.

    The added columns can be given other ``names``; carried columns of these names give way to them.

    ``lang_pred`` is a learned label, or ``und`` with score 0 if the text is null or has no letter,
    or nothing was learned. Rows stay as they are, repeated ones too; an empty table gives none.
    """
    added = names if spans else names[:2]
    carry = [c for c in docs.columns if c != text_column] if carry is None else carry
    carry = [c for c in carry if c.lower() not in {x.lower() for x in added}]
    shared = docs.sparkSession.sparkContext.broadcast(vars(field) if field else None)
    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in docs.select(*carry).schema) if carry else ""
    schema = ", ".join([*([schema] if schema else []), *(f"`{x}` {kind}" for x, kind in zip(added, ("string", "double", SPANS)))])
    every = [*carry, *added]

    def run(batches):
        labeller = Labeller(Field(**shared.value)) if shared.value else None
        for b in batches:
            texts = b.column(b.num_columns - 1).to_pylist()
            found = labeller(texts, spans) if labeller else [(None, 0.0, [])] * len(texts)
            columns = [b.column(k) for k in range(len(carry))]
            columns += [pa.array([x[0] or UNKNOWN for x in found], pa.string()), pa.array([x[1] if x[0] else 0.0 for x in found], pa.float64())]
            if spans:
                kind = pa.list_(pa.struct([("first_word", pa.int32()), ("end_word", pa.int32()), ("lang", pa.string())]))
                columns.append(pa.array([[dict(zip(("first_word", "end_word", "lang"), r)) for r in x[2]] for x in found], kind))
            yield pa.RecordBatch.from_arrays(columns, every)

    return docs.select(*carry, F.col(text_column).alias("__text")).mapInArrow(run, schema)


def held_out(id_column: str, folds: int, fold: int) -> Column:
    """Rows that no model may learn from: crc32 of the id as text, modulo ``folds``."""
    return F.coalesce(F.crc32(F.col(id_column).cast("string").cast("binary")) % folds == fold, F.lit(False))


def predict_documents(docs: DataFrame) -> DataFrame:
    """``(doc_id, held_out, lang_pred, score)`` for all documents, learned from those not held out."""
    marked = docs.withColumn("held_out", held_out("doc_id", 4, 2))
    field = fit(marked.where("not held_out"))
    return label_languages(marked.select("doc_id", "held_out", "text"), field, carry=["doc_id", "held_out"])
