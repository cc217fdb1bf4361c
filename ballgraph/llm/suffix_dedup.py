"""Repeated passages across documents from a sparse suffix array.

Only suffixes that start at minimiser positions are kept: in every ``least`` consecutive words the
run of ``gram`` words with the smallest hash starts one. A passage of ``least`` words or more that
two documents share therefore has a kept suffix in both, at the same place of the passage.

1. Every kept suffix gives a slim row: a hash of its first ``gram`` words, a hash of the piece around
   it (``least`` words to the right, ``least - gram`` to the left), document and place. First hashes
   that one document only has end here. Kept suffixes are never further apart than a piece is long,
   so the pieces around successive suffixes of a longer passage join up to the whole of it.
2. Equal pieces (both hashes, 128 bits) of different documents match as a whole; they are counted,
   not repeated.
3. Where one beginning has several different pieces, one copy of each gives a hash for every stretch
   of ``least`` words around the kept suffix: ``l`` words to the left, ``least - l`` to the right. Pieces
   with equal stretches (both hashes, 128 bits) match there, so no pair hides behind a nearer one. All
   stretches of a piece hold its first ``gram`` words, so those that match one document are one span.
"""

from __future__ import annotations

import re

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ballgraph.llm.texts import Stretches, WordHashes, fresh, mixed, words_of
from ballgraph.plans.state import Scratch

LEAST, GRAM = 50, 16
WORD = re.compile(r"[^\x20\x09-\x0D]+[\x20\x09-\x0D]*")


def minimisers(grams: np.ndarray, span: int) -> np.ndarray:
    """Positions of the smallest hash in every ``span`` consecutive ones."""
    if len(grams) < span:
        return np.zeros(0, np.int64)
    view = np.lib.stride_tricks.sliding_window_view(grams, span)
    at = [np.unique(view[k : k + 65536].argmin(axis=1) + np.arange(k, min(k + 65536, len(view)))) for k in range(0, len(view), 65536)]
    return np.unique(np.concatenate(at))


def _suffixes(least: int, gram: int):
    """Rows (id, doc, text) -> (key, piece, doc, id, spots); a spot packs place, words left and right.

    Pieces that come again in one document, as in periodic texts, are one row with several spots.
    """

    def run(batches):
        hashes = WordHashes()
        for b in batches:
            ids, docs, keys, pieces, spots, counts = [], [], [], [], [], []
            for i, d, text in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), b.column(2)):
                words = words_of(text.as_py())
                n = len(words)
                if n < least:
                    continue
                stretch = Stretches(hashes(words))
                starts = np.arange(n - gram + 1)
                grams = stretch(starts, starts + gram)
                at = minimisers(grams, least - gram + 1)
                left, right = np.minimum(at, least - gram), np.minimum(n - at, least)
                around = stretch(at - left, at) * np.uint64(31) + stretch(at, at + right) + (left << 8 | right).astype(np.uint64)
                piece = mixed(around)
                order = np.argsort(piece, kind="stable")
                first = np.concatenate([[True], np.diff(piece[order]) != 0]) if len(order) else np.zeros(0, bool)
                begins = np.nonzero(first)[0]
                keys.append(grams[at][order[begins]].view(np.int64))
                pieces.append(piece[order[begins]].view(np.int64))
                spots.append((at << 16 | left << 8 | right)[order])
                counts.append(np.diff(np.append(begins, len(order))))
                ids += [i] * len(begins)
                docs += [d] * len(begins)
            if keys:
                yield pa.RecordBatch.from_arrays(
                    [pa.array(np.concatenate(keys)), pa.array(np.concatenate(pieces)), pa.array(docs, pa.int64()), pa.array(ids, pa.int64()), _lists(np.concatenate(spots), np.concatenate(counts))],
                    ["key", "piece", "doc", "id", "spots"],
                )

    return run


def _lists(values: np.ndarray, counts: np.ndarray) -> pa.ListArray:
    return pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum(counts)]), pa.int32()), pa.array(values))


def _stretches(least: int, gram: int):
    """Rows (text, classes) -> for each class ``low`` and the hashes of its stretches, the one with ``first`` words left in front."""

    def run(batches):
        hashes = WordHashes()
        for b in batches:
            out: list[tuple] = []
            for text, classes in zip(b.column(0), b.column(1).to_pylist()):
                stretch = Stretches(hashes(words_of(text.as_py())))
                for c in classes:
                    p, left, right = c["spot"] >> 16, c["spot"] >> 8 & 255, c["spot"] & 255
                    ls = np.arange(max(0, least - right), min(left, least - gram) + 1)
                    if len(ls):
                        found = stretch(p - ls, p - ls + least).view(np.int64)
                        out.append((*(c[x] for x in _CLASS), int(ls[0]), found))
                    if len(out) >= 10_000:
                        yield _batch(out)
                        out = []
            if out:
                yield _batch(out)

    return run


_CLASS = ["key", "piece", "low", "high", "id", "last_id"]


def _batch(rows: list[tuple]) -> pa.RecordBatch:
    kinds = [pa.int64()] * 6 + [pa.int32(), pa.list_(pa.int64())]
    return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows), kinds)], [*_CLASS, "first", "stretches"])


def _merged(batches):
    for b in batches:
        spans, cuts, words, others = [], [], [], []
        for row in b.column(1).to_pylist():
            every = _union([(x["start"], x["end"]) for x in row])
            spans.append([{"start": a, "end": z} for a, z in every])
            cuts.append([{"start": a, "end": z} for a, z in _union([(x["start"], x["end"]) for x in row if x["later"]])])
            words.append(sum(z - a for a, z in every))
            others.append(min((x["other"] for x in row if x["other"] is not None), default=None))
        kind = pa.list_(pa.struct([("start", pa.int32()), ("end", pa.int32())]))
        yield pa.RecordBatch.from_arrays(
            [b.column(0), pa.array(spans, kind), pa.array(cuts, kind), pa.array(words, pa.int64()), pa.array(others, pa.int64())],
            ["doc", "spans", "copies", "n_words", "other_id"],
        )


def _union(spans: list[tuple[int, int]]) -> list[tuple[int, int]]:
    out: list[tuple[int, int]] = []
    for a, z in sorted(spans):
        if out and a <= out[-1][1]:
            out[-1] = (out[-1][0], max(z, out[-1][1]))
        else:
            out.append((a, z))
    return out


def repeated_passages(docs: DataFrame, id_column: str = "doc_id", text_column: str = "text", least: int = LEAST, gram: int = GRAM) -> DataFrame:
    """Documents that share a passage of at least ``least`` words with another document.

    Columns: ``id``, ``h`` (hash of the text), ``spans`` (words covered by matches, from 0, end
    exclusive), ``copies`` (the parts of which a document with a smaller id has the same words),
    ``n_words`` covered, ``other_id`` (the id of a document that it was matched with). Words are compared as
    cut by white space, A-Z lower-cased. Rows with equal id and text are one document. Null, empty and
    shorter texts, and repetition inside one document, give nothing. Null ids count as documents by
    their text; they own no copy and have none.
    """
    if not 1 <= gram <= least <= 255:
        raise ValueError("a spot packs its words left and right into a byte each: 1 <= gram <= least <= 255")
    scratch = Scratch(docs.sparkSession, "suffixes")
    keyed = docs.select(F.col(id_column).cast("long").alias("id"), F.xxhash64(text_column).alias("h"), F.col(text_column).alias("text")).where("text is not null")
    keyed = keyed.withColumn("doc", F.xxhash64("id", "h"))
    row = "key long, piece long, doc long, id long, spots array<long>"
    suffixes = scratch.write(keyed.select("id", "doc", "text").mapInArrow(_suffixes(least, gram), row), "suffixes")
    shared = suffixes.groupBy("key").agg(F.min("doc").alias("a"), F.max("doc").alias("z")).where("a <> z").select("key")
    shared = scratch.write(shared, "shared")  # read from a table, the join below can split a hot key
    live = scratch.write(suffixes.join(shared, "key", "left_semi"), "live")
    classes = live.groupBy("key", "piece").agg(
        F.min("doc").alias("low"), F.max("doc").alias("high"), F.min("id").alias("id"), F.max("id").alias("last_id"), F.min_by(F.get("spots", F.lit(0)), "doc").alias("spot")
    )
    classes = scratch.write(classes, "classes")
    several = classes.groupBy("key").agg(F.count(F.lit(1)).alias("n")).where("n > 1").select("key")
    several = scratch.write(several, "several")  # a table again, for the same reason
    wanted = classes.join(several, "key", "left_semi").groupBy("low").agg(F.collect_list(F.struct("key", "piece", "low", "high", "id", "last_id", "spot")).alias("classes"))
    texts = keyed.select("doc", "text").join(wanted, F.col("doc") == F.col("low")).select("text", "classes")
    cut = texts.mapInArrow(_stretches(least, gram), "key long, piece long, low long, high long, id long, last_id long, first int, stretches array<long>")
    cut = scratch.write(cut, "stretches")
    each = cut.select(*_CLASS, "first", F.posexplode("stretches").alias("k", "stretch")).withColumn("l", F.col("first") + F.col("k"))
    met = each.groupBy("key", "l", "stretch").agg(F.min("low").alias("a"), F.max("high").alias("z"), F.min("id").alias("other"), F.max("last_id").alias("last"))
    met = scratch.write(met.where("a <> z").select("key", "l", "stretch", "other", "last"), "met")  # a hot stretch can be split
    apart = each.select("key", "piece", "l", "stretch").join(met, ["key", "l", "stretch"])
    apart = apart.groupBy("key", "piece", "other").agg(F.max("l").alias("l"), F.max(least - F.col("l")).alias("r"), F.max("last").alias("last"))
    apart = apart.select("key", "piece", "l", "r", "other", "last")

    left, right = F.shiftright("spot", 8).bitwiseAND(F.lit(255)).cast("int"), F.col("spot").bitwiseAND(F.lit(255)).cast("int")
    inside = classes.where("low <> high").select("key", "piece", left.alias("l"), right.alias("r"), F.col("id").alias("other"), F.col("last_id").alias("last"))
    matches = inside.where(F.col("l") + F.col("r") >= least).unionByName(apart)
    matches = matches.groupBy("key", "piece", "l", "r").agg(F.min("other").alias("other"), F.max("last").alias("last"))
    matches = scratch.write(matches, "matches")
    hits = live.join(matches, ["key", "piece"]).withColumn("spot", F.explode("spots")).withColumn("pos", F.shiftright("spot", 16).cast("int"))
    hits = hits.select(
        "doc",
        F.struct(
            (F.col("pos") - F.col("l")).alias("start"),
            (F.col("pos") + F.col("r")).alias("end"),
            F.coalesce(F.col("other") < F.col("id"), F.lit(False)).alias("later"),
            F.when(F.col("other") != F.col("id"), F.col("other")).otherwise(F.col("last")).alias("other"),
        ).alias("x"),
    )
    span = "array<struct<start:int,end:int>>"
    by_doc = hits.groupBy("doc").agg(F.collect_set("x").alias("x"))
    found = by_doc.mapInArrow(_merged, f"doc long, spans {span}, copies {span}, n_words long, other_id long")
    names = keyed.select("doc", "id", "h").distinct()
    return found.join(names, "doc").select("id", "h", "spans", "copies", "n_words", "other_id")


def without_copies(docs: DataFrame, id_column: str = "doc_id", text_column: str = "text", least: int = LEAST, gram: int = GRAM) -> DataFrame:
    """``docs`` with the words of ``copies`` taken out; texts that hold none stay byte for byte, and so do all other columns."""
    ident, mark, cut = fresh(docs.columns, "__id", "__h", "__copies")
    found = repeated_passages(docs, id_column, text_column, least, gram).where(F.size("copies") > 0)
    found = found.select(F.col("id").alias(ident), F.col("h").alias(mark), F.col("copies").alias(cut))
    tied = docs.join(found, docs[id_column].eqNullSafe(found[ident]) & (F.xxhash64(docs[text_column]) == found[mark]), "left")
    place = docs.columns.index(text_column)

    def run(batches):
        for b in batches:
            texts, copies = b.column(place), b.column(b.num_columns - 1)
            rest = [t.as_py() if c.as_py() is None else _without(t.as_py(), c.as_py()) for t, c in zip(texts, copies)]
            columns = [pa.array(rest, pa.string()) if k == place else b.column(k) for k in range(b.num_columns - 1)]
            yield pa.RecordBatch.from_arrays(columns, b.schema.names[:-1])

    return tied.select(*[docs[c] for c in docs.columns], found[cut]).mapInArrow(run, docs.schema)


def _without(text: str, copies: list[dict]) -> str:
    marks = [m.span() for m in WORD.finditer(text)]
    out, at = [], 0
    for c in copies:
        out.append(text[at : marks[c["start"]][0]])
        at = marks[c["end"] - 1][1]
    return "".join(out) + text[at:]


def repeated_documents(docs: DataFrame) -> DataFrame:
    """``(doc_id, n_words, n_spans, spans, copies, other_id)`` of documents that share a passage."""
    found = repeated_passages(docs)
    return found.select(F.col("id").alias("doc_id"), "n_words", F.size("spans").cast("long").alias("n_spans"), "spans", "copies", "other_id")
