"""Removal of repeated multi-line chunks with content-defined boundaries, in DataFrame functions.

A text is cut at line feeds. Every line has a hash; a rolling hash over ``window`` consecutive line
hashes ends a chunk where it is 0 modulo ``divisor``. Boundaries depend on nearby lines only, so a
passage that is shifted by inserted lines is cut alike from its first inner boundary on. Chunks of
two lines or more that occur again anywhere, compared byte by byte after their hashes agree, are
removed but for the first occurrence (smallest document id, then place in the document).

With ``shortest`` 2 no chunk of a text of several lines has one line only: an end goes if the line
before could end a chunk too, or if it would cut off the first or the last line. ``shortest`` 1 is the cut of ``ORACLE``.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ballgraph.plans.state import Scratch

WINDOW, DIVISOR, WEIGHT = 2, 3, 31


def _hex_int(x: Column) -> Column:
    """Eight hex digits of an md5 as an integer: the same value in any engine."""
    return F.conv(F.substring(F.md5(x.cast("binary")), 1, 8), 16, 10).cast("long")


def _let(value: Column, use) -> Column:
    """Evaluate ``value`` once for each row and hand it to ``use``; Catalyst does not copy it into lambdas."""
    return F.get(F.transform(F.array(value), use), 0)


def _cut(text: Column, window: int, divisor: int, shortest: int) -> Column:
    """A struct of ``lines`` and ``chunks``, an array of structs (first line from 1, number of lines)."""

    def ends(hashes: Column) -> Column:
        def rolled(h: Column, i: Column) -> Column:
            total = h
            for back in range(1, window):
                total = total + F.when(i >= back, F.get(hashes, i - back)).otherwise(F.lit(0)) * F.lit(WEIGHT**back)
            return (total % divisor == 0) & (i >= shortest - 1)

        def kept(could: Column) -> Column:
            def end(c: Column, i: Column) -> Column:
                for back in range(1, shortest):
                    c = c & ~F.coalesce(F.when(i >= back, F.get(could, i - back)), F.lit(False))
                return F.when((c & (i < F.size(could) - shortest)) | (i == F.size(could) - 1), i + 1)

            return F.filter(F.transform(could, end), lambda e: e.isNotNull())

        return _let(F.transform(hashes, rolled), kept)

    def chunks(found: Column) -> Column:
        def chunk(end: Column, k: Column) -> Column:
            start = F.when(k == 0, F.lit(0)).otherwise(F.get(found, k - 1))
            return F.struct((start + 1).alias("start"), (end - start).alias("n"))

        return F.transform(found, chunk)

    def both(lines: Column) -> Column:
        return F.struct(lines.alias("lines"), _let(_let(F.transform(lines, _hex_int), ends), chunks).alias("chunks"))

    return F.when(text.isNotNull(), _let(F.split(text, "\n", -1), both))


def _text_of(cut: Column, chunk: Column) -> Column:
    return F.array_join(F.slice(cut["lines"], chunk["start"], chunk["n"]), "\n")


def dedup_lines(
    docs: DataFrame,
    id_column: str = "doc_id",
    text_column: str = "text",
    window: int = WINDOW,
    divisor: int = DIVISOR,
    shortest: int = 1,
    names: tuple[str, str] = ("n_lines", "n_removed"),
) -> DataFrame:
    """``docs`` with repeated chunks taken out of the text, and ``n_lines``, ``n_removed``.

    All rows and columns stay (columns that have one of the ``names`` of the added ones are replaced). A null text
    stays null with null counts; an empty text has one empty line. Lines that stay are joined by
    line feeds; a text of which all chunks are copies becomes empty. Rows with the same id and text
    are one document: what is first in one is first in all of them. Null ids come last in the order.
    """
    kept = [c for c in docs.columns if c.lower() not in {x.lower() for x in names}]
    source = docs.select(*kept)
    key = F.struct(F.col(id_column).isNull().alias("none"), F.coalesce(F.col(id_column).cast("long"), F.lit(0)).alias("id"), F.xxhash64(text_column).alias("h"))
    keyed = source.withColumn("__key", key)

    cut = _cut(F.col(text_column), window, divisor, shortest)
    marks = _let(cut, lambda c: F.transform(c["chunks"], lambda x: F.when(x["n"] >= 2, F.xxhash64(_text_of(c, x)))))
    posted = keyed.select("__key", F.posexplode(marks).alias("k", "mark")).where("mark is not null")
    counted = posted.groupBy("mark").agg(F.count(F.lit(1)).alias("n")).where("n > 1").select("mark")
    scratch = Scratch(docs.sparkSession, "lines")
    counted = scratch.write(counted, "marks")  # read from a table, the join can split a hot mark
    suspects = posted.join(counted, "mark", "left_semi").groupBy("__key").agg(F.collect_set("k").alias("__suspects"))

    tied = keyed.join(suspects, "__key", "left")
    texts = _let(cut, lambda c: F.transform(F.col("__suspects"), lambda k: F.struct(k.alias("k"), _text_of(c, F.get(c["chunks"], k)).alias("chunk"))))
    spots = tied.where("__suspects is not null").select("__key", F.explode(texts).alias("x")).select("__key", "x.k", "x.chunk")
    spots = spots.withColumn("place", F.struct(F.col("__key.none"), F.col("__key.id"), "k", F.col("__key.h"))).withColumn("size", F.xxhash64("chunk"))
    first = spots.groupBy("size", "chunk").agg(F.min("place").alias("first")).select(F.col("size").alias("s"), F.col("chunk").alias("c"), "first")
    first = scratch.write(first, "first")
    again = spots.join(first, (F.col("size") == F.col("s")) & (F.col("chunk") == F.col("c")) & (F.col("place") != F.col("first")))
    removed = again.groupBy("__key").agg(F.collect_set("k").alias("__removed"))

    def rest(c: Column) -> Column:
        gone = F.col("__removed")
        stay = F.array_except(F.sequence(F.lit(0), F.size(c["chunks"]) - 1), gone)  # by a hash set: linear in the chunks
        return F.struct(
            F.array_join(F.transform(stay, lambda i: _text_of(c, F.get(c["chunks"], i))), "\n").alias("text"),
            F.size(c["lines"]).cast("long").alias("n_lines"),
            F.aggregate(gone, F.lit(0), lambda total, i: total + F.get(c["chunks"], i)["n"]).cast("long").alias("n_removed"),
        )

    whole = F.when(F.col(text_column).isNotNull(), F.struct(F.col(text_column).alias("text"), F.size(F.split(text_column, "\n", -1)).cast("long").alias("n_lines"), F.lit(0).cast("long").alias("n_removed")))
    done = F.when(F.col("__removed").isNull(), whole).otherwise(_let(cut, rest))
    out = tied.drop("__suspects").join(removed, "__key", "left").select(*kept, done.alias("__done"))
    return out.select(*[F.col("__done.text").alias(c) if c == text_column else F.col(c) for c in kept], F.col("__done.n_lines").alias(names[0]), F.col("__done.n_removed").alias(names[1]))


ORACLE = f"""
WITH lines AS (
  SELECT doc_id, text, u.l AS line, u.i AS i, len(string_split(text, chr(10))) AS n
  FROM documents, UNNEST(string_split(text, chr(10))) WITH ORDINALITY AS u(l, i)
), hashed AS (
  SELECT *, ('0x' || substr(md5(line), 1, 8))::BIGINT AS h FROM lines
), ended AS (
  SELECT *, (i = n OR (h + {WEIGHT} * coalesce(lag(h) OVER (PARTITION BY doc_id ORDER BY i), 0)) % {DIVISOR} = 0)::INT AS e FROM hashed
), placed AS (
  SELECT *, coalesce(sum(e) OVER (PARTITION BY doc_id ORDER BY i ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS k FROM ended
), chunks AS (
  SELECT doc_id, k, count(*) AS m, string_agg(line, chr(10) ORDER BY i) AS chunk FROM placed GROUP BY doc_id, k
), ranked AS (
  SELECT *, m >= 2 AND row_number() OVER (PARTITION BY chunk ORDER BY doc_id, k) > 1 AS again FROM chunks
), joined AS (
  SELECT doc_id, coalesce(string_agg(chunk, chr(10) ORDER BY k) FILTER (WHERE NOT again), '') AS text,
         sum(m) AS n_lines, coalesce(sum(m) FILTER (WHERE again), 0) AS n_removed
  FROM ranked GROUP BY doc_id
)
SELECT d.doc_id, CASE WHEN d.text IS NULL THEN NULL ELSE j.text END AS text,
       j.n_lines::BIGINT AS n_lines, j.n_removed::BIGINT AS n_removed
FROM documents d LEFT JOIN joined j USING (doc_id)
"""
