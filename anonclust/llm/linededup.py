"""Line dedup with DataFrame functions only.

The line keys of every document are hashed to 128 bits, once, and written.  Hashes are
uniform, so equal ranges of them need no sampling: a line goes to the partition of its
range.  A line so frequent that it would overfill a range (at most four a partition can
be) is dealt over several by its document.  Inside a partition rows are sorted by hash,
document and position, and the first document of each hash streams past before its
others; the few split lines take the smallest of their partitions' first documents.
Every row of a later document is dropped.

What returns to the documents is a compressed bitmap, never text: 64 lines a word, and
only words with dropped lines.

Key of a line: ASCII white space stripped at both ends, A-Z lower-cased.  Keys
of at least ``MIN_CHARS`` code points found in two or more documents lose every
line except those in the smallest doc_id that holds them.

Defined results: a null or empty text is one empty line; a null doc_id counts
as one document before all others; rows of equal doc_id are one document to the
rule, and each row keeps or drops its own lines.  Of two rows of an id whose texts are
equal both keep the same lines.  Input columns may have any names; only columns named as
one of ``ADDED`` are replaced.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window, functions as F

MIN_CHARS = 10
_BLANKS = " \t\n\x0b\x0c\r"
_UPPER, _LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def ascii_lower(text: Column) -> Column:
    """A-Z only; a pure ASCII text takes the faster built-in."""
    return F.when(F.octet_length(text) == F.char_length(text), F.lower(text)).otherwise(F.translate(text, _UPPER, _LOWER))


#: columns that with_kept adds
ADDED = ("__n_lines", "__n_dropped", "__kept")


def _row_key(doc: Column, text: Column) -> list[Column]:
    return [F.coalesce(doc, F.lit(-(1 << 63))).alias("__doc"), F.xxhash64(text).alias("__th")]


def _lines(docs: DataFrame) -> DataFrame:
    """One row per line with a long key: hash pair, document, text hash, position."""
    text = F.coalesce(F.col("text"), F.lit(""))
    low = docs.select(*_row_key(F.col("doc_id"), F.col("text")), F.split(ascii_lower(text), "\n", -1).alias("__lines"))
    one = low.select("__doc", "__th", F.posexplode("__lines").alias("__pos", "__line")).select("__doc", "__th", "__pos", F.btrim("__line", F.lit(_BLANKS)).alias("__key"))
    long = one.where(F.char_length("__key") >= MIN_CHARS)
    return long.select(F.xxhash64("__key").alias("__h1"), F.xxhash64(F.lit(7), F.reverse(F.col("__key")), F.octet_length("__key")).alias("__h2"), "__doc", "__th", "__pos")


def _frequent(lines: DataFrame, width: int) -> DataFrame:
    """(__h1, __deals): lines with more rows than a quarter of an even partition, and over how many to deal them.

    There are at most four a partition, so the table is small whatever the input; it decides
    only where rows go.  Counts come from a frequent-items sketch of bounded size.
    """
    most = min(4 * width, 20_000)
    sketch = lines.agg(F.expr(f"approx_top_k(__h1, {most}, {max(1000, 10 * most)})").alias("top"), F.count("*").alias("n"))
    share = 4 * width * F.col("top.count") / F.col("n")
    return sketch.select(F.explode("top").alias("top"), "n").where(share > 1).select(F.col("top.item").alias("__h1"), F.least(F.ceil(share), F.lit(width)).cast("int").alias("__deals"))


def dropped_lines(docs: DataFrame) -> DataFrame:
    """(__doc, __th, __pos): lines whose key an earlier document holds."""
    from anonclust.llm.base import shuffle_width, write

    width = max(2, shuffle_width(docs.sparkSession))
    lines = write(_lines(docs), "lines").read()
    frequent = write(_frequent(lines, width), "frequent").read()
    dealt = lines.join(F.broadcast(frequent), "__h1", "left")
    home = F.shiftright(F.shiftrightunsigned("__h1", 33) * width, 31)
    part = F.pmod(home + F.when(F.col("__deals").isNull(), 0).otherwise(F.pmod(F.xxhash64("__doc"), F.col("__deals"))), F.lit(width)).cast("int")
    ranged = dealt.select("__h1", "__h2", "__doc", "__th", "__pos", part.alias("__part")).repartitionById(width, "__part")
    streamed = ranged.withColumn("__first", F.first("__doc").over(Window.partitionBy("__part", "__h1", "__h2").orderBy("__doc", "__th", "__pos").rowsBetween(Window.unboundedPreceding, Window.currentRow)))
    # of a line dealt over several partitions the smallest of their first documents counts
    split = lines.join(F.broadcast(frequent.where("__deals > 1").select("__h1")), "__h1", "left_semi").groupBy("__h1", "__h2").agg(F.min("__doc").alias("__least"))
    settled = streamed.join(F.broadcast(split), ["__h1", "__h2"], "left")
    return settled.where(F.col("__doc") > F.least("__first", "__least")).select("__doc", "__th", "__pos")


def drop_bitmaps(docs: DataFrame) -> DataFrame:
    """(__doc, __th, __gone): for each document row that loses lines, its words of 64 lines, bits set where dropped."""
    bit = F.expr("shiftleft(1L, __pos & 63)")
    words = dropped_lines(docs).groupBy("__doc", "__th", F.shiftright("__pos", 6).alias("__word")).agg(F.bit_or(bit).alias("__bits"))
    return words.groupBy("__doc", "__th").agg(F.sort_array(F.collect_list(F.struct("__word", "__bits"))).alias("__gone"))


def _dense(gone: Column) -> Column:
    """The words of a bitmap with the empty ones between them."""
    return F.flatten(F.transform(gone, lambda w, i: F.concat(F.array_repeat(F.lit(0).cast("bigint"), w["__word"] - F.when(i == 0, F.lit(0)).otherwise(F.get(gone, i - 1)["__word"] + 1)), F.array(w["__bits"]))))


def with_kept(docs: DataFrame) -> DataFrame:
    """docs with __n_lines, __n_dropped and __kept (the text that stays); other columns as they were."""
    whole = docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("__row"), *_row_key(F.col("doc_id"), F.col("text")))
    joined = whole.join(drop_bitmaps(docs.select("doc_id", "text")), ["__doc", "__th"], "left")
    text = F.col("__row.text")
    dropped = F.coalesce(F.aggregate("__gone", F.lit(0), lambda a, w: a + F.bit_count(w["__bits"])), F.lit(0)).cast("bigint")
    n_lines = (F.octet_length(F.coalesce(text, F.lit(""))) - F.octet_length(F.replace(F.coalesce(text, F.lit("")), F.lit("\n"), F.lit(""))) + 1).cast("bigint")
    held = joined.select("__row", "__gone", n_lines.alias("__n_lines"), dropped.alias("__n_dropped"), F.when(F.col("__gone").isNotNull(), F.split(text, "\n", -1)).alias("__all"), _dense(F.col("__gone")).alias("__words"))
    stays = F.filter("__all", lambda x, i: F.coalesce(F.get("__words", F.shiftright(i, 6)).bitwiseAND(F.call_function("shiftleft", F.lit(1).cast("bigint"), i.bitwiseAND(63))) == 0, F.lit(True)))
    kept = F.when(F.col("__gone").isNull(), text).otherwise(F.array_join(stays, "\n"))
    own = [F.col(f"__row.`{c}`").alias(c) for c in docs.columns if c not in ADDED]
    return held.select(*own, "__n_lines", "__n_dropped", kept.alias("__kept"))


def op5_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    from anonclust.llm.base import table

    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    return with_kept(docs).select("doc_id", F.col("__n_lines").alias("n_lines"), F.col("__n_dropped").alias("n_dropped"), F.sha2(F.coalesce("__kept", F.lit("")), 256).alias("kept_sha256"))


ORACLE = r"""
WITH l AS (
  SELECT doc_id, n, line,
         translate(trim(line, ' ' || chr(9) || chr(10) || chr(11) || chr(12) || chr(13)), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS k
  FROM (SELECT doc_id, unnest(string_split(coalesce(text, ''), chr(10))) AS line,
               generate_subscripts(string_split(coalesce(text, ''), chr(10)), 1) AS n
        FROM documents)),
f AS (SELECT k, min(doc_id) AS first FROM l WHERE length(k) >= 10 GROUP BY k HAVING count(DISTINCT doc_id) >= 2),
m AS (SELECT l.doc_id, l.n, l.line, f.first IS NOT NULL AND l.doc_id > f.first AS gone FROM l LEFT JOIN f ON l.k = f.k)
SELECT doc_id, count(*)::BIGINT AS n_lines, count(*) FILTER (WHERE gone)::BIGINT AS n_dropped,
       sha256(coalesce(string_agg(line, chr(10) ORDER BY n) FILTER (WHERE NOT gone), '')) AS kept_sha256
FROM m GROUP BY doc_id
"""
