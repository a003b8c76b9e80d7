"""Repeated passages that don't depend on lines: runs of at least ``RUN`` words that two documents hold.

Every ``RUN`` neighbouring words, wherever lines end, are a sliding paragraph whose one
MinHash band is the smallest hash of its ``GRAM``-word shingles: equal ones always collide,
and neighbouring ones mostly share their band, so a document has few bands.  Only around
bands that two documents hold every sliding paragraph is hashed and verified whole; equal
ones point to their first holder, and neighbouring ones that point to neighbouring places
make one passage.

Words inside paragraphs that are removed already make no band of their own, so copies of
whole paragraphs are not searched again; any ``RUN`` equal words of what remains are found.

Counts of a band or hash are combined before they are shuffled, and the joins have one row
a key on one side, so a passage that a third of all documents hold splits like any skewed join.

Defined results: a null doc_id counts as a document of its own, before all others; rows
of equal id and text are one; a passage that repeats in one document alone is none.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window, functions as F

from anonclust.llm import textcore as tc

RUN = 51
GRAM = 26
#: neighbouring word hashes of which one is chosen
SPAN = RUN - GRAM + 1
_U = np.uint64


def rolled(h: np.ndarray, size: int) -> np.ndarray:
    """Hash of each ``size`` neighbouring words, across texts too."""
    if len(h) < size:
        return np.zeros(0, _U)
    up, down = tc._powers(max(len(h) + 1, tc.WINDOW))
    sums = np.zeros(len(h) + 1, _U)
    np.cumsum(h * up[: len(h)], out=sums[1:])
    return tc.mix((sums[size:] - sums[:-size]) * down[: len(h) - size + 1])


def _sliding(x: np.ndarray, size: int, best) -> np.ndarray:
    """``best`` of each ``size`` neighbouring values."""
    width = 1
    while 2 * width <= size:
        x = best(x[:-width], x[width:])
        width *= 2
    return best(x[: len(x) - (size - width)], x[size - width :]) if width < size else x


def chosen(h: np.ndarray, counts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(word places, hashes) of the winnowed word hashes; equal smallest ones all stay."""
    if len(h) < RUN:
        return np.zeros(0, np.int64), np.zeros(0, _U)
    own = tc.owners(counts)
    grams = rolled(h, GRAM)
    least = _sliding(grams, SPAN, np.minimum)
    least[own[: len(least)] != own[RUN - 1 :]] = 0
    edge = np.zeros(SPAN - 1, _U)
    places = np.flatnonzero(_sliding(np.concatenate([edge, least, edge]), SPAN, np.maximum) == grams)
    return places, grams[places]


def _places(docs: DataFrame) -> DataFrame:
    """(doc, row, fp, at): chosen hashes and their words."""

    def run(batches):
        for b in batches:
            data, offsets = tc.buffers(b.column(2))
            for lo, hi in tc.blocks(offsets):
                _, _, h, counts = tc.words(data[offsets[lo] : offsets[hi]], offsets[lo : hi + 1] - offsets[lo])
                at, fp = chosen(h, counts)
                own = tc.owners(counts)[at]
                take = pa.array(lo + own)
                yield pa.RecordBatch.from_arrays([b.column(0).take(take), b.column(1).take(take), pa.array(fp.view(np.int64)), pa.array((at - (np.cumsum(counts) - counts)[own]).astype(np.int32))], ["doc", "row", "fp", "at"])

    return docs.select("doc", "row", "text").mapInArrow(run, "doc bigint, row bigint, fp bigint, at int")


def _windows(marked: DataFrame) -> DataFrame:
    """(doc, row, key, at, para, start, end): windows of RUN words around the marks, in code points."""

    def run(batches):
        for b in batches:
            data, offsets = tc.buffers(b.column(2))
            marks = b.column(3)
            flat, sizes = marks.flatten().to_numpy().astype(np.int64), marks.value_lengths().to_numpy()
            edge = np.concatenate([[0], np.cumsum(sizes)])
            for lo, hi in tc.blocks(offsets):
                d, o = data[offsets[lo] : offsets[hi]], offsets[lo : hi + 1] - offsets[lo]
                ws, we, h, counts = tc.words(d, o)
                base = np.cumsum(counts) - counts
                owner = np.repeat(np.arange(hi - lo), sizes[lo:hi])
                first = (flat[edge[lo] : edge[hi], None] - np.arange(SPAN)[None]).ravel()
                owner = np.repeat(owner, SPAN)
                fits = (first >= 0) & (first + RUN <= counts[owner])
                at = np.unique(base[owner[fits]] + first[fits])
                own = tc.owners(counts)[at]
                lead = np.concatenate([[0], np.cumsum((d & 0xC0) != 0x80)])
                lines = np.concatenate([[0], np.cumsum(d == 10)])
                begin, end = ws[at], we[at + RUN - 1]
                take = pa.array(lo + own)
                values = [rolled(h, RUN)[at].view(np.int64), (at - base[own]).astype(np.int32), (lines[begin] - lines[o[own]]).astype(np.int32), lead[begin] - lead[o[own]], lead[end] - lead[o[own]]]
                yield pa.RecordBatch.from_arrays([b.column(0).take(take), b.column(1).take(take), *map(pa.array, values)], ["doc", "row", "key", "at", "para", "start", "end"])

    return marked.select("doc", "row", "text", "marks").mapInArrow(run, "doc bigint, row bigint, key bigint, at int, para int, start bigint, end bigint")


def _shared(found: DataFrame, key: str) -> DataFrame:
    """Keys that two documents hold, with the smallest of these."""
    return found.groupBy(key).agg(F.min("doc").alias("lo"), F.max("doc").alias("hi")).where("lo < hi").select(key, F.col("lo").alias("class_id"))


def _outside(places: DataFrame, spans: DataFrame) -> DataFrame:
    """Places (doc, row, at) of which not all ``GRAM`` words are inside spans (doc, row, at, n_words)."""
    held = spans.groupBy("doc", "row").agg(F.sort_array(F.collect_list(F.struct(F.col("at").alias("a"), (F.col("at") + F.col("n_words")).alias("b")))).alias("spans"))
    reach = F.aggregate("spans", F.col("at"), lambda r, x: F.when(x["a"] <= r, F.greatest(r, x["b"])).otherwise(r))
    return places.join(held, ["doc", "row"], "left").where(F.col("spans").isNull() | (reach < F.col("at") + GRAM)).drop("spans")


def _chained(frame: DataFrame, line: list[str], at: str) -> DataFrame:
    """Adds ``head``: the first of each chain of neighbouring places per ``line``."""
    order = Window.partitionBy(*line).orderBy(at)
    first = F.coalesce(F.col(at) - F.lag(at).over(order) > 1, F.lit(True))
    return frame.withColumn("__starts", F.when(first, F.col(at))).withColumn("head", F.max("__starts").over(order)).drop("__starts")


def runs(docs: DataFrame, removed: DataFrame | None = None) -> DataFrame:
    """(doc, row, para, start, end, at, n_words, class_id, passage_id, kept) of docs (doc, row, text).

    removed: spans (doc, row, at, n_words) of words that are gone already.
    """
    from anonclust.llm.base import Scratch, write

    scratch = Scratch()
    places = scratch.write(_places(docs), "places")
    hits = places.join(_shared(places, "fp").select("fp"), "fp")
    if removed is not None:
        left = scratch.write(_outside(hits, removed), "hits")
        hits = left.join(_shared(left, "fp").select("fp"), "fp")
    found = write(hits.groupBy("doc", "row").agg(F.collect_set("at").alias("marks")), "marks")
    scratch.clear()
    windows = scratch.write(_windows(docs.join(scratch.keep(found), ["doc", "row"])), "windows")
    both = write(windows.join(_shared(windows, "key"), "key"), "shared").read()
    scratch.clear()
    first = both.where("doc = class_id").groupBy("key", "class_id").agg(F.min(F.struct("row", "at")).alias("x")).select("key", "class_id", F.col("x.row").alias("first_row"), F.col("x.at").alias("first_at"))
    named = _chained(first, ["class_id", "first_row"], "first_at").select("key", "first_row", "first_at", F.xxhash64("class_id", "first_row", "head").alias("passage_id"))
    own = (F.col("doc") == F.col("class_id")) & (F.col("row") == F.col("first_row")) & (F.col("at") == F.col("first_at"))
    line = ["doc", "row", "passage_id", "class_id", "shift", "own"]
    placed = both.join(named, "key").select("doc", "row", "at", "para", "start", "end", "passage_id", "class_id", (F.col("at") - F.col("first_at")).alias("shift"), own.alias("own"))
    whole = _chained(placed, line, "at").groupBy(*line, "head").agg(F.min("para").alias("para"), F.min("start").alias("start"), F.max("end").alias("end"), F.min("at").alias("at"), F.max("at").alias("last"))
    return whole.select("doc", "row", "para", "start", "end", "at", (F.col("last") - F.col("at") + RUN).alias("n_words"), "class_id", "passage_id", F.col("own").alias("kept"))
