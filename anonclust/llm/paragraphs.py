"""Substring dedup: near-duplicate paragraphs by MinHash banding, and exact repeated passages.

A paragraph is a line of at least ``MIN_WORDS`` words, or a run of neighbouring shorter
lines with words that have as many together.  Passages that repeat word for word but
lie inside longer paragraphs or across their ends come from ``passages``, where every
``passages.RUN`` words are a paragraph; it searches what the removed paragraphs leave.
Equal word sequences are one text (64-bit hash of the normalised words).  Distinct texts are banded;
bands are tuned for a recall of at least ``RECALL`` at the similarity threshold.

Colliding texts are verified by exact Jaccard of five-word shingle sets, without
making all pairs of a bucket: first each member against the bucket's smallest
text; then, for buckets whose members fall into several components, each member
against a few members of other components, chosen by hash; and at last the members
of the buckets that are still split, by prefixes: two sets alike enough share one of
their rarest shingles, and its place bounds how much they share after it.  A pair
inside one component adds nothing to it, so per shingle the members outside the
largest component meet those of other components.  Texts with too many shingles that
no other such member holds are alike to none.  These bounds are exact: no component
that all colliding pairs would give is lost.  Classes that reach two documents
are returned, one row per occurrence; the first occurrence is kept.

Defined results: null or empty texts have no paragraphs; a null doc_id counts
as a document of its own, before all others; repeated rows of an id are one
document.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, functions as F

from anonclust.llm import passages, textcore as tc
from anonclust.llm.components import connected_components, labels, shrink

MIN_WORDS = 40
SHINGLE = 5
SIMILARITY = 0.8
RECALL = 0.999
ROWS = 4
#: rounds of probing before the prefix join, and members probed a bucket and round
ROUNDS = 1
PROBES = 4
#: rounds of stars between the steps; too few only let pairs of one component be verified again
STARS = 2
_U = np.uint64


def tuned_bands(similarity: float = SIMILARITY, recall: float = RECALL, rows: int = ROWS) -> int:
    """Fewest bands of ``rows`` minima that collide with probability ``recall`` at the threshold."""
    return math.ceil(math.log(1 - recall) / math.log(1 - similarity**rows))


BANDS = tuned_bands()


def signatures(sh: np.ndarray, counts: np.ndarray, bands: int = BANDS, rows: int = ROWS) -> np.ndarray:
    """[paragraph, band] hash of ``rows`` minima; counts must be positive."""
    out = np.zeros((len(counts), bands), _U)
    if not len(counts):
        return out
    at = np.cumsum(counts) - counts
    for band in range(bands):
        value = np.full(len(counts), band + 1, _U)
        for row in range(rows):
            seed = _U((2 * (band * rows + row) + 1) * 0x9E3779B97F4A7C15 & 0xFFFFFFFFFFFFFFFF)
            x = (sh ^ seed) * _U(0xD6E8FEB86659FD93)
            x ^= x >> _U(32)
            x *= _U(0xD6E8FEB86659FD93)
            value = tc.mix(value + np.minimum.reduceat(x, at))
        out[:, band] = value
    return out


def paragraph_ids(h: np.ndarray, first: np.ndarray, counts: np.ndarray) -> np.ndarray:
    """Hash of each paragraph's whole word sequence."""
    n = int(counts.max()) if len(counts) else 0
    power = np.ones(n + 1, _U)
    np.multiply.accumulate(np.full(n, 0x2545F4914F6CDD1D, _U), out=power[1:])
    own = tc.owners(counts)
    inside = np.arange(len(own)) - np.repeat(np.cumsum(counts) - counts, counts)
    weighted = h[first[own] + inside] * power[inside]
    return tc.mix(np.add.reduceat(weighted, np.cumsum(counts) - counts) + counts.astype(_U)) if len(counts) else np.zeros(0, _U)


_PARA = "doc_id bigint, row bigint, para int, start bigint, end bigint, at int, n_words int, pid bigint, bands array<bigint>"


def _code_points(data: np.ndarray, offsets: np.ndarray, at: np.ndarray, own: np.ndarray) -> np.ndarray:
    lead = np.concatenate([[0], np.cumsum((data & 0xC0) != 0x80)])
    return lead[at] - lead[offsets[own]]


def units(counts: np.ndarray, own: np.ndarray, min_words: int = MIN_WORDS) -> tuple[np.ndarray, np.ndarray]:
    """First and last lines of the paragraphs: long lines, and runs of shorter lines that are as long together."""
    long = np.flatnonzero(counts >= min_words)
    short = (counts > 0) & (counts < min_words)
    joined = short[1:] & short[:-1] & (own[1:] == own[:-1])
    first = np.flatnonzero(short & ~np.concatenate([[False], joined]))
    last = np.flatnonzero(short & ~np.concatenate([joined, [False]]))
    total = np.concatenate([[0], np.cumsum(counts)])
    enough = total[last + 1] - total[first] >= min_words
    first, last = np.concatenate([long, first[enough]]), np.concatenate([long, last[enough]])
    order = np.argsort(first)
    return first[order], last[order]


def paragraphs(docs: DataFrame, min_words: int = MIN_WORDS) -> DataFrame:
    """One row per paragraph of docs (doc_id, row, text): place (code points, first word), text id and band hashes."""

    def run(batches):
        for b in batches:
            data, offsets = tc.buffers(b.column(2))
            ids, keys = b.column(0), b.column(1)
            for lo, hi in tc.blocks(offsets):
                d, o = data[offsets[lo] : offsets[hi]], offsets[lo : hi + 1] - offsets[lo]
                starts, ends, per_doc = tc.split_lines(d, o)
                ws, _, h, per_text = tc.words(d, o)
                first = np.searchsorted(ws, starts)
                counts = np.searchsorted(ws, ends) - first
                own = tc.owners(per_doc)
                number = np.arange(len(own)) - np.repeat(np.cumsum(per_doc) - per_doc, per_doc)
                long, last = units(counts, own, min_words)
                if not len(long):
                    continue
                f = first[long]
                c = first[last] + counts[last] - f
                at = f - (np.cumsum(per_text) - per_text)[own[long]]
                inside = np.arange(int(c.sum())) - np.repeat(np.cumsum(c) - c, c)
                flat = h[np.repeat(f, c) + inside]
                sh, k = tc.shingles(flat, c, SHINGLE)
                sig = signatures(sh, k)
                pid = paragraph_ids(h, f, c)
                a, e = _code_points(d, o, starts[long], own[long]), _code_points(d, o, ends[last], own[long])
                lists = pa.ListArray.from_arrays(pa.array(np.arange(len(long) + 1) * BANDS, pa.int32()), pa.array(sig.view(np.int64).ravel()))
                yield pa.RecordBatch.from_arrays([ids.take(pa.array(lo + own[long])), keys.take(pa.array(lo + own[long])), pa.array(number[long], pa.int32()), pa.array(a, pa.int64()), pa.array(e, pa.int64()), pa.array(at, pa.int32()), pa.array(c, pa.int32()), pa.array(pid.view(np.int64)), lists], [x.split()[0] for x in _PARA.split(", ")])

    return docs.select("doc_id", "row", "text").mapInArrow(run, _PARA)


def shingle_set(text: str) -> set:
    """Five-word shingles of a paragraph, as word tuples."""
    low = tc.ALNUM[np.frombuffer(text.encode(), np.uint8)].tobytes()
    words = [w for w in low.split(b"\0") if w]
    return {tuple(words[k : k + SHINGLE]) for k in range(max(1, len(words) - SHINGLE + 1))} if words else set()


def jaccard(a: set, b: set) -> float:
    return len(a & b) / len(a | b) if a or b else 1.0


def _verified(pairs: DataFrame, texts: DataFrame, similarity: float) -> DataFrame:
    """Pairs (a, b) whose exact similarity reaches the threshold."""
    both = pairs.join(texts.select(F.col("pid").alias("a"), F.col("passage").alias("ta")), "a").join(texts.select(F.col("pid").alias("b"), F.col("passage").alias("tb")), "b").select("a", "b", "ta", "tb")

    def run(batches):
        for batch in batches:
            ta, tb = batch.column(2).to_pylist(), batch.column(3).to_pylist()
            keep = [jaccard(shingle_set(x), shingle_set(y)) >= similarity for x, y in zip(ta, tb)]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1)], ["a", "b"]).filter(pa.array(keep, pa.bool_()))

    return both.mapInArrow(run, "a bigint, b bigint")


def passage_texts(docs: DataFrame, holders: DataFrame) -> DataFrame:
    """pid and passage for (pid, doc, row, start, end) holders, read from the documents (doc_id, row, text) again.

    A row is told by its id and text, so other texts of a repeated or null id don't mix in.
    """
    keyed = docs.select(F.coalesce("doc_id", F.lit(-(1 << 63))).alias("doc"), "row", "text")
    cut = keyed.join(holders, ["doc", "row"]).select("pid", F.substring("text", F.col("start") + 1, F.col("end") - F.col("start")).alias("passage"))
    return cut.groupBy("pid").agg(F.max("passage").alias("passage"))


def shingle_sets(texts: DataFrame) -> DataFrame:
    """(pid, n, s): number of different shingles of each text, and 32 bits of their hashes.

    Different shingles that agree in these bits only make sets look more alike, so
    what is derived from them stays an upper bound.
    """

    def run(batches):
        for batch in batches:
            data, offsets = tc.buffers(batch.column(1))
            for lo, hi in tc.blocks(offsets):
                _, _, h, counts = tc.words(data[offsets[lo] : offsets[hi]], offsets[lo : hi + 1] - offsets[lo])
                sh, k = tc.shingles(h, counts, SHINGLE)
                own = tc.owners(k)
                order = np.lexsort((sh, own))
                sh, own = sh[order], own[order]
                fresh = np.ones(len(sh), bool)
                fresh[1:] = (sh[1:] != sh[:-1]) | (own[1:] != own[:-1])
                ends = np.concatenate([[0], np.cumsum(np.bincount(own[fresh], minlength=hi - lo))])
                lists = pa.ListArray.from_arrays(pa.array(ends, pa.int32()), pa.array((sh[fresh] >> _U(32)).astype(np.uint32).view(np.int32)))
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(lo, hi - lo), lists], ["pid", "s"])

    return texts.select("pid", "passage").mapInArrow(run, "pid bigint, s array<int>").select("pid", F.size("s").alias("n"), F.array_distinct("s").alias("s"))


def _holders(sets: DataFrame) -> DataFrame:
    return sets.select("pid", F.explode("s").alias("s")).groupBy("s").agg(F.min("pid").alias("pid"), F.count("*").alias("holders"))


def shared_counts(sets: DataFrame) -> DataFrame:
    """(pid, n, c): c of the n shingles of a text may be held by another one of ``sets``."""
    alone = _holders(sets).where("holders = 1").groupBy("pid").agg(F.count("*").alias("own"))
    return sets.select("pid", "n").join(alone, "pid", "left").select("pid", "n", (F.col("n") - F.coalesce("own", F.lit(0))).alias("c"))


def prefixes(sets: DataFrame, chosen: DataFrame, least: float) -> DataFrame:
    """(key, pid, n, c): shingles of which two ``chosen`` texts (pid, n, c) alike enough share one.

    Shingles are ordered by holders, rarest first; ``c`` here counts the shared ones
    from this one on.
    """
    shared = _holders(sets).where("holders > 1").select("s", "holders")
    flat = sets.select("pid", F.explode("s").alias("s")).join(chosen, "pid").join(shared, "s")
    lists = flat.groupBy("pid", "n", "c").agg(F.sort_array(F.collect_list(F.struct("holders", "s"))).alias("order"))
    length = F.col("n") - F.ceil(F.lit(least) * F.col("n")) + 1 - (F.col("n") - F.col("c"))
    return lists.where(length > 0).select("pid", "n", "c", F.posexplode(F.slice("order", F.lit(1), length.cast("int"))).alias("i", "x")).select(F.col("x.s").alias("key"), "pid", "n", (F.col("c") - F.col("i")).alias("c"))


def _split_groups(members: DataFrame, roots: DataFrame, scratch) -> DataFrame:
    """Members (key, pid, root, main, ...) of the groups that hold several components; main: the largest."""
    kept = [c for c in members.columns if c not in ("least", "root", "main")]
    rooted = members.select(*kept).join(roots, F.col("pid") == F.col("node"), "left").select(*kept, F.coalesce("root", "pid").alias("root"))
    sizes = rooted.groupBy("key", "root").agg(F.count("*").alias("m"))
    largest = sizes.groupBy("key").agg(F.max(F.struct("m", "root")).alias("x"), F.count("*").alias("parts")).where("parts > 1").select("key", F.col("x.root").alias("main"))
    return scratch.write(rooted.join(largest, "key"), "split")


def _may_match(n, c, m, d, least: float):
    """Whether sets of n and m shingles, at most c and d of them in common with others, can be ``least`` alike."""
    common = F.least(c, d)
    return common >= F.lit(least) * (n + m - common)


def classes(docs: DataFrame, similarity: float = SIMILARITY, min_words: int = MIN_WORDS) -> DataFrame:
    """One row per occurrence of a paragraph or exact passage in a class that reaches two documents."""
    docs = docs.select("doc_id", F.xxhash64("doc_id", "text").alias("row"), "text")
    out = near_copies(docs, similarity, min_words)
    gone = out.where("NOT kept").select(F.col("__doc").alias("doc"), "row", "at", "n_words")
    exact = passages.runs(docs.select(F.coalesce("doc_id", F.lit(-(1 << 63))).alias("doc"), "row", "text"), gone)
    columns = ["doc_id", "para", "start", "end", "n_words", "class_id", "passage_id", "kept"]
    return out.select(*columns).unionByName(exact.withColumn("doc_id", F.nullif("doc", F.lit(-(1 << 63)))).select(*columns))


def near_copies(docs: DataFrame, similarity: float = SIMILARITY, min_words: int = MIN_WORDS) -> DataFrame:
    """The paragraphs of docs (doc_id, row, text) in classes that reach two documents, written; nothing else stays on disk."""
    from anonclust.llm.base import Scratch, write

    scratch = Scratch()
    rows = scratch.write(paragraphs(docs, min_words), "paragraphs")
    doc = F.coalesce("doc_id", F.lit(-(1 << 63)))
    banded = rows.groupBy("pid").agg(F.first("bands").alias("bands")).select("pid", F.explode("bands").alias("key"))
    buckets = banded.groupBy("key").agg(F.min("pid").alias("least"), F.max("pid").alias("most")).where("least < most").select("key", "least")
    members = scratch.write(banded.join(buckets, "key").select("key", "pid", "least"), "members")
    colliding = members.select("pid").distinct()
    holders = rows.join(colliding, "pid", "left_semi").groupBy("pid").agg(F.min(F.struct(doc.alias("doc"), "row", "start", "end")).alias("x")).select("pid", "x.*")
    texts = scratch.write(passage_texts(docs, holders), "passages")
    first = members.where("pid <> least").select(F.col("least").alias("a"), F.col("pid").alias("b")).distinct()
    links = scratch.keep(shrink(scratch.write(_verified(first, texts, similarity), "links"), STARS))
    roots = labels(links)
    apart = _split_groups(members, roots, scratch)
    sets = scratch.write(shingle_sets(texts.join(apart.select("pid").distinct(), "pid", "left_semi")), "shingles")
    least = similarity - 1e-9
    open_members = apart.join(shared_counts(sets).where(F.col("c") >= least * F.col("n")), "pid").select("key", "pid", "n", "c")
    open_members = scratch.write(open_members, "open")
    for seed in range(ROUNDS):
        split = _split_groups(open_members, roots, scratch)
        probes = split.groupBy("key").agg(*[F.min_by(F.struct("pid", "root", "n", "c"), F.xxhash64("pid", F.lit(seed * PROBES + k))).alias(f"p{k}") for k in range(PROBES)])
        tried = split.join(probes.select("key", F.array_distinct(F.array(*[f"p{k}" for k in range(PROBES)])).alias("probes")), "key")
        pairs = tried.select("pid", "root", "n", "c", F.explode("probes").alias("x")).where((F.col("x.root") != F.col("root")) & _may_match(F.col("n"), F.col("c"), F.col("x.n"), F.col("x.c"), least))
        probed = scratch.write(_verified(pairs.select(F.least("pid", "x.pid").alias("a"), F.greatest("pid", "x.pid").alias("b")).distinct(), texts, similarity), "links")
        links = scratch.keep(shrink(links.union(probed), STARS))
        roots = labels(links)
    chosen = _split_groups(open_members, roots, scratch).select("pid", "n", "c").distinct()
    split = _split_groups(prefixes(sets, chosen, least), roots, scratch)
    minor = split.where("root <> main").select("key", *[F.col(c).alias(f"a_{c}") for c in ("pid", "root", "n", "c")])
    cross = minor.join(split, "key").where((F.col("a_root") != F.col("root")) & _may_match(F.col("n"), F.col("c"), F.col("a_n"), F.col("a_c"), least)).select(F.least("a_pid", "pid").alias("a"), F.greatest("a_pid", "pid").alias("b")).distinct()
    final = connected_components(links.union(_verified(cross, texts, similarity)), scratch=scratch)
    labelled = rows.join(final, rows["pid"] == final["node"], "left").select("doc_id", doc.alias("__doc"), "row", "at", "para", "start", "end", "n_words", F.coalesce("root", "pid").alias("root"))
    spread = labelled.groupBy("root").agg(F.min("__doc").alias("lo"), F.max("__doc").alias("hi"), F.min(F.struct("__doc", "row", "para")).alias("kept")).where("lo < hi")
    out = write(labelled.join(spread, "root").select("doc_id", "__doc", "row", "at", "para", "start", "end", "n_words", F.col("lo").alias("class_id"), F.col("root").alias("passage_id"), (F.struct("__doc", "row", "para") == F.col("kept")).alias("kept")), "classes").read()
    scratch.clear()
    return out


def op9_paragraphs(spark: SparkSession, sf_dir: str) -> DataFrame:
    from anonclust.llm.base import table

    return classes(table(spark, sf_dir, "documents"))
