"""One-permutation MinHash fingerprints with optimal densification and b-bit packing.

Every five-word shingle is hashed once; the hash's high bits choose one of
``BINS`` bins and the smallest hash of a bin is kept.  An empty bin copies a
full one chosen by a universal hash of (bin, attempt), which gives the unbiased
densified estimator.  The ``BITS`` low-order bits of each bin are packed; the
likeness takes chance agreements of b-bit values out.

Defined results: a text of one to four words is one shingle; a text without
words has an empty fingerprint, alike (1.0) to another empty one and to nothing
else (0.0).  Null texts are empty.  In the edited-text query rows of equal
doc_id follow each other by text hash; null ids come last.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, functions as F

from anonclust.llm import textcore as tc

BINS = 512
BITS = 4
SHINGLE = 5
_U = np.uint64
_EMPTY = np.iinfo(np.uint64).max


def _attempts(bins: int, rounds: int = 1024) -> np.ndarray:
    """[attempt, bin] -> bin probed by that attempt; the same for all texts."""
    grid = np.arange(rounds, dtype=_U)[:, None] * _U(0x9E3779B97F4A7C15) + np.arange(bins, dtype=_U)[None, :] + _U(1)
    return (tc.mix(grid) % _U(bins)).astype(np.int64)


_PROBES = _attempts(BINS)


def bin_minima(hashes: np.ndarray, counts: np.ndarray) -> np.ndarray:
    """[text, bin] smallest hash, densified; rows without shingles stay empty."""
    n = len(counts)
    flat = np.full(n * BINS, _EMPTY, _U)
    shift = _U(64 - (BINS - 1).bit_length())
    slot = tc.owners(counts) * BINS + (hashes >> shift).astype(np.int64)
    np.minimum.at(flat, slot, tc.mix(hashes + _U(0xA0761D6478BD642F)) >> _U(1))
    table = flat.reshape(n, BINS)
    full = flat != _EMPTY
    some = full.reshape(n, BINS).any(axis=1)
    open_bins = np.flatnonzero(~full & np.repeat(some, BINS))
    base, bin_of = open_bins - open_bins % BINS, open_bins % BINS
    attempt = 0
    while len(open_bins):
        probe = _PROBES[attempt][bin_of] if attempt < len(_PROBES) else (bin_of + attempt) % BINS
        good = full[base + probe]
        flat[open_bins[good]] = flat[(base + probe)[good]]
        open_bins, base, bin_of = open_bins[~good], base[~good], bin_of[~good]
        attempt += 1
    return table


def fingerprints(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """([text, byte] packed fingerprints, has words) of one block."""
    _, _, h, c = tc.words(data, offsets)
    sh, k = tc.shingles(h, c, SHINGLE)
    low = (bin_minima(sh, k) & _U((1 << BITS) - 1)).astype(np.uint8)
    return low[:, 0::2] << 4 | low[:, 1::2], k > 0


def likeness(a: np.ndarray, b: np.ndarray, has_a: np.ndarray, has_b: np.ndarray) -> np.ndarray:
    """Bias-corrected share of agreeing bins of packed fingerprints."""
    x = a ^ b
    same = ((x & 0x0F) == 0).sum(axis=1) + ((x & 0xF0) == 0).sum(axis=1)
    chance = 1 / (1 << BITS)
    estimate = np.clip((same / BINS - chance) / (1 - chance), 0, 1)
    return np.where(has_a & has_b, estimate, (has_a == has_b).astype(float))


def of_texts(texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """Fingerprints of UTF-8 texts, block by block."""
    prints, has = [np.zeros((0, BINS * BITS // 8), np.uint8)], [np.zeros(0, bool)]
    sizes = np.concatenate([[0], np.cumsum([len(t) for t in texts])]).astype(np.int64)
    for lo, hi in tc.blocks(sizes):
        data = np.frombuffer(b"".join(texts[lo:hi]), np.uint8)
        p, k = fingerprints(data, sizes[lo : hi + 1] - sizes[lo])
        prints.append(p)
        has.append(k)
    return np.concatenate(prints), np.concatenate(has)


def _hex(p: np.ndarray, has: np.ndarray) -> list[str]:
    return [p[k].tobytes().hex() if has[k] else "" for k in range(len(has))]


def fingerprint(docs: DataFrame) -> DataFrame:
    """doc_id and packed fingerprint (hex) of every row."""

    def run(batches):
        for b in batches:
            p, has = of_texts([(t or "").encode() for t in b.column(1).to_pylist()])
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(_hex(p, has), pa.string())], ["doc_id", "fingerprint"])

    return docs.select("doc_id", "text").mapInArrow(run, "doc_id bigint, fingerprint string")


def edited(text: str, following: str) -> str:
    cut = len(text) // 3
    return text[: len(text) - cut] + following[:cut] if cut else text


_ROW = "doc_id bigint, n_chars bigint, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double"


def _compare(rows: list[tuple[int, str, str]], prints=None) -> list[list]:
    """Columns of the query for (doc_id, text, next text) rows."""
    ids, texts, after = zip(*rows)
    new = [edited(t, x) for t, x in zip(texts, after)]
    raw, raw_new, raw_next = ([t.encode() for t in side] for side in (texts, new, after))
    p, has = of_texts(raw)
    q, has_q = of_texts(raw_new)
    shifted = all(raw_next[k] is raw[k + 1] or raw_next[k] == raw[k + 1] for k in range(len(raw) - 1))
    if shifted:
        tail, has_tail = of_texts(raw_next[-1:])
        r, has_r = np.concatenate([p[1:], tail]), np.concatenate([has[1:], has_tail])
    else:
        r, has_r = of_texts(raw_next)
    return [list(ids), [len(t) for t in texts], [hashlib.sha256(t).hexdigest() for t in raw_new], _hex(p, has), _hex(q, has_q), likeness(p, q, has, has_q).tolist(), likeness(p, r, has, has_r).tolist()]


def _arrow(columns: list[list]) -> list[pa.Array]:
    kinds = [pa.int64(), pa.int64(), pa.string(), pa.string(), pa.string(), pa.float64(), pa.float64()]
    return [pa.array(c, k) for c, k in zip(columns, kinds)]


def compare_with_next(docs: DataFrame) -> DataFrame:
    """Each row against the next in descending doc_id and against its edited text.

    One range shuffle orders the texts; each task streams its rows and leaves
    its first row and its last row open.  The open rows (two a partition) are
    matched by partition number afterwards, empty partitions skipped.
    """
    from anonclust.llm.base import shuffle_width, write

    spark = docs.sparkSession
    width = max(shuffle_width(spark), 1)
    order = [F.col("doc_id").desc_nulls_last(), F.col("th")]
    ranged = docs.select("doc_id", F.coalesce("text", F.lit("")).alias("text")).withColumn("th", F.xxhash64("text")).repartitionByRange(width, *order).sortWithinPartitions(*order)

    def run(batches):
        from pyspark import TaskContext

        part = TaskContext.get().partitionId()
        held: tuple[int, str] | None = None
        started = False
        none = [None]

        def special(kind, doc, text):
            return pa.RecordBatch.from_arrays([*_arrow([[doc], none, none, none, none, none, none]), pa.array([kind]), pa.array([part], pa.int32()), pa.array([text], pa.string())], names)

        def body(rows):
            n = len(rows)
            return pa.RecordBatch.from_arrays([*_arrow(_compare(rows)), pa.array(["row"] * n), pa.array([part] * n, pa.int32()), pa.nulls(n, pa.string())], names)

        names = ["doc_id", "n_chars", "edited_sha256", "fingerprint", "edited_fingerprint", "near_edited", "near_next", "kind", "part", "text"]
        for b in batches:
            ids, texts = b.column(0).to_pylist(), b.column(1).to_pylist()
            rows, size = [], 0
            for doc, text in zip(ids, texts):
                if not started:
                    started = True
                    yield special("head", doc, text)
                if held is not None:
                    rows.append((*held, text))
                    size += len(text)
                    if size > tc.WINDOW or len(rows) >= 1024:
                        yield body(rows)
                        rows, size = [], 0
                held = (doc, text)
            if rows:
                yield body(rows)
        if held is not None:
            yield special("tail", *held)

    made = write(ranged.select("doc_id", "text").mapInArrow(run, f"{_ROW}, kind string, part int, text string"), "next")
    table = made.read()
    heads = table.where("kind = 'head'").select("part")
    tails = table.where("kind = 'tail'")
    parts = sorted(r.part for r in heads.collect())  # at most one number a partition
    following = {p: parts[(k + 1) % len(parts)] for k, p in enumerate(parts)}
    pairs = spark.createDataFrame([(int(p), int(q)) for p, q in following.items()] or [(-1, -1)], "part int, other int")
    firsts = table.where("kind = 'head'").select(F.col("part").alias("other"), F.col("text").alias("after"))
    open_rows = tails.select("doc_id", "text", "part").join(pairs, "part").join(firsts, "other").select("doc_id", "text", "after")

    def close(batches):
        for b in batches:
            rows = list(zip(*(b.column(k).to_pylist() for k in range(3))))
            if rows:
                yield pa.RecordBatch.from_arrays(_arrow(_compare(rows)), ["doc_id", "n_chars", "edited_sha256", "fingerprint", "edited_fingerprint", "near_edited", "near_next"])

    columns = [c.split()[0] for c in _ROW.split(", ")]
    return table.where("kind = 'row'").select(*columns).unionByName(open_rows.mapInArrow(close, _ROW))


def op10_fingerprints(spark: SparkSession, sf_dir: str) -> DataFrame:
    from anonclust.llm.base import table

    return compare_with_next(table(spark, sf_dir, "documents"))
