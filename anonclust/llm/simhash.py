"""SimHash near-duplicates by meet-in-the-middle ball hashing.

Two fingerprints within 3 bits share a variant: one end moved by at most one
bit, the other by at most two.  Parity halves the wide ball: a pair at distance
3 has one end of odd parity, so only odd fingerprints emit two-bit variants.

A variant is shuffled by ``k`` of its bits.  Flips of the other bits stay in the
same group, so a fingerprint is sent once to each group that some variant of it
falls into, and its variants of that group are made there, in blocks.  Within a
group, variants are matched exactly; fingerprints meeting at a variant are
within the radius by construction, and the match is checked on the fingerprints.
A group returns spanning links only, so large clusters never become all pairs.

Defined results: texts without words have fingerprint zero, linked like any
other; fewer than three words are one shingle; null texts are empty; null ids
take part (a component's id ignores null ids unless it has no other).
"""

from __future__ import annotations

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, functions as F

from anonclust.llm import textcore as tc
from anonclust.llm.components import connected_components

SHINGLE = 3
SEED = 42
GROUP_ROWS = 20_000
_U = np.uint64
_CHUNK = 1 << 16


def simhash(text: str | None) -> int:
    """64-bit fingerprint of a whole text."""
    import xxhash

    if not text:
        return 0
    words = text.encode().lower().split()
    if not words:
        return 0
    last = max(1, len(words) - SHINGLE + 1)
    digest, total = xxhash.xxh64_intdigest, np.zeros(64, np.int64)
    for at in range(0, last, _CHUNK):
        some = words[at : at + _CHUNK + SHINGLE - 1]
        if len(words) < SHINGLE:
            parts = [b" ".join(words)]
        else:
            parts = map(b" ".join, zip(some, some[1:], some[2:]))
        h = np.array([digest(p, SEED) for p in parts], ">u8")
        total += np.unpackbits(h.view(np.uint8).reshape(-1, 8), axis=1).sum(axis=0, dtype=np.int64)
    return int.from_bytes(np.packbits(2 * total > last).tobytes(), "big")


def fingerprints(docs: DataFrame) -> DataFrame:
    """doc_id, fingerprint (signed 64-bit) and text hash of every row."""

    def run(batches):
        for b in batches:
            prints = np.array([simhash(t) for at in range(0, b.num_rows, 256) for t in b.column(1).slice(at, 256).to_pylist()], _U)
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(prints.view(np.int64)), b.column(2)], ["doc_id", "fp", "row"])

    return docs.select("doc_id", "text", F.xxhash64("text").alias("row")).mapInArrow(tc.tidy(run), "doc_id bigint, fp bigint, row bigint")


def key_bits(k: int) -> list[int]:
    """Positions of the k shuffle bits, spread over the word."""
    return [(i * 64) // k for i in range(k)]


def _flips(positions: list[int], size: int) -> np.ndarray:
    """All masks of exactly ``size`` of the positions."""
    masks = np.array([1 << p for p in positions], _U)
    if size == 0:
        return np.zeros(1, _U)
    if size == 1:
        return masks
    i, j = np.triu_indices(len(masks), 1)
    return masks[i] | masks[j]


def _link(a: np.ndarray, b: np.ndarray, n: int) -> np.ndarray:
    """Root of each of n nodes under edges a-b, by min-label hooking and pointer jumping."""
    root = np.arange(n)
    while True:
        x, y = root[a], root[b]
        lo, hi = np.minimum(x, y), np.maximum(x, y)
        if (lo == hi).all():
            return root
        np.minimum.at(root, hi, lo)
        while True:
            up = root[root]
            if (up == root).all():
                break
            root = up


def match_group(prints: np.ndarray, group: int, k: int) -> tuple[np.ndarray, np.ndarray]:
    """Spanning links among the fingerprints of one group of variants."""
    positions = key_bits(k)
    others = [p for p in range(64) if p not in positions]
    prints = np.unique(prints)
    own = np.zeros(len(prints), np.int64)
    for i, p in enumerate(positions):
        own |= ((prints >> _U(p)) & _U(1)).astype(np.int64) << i
    moved = np.zeros(len(prints), _U)
    for i, p in enumerate(positions):
        moved |= (((own >> i) ^ (group >> i)) & 1).astype(_U) << _U(p)
    away = np.bitwise_count(moved)
    base = prints ^ moved
    small_v, small_n = [base[away <= 1]], [np.flatnonzero(away <= 1)]
    near = np.flatnonzero(away == 0)
    one = _flips(others, 1)
    small_v.append((base[near, None] ^ one).ravel())
    small_n.append(np.repeat(near, len(one)))
    v, n = np.concatenate(small_v), np.concatenate(small_n)
    order = np.argsort(v, kind="stable")
    v, n = v[order], n[order]
    same = v[1:] == v[:-1]
    left, right = [n[1:][same]], [n[:-1][same]]
    seen = np.zeros(1 << 22, bool)
    spot = lambda x: (x * _U(0x9E3779B97F4A7C15) >> _U(42)).astype(np.int64)
    seen[spot(v)] = True
    odd = np.bitwise_count(prints) & 1 == 1
    for need in (0, 1, 2):
        rows = np.flatnonzero(odd & (away == need))
        masks = _flips(others, 2 - need)
        for at in range(0, len(rows), max(1, _CHUNK * 8 // len(masks))):
            part = rows[at : at + max(1, _CHUNK * 8 // len(masks))]
            wide = (base[part, None] ^ masks).ravel()
            hit = np.flatnonzero(seen[spot(wide)])
            if not len(hit):
                continue
            x = wide[hit]
            where = np.searchsorted(v, x)
            good = (where < len(v)) & (v[np.minimum(where, len(v) - 1)] == x)
            a, b = part[hit[good] // len(masks)], n[where[good]]
            left.append(a)
            right.append(b)
    a, b = np.concatenate(left), np.concatenate(right)
    close = (a != b) & (np.bitwise_count(prints[a] ^ prints[b]) <= 3)
    root = _link(a[close], b[close], len(prints))
    linked = np.flatnonzero(root != np.arange(len(prints)))
    return prints[linked], prints[root[linked]]


def links(prints: DataFrame, distinct: int, width: int) -> DataFrame:
    """(a, b): spanning links of the fingerprints (column fp, distinct) within 3 bits."""
    k = int(np.clip(np.ceil(np.log2(max(distinct / GROUP_ROWS * 16, 8 * width, 2))), 4, 20))
    positions = key_bits(k)
    masks = [0, *(1 << i for i in range(k))]
    wide = [1 << i | 1 << j for i in range(k) for j in range(i)]
    group = F.lit(0)
    for i, p in enumerate(positions):
        group = group + F.shiftleft(F.shiftright(F.col("fp"), p).bitwiseAND(1).cast("int"), i)
    odd = F.bit_count("fp") % 2 == 1
    spread = prints.select("fp", group.alias("g0"), F.when(odd, F.array(*map(F.lit, masks + wide))).otherwise(F.array(*map(F.lit, masks))).alias("to"))
    sent = spread.select("fp", "g0", F.explode("to").alias("m")).select("fp", F.col("g0").bitwiseXOR(F.col("m")).alias("g"))

    def run(key, frame):
        a, b = match_group(frame["fp"].to_numpy().view(_U), int(key[0]), k)
        return pd.DataFrame({"a": a.view(np.int64), "b": b.view(np.int64)})

    return sent.groupBy("g").applyInPandas(run, "a bigint, b bigint")


def components(docs: DataFrame) -> DataFrame:
    """doc_id, fp, component_id (smallest doc_id reachable), root (a print that names the component) and row (text hash) of every row."""
    from anonclust.llm.base import shuffle_width, write

    rows = write(fingerprints(docs), "prints").read()
    nodes = write(rows.groupBy("fp").agg(F.min("doc_id").alias("least")), "nodes").read()
    found = links(nodes.select("fp"), nodes.count(), shuffle_width(docs.sparkSession))
    roots = connected_components(found)
    labelled = nodes.join(roots, nodes["fp"] == roots["node"], "left").select("fp", "least", F.coalesce("root", "fp").alias("root"))
    least = labelled.groupBy("root").agg(F.min("least").alias("component_id"))
    by_print = write(labelled.join(least, "root").select("fp", "component_id", "root"), "components").read()
    return rows.join(by_print, "fp").select("doc_id", "fp", "component_id", "root", "row")


def keep_representatives(docs: DataFrame) -> DataFrame:
    """The rows whose doc_id is the smallest of their component.

    Rows that repeat an id are one document and stay together.  Of a component without any id
    the rows of one text (that of the smallest hash) stay; rows without an id go where some
    row has one.
    """
    found = components(docs)
    named = found.where("doc_id = component_id").select(F.col("doc_id").alias("__id"), F.lit(0).cast("bigint").alias("__text")).distinct()
    unnamed = found.where("component_id IS NULL").groupBy("root").agg(F.min("row").alias("__text")).select(F.lit(None).cast("bigint").alias("__id"), "__text")
    stay = named.union(unnamed)
    text = F.when(docs["doc_id"].isNull(), F.xxhash64(docs["text"])).otherwise(F.lit(0).cast("bigint"))
    return docs.join(stay, docs["doc_id"].eqNullSafe(stay["__id"]) & (text == stay["__text"]), "left_semi")


def op6_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    from anonclust.llm.base import table

    found = components(table(spark, sf_dir, "documents"))
    return found.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")
