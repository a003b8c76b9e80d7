"""Toxicity classifier: FTRL-proximal logistic regression on hashed word n-grams and skip-grams.

Training follows a bounded, documented sample of labelled rows
(``MAX_TRAIN_ROWS`` rows and ``MAX_TRAIN_BYTES`` bytes, lowest row hashes
first, whole texts); scoring covers every row and every whole text.  L1 leaves
a sparse weight vector; only its non-zero entries are broadcast, and their
number is bounded by the hashed dimension.

Besides words, neighbouring pairs and one-gap skip pairs, the features hold the
leading characters of a word (4, 5 and 6 of them), so inflected forms of a rare
word share weight.  Feature values are presence flags.

Defined results: null or empty text scores the bias alone; null labels and
rows without a label are not trained on; an id labelled more than once is toxic if
any of its labels says so; equal rows are trained on once, other texts of an id each;
without labelled rows every score is 0.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, functions as F

from anonclust.llm import textcore as tc

#: hashed dimension (bits)
BITS = 20
#: bound of the training sample
MAX_TRAIN_ROWS = 12_000
MAX_TRAIN_BYTES = 48_000_000
EPOCHS = 2
BATCH = 16
#: bytes of text whose features are made at once; a longer text stands alone
BLOCK = 1 << 18
ALPHA, BETA, L1, L2 = 0.1, 1.0, 5.0, 0.1
#: weight of a toxic row's gradient
POSITIVE = 3.0
THRESHOLD = 0.7
_U = np.uint64


def _prefix_hashes(data: np.ndarray, starts: np.ndarray, ends: np.ndarray, size: int) -> np.ndarray:
    """Hash of the first ``size`` bytes of each word of at least size + 1 bytes; 0 for shorter words."""
    long = ends - starts > size
    at = np.where(long, starts, 0)
    value = np.zeros(len(starts), _U)
    if not len(data):
        return value
    for k in range(size):
        value = value * _U(0x100000001B3) + tc.ALNUM[data[np.minimum(at + k, len(data) - 1)]].astype(_U)
    return np.where(long, tc.mix(value + _U(size)), _U(0))


def features(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(slots, rows): hashed features of each text, with repeats."""
    starts, ends, h, counts = tc.words(data, offsets)
    own = tc.owners(counts)
    slots, rows = [h], [own]
    for gap, seed in ((1, 0x51ED270B), (2, 0x7F4A7C15)):
        if len(h) > gap:
            same = own[gap:] == own[:-gap]
            pair = tc.mix(h[:-gap][same] * _U(0x2545F4914F6CDD1D) + h[gap:][same] + _U(seed))
            slots.append(pair)
            rows.append(own[gap:][same])
    for size in (4, 5, 6):
        p = _prefix_hashes(data, starts, ends, size)
        keep = p != 0
        slots.append(p[keep])
        rows.append(own[keep])
    return (np.concatenate(slots) >> _U(64 - BITS)).astype(np.int64), np.concatenate(rows)


class Ftrl:
    """Per-coordinate rates, L1 and L2; minibatches, coordinates without a gradient stay untouched."""

    def __init__(self):
        self.z = np.zeros(1 << BITS)
        self.n = np.zeros(1 << BITS)
        self.bias = np.zeros(2)

    def weights(self, at=slice(None)) -> np.ndarray:
        z, n = self.z[at], self.n[at]
        w = -(z - np.sign(z) * L1) / ((BETA + np.sqrt(n)) / ALPHA + L2)
        return np.where(np.abs(z) <= L1, 0.0, w)

    def bias_weight(self) -> float:
        return -self.bias[0] / ((BETA + np.sqrt(self.bias[1])) / ALPHA)

    def step(self, slots: np.ndarray, rows: np.ndarray, y: np.ndarray) -> None:
        """slots, rows: distinct features of each of the len(y) texts."""
        coords, inverse = np.unique(slots, return_inverse=True)
        w = self.weights(coords)
        margin = np.bincount(rows, w[inverse], minlength=len(y)) + self.bias_weight()
        g = (1 / (1 + np.exp(-np.clip(margin, -30, 30))) - y) * np.where(y > 0, POSITIVE, 1.0)
        total = np.bincount(inverse, g[rows], minlength=len(coords))
        square = np.bincount(inverse, (g * g)[rows], minlength=len(coords))
        grown = self.n[coords] + square
        self.z[coords] += total - (np.sqrt(grown) - np.sqrt(self.n[coords])) / ALPHA * w
        self.n[coords] = grown
        b = self.bias_weight()
        grown = self.bias[1] + float((g * g).sum())
        self.bias[0] += float(g.sum()) - (np.sqrt(grown) - np.sqrt(self.bias[1])) / ALPHA * b
        self.bias[1] = grown


def distinct_features(texts) -> list[np.ndarray]:
    """Distinct slots of each text of an Arrow string column, ascending; views of one array a block."""
    data, offsets = tc.buffers(texts)
    out: list[np.ndarray] = []
    for lo, hi in tc.blocks(offsets, BLOCK):
        slots, rows = features(data[offsets[lo] : offsets[hi]], offsets[lo : hi + 1] - offsets[lo])
        both = np.unique(rows.astype(np.int64) << BITS | slots)
        out += np.split((both & ((1 << BITS) - 1)).astype(np.int32), np.searchsorted(both, np.arange(1, hi - lo, dtype=np.int64) << BITS))
    return out


def fit_arrays(texts: pa.Array, labels: np.ndarray, epochs: int = EPOCHS) -> dict:
    """Sparse model of a sample held in memory: {'slots', 'values', 'bias'}."""
    return fit_features(distinct_features(texts), labels, epochs)


def fit_features(held: list[np.ndarray], labels: np.ndarray, epochs: int = EPOCHS) -> dict:
    """Sparse model of texts given by their distinct slots."""
    model = Ftrl()
    y = np.asarray(labels, float)
    for epoch in range(epochs):
        order = np.random.RandomState(epoch).permutation(len(y))
        for at in range(0, len(order), BATCH):
            own = order[at : at + BATCH]
            own_slots = [held[k] for k in own]
            model.step(np.concatenate(own_slots), np.repeat(np.arange(len(own)), [len(s) for s in own_slots]), y[own])
    w = model.weights()
    slots = np.flatnonzero(w)
    return {"slots": slots.astype(np.int32), "values": w[slots].astype(np.float32), "bias": float(model.bias_weight()) if len(y) else -30.0}


def scores(texts, model: dict, dense: np.ndarray | None = None) -> np.ndarray:
    """Probability for each text of an Arrow string column."""
    if dense is None:
        dense = expand(model)
    data, offsets = tc.buffers(texts)
    out = np.zeros(len(offsets) - 1)
    for lo, hi in tc.blocks(offsets, BLOCK):
        slots, rows = features(data[offsets[lo] : offsets[hi]], offsets[lo : hi + 1] - offsets[lo])
        hit = dense[slots] != 0
        both = np.unique(rows[hit].astype(np.int64) << BITS | slots[hit])
        out[lo:hi] = np.bincount(both >> BITS, dense[both & ((1 << BITS) - 1)], minlength=hi - lo)
    return 1 / (1 + np.exp(-np.clip(out + model["bias"], -30, 30)))


def expand(model: dict) -> np.ndarray:
    dense = np.zeros(1 << BITS, np.float32)
    dense[model["slots"]] = model["values"]
    return dense


def fold(id_column: str = "doc_id"):
    """crc32 of the id as text, modulo 3; a null id counts as the text of an empty string."""
    return F.crc32(F.coalesce(F.col(id_column).cast("string"), F.lit("")).cast("binary")) % 3


def sample(docs: DataFrame, labels: DataFrame, held_out: bool = True, max_rows: int = MAX_TRAIN_ROWS, max_bytes: int = MAX_TRAIN_BYTES) -> DataFrame:
    """(h, doc_id, th, text, y): the bounded training sample, one row a text.

    Rows are taken by ascending hash of the id (then of the text) up to the bounds; a row whose
    text does not fit in the bytes that are left is passed over, and later ones still count.  A
    class that loses all its rows this way is an error.  Rows of the held-out fold are left out.
    Only ids, hashes and sizes of at most ``max_rows`` rows come to the driver.
    """
    known = labels.where("toxic IS NOT NULL AND doc_id IS NOT NULL")
    if held_out:
        known = known.where(fold() != 1)
    known = known.groupBy("doc_id").agg(F.max("toxic").alias("y"))
    chosen = known.orderBy(F.xxhash64("doc_id"), "doc_id").limit(max_rows)
    keyed = docs.select("doc_id", "text").join(F.broadcast(chosen), "doc_id").select(F.xxhash64("doc_id").alias("h"), "doc_id", F.xxhash64("text").alias("th"), "text", "y")
    sized = keyed.select("h", "doc_id", "th", F.coalesce(F.octet_length("text"), F.lit(0)).alias("size"), "y").distinct()
    rows = sized.orderBy("h", "doc_id", "th").limit(max_rows).collect()
    taken, left = [], max_bytes
    for r in rows:
        if r.size <= left:
            taken.append((r.doc_id, r.th, r.y))
            left -= r.size
    if {y for _, _, y in taken} != {r.y for r in rows}:
        raise ValueError("no labelled text of some class fits in the bytes of the training sample")
    keys = docs.sparkSession.createDataFrame([x[:2] for x in taken], "doc_id bigint, th bigint")
    return keyed.join(F.broadcast(keys), ["doc_id", "th"]).groupBy("h", "doc_id", "th").agg(F.first("text").alias("text"), F.max("y").alias("y"))


def training_rows(docs: DataFrame, labels: DataFrame, held_out: bool = True, max_rows: int = MAX_TRAIN_ROWS, max_bytes: int = MAX_TRAIN_BYTES):
    """(texts, labels): the sample as Arrow text and an array, brought to the driver."""
    got = sample(docs, labels, held_out, max_rows, max_bytes).orderBy("h", "doc_id", "th").select("text", "y").toArrow()
    return pa.array(got["text"].to_pylist(), pa.string()), got["y"].to_numpy().astype(float)


def fit(docs: DataFrame, labels: DataFrame, held_out: bool = True) -> dict:
    """Sparse model from the labelled sample (see :func:`sample` for its bounds), fitted in one task.

    Minibatches follow each other, so the fit is one task of an executor; its input is bounded by
    ``MAX_TRAIN_BYTES``, and only the sparse weights return.  The sample is sorted in the task, so
    the model doesn't depend on how files are laid out.
    """

    def run(batches):
        held, labels = [], [np.zeros(0)]
        for b in batches:  # of each batch only the features stay
            held += distinct_features(b.column(0))
            labels.append(b.column(1).to_numpy(zero_copy_only=False).astype(float))
        made = fit_features(held, np.concatenate(labels))
        lists = [pa.array([made["slots"]], pa.list_(pa.int32())), pa.array([made["values"]], pa.list_(pa.float32())), pa.array([made["bias"]], pa.float64())]
        yield pa.RecordBatch.from_arrays(lists, ["slots", "values", "bias"])

    rows = sample(docs, labels, held_out).repartition(1).sortWithinPartitions("h", "doc_id", "th").select("text", "y")
    got = rows.mapInArrow(tc.tidy(run), "slots array<int>, values array<float>, bias double").toArrow()
    if not got.num_rows:
        return fit_arrays(pa.array([], pa.string()), np.zeros(0))
    return {"slots": got["slots"].combine_chunks().flatten().to_numpy(), "values": got["values"].combine_chunks().flatten().to_numpy(), "bias": got["bias"][0].as_py()}


def score(docs: DataFrame, model: dict) -> DataFrame:
    """doc_id and score of every row; whole texts."""
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches):
        dense = expand(shared.value)
        for b in batches:
            if b.num_rows:
                yield pa.RecordBatch.from_arrays([b.column(0), pa.array(scores(b.column(1), shared.value, dense))], ["doc_id", "score"])

    return docs.select("doc_id", "text").mapInArrow(tc.tidy(run), "doc_id bigint, score double")


def reject(docs: DataFrame, model: dict, threshold: float = THRESHOLD) -> DataFrame:
    """The rows scoring under ``threshold``, all columns unchanged."""
    shared = docs.sparkSession.sparkContext.broadcast(model)
    at = docs.columns.index("text")

    def run(batches):
        dense = expand(shared.value)
        for b in batches:
            if b.num_rows:
                yield b.filter(pa.array(scores(b.column(at), shared.value, dense) < threshold))

    return docs.mapInArrow(tc.tidy(run), docs.schema)


def op3_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    from anonclust.llm.base import table

    docs = table(spark, sf_dir, "documents")
    model = fit(docs, table(spark, sf_dir, "labels"))
    return score(docs, model).select("doc_id", (fold() == 1).alias("held_out"), "score", (F.col("score") >= THRESHOLD).cast("int").alias("predicted"))
