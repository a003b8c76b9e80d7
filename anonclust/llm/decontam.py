"""Benchmark decontamination with suffix arrays over the training shards.

Words of benchmark items get ids; a shard (some tens of MB of texts) is turned
into its sequence of word ids, where words that no item holds end a run.  Runs
too short to hold any window are left out, which loses no match.  The suffixes
of the remaining runs are sorted into a suffix array; every window of every item
(the head of a test suffix) is binary-searched for its lower and upper end, and
each suffix in that range is a verbatim match, extended to its longest length.
Matches are checked against the item's words byte for byte.

The test side is held as one array of words with the places of its windows, so it grows
in proportion to the items' words, however long an item is.  It is sent in blocks of
about ``BLOCK_WORDS`` words (an item stays whole), one at a time: what a task holds
does not grow with the benchmark, and each further block costs one more pass.

Rule: words are runs of letters, digits and non-ASCII characters, A-Z
lower-cased.  A window is ``WINDOW_WORDS`` consecutive item words (an item with
fewer is one window).  A document is contaminated when at least one word in
twenty is inside a window's occurrence.

Defined results: null and empty texts have no words and are clean; items without
words are ignored; repeated items count by their id; null item ids are ignored; every
row is judged by its own text, repeated ids too.  Of the matches only those that reach
further than the ones before them are listed.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, functions as F
from pyspark.sql.types import StructField, StructType, _parse_datatype_string

from anonclust.llm import textcore as tc

WINDOW_WORDS = 13
SHARE = 20
SHARD_BYTES = 24 << 20
BLOCK_WORDS = 1_000_000
_U = np.uint64


class Items:
    """One block of test items: vocabulary, windows and the places of the items that hold them."""

    def __init__(self, ids: list[int], texts: list[str], window: int = WINDOW_WORDS):
        data, offsets = tc.buffers(pa.array(texts, pa.large_string()))
        starts, ends, h, counts = tc.words(data, offsets)
        self.vocabulary, wid = np.unique(h, return_inverse=True)
        self.flat = wid.astype(np.int32) + 1
        low = tc.ALNUM[data]
        first = np.unique(self.flat, return_index=True)[1]
        self.spelling = [low[starts[k] : ends[k]].tobytes() for k in first]
        self.longest = int(counts.max()) if len(counts) else 0
        self.window = window
        self.ids = np.array(ids, np.int64)
        self.ends = np.cumsum(counts)
        own = tc.owners(counts)
        left = self.ends[own] - np.arange(len(own)) if len(own) else own
        # windows begin where a whole one is left, or at the start of a shorter item
        begin = np.flatnonzero((left >= window) | ((left == counts[own]) & (left < window))) if len(own) else own
        size = np.minimum(left[begin], window)
        padded = np.concatenate([self.flat, np.zeros(window, np.int32)])
        rows = np.where(np.arange(window) < size[:, None], padded[begin[:, None] + np.arange(window)], 0).astype(np.int32) if len(begin) else np.zeros((0, window), np.int32)
        keys = rows.view([("", rows.dtype)] * window).ravel()
        _, at, group = np.unique(keys, return_index=True, return_inverse=True)
        self.matrix, self.size = rows[at], size[at]
        order = np.argsort(group, kind="stable")
        self.places, self.place_ends = begin[order], np.cumsum(np.bincount(group, minlength=len(at)))
        self.own = own[self.places].astype(np.int32)
        self.shortest = int(self.size.min()) if len(self.size) else 0

    def held(self, k: int) -> slice:
        """The places of window k."""
        return slice(int(self.place_ends[k - 1]) if k else 0, int(self.place_ends[k]))

    def items(self, k: int) -> list[int]:
        """The items that hold window k."""
        return np.unique(self.ids[self.own[self.held(k)]]).tolist()

    def reach(self, seq: np.ndarray, at: int, k: int) -> tuple[int, int]:
        """Length of the longest verbatim match that starts with window k at a position, and its smallest item."""
        n, best = int(self.size[k]), (0, 0)
        for place, own in zip(self.places[self.held(k)].tolist(), self.own[self.held(k)].tolist()):
            length, most = n, min(int(self.ends[own]) - place, len(seq) - at)
            step = 64
            while length < most:
                stop = min(most, length + step)
                differ = seq[at + length : at + stop] != self.flat[place + length : place + stop]
                if differ.any():
                    length += int(differ.argmax())
                    break
                length, step = stop, 2 * step
            best = max(best, (length, -int(self.ids[own])))
        return best[0], -best[1]

    def word_ids(self, h: np.ndarray) -> np.ndarray:
        """Vocabulary id of each word hash, 0 for words of no item."""
        if not len(self.vocabulary):
            return np.zeros(len(h), np.int32)
        at = np.searchsorted(self.vocabulary, h)
        at[at == len(self.vocabulary)] = 0
        return np.where(self.vocabulary[at] == h, at + 1, 0).astype(np.int32)


def suffix_array(seq: np.ndarray, starts: np.ndarray, depth: int) -> np.ndarray:
    """``starts`` sorted by the suffixes of ``seq`` (0 ends one) that begin there.

    Two ids are packed into one key a step; only ties are sorted on, up to
    ``depth`` words, beyond which no search looks.
    """
    padded = np.concatenate([seq, np.zeros(depth + 2, seq.dtype)])
    key = lambda at: padded[at].astype(np.int64) << 32 | padded[at + 1]
    alive = starts.copy()
    k = key(alive)
    order = np.argsort(k, kind="stable")
    alive, k = alive[order], k[order]
    group = np.concatenate([[0], np.cumsum(k[1:] != k[:-1])]) if len(k) else k
    done = 2
    ended = (k & 0xFFFFFFFF) == 0
    while done < depth and len(alive):
        size = np.bincount(group)
        tied = np.flatnonzero((size[group] > 1) & ~ended)
        if not len(tied):
            break
        k2 = key(alive[tied] + done)
        sub = np.lexsort((k2, group[tied]))
        alive[tied] = alive[tied][sub]
        new = k2[sub]
        ended[tied] = (new & 0xFFFFFFFF) == 0
        step = np.zeros(len(alive), bool)
        step[1:] = group[1:] != group[:-1]
        step[tied[1:]] |= (new[1:] != new[:-1]) & (group[tied[1:]] == group[tied[:-1]])
        group = np.cumsum(step)
        done += 2
    return alive


def search(seq: np.ndarray, order: np.ndarray, items: Items) -> tuple[np.ndarray, np.ndarray]:
    """[lower, upper) range of the suffix array that starts with each window."""
    padded = np.concatenate([seq, np.zeros(items.window + 1, seq.dtype)])
    width = np.arange(items.window)
    inside = width[None, :] < items.size[:, None]

    def bound(upper: bool) -> np.ndarray:
        lo, hi = np.zeros(len(items.matrix), np.int64), np.full(len(items.matrix), len(order), np.int64)
        while True:
            live = np.flatnonzero(lo < hi)
            if not len(live):
                return lo
            mid = (lo[live] + hi[live]) // 2
            text = np.where(inside[live], padded[order[mid][:, None] + width], 0)
            query = items.matrix[live]
            differ = text != query
            at = differ.argmax(axis=1)
            rows = np.arange(len(live))
            less = differ[rows, at] & (text[rows, at] < query[rows, at])
            go = less | ~differ.any(axis=1) if upper else less
            lo[live[go]] = mid[go] + 1
            hi[live[~go]] = mid[~go]

    return bound(False), bound(True)


def _shard(docs: list[tuple[np.ndarray, np.ndarray]], items: Items):
    """Hits of one shard: per document n_words, hit flags' spans and items.

    docs: (data, offsets) blocks.  Returns n_words per document and a list of
    (document, word, window, bytes agree) matches.
    """
    counts_all, seqs, docs_of, words_of = [], [], [], []
    first = 0
    for data, offsets in docs:
        starts, ends, h, counts = tc.words(data, offsets)
        counts_all.append(counts)
        wid = items.word_ids(h)
        own = tc.owners(counts)
        known = wid > 0
        edge = np.ones(len(wid), bool)
        edge[1:] = (known[1:] != known[:-1]) | (own[1:] != own[:-1])
        run = np.cumsum(edge) - 1
        size = np.bincount(run) if len(run) else run
        keep = known & (size[run] >= items.shortest) if len(run) else known
        at = np.flatnonzero(keep)
        if len(at):
            low = tc.ALNUM[data]
            good = np.array([low[starts[k] : ends[k]].tobytes() == items.spelling[wid[k] - 1] for k in at])
            at = at[good]
        base = np.cumsum(counts) - counts
        brk = np.ones(len(at), bool)
        if len(at):
            brk[1:] = (np.diff(at) != 1) | (own[at[1:]] != own[at[:-1]])
        where = np.arange(len(at)) + np.cumsum(brk)
        total = int(where[-1]) + 2 if len(at) else 0
        seq, d, w = np.zeros(total, np.int32), np.zeros(total, np.int64), np.zeros(total, np.int64)
        if len(at):
            seq[where], d[where], w[where] = wid[at], own[at] + first, at - base[own[at]]
        seqs.append(seq)
        docs_of.append(d)
        words_of.append(w)
        first += len(counts)
    n_words = np.concatenate(counts_all) if counts_all else np.zeros(0, np.int64)
    seq, doc, word = (np.concatenate(x) if x else np.zeros(0, np.int64) for x in (seqs, docs_of, words_of))
    found = []
    if len(seq) and len(items.matrix):
        order = suffix_array(seq, np.flatnonzero(seq), max(items.longest, items.window))
        lo, hi = search(seq, order, items)
        for k in np.flatnonzero(hi > lo).tolist():
            for at in order[lo[k] : hi[k]].tolist():
                found.append((int(doc[at]), int(word[at]), k, at))
    return n_words, found, seq


def _longest(starts: list[tuple[int, int, int]], seq: np.ndarray, items: Items) -> list[dict]:
    """Verbatim matches of one document that reach past all earlier ones; starts: (word, window, place in seq), sorted.

    A match that goes beyond word ``end`` holds the window that ends there, so nothing is
    extended where that window was not found.
    """
    whole = {w for w, k, _ in starts if items.size[k] == items.window}
    out, end = [], 0
    for w, k, at in starts:
        n = int(items.size[k])
        if w + n <= end and (n < items.window or end - items.window + 1 not in whole):
            continue
        length, item = items.reach(seq, at, k)
        if w + length > end:
            out.append({"word": w, "words": length, "item_id": item})
            end = w + length
    return out


def load_items(benchmark: DataFrame, block_words: int = BLOCK_WORDS):
    """The test side in blocks of bounded size; rows arrive one partition at a time."""
    ids, texts, size, none = [], [], 0, True
    rows = benchmark.select("item_id", "text").where("item_id IS NOT NULL AND text IS NOT NULL")
    for r in rows.toLocalIterator():
        ids.append(int(r.item_id))
        texts.append(r.text)
        size += len(r.text) // 2 + 1
        if size > block_words:
            yield Items(ids, texts)
            ids, texts, size, none = [], [], 0, False
    if ids or none:
        yield Items(ids, texts)


_MATCH = pa.struct([("word", pa.int64()), ("words", pa.int64()), ("item_id", pa.int64())])
_SPAN = pa.struct([("word", pa.int64()), ("words", pa.int64())])
_FOUND = pa.struct([("n_words", pa.int64()), ("spans", pa.list_(_SPAN)), ("item_ids", pa.list_(pa.int64())), ("matches", pa.list_(_MATCH))])
_FOUND_SQL = "struct<n_words:bigint,spans:array<struct<word:bigint,words:bigint>>,item_ids:array<bigint>,matches:array<struct<word:bigint,words:bigint,item_id:bigint>>>"


def _pass(docs: DataFrame, text: str, found: str, shared, drop_text: bool) -> DataFrame:
    """Adds what one block of items finds in column ``text`` to column ``found``."""
    columns = docs.columns
    at, carried = columns.index(text), [c for c in columns if c != found and not (drop_text and c == text)]
    held, old = [columns.index(c) for c in carried], columns.index(found) if found in columns else None

    def run(batches):
        def flush(slices, blocks):
            items = shared.value
            n_words, hits, seq = _shard(blocks, items)
            starts: list[list] = [[] for _ in n_words]
            for d, w, k, place in hits:
                starts[d].append((w, k, place))
            made = []
            for s, n in zip(starts, n_words.tolist()):
                s.sort(key=lambda x: (x[0], -int(items.size[x[1]])))
                spans: list[list[int]] = []
                for w, k, _ in s:
                    if spans and w <= spans[-1][0] + spans[-1][1]:
                        spans[-1][1] = max(spans[-1][1], w + int(items.size[k]) - spans[-1][0])
                    else:
                        spans.append([w, int(items.size[k])])
                every = sorted(set().union(*(items.items(k) for k in {k for _, k, _ in s}))) if s else []
                made.append({"n_words": n, "spans": [{"word": a, "words": m} for a, m in spans], "item_ids": every, "matches": _longest(s, seq, items)})
            first = 0
            for b in slices:
                mine = made[first : first + b.num_rows]
                first += b.num_rows
                if old is not None:
                    for x, y in zip(mine, b.column(old).to_pylist()):
                        for key in ("spans", "item_ids", "matches"):
                            x[key] = y[key] + x[key]
                yield pa.RecordBatch.from_arrays([b.column(k) for k in held] + [pa.array(mine, _FOUND)], [*carried, found])

        slices, blocks, size = [], [], 0
        for b in batches:
            data, offsets = tc.buffers(b.column(at))
            for lo, hi in tc.blocks(offsets, SHARD_BYTES):
                if size and size + offsets[hi] - offsets[lo] > SHARD_BYTES:
                    yield from flush(slices, blocks)
                    slices, blocks, size = [], [], 0
                slices.append(b.slice(lo, hi - lo))
                blocks.append((data[offsets[lo] : offsets[hi]], offsets[lo : hi + 1] - offsets[lo]))
                size += int(offsets[hi] - offsets[lo])
        if slices:
            yield from flush(slices, blocks)

    return docs.mapInArrow(tc.tidy(run), StructType([*[docs.schema[c] for c in carried], StructField(found, _parse_datatype_string(_FOUND_SQL))]))


def scan(docs: DataFrame, benchmark: DataFrame, found: str, keep_text: bool = False) -> DataFrame:
    """docs (without the text, if it need not stay) and a column ``found``: words, hit spans, items, longest matches.

    Blocks of items follow each other; what one has found is written before the next is sent.
    """
    from anonclust.llm.base import write

    context, blocks = docs.sparkSession.sparkContext, load_items(benchmark)
    block = next(blocks)
    while True:
        following = next(blocks, None)
        shared = context.broadcast(block)
        docs = _pass(docs, "text", found, shared, following is None and not keep_text)
        if following is None:
            return docs
        docs = write(docs, "scanned").read()
        shared.destroy()
        block = following


def find(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """Per document: words, hit words, items, and verbatim matches (word position, length, item)."""
    return _told(scan(docs.select("doc_id", "text"), benchmark, "found"), "found").select("doc_id", "n_words", "n_hit", "n_items", "item_ids", "matches")


def _covered(spans: Column) -> Column:
    """Words inside any of the spans."""
    zero = F.lit(0).cast("bigint")
    step = lambda a, s: F.struct((a["n"] + F.greatest(zero, s["word"] + s["words"] - F.greatest(a["end"], s["word"]))).alias("n"), F.greatest(a["end"], s["word"] + s["words"]).alias("end"))
    return F.aggregate(F.array_sort(spans), F.struct(zero.alias("n"), zero.alias("end")), step, lambda a: a["n"])


def _contaminated(n_hit: Column, n_words: Column) -> Column:
    return (n_hit > 0) & (n_hit * SHARE >= n_words)


def _told(scanned: DataFrame, found: str) -> DataFrame:
    """Columns n_words, n_hit, n_items, item_ids and matches from ``found``."""
    items = F.array_sort(F.array_distinct(F.col(f"{found}.item_ids")))
    return scanned.withColumns({"n_words": F.col(f"{found}.n_words"), "n_hit": _covered(F.col(f"{found}.spans")), "item_ids": items, "n_items": F.size(items).cast("bigint"), "matches": F.array_sort(F.col(f"{found}.matches"))})


def flagged(found: DataFrame) -> DataFrame:
    """Adds item_ids' digest and the verdict."""
    names = F.array_join(F.array_sort(F.transform("item_ids", lambda x: x.cast("string"))), ",")
    return found.withColumn("items_sha256", F.sha2(names, 256)).withColumn("contaminated", _contaminated(F.col("n_hit"), F.col("n_words")))


def remove(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """The rows that are not contaminated, all columns unchanged; rows are judged in place, without a join."""
    found = "found"
    while found in docs.columns:
        found += "_"
    scanned = scan(docs, benchmark, found, keep_text=True)
    return scanned.where(~_contaminated(_covered(F.col(f"{found}.spans")), F.col(f"{found}.n_words"))).drop(found)


def op1_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    from anonclust.llm.base import table

    found = flagged(find(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark")))
    return found.select("doc_id", "n_words", "n_hit", "n_items", "items_sha256", "contaminated")


_WORDS = r"regexp_extract_all(translate(text, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+')"
ORACLE = f"""
WITH d AS (SELECT row_number() OVER () AS r, doc_id, {_WORDS} AS w FROM (SELECT doc_id, coalesce(text, '') AS text FROM documents)),
b AS (SELECT item_id, {_WORDS} AS w FROM benchmark WHERE item_id IS NOT NULL AND text IS NOT NULL),
win AS (SELECT DISTINCT item_id, least(len(w), {WINDOW_WORDS}) AS n, array_to_string(list_slice(w, i, i + {WINDOW_WORDS - 1}), ' ') AS k
        FROM (SELECT item_id, w, unnest(generate_series(1, greatest(1, len(w) - {WINDOW_WORDS - 1}))) AS i FROM b WHERE len(w) > 0)),
g AS (SELECT r, i, n, array_to_string(list_slice(w, i, i + n - 1), ' ') AS k
      FROM (SELECT r, w, n, unnest(generate_series(1, len(w) - n + 1)) AS i FROM d, (SELECT DISTINCT n FROM win) WHERE len(w) >= n)),
h AS (SELECT DISTINCT r, i, g.n, item_id FROM g JOIN win ON g.k = win.k AND g.n = win.n),
c AS (SELECT r, count(DISTINCT p) AS n_hit FROM (SELECT r, unnest(generate_series(i, i + n - 1)) AS p FROM h) GROUP BY r),
t AS (SELECT r, count(*) AS n_items, sha256(string_agg(x, ',' ORDER BY x)) AS s FROM (SELECT DISTINCT r, item_id::VARCHAR AS x FROM h) GROUP BY r)
SELECT doc_id, len(w)::BIGINT AS n_words, coalesce(n_hit, 0)::BIGINT AS n_hit, coalesce(n_items, 0)::BIGINT AS n_items, coalesce(s, sha256('')) AS items_sha256,
       coalesce(n_hit, 0) > 0 AND {SHARE} * coalesce(n_hit, 0) >= len(w) AS contaminated
FROM d LEFT JOIN c USING (r) LEFT JOIN t USING (r)
"""
