"""Sequence packing: shortest-pack-first over the histogram of piece lengths.

One pass tokenises every text and notes, for each document, its full pieces
and its remainder (length below the sequence size), with the remainder's rank
among equal lengths of its task.  The histogram has at most 4,095 lengths, so
the plan is made on the driver: lengths are placed longest first into the pack
with the most room, and packing-pattern counts are split as needed.  Once what
is left (remainders of at most ``FILL`` ids) fits into the open room, it is
poured into the gaps and cut at their ends, so almost nothing is padded.
Patterns are joined back to documents by rank.

The token ids of a text come from the library; white-space chunks are encoded
independently (the tokenizer drops white space and never merges across it)
and kept in a bounded memo.  New chunks of ASCII and Latin-1 letters are cut
into the tokenizer's pre-tokens here, and each new one goes to its model alone;
all others go through the whole tokenizer in one call.

Defined results: a null text is an empty one, whose ids are just the closing
id; an empty table gives no pieces; repeated rows are packed separately.
"""

from __future__ import annotations

import bisect
import re
import struct
import zlib
from collections import defaultdict

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window, functions as F

from anonclust.llm import textcore as tc

SEQUENCE = 4096
END_ID = 2
FILL = 512
MEMO = 450_000
MEMO_CHARS = 40
#: white space of str.split() that the tokenizer's own class doesn't hold
_ODD_SPACE = re.compile("[\x1c-\x1f]")
#: characters that normalisation leaves alone but for their case, which both sides lower alike
_PLAIN = re.compile("[\x00-\x7fÀ-ÖØ-öø-ÿ]+")
#: the tokenizer's own pre-token pattern, for lower-case ones of these
_PLAIN_PIECES = re.compile(r"'s|'t|'re|'ve|'m|'ll|'d|[a-zß-öø-ÿ]+|[0-9]|[^\sa-z0-9ß-öø-ÿ]+")
#: the character that stands for a byte in the model's vocabulary, where it isn't the byte's own
_BYTES = dict(zip([*range(0x21), *range(0x7F, 0xA1), 0xAD], map(chr, range(0x100, 0x144))))


def model_path(name: str = "word_bpe_49k.json") -> str:
    from anonclust import _tokenizer_assets

    return _tokenizer_assets.path(name)


class Encoder:
    """Texts to ids, little-endian unsigned 32-bit, through a memo of chunks."""

    def __init__(self, path: str):
        import os

        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.model = self.tokenizer.model
        self.special = [t.content for t in self.tokenizer.get_added_tokens_decoder().values()]
        self.memo: dict[str, bytes] = {}
        self.words: dict[str, bytes] = {}

    def library(self, chunks: list[str]) -> dict[str, bytes]:
        """Ids of distinct chunks, encoded joined by blanks and cut again by offsets."""
        out = {}
        for at in range(0, len(chunks), 4096):
            some = chunks[at : at + 4096]
            got = self.tokenizer.encode(" ".join(some), add_special_tokens=False)
            ids = np.array(got.ids, "<u4").tobytes()
            first = np.fromiter((o[0] for o in got.offsets), np.int64, len(ids) // 4)
            starts = np.cumsum([0, *(len(c) + 1 for c in some)])
            cuts = (4 * np.searchsorted(first, starts)).tolist()
            out.update(zip(some, (ids[a:b] for a, b in zip(cuts, cuts[1:]))))
        return out

    def word(self, w: str) -> bytes:
        """Ids of a lower-case pre-token of plain characters."""
        got = self.words.get(w)
        if got is None:
            raw = w if w.isascii() and w.isprintable() else w.encode().decode("latin-1").translate(_BYTES)
            ids = [t.id for t in self.model.tokenize(raw)]
            got = struct.pack(f"<{len(ids)}I", *ids)
            if len(w) <= MEMO_CHARS:
                self.words[w] = got
        return got

    def learn(self, chunks: set[str]) -> dict[str, bytes]:
        """Ids of new chunks; a plain chunk is put together from its lower-case pre-tokens, one of letters only is one."""
        if len(self.words) > MEMO:
            self.words = {}
        word, out, others = self.word, {}, []
        for c in chunks:
            if c.isascii() or _PLAIN.fullmatch(c):
                low = c.lower()
                out[c] = word(low) if low.isalpha() else b"".join(map(word, _PLAIN_PIECES.findall(low)))
            else:
                others.append(c)
        return out | self.library(others) if others else out

    def encode(self, texts: list[str | None]) -> list[bytes]:
        if len(self.memo) > MEMO:
            self.memo = {}
        known, look = self.memo, self.memo.get
        out: list = []
        holes: list[tuple[list, list[int], list[str]]] = []
        for t in texts:
            t = t or ""
            if _ODD_SPACE.search(t) or any(s in t for s in self.special):
                out.append([np.array(self.tokenizer.encode(t, add_special_tokens=False).ids, "<u4").tobytes()])
                continue
            chunks = t.split()
            parts = list(map(look, chunks))
            try:
                out.append([b"".join(parts)])
            except TypeError:  # some are new
                out.append(parts)
                at = [k for k, p in enumerate(parts) if p is None]
                holes.append((parts, at, [chunks[k] for k in at]))
        if holes:
            fresh = self.learn({c for _, _, missing in holes for c in missing})
            for parts, at, missing in holes:
                for k, c in zip(at, missing):
                    parts[k] = fresh[c]
            known.update((c, v) for c, v in fresh.items() if len(c) <= MEMO_CHARS)
        return [b"".join(parts) for parts in out]


def encoder(path: str) -> Encoder:
    """This process's encoder; a Python worker keeps it from task to task, until one of another operator."""
    return tc.kept(path, lambda: Encoder(path))


_PIECES = "doc_id bigint, part int, row_in_part bigint, n bigint, rem int, rank_in_part bigint, rem_crc bigint, full_crcs array<bigint>, tail binary"


def tokenise(docs: DataFrame, path: str, sequence: int = SEQUENCE) -> DataFrame:
    """Per document: length with the closing id, checksums of its full pieces and of its remainder."""

    def run(batches):
        from pyspark import TaskContext

        part, row, ranks = TaskContext.get().partitionId(), 0, defaultdict(int)
        enc = encoder(path)
        closing = np.array([END_ID], "<u4").tobytes()
        for b in batches:
            for at in range(0, b.num_rows, 256):
                cols: list[list] = [[] for _ in range(9)]
                some = b.slice(at, 256)
                for doc, raw in zip(some.column(0).to_pylist(), enc.encode(some.column(1).to_pylist())):
                    raw += closing
                    n = len(raw) // 4
                    rem = n % sequence
                    edge = (n - rem) * 4
                    values = (doc, part, row, n, rem, ranks[rem], zlib.crc32(raw[edge:]) if rem else 0, [zlib.crc32(raw[k : k + 4 * sequence]) for k in range(0, edge, 4 * sequence)], raw[edge:] if 0 < rem <= FILL else None)
                    for c, v in zip(cols, values):
                        c.append(v)
                    ranks[rem] += 1
                    row += 1
                kinds = [pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.list_(pa.int64()), pa.binary()]
                yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, kinds)], [x.split()[0] for x in _PIECES.split(", ")])

    return docs.select("doc_id", "text").mapInArrow(tc.tidy(run, keep=True), _PIECES)


def plan(histogram: dict[int, int], sequence: int = SEQUENCE, fill: int = FILL) -> dict:
    """Slots for every (length, rank): shortest pack first, then pouring.

    Returns ``slots``: length -> list of (first rank, count, first sequence id,
    offset); ``poured``: list of (length, first rank, count) in stream order;
    ``gaps``: list of (gap, first sequence id, count); ``sequences``: how many.
    """
    open_packs: dict[int, list] = defaultdict(list)  # room -> [(count, lengths)]
    rooms: list[int] = []  # sorted keys of open_packs
    left = sum(n * c for n, c in histogram.items())
    room_total = 0

    def put(room: int, count: int, lengths: tuple) -> None:
        nonlocal room_total
        if room not in open_packs or not open_packs[room]:
            bisect.insort(rooms, room)
        open_packs[room].append((count, lengths))
        room_total += room * count

    def take(room: int) -> tuple:
        nonlocal room_total
        got = open_packs[room].pop()
        if not open_packs[room]:
            rooms.pop(bisect.bisect_left(rooms, room))
        room_total -= room * got[0]
        return got

    order = sorted((n for n, c in histogram.items() if c), reverse=True)
    poured: list[int] = []
    for k, length in enumerate(order):
        if length <= fill and left <= room_total:
            poured = order[k:]
            break
        todo = histogram[length]
        while todo:
            if rooms and rooms[-1] >= length:
                room = rooms[-1]
                count, lengths = take(room)
                used = min(count, todo)
                if used < count:
                    put(room, count - used, lengths)
                fits = max(1, min(room // length, todo // used)) if used == count else 1
                put(room - fits * length, used, (*lengths, *[length] * fits))
                todo -= used * fits
            else:
                fits = min(sequence // length, todo)
                packs = max(1, todo // fits)
                put(sequence - fits * length, packs, (length,) * fits)
                todo -= packs * fits
        left -= length * histogram[length]
    slots: dict[int, list] = defaultdict(list)
    cursor: dict[int, int] = defaultdict(int)
    gaps, base = [], 0
    for room in sorted(rooms, reverse=True):
        for count, lengths in open_packs[room]:
            at = 0
            for length in lengths:
                slots[length].append((cursor[length], count, base, at))
                cursor[length] += count
                at += length
            if room:
                gaps.append((room, base, count))
            base += count
    return {"slots": dict(slots), "poured": [(n, histogram[n]) for n in poured], "gaps": gaps, "sequences": base, "sequence": sequence}


class Placer:
    """Looks a (length, rank) up in a plan: list of (start in piece, length, sequence, offset)."""

    def __init__(self, made: dict):
        self.slots = {n: ([s[0] for s in found], found) for n, found in made["slots"].items()}
        self.stream, at = {}, 0
        for n, count in made["poured"]:
            self.stream[n] = at
            at += n * count
        self.gap_at, self.gaps, at = [], made["gaps"], 0
        for room, _, count in self.gaps:
            self.gap_at.append(at)
            at += room * count
        self.sequence = made["sequence"]

    def place(self, length: int, rank: int) -> list[tuple[int, int, int, int]]:
        if length not in self.stream:
            firsts, found = self.slots[length]
            first, _, base, offset = found[bisect.bisect_right(firsts, rank) - 1]
            return [(0, length, base + rank - first, offset)]
        at, out, done = self.stream[length] + rank * length, [], 0
        while done < length:
            k = bisect.bisect_right(self.gap_at, at) - 1
            room, base, _ = self.gaps[k]
            which, inside = divmod(at - self.gap_at[k], room)
            size = min(length - done, room - inside)
            out.append((done, size, base + which, self.sequence - room + inside))
            done += size
            at += size
        return out


_OUT = "doc_id bigint, start bigint, length bigint, ids_crc32 bigint, doc_tokens bigint, sequence_id bigint, offset bigint"


def pack(docs: DataFrame, path: str | None = None, sequence: int = SEQUENCE) -> DataFrame:
    """One row per piece of every document; see the module's text."""
    from anonclust.llm.base import write

    spark = docs.sparkSession
    pieces = write(tokenise(docs, path or model_path(), sequence), "pieces").read()
    counts = pieces.where("rem > 0").groupBy("rem", "part").agg(F.count("*").alias("c"))
    histogram = {r.rem: r.c for r in counts.groupBy("rem").agg(F.sum("c").alias("c")).collect()}  # at most sequence - 1 rows
    made = plan(histogram, sequence)
    before = F.sum("c").over(Window.partitionBy("rem").orderBy("part").rowsBetween(Window.unboundedPreceding, -1))
    offsets = counts.select("rem", "part", F.coalesce(before, F.lit(0)).alias("before"))
    ranked = pieces.join(offsets, ["rem", "part"], "left").select("doc_id", "part", "row_in_part", "n", "rem", (F.col("rank_in_part") + F.coalesce("before", F.lit(0))).alias("rank"), "rem_crc", "full_crcs", "tail")
    shared = spark.sparkContext.broadcast(made)

    def run(batches):
        placer = Placer(shared.value)
        first_full = shared.value["sequences"]  # full pieces are sequences of their own, numbered sparsely
        for b in batches:
            cols: list[list] = [[] for _ in range(7)]
            for doc, part, row, n, rem, rank, rem_crc, full, tail in zip(*(c.to_pylist() for c in b.columns)):
                rows = [(doc, k * sequence, sequence, crc, n, first_full + (part << 40) + (row << 16) + k, 0) for k, crc in enumerate(full)]
                if rem:
                    got = placer.place(rem, rank)
                    for start, size, seq, offset in got:
                        crc = rem_crc if len(got) == 1 else zlib.crc32(tail[4 * start : 4 * (start + size)])
                        rows.append((doc, n - rem + start, size, crc, n, seq, offset))
                for r in rows:
                    for c, v in zip(cols, r):
                        c.append(v)
            yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in cols], [x.split()[0] for x in _OUT.split(", ")])

    return ranked.mapInArrow(run, _OUT)


def op7_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    from anonclust.llm.base import table

    return pack(table(spark, sf_dir, "documents"))
