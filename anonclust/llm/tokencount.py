"""Token counts with a whole-token shortcut, for a sentencepiece BPE model.

Proved once per model, offline: (a) no vocabulary string holds the word mark
after another character, so merges never cross from one word into the next and
a text's count is the sum over its pre-tokens (a run of blanks with the word
after it); (b) which vocabulary strings encode alone as one token.  Pre-tokens
of (b) count 1 by lookup; only the rest are merged by the library, through a
bounded memo.

Defined results: null and empty texts have 0 bytes and 0 tokens.  The word mark
itself (U+2581) inside a text is a blank to the model, and so here.
"""

from __future__ import annotations

import re

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

LIMIT = 4096
MEMO = 400_000
MEMO_CHARS = 48
_MARK = "▁"
_RUNS = re.compile(r" [ ]*[^ ]*")


def model_path(name: str = "piece_bpe_32k.model") -> str:
    from anonclust import _tokenizer_assets

    return _tokenizer_assets.path(name)


def load(path: str):
    import sentencepiece

    return sentencepiece.SentencePieceProcessor(model_file=path)


def words_never_merge(sp) -> bool:
    """Claim (a): the mark stands only at the head of a piece, or the piece is all marks."""
    return not any(_MARK in p.lstrip(_MARK) for p in map(sp.id_to_piece, range(sp.get_piece_size())))


def whole_tokens(sp) -> frozenset[str]:
    """Claim (b): the words whose encoding is exactly their own vocabulary entry."""
    found = []
    for i in range(sp.get_piece_size()):
        piece = sp.id_to_piece(i)
        word = piece[1:]
        if piece[:1] == _MARK and word and _MARK not in word and sp.encode(word) == [i]:
            found.append(word)
    return frozenset(found)


class Counts(dict):
    """Pre-token (less its first blank) to number of tokens."""

    def __init__(self, sp, whole):
        super().__init__()
        self.sp, self.whole = sp, whole
        self.renew()

    def renew(self) -> None:
        self.clear()
        self.update((w, 1) for w in self.whole)
        self[""] = 1  # a blank with no word after it is one token

    def __missing__(self, word: str) -> int:
        n = len(self.sp.encode(word))
        if len(word) <= MEMO_CHARS:
            if len(self) >= MEMO + len(self.whole):
                self.renew()
            self[word] = n
        return n

    def of(self, text: str) -> int:
        if not text:
            return 0
        if _MARK in text:
            text = text.replace(_MARK, " ")
        parts = text.split(" ")
        if "" in parts:
            parts = [run[1:] for run in _RUNS.findall(" " + text)]
        return sum(map(self.__getitem__, parts))


_kept: dict[str, Counts] = {}


def counts_for(path: str, whole) -> Counts:
    """This process's memo for a model; a Python worker keeps it from task to task."""
    if path not in _kept:
        _kept.clear()
        _kept[path] = Counts(load(path), whole)
    return _kept[path]


def count_tokens(docs: DataFrame, path: str | None = None, limit: int = LIMIT) -> DataFrame:
    """doc_id, n_bytes, n_tokens, over_limit of every row."""
    path = path or model_path()
    sp = load(path)
    if not words_never_merge(sp):
        raise ValueError("the model merges across words; pre-tokens can't be counted alone")
    shared = docs.sparkSession.sparkContext.broadcast(whole_tokens(sp))

    def run(batches):
        counts = counts_for(path, shared.value)
        for b in batches:
            texts = b.column(1).to_pylist()
            n = [counts.of(t) for t in texts]
            sizes = [len(t.encode()) if t else 0 for t in texts]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(sizes, pa.int64()), pa.array(n, pa.int64()), pa.array([x > limit for x in n], pa.bool_())], ["doc_id", "n_bytes", "n_tokens", "over_limit"])

    return docs.select("doc_id", "text").mapInArrow(run, "doc_id bigint, n_bytes bigint, n_tokens bigint, over_limit boolean")


def op4_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    from anonclust.llm.base import table

    return count_tokens(table(spark, sf_dir, "documents"))
