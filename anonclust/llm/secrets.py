"""Secret scan through a trigram inverted index.

Each rule's regular expression is turned into a Boolean trigram query over
ASCII-folded bytes.  Per block of documents the postings of the trigrams that
some query names are built, queries are answered by intersecting and uniting
postings, and candidates are verified with the rule's own expression.  A rule
without mandatory trigrams (a bare character-class run) scans every text.

Spans are in code points, end exclusive.  Null texts are empty; a document
without secrets is returned with zero counts.
"""

from __future__ import annotations

import hashlib
import re
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

from anonclust.llm import textcore as tc

try:
    from re import _constants as sre, _parser as sre_parser
except ImportError:  # before 3.11
    import sre_constants as sre
    import sre_parse as sre_parser


@dataclass(frozen=True)
class Rule:
    name: str
    pattern: str
    group: int = 0
    shortest: int = 1
    base: bool = False


#: Fixed patterns of the base kinds, then further public credential formats.
RULES = (
    Rule("assign", r"""(?i:password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", 1, 12, True),
    Rule("access", r"AKIA[A-Z0-9]+", 0, 18, True),
    Rule("hex", r"[0-9a-f]+", 0, 16, True),
    Rule("pem", r"-----BEGIN [A-Z ]*PRIVATE KEY-----"),
    Rule("jwt", r"eyJ[A-Za-z0-9_-]{10,}\.eyJ[A-Za-z0-9_-]{10,}\.[A-Za-z0-9_-]{10,}"),
    Rule("forge", r"gh[pousr]_[A-Za-z0-9]{36,}"),
    Rule("chat", r"xox[abprs]-[A-Za-z0-9-]{10,}"),
    Rule("cloud", r"AIza[0-9A-Za-z_-]{35}"),
)
ANY = ("any",)
_SET = 64


def _join(kind: str, parts: list) -> tuple:
    """An 'and' or 'or' of queries, with ANY absorbed."""
    parts = list(dict.fromkeys(parts))
    if kind == "and":
        parts = [p for p in parts if p != ANY]
        if not parts:
            return ANY
    elif ANY in parts or not parts:
        return ANY
    return parts[0] if len(parts) == 1 else (kind, *parts)


def _literal_query(strings: set[bytes]) -> tuple:
    return _join("or", [_join("and", [("tri", s[i : i + 3]) for i in range(len(s) - 2)]) for s in sorted(strings)])


def _fold(code: int) -> bytes:
    return chr(code + 32 if 65 <= code <= 90 else code).encode()


def _walk(items) -> tuple[set[bytes] | None, list]:
    """(exact strings or None, queries that must hold) of a parsed sequence."""
    exact: set[bytes] = {b""}
    whole, must = True, []

    def flush():
        nonlocal exact, whole
        must.append(_literal_query(exact))
        exact, whole = {b""}, False

    for op, arg in items:
        node: set[bytes] | None = None
        inner: list = []
        if op is sre.LITERAL:
            node = {_fold(arg)}
        elif op is sre.IN and all(k in (sre.LITERAL, sre.RANGE) for k, _ in arg):
            codes = set()
            for k, v in arg:
                codes.update([v] if k is sre.LITERAL else range(v[0], min(v[1], v[0] + _SET) + 1))
            folded = {_fold(c) for c in codes}
            node = folded if len(folded) <= 6 else None
        elif op is sre.SUBPATTERN:
            node, inner = _walk(arg[-1])
        elif op is sre.BRANCH:
            sides = [_walk(x) for x in arg[1]]
            if all(s is not None and not q for s, q in sides):
                node = set().union(*(s for s, _ in sides))
            else:
                inner = [_join("or", [_join("and", [*q, *([_literal_query(s)] if s is not None else [])]) for s, q in sides])]
        elif op in (sre.MAX_REPEAT, sre.MIN_REPEAT):
            low, high, body = arg
            sub, q = _walk(body)
            if sub is not None and not q and high == 1:
                node = sub | {b""}
            elif sub is not None and low >= 1 and low == high and len(sub) ** min(low, 8) <= _SET and low <= 8:
                node = {b""}
                for _ in range(low):
                    node = {a + b for a in node for b in sub}
            elif low >= 1:
                inner = [*q, *([_literal_query(sub)] if sub is not None else [])]
        elif op is sre.AT:
            node = {b""}
        if node is None or len(exact) * len(node) > _SET:
            flush()
            must += inner
            if node is not None and len(node) <= _SET:
                exact = set(node)
        else:
            exact = {a + b for a in exact for b in node}
            if inner:
                must += inner
                whole = False
    return (exact, must) if whole and not must else (None, [*must, _literal_query(exact)])


def trigram_query(pattern: str) -> tuple:
    """Boolean query that every text with a match satisfies, over ASCII-folded trigrams."""
    exact, must = _walk(sre_parser.parse(pattern))
    return _join("and", [*must, *([_literal_query(exact)] if exact is not None else [])])


def _trigrams(query: tuple) -> set[bytes]:
    if query[0] == "tri":
        return {query[1]}
    return set().union(*(_trigrams(q) for q in query[1:])) if query != ANY else set()


class Index:
    """Lookup of the trigrams that the rules name, and the postings of one block."""

    def __init__(self, rules=RULES):
        self.rules = rules
        self.queries = [trigram_query(r.pattern) for r in rules]
        self.terms = {t: k + 1 for k, t in enumerate(sorted(set().union(*map(_trigrams, self.queries))))}
        self.slot = np.zeros(1 << 24, np.uint8 if len(self.terms) < 255 else np.uint16)
        for t, k in self.terms.items():
            self.slot[t[0] << 16 | t[1] << 8 | t[2]] = k
        self.fold = np.arange(256, dtype=np.uint8)
        self.fold[65:91] += 32

    def postings(self, data: np.ndarray, offsets: np.ndarray) -> np.ndarray:
        n = len(offsets) - 1
        found = np.zeros((len(self.terms) + 1, n), bool)
        if len(data) >= 3:
            low = self.fold[data]
            code = low[:-2].astype(np.int32)
            code <<= 8
            code |= low[1:-1]
            code <<= 8
            code |= low[2:]
            slots = self.slot[code]
            at = np.flatnonzero(slots)
            doc = np.searchsorted(offsets, at, "right") - 1
            inside = at + 3 <= offsets[doc + 1]
            found[slots[at][inside], doc[inside]] = True
        return found

    def _answer(self, query: tuple, found: np.ndarray) -> np.ndarray:
        if query == ANY:
            return np.ones(found.shape[1], bool)
        if query[0] == "tri":
            return found[self.terms[query[1]]]
        parts = [self._answer(q, found) for q in query[1:]]
        return np.logical_and.reduce(parts) if query[0] == "and" else np.logical_or.reduce(parts)

    def candidates(self, data: np.ndarray, offsets: np.ndarray) -> list[np.ndarray]:
        """For each rule the rows of a block that its query admits."""
        found = self.postings(data, offsets)
        return [np.flatnonzero(self._answer(q, found)) for q in self.queries]


def verify(rule: Rule, compiled: re.Pattern, text: str) -> list[tuple[int, int]]:
    return [m.span() for m in compiled.finditer(text) if m.end(rule.group) - m.start(rule.group) >= rule.shortest]


def compiled(rules=RULES) -> list[re.Pattern]:
    """A bare class run of at least n is scanned as {n,}: the maximal runs found are the same."""
    out = []
    for r in rules:
        tree = list(sre_parser.parse(r.pattern))
        bare = len(tree) == 1 and tree[0][0] is sre.MAX_REPEAT and r.pattern.endswith("]+") and r.group == 0
        out.append(re.compile(f"{r.pattern[:-1]}{{{r.shortest},}}" if bare else r.pattern, re.ASCII))
    return out


def scan_batch(texts: pa.Array, index: Index, patterns: list[re.Pattern]) -> list[list[tuple[int, int, int]]]:
    """(start, rule, end) spans of each text, sorted."""
    data, offsets = tc.buffers(texts)
    spans: list[list] = [[] for _ in range(len(offsets) - 1)]
    for lo, hi in tc.blocks(offsets):
        part = texts.slice(lo, hi - lo).to_pylist()
        rows = index.candidates(data[offsets[lo] : offsets[hi]], offsets[lo : hi + 1] - offsets[lo])
        for k, (rule, pattern) in enumerate(zip(index.rules, patterns)):
            for row in rows[k].tolist():
                if part[row]:
                    spans[lo + row] += [(a, k, b) for a, b in verify(rule, pattern, part[row])]
    for s in spans:
        s.sort()
    return spans


def scan(docs: DataFrame, rules=RULES) -> DataFrame:
    """One row per document: doc_id and its spans (array of kind, start, end)."""

    def run(batches):
        index, patterns = Index(rules), compiled(rules)
        kind = pa.list_(pa.struct([("kind", pa.string()), ("start", pa.int64()), ("end", pa.int64())]))
        for b in batches:
            found = scan_batch(b.column(1), index, patterns)
            out = [[{"kind": rules[k].name, "start": a, "end": e} for a, k, e in s] for s in found]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(out, kind)], ["doc_id", "found"])

    return docs.select("doc_id", "text").mapInArrow(run, "doc_id bigint, found array<struct<kind:string,start:bigint,end:bigint>>")


def op8_secrets(spark: SparkSession, sf_dir: str) -> DataFrame:
    from pyspark.sql import functions as F

    from anonclust.llm.base import table

    found = scan(table(spark, sf_dir, "documents"))
    base = [r.name for r in RULES if r.base]

    def text(column):
        return F.array_join(F.transform(column, lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["end"].cast("string"))), ",")

    def count(name):
        return F.size(F.filter("found", lambda s: s["kind"] == name)).cast("bigint").alias(f"n_{name}")

    return found.select("doc_id", *map(count, base), F.sha2(text(F.filter("found", lambda s: s["kind"].isin(base))), 256).alias("base_sha256"), text(F.col("found")).alias("spans"))


def _sql() -> str:
    """All rules in SQL: pieces between the matches of an expression say where each match starts."""
    sides = []
    for k, r in enumerate(RULES):
        pattern = r.pattern.replace("'", "''")
        at = f"list_sum(list_transform(list_slice(parts, 1, i), lambda x: length(x))) + coalesce(list_sum(list_transform(list_slice(hits, 1, i - 1), lambda x: length(x))), 0)"
        sides.append(f"""SELECT r, {k} AS rank, '{r.name}' AS kind, {str(r.base).lower()} AS base, ({at})::BIGINT AS a, length(hits[i]) AS n, length(regexp_extract(hits[i], '{pattern}', {r.group})) >= {r.shortest} AS good
FROM (SELECT r, parts, hits, unnest(generate_series(1, len(hits))) AS i FROM (SELECT r, regexp_split_to_array(t, '{pattern}') AS parts, regexp_extract_all(t, '{pattern}') AS hits FROM d))""")
    told = "kind || ':' || a || ':' || (a + n)"
    counts = ", ".join(f"count(*) FILTER (WHERE kind = '{r.name}') AS n_{r.name}" for r in RULES if r.base)
    return f"""WITH d AS (SELECT row_number() OVER () AS r, doc_id, coalesce(text, '') AS t FROM documents),
f AS ({" UNION ALL ".join(sides)}),
g AS (SELECT r, {counts}, string_agg({told}, ',' ORDER BY a, rank) FILTER (WHERE base) AS b, string_agg({told}, ',' ORDER BY a, rank) AS s FROM f WHERE good GROUP BY r)
SELECT doc_id, {", ".join(f"coalesce(n_{r.name}, 0)::BIGINT AS n_{r.name}" for r in RULES if r.base)}, sha256(coalesce(b, '')) AS base_sha256, coalesce(s, '') AS spans FROM d LEFT JOIN g USING (r)"""


ORACLE = _sql()
