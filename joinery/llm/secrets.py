"""Secret scans through an inverted index of trigrams.

Each rule's regular expression is parsed into a Boolean query over trigrams that every match must contain. The texts
of a batch are indexed by those trigrams only, the queries intersect and unite their postings, and a rule's expression
runs on the candidates alone. A rule without a mandatory trigram scans every text. Matching ignores the index's
verdict on letters' case: the index is of lower-cased bytes, so candidates are a superset.
"""

from __future__ import annotations

import hashlib
import re
import re._constants as sre
import re._parser as sre_parser
from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from joinery.llm.common import as_struct, chunks, from_struct, lowered, text_column, texts_of


@dataclass(frozen=True)
class Rule:
    kind: str
    pattern: str
    least: int = 0
    group: int = 0
    flags: int = re.ASCII


# The base kinds in their order, then public token formats.
RULES = [
    Rule("assign", r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", 6, 2, re.ASCII | re.IGNORECASE),
    Rule("access", r"AKIA[A-Z0-9]+", 20),
    Rule("hex", r"[0-9a-f]+", 24),
    Rule("github", r"gh[pousr]_[A-Za-z0-9]{36,}"),
    Rule("slack", r"xox[abprs]-[A-Za-z0-9-]{10,}"),
    Rule("google", r"AIza[0-9A-Za-z_-]{35}"),
    Rule("payment", r"[sr]k_(?:live|test)_[0-9A-Za-z]{16,}"),
    Rule("jwt", r"eyJ[A-Za-z0-9_-]{8,}\.eyJ[A-Za-z0-9_-]{8,}\.[A-Za-z0-9_-]{8,}"),
    Rule("private_key", r"-----BEGIN [A-Z ]*PRIVATE KEY-----"),
]
BASE = ("assign", "access", "hex")

#: A query: True (everything), a trigram (3 bytes), or ("and" | "or", queries).
Query = object


def _join(op: str, parts: list) -> Query:
    flat: list = []
    for p in parts:
        if p is True:
            if op == "or":
                return True
        elif isinstance(p, tuple) and p[0] == op:
            flat += [x for x in p[1] if x not in flat]
        elif p not in flat:
            flat.append(p)
    return True if not flat else flat[0] if len(flat) == 1 else (op, tuple(flat))


def _trigrams(text: str) -> Query:
    raw = text.lower().encode()
    return _join("and", [raw[k : k + 3] for k in range(len(raw) - 2)])


def trigram_query(pattern: str, flags: int = 0) -> Query:
    """What every match's lower-cased text must contain. Literal runs give trigrams, alternatives a union."""

    def sequence(items) -> Query:
        parts, run = [], ""
        for op, value in items:
            if op is sre.LITERAL and value < 128:
                run += chr(value)
                continue
            if op is sre.SUBPATTERN and all(o is sre.LITERAL and v < 128 for o, v in value[3]):
                run += "".join(chr(v) for _, v in value[3])
                continue
            parts.append(_trigrams(run))
            run = ""
            if op is sre.SUBPATTERN:
                parts.append(sequence(value[3]))
            elif op is sre.BRANCH:
                parts.append(_join("or", [sequence(b) for b in value[1]]))
            elif op in (sre.MAX_REPEAT, sre.MIN_REPEAT) and value[0] > 0:
                parts.append(sequence(value[2]))
        return _join("and", [*parts, _trigrams(run)])

    return sequence(sre_parser.parse(pattern, flags))


def _needed(q: Query) -> set[bytes]:
    return set() if q is True else {q} if isinstance(q, bytes) else set().union(*map(_needed, q[1]))


class TrigramIndex:
    """Postings of wanted trigrams over the texts of one chunk."""

    def __init__(self, wanted: list[bytes]) -> None:
        self.code = np.zeros(1 << 24, np.uint8 if len(wanted) < 255 else np.uint16)
        self.name = {}
        for k, t in enumerate(wanted, 1):
            self.code[t[0] << 16 | t[1] << 8 | t[2]] = k
            self.name[t] = k

    def read(self, data: np.ndarray, offsets: np.ndarray) -> None:
        low = lowered(data).astype(np.uint32)
        found = self.code[low[:-2] << 16 | low[1:-1] << 8 | low[2:]] if len(low) > 2 else self.code[:0]
        at = np.flatnonzero(found)
        doc = np.searchsorted(offsets, at, "right") - 1
        inside = at + 3 <= offsets[doc + 1]
        at, doc = at[inside], doc[inside]
        pairs = np.unique(found[at].astype(np.int64) << 32 | doc)
        self.all = np.arange(len(offsets) - 1)
        trigram = pairs >> 32
        edges = np.searchsorted(trigram, np.arange(len(self.name) + 2))
        self.postings = [pairs[edges[k] : edges[k + 1]] & 0xFFFFFFFF for k in range(len(self.name) + 1)]

    def ask(self, q: Query) -> np.ndarray:
        if q is True:
            return self.all
        if isinstance(q, bytes):
            return self.postings[self.name[q]]
        sets = sorted((self.ask(x) for x in q[1]), key=len)
        out = sets[0]
        for s in sets[1:]:
            out = np.intersect1d(out, s, assume_unique=True) if q[0] == "and" else np.union1d(out, s)
        return out


def matches(rule: Rule, compiled: re.Pattern, text: str) -> list[tuple[int, int]]:
    """Leftmost non-overlapping matches in code points, without those that are too short."""
    return [m.span() for m in compiled.finditer(text) if m.end(rule.group) - m.start(rule.group) >= rule.least]


def scanner(rules: list[Rule]) -> Callable[[Iterator[pa.RecordBatch]], Iterator[tuple[list, list[str], list[list[tuple[int, int, int]]]]]]:
    """A function from batches to (ids, texts, spans) of chunks; a span is (start, number of its rule, end)."""
    queries = [trigram_query(r.pattern, r.flags) for r in rules]
    wanted = sorted(set().union(*map(_needed, queries)))

    def run(batches):
        index, compiled = TrigramIndex(wanted), [re.compile(_scanned(r), r.flags) for r in rules]
        for ids, data, offsets in chunks(batches):
            raw = data.tobytes()
            texts = [raw[a:b].decode() for a, b in zip(offsets[:-1].tolist(), offsets[1:].tolist(), strict=True)]
            index.read(data, offsets)
            spans: list[list[tuple[int, int, int]]] = [[] for _ in ids]
            for n, (rule, q, pattern) in enumerate(zip(rules, queries, compiled, strict=True)):
                for d in index.ask(q).tolist():
                    spans[d] += [(a, n, b) for a, b in matches(rule, pattern, texts[d])]
            yield ids, texts, [sorted(s) for s in spans]

    return run


def _scanned(rule: Rule) -> str:
    # a single class repeated is searched for at its least length: its runs are maximal either way
    return f"{rule.pattern[:-1]}{{{rule.least},}}" if rule.least and re.fullmatch(r"\[[^]]+\]\+", rule.pattern) else rule.pattern


def _joined(spans: list[tuple[int, int, int]], rules: list[Rule]) -> str:
    return ",".join(f"{rules[n].kind}:{a}:{b}" for a, n, b in spans)


def scan(docs: DataFrame, rules: list[Rule] = RULES, text: str = "text", key: str = "doc_id") -> DataFrame:
    """Per document: counts of the base kinds, the digest of the base spans and all spans, in code points.

    A null text is an empty one without spans; null ids and repeated rows each give a row.
    """
    rules = list(rules)
    run = scanner(rules)
    base = {n for n, r in enumerate(rules) if r.kind in BASE}

    def find(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for ids, _, spans in run(batches):
            counts = [[sum(rules[n].kind == kind for _, n, _ in s) for s in spans] for kind in BASE]
            digest = [hashlib.sha256(_joined([x for x in s if x[1] in base], rules).encode()).hexdigest() for s in spans]
            yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), *(pa.array(c, pa.int64()) for c in counts), pa.array(digest, pa.string()), pa.array([_joined(s, rules) for s in spans], pa.string())], names=["doc_id", "n_assign", "n_access", "n_hex", "base_sha256", "spans"])

    return text_column(docs, text, key).mapInArrow(find, "doc_id long, n_assign long, n_access long, n_hex long, base_sha256 string, spans string")


def redact(docs: DataFrame, rules: list[Rule] = RULES, text: str = "text") -> DataFrame:
    """docs with every span of its texts replaced by [kind]; overlapping spans become one, named after the first.

    All rows and columns stay, in their types; a null text stays null.
    """
    rules = list(rules)
    run = scanner(rules)

    rows, own = as_struct(docs, text)

    def mask(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            one, out = texts_of(batch, own), []
            for _, texts, spans in run(iter([one])):
                for t, s in zip(texts, spans, strict=True):
                    parts, done = [], 0
                    stop = -1
                    for a, n, b in s:
                        if a >= stop:
                            parts += [t[done:a], f"[{rules[n].kind}]"]
                        stop = done = max(stop, b)
                    out.append("".join([*parts, t[done:]]))
            valid, row = one.column("text").is_valid().to_pylist(), batch.column("_row")
            columns = [pc.struct_field(row, [k]) for k in range(row.type.num_fields)]
            columns[own] = pa.array([o if v else None for o, v in zip(out, valid, strict=True)], columns[own].type)
            yield pa.RecordBatch.from_arrays([pa.StructArray.from_arrays(columns, fields=[row.type.field(k) for k in range(row.type.num_fields)])], names=["_row"])

    return from_struct(rows.mapInArrow(mask, rows.schema), docs.columns)
