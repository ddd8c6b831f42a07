"""URL filters: host and path rules first, then a weighted vocabulary counted by an Aho-Corasick automaton."""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

# Host and path rules in the order given, as (verdict, host, path).
HOST_RULES = [
    ("allow", "com", "/"),
    ("block", "example.com", "/en/"),
    ("allow", "www.example.com", "/en/"),
    ("block", "net", "/es/"),
    ("block", "net", "/fr/"),
]
#: One strict term rejects; so do two distinct soft ones.
STRICT_TERMS = ["porn", "xxx", "adult-x", "hentai", "cheap-pills", "viagra"]
SOFT_TERMS = ["adult", "casino", "poker", "cheap", "pills", "sex", "nude", "bet", "win", "free"]
SOFT_LIMIT = 2
_LOWER = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def split_url(url: str | None) -> tuple[str, str]:
    """Host with A-Z lower-cased and path; both empty without `://`."""
    _, mark, rest = (url or "").partition("://")
    if not mark:
        return "", ""
    stop = min((k for k in (rest.find("?"), rest.find("#")) if k >= 0), default=len(rest))
    rest = rest[:stop]
    slash = rest.find("/")
    return (rest.translate(_LOWER), "") if slash < 0 else (rest[:slash].translate(_LOWER), rest[slash:])


class UrlVocabulary:
    """Counts of strict and distinct soft terms that stand between boundaries (no ASCII letter or digit beside them)."""

    def __init__(self, strict: list[str], soft: list[str]) -> None:
        import ahocorasick

        self.automaton = ahocorasick.Automaton()
        for kind, terms in (("soft", soft), ("strict", strict)):
            for t in terms:
                self.automaton.add_word(t, (kind, t))
        if strict or soft:
            self.automaton.make_automaton()
        self.empty = not (strict or soft)

    def count(self, url: str) -> tuple[int, int]:
        if self.empty:
            return 0, 0
        low, strict, soft = url.translate(_LOWER), 0, set()
        for end, (kind, term) in self.automaton.iter(low):
            start = end - len(term) + 1
            if any(0 <= k < len(low) and low[k].isascii() and low[k].isalnum() for k in (start - 1, end + 1)):
                continue
            if kind == "strict":
                strict += 1
            else:
                soft.add(term)
        return strict, len(soft)


def judge(pages: DataFrame, url: str = "url", key: str = "page_id", rules=HOST_RULES, strict=STRICT_TERMS, soft=SOFT_TERMS, soft_limit: int = SOFT_LIMIT) -> DataFrame:
    """page_id, host, path, rule, verdict, n_strict, n_soft for every row.

    The longest rule that fits the host (or a domain above it) and begins the path decides; without one the
    vocabulary does. A null url, or one without `://`, has an empty host and path and no rule; its terms still count.
    Repeated rows and null ids each give a row.
    """
    table: dict[str, list[tuple[str, str]]] = {}
    for verdict, host, path in rules:
        table.setdefault(host, []).append((path, verdict))
    strict, soft = list(strict), list(soft)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        words = UrlVocabulary(strict, soft)
        for batch in batches:
            out = []
            for u in batch.column("url").to_pylist():
                host, path = split_url(u)
                labels, best = host.split("."), None
                for k in range(len(labels)):
                    domain = ".".join(labels[k:])
                    for start, verdict in table.get(domain, ()):
                        if path.startswith(start) and (best is None or len(domain + start) > len(best[0])):
                            best = (domain + start, verdict)
                n_strict, n_soft = words.count(u or "")
                verdict = best[1] if best else "block" if n_strict or n_soft >= soft_limit else "allow"
                out.append((host, path, best and best[0], verdict, n_strict, n_soft))
            columns = list(zip(*out, strict=True)) if out else [()] * 6
            kinds = (pa.string(), pa.string(), pa.string(), pa.string(), pa.int32(), pa.int32())
            yield pa.RecordBatch.from_arrays([batch.column("page_id"), *(pa.array(c, t) for c, t in zip(columns, kinds, strict=True))], names=["page_id", "host", "path", "rule", "verdict", "n_strict", "n_soft"])

    rows = pages.select(pages[key].cast("long").alias("page_id"), pages[url].cast("string").alias("url"))
    return rows.mapInArrow(run, "page_id long, host string, path string, rule string, verdict string, n_strict int, n_soft int")
