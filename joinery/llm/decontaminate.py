"""Benchmark decontamination: training passages query a BM25 index of the test items by block-max WAND.

Items are the indexed documents, and every passage of every training text is a query. Impacts are divided by the
item's score against itself, so one threshold means the same share of any item. Items lie in blocks; the sum of a
passage's block maxima bounds all scores in a block, and only blocks whose bound reaches the threshold are opened,
where the WAND pivot decides which items to score in full. Retrieved pairs are verified by the overlap of the item's
question and answer with the passage, in runs of three words, or of the whole part where it has fewer.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame

from joinery.llm.common import chunks, kept_rows, lowered, pieces, shingles, text_column, word_bounds

K1, B = 1.2, 0.75
BLOCK_ITEMS = 8
#: Words of the runs that questions and answers are compared by; shorter ones are compared as one run.
GRAM = 3
#: Index parts of at most so many items are broadcast; a larger benchmark is run through part by part.
PART_ITEMS = 4_000
#: Least BM25 score as a share of the item's own, least shares of the question's and of the answer's word runs.
SHARES = (0.6, 0.7, 0.5)
#: Anything but ASCII letters, digits and bytes beyond ASCII parts words here, so punctuation never hides a match.
_GAP = np.ones(256, bool)
_GAP[48:58] = _GAP[65:91] = _GAP[97:123] = _GAP[128:] = False


def words_of(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of words, in the lower case of every script, and their documents."""
    if (data >= 128).any():
        folded = pc.utf8_lower(pa.LargeStringArray.from_buffers(len(offsets) - 1, pa.py_buffer(offsets.astype(np.int64)), pa.py_buffer(np.ascontiguousarray(data))))
        offsets = np.frombuffer(folded.buffers()[1], np.int64)[folded.offset : folded.offset + len(folded) + 1]
        data = np.frombuffer(folded.buffers()[2], np.uint8)[offsets[0] : offsets[-1]]
        offsets = offsets - offsets[0]
    low = lowered(data)
    starts, ends, doc = word_bounds(low, offsets, _GAP)
    return pieces(low, starts, ends), doc


@dataclass
class Index:
    """Postings by term in item order with block maxima; items carry their verification shingles."""

    ids: np.ndarray
    terms: np.ndarray  # sorted term hashes
    rows: np.ndarray  # postings of term k: rows[k] .. rows[k + 1]
    items: np.ndarray
    impacts: np.ndarray
    block_max: np.ndarray  # terms x blocks
    longest: int  # words of the whole corpus's longest item
    question: list[tuple[int, np.ndarray]]  # words of a run, hashes of the runs
    answer: list[tuple[int, np.ndarray]]


@dataclass
class Corpus:
    """Statistics of all items with words, whichever part they are in."""

    terms: np.ndarray  # sorted term hashes
    df: np.ndarray
    n: int
    total: int  # words
    longest: int


def corpus(parts: Iterable[list[tuple[int, str]]]) -> Corpus:
    out = Corpus(np.zeros(0, np.uint64), np.zeros(0, np.int64), 0, 0, 0)
    for texts in parts:
        words, doc = _words(texts)
        term, at = np.unique(words, return_inverse=True)
        df = np.bincount(np.unique(at.astype(np.int64) << 32 | doc) >> 32, minlength=len(term))
        size = np.bincount(doc, minlength=len(texts))
        terms, at = np.unique(np.concatenate([out.terms, term]), return_inverse=True)
        df = np.bincount(at, np.concatenate([out.df, df]), len(terms)).astype(np.int64)
        out = Corpus(terms, df, out.n + int((size > 0).sum()), out.total + len(words), max(out.longest, int(size.max(initial=0))))
    return out


def _words(texts: list[tuple[int, str]]) -> tuple[np.ndarray, np.ndarray]:
    raw = [t.encode() for _, t in texts]
    return words_of(np.frombuffer(b"".join(raw), np.uint8), np.cumsum([0, *map(len, raw)]))


def build(texts: list[tuple[int, str]], whole: Corpus | None = None) -> Index:
    """The index of (item id, text), a part of the whole corpus or all of it; items without words are left out."""
    whole = whole or corpus([texts])
    words, doc = _words(texts)
    size = np.bincount(doc, minlength=len(texts))
    kept = np.flatnonzero(size)
    words_by = np.split(words, np.cumsum(size)[:-1]) if len(texts) else []
    number = np.full(len(texts), -1)
    number[kept] = np.arange(len(kept))
    terms, term = np.unique(words, return_inverse=True)
    pairs, tf = np.unique(term.astype(np.int64) << 32 | number[doc], return_counts=True)
    term, item = pairs >> 32, pairs & 0xFFFFFFFF
    df = whole.df[np.searchsorted(whole.terms, terms)]
    idf = np.log1p((whole.n - df + 0.5) / (df + 0.5))
    length = size[kept]
    norm = K1 * (1 - B + B * length / max(whole.total / whole.n, 1)) if len(kept) else length
    impact = idf[term] * tf * (K1 + 1) / (tf + norm[item])
    own = np.bincount(item, impact, minlength=len(kept))
    impact = impact / own[item]
    blocks = -(-max(len(kept), 1) // BLOCK_ITEMS)
    block_max = np.zeros((len(terms), blocks), np.float32)
    np.maximum.at(block_max, (term, item // BLOCK_ITEMS), np.nextafter(impact.astype(np.float32), np.float32(9)))
    question, answer = [], []
    for k in kept:
        w, text = words_by[k], texts[k][1].rstrip()
        last = max(text.rfind(". ", 0, len(text) - 1), text.rfind(".\n", 0, len(text) - 1), text.rfind("? ", 0, len(text) - 1))
        tail = text[last + 1 :].encode() if last >= 0 else b""
        n = len(words_of(np.frombuffer(tail, np.uint8), np.array([0, len(tail)]))[0]) if tail else 0
        n = n if 0 < n < len(w) else max(1, len(w) // 4)
        asked, told = w[: len(w) - n] if len(w) > n else w, w[len(w) - n :]
        if max(len(asked), len(told)) < GRAM:
            asked = told = w  # one or two words on either side say too little apart
        question.append(_part(asked))
        answer.append(_part(told))
    return Index(np.array([texts[k][0] for k in kept], np.int64), terms, np.searchsorted(term, np.arange(len(terms) + 1)), item, impact, block_max, whole.longest if len(kept) else 0, question, answer)


def _grams(words: np.ndarray, n: int) -> np.ndarray:
    return np.unique(shingles(words, np.zeros(len(words), np.int64), n)[0])


def _part(words: np.ndarray) -> tuple[int, np.ndarray]:
    n = min(GRAM, len(words))
    return n, _grams(words, n)


def wand(index: Index, query: np.ndarray, blocks: np.ndarray, threshold: float) -> list[tuple[int, float]]:
    """(item, score) of all items in the given blocks whose score reaches the threshold; query: term numbers, once each.

    Within a block, cursors are ordered by item; the pivot is the first item at which the maxima of the cursors at or
    before it reach the threshold, and items before the pivot are skipped unscored.
    """
    out = []
    for block in blocks:
        low, high = block * BLOCK_ITEMS, (block + 1) * BLOCK_ITEMS
        cursors = []
        for t in query[index.block_max[query, block] > 0].tolist():
            a, b = index.rows[t], index.rows[t + 1]
            at = a + int(np.searchsorted(index.items[a:b], low))
            if at < b and index.items[at] < high:
                cursors.append([at, b, float(index.block_max[t, block])])
        while cursors:
            cursors.sort(key=lambda c: index.items[c[0]])
            bound, pivot = 0.0, None
            for c in cursors:
                bound += c[2]
                if bound >= threshold:
                    pivot = int(index.items[c[0]])
                    break
            if pivot is None:
                break
            score = 0.0
            if index.items[cursors[0][0]] == pivot:
                for c in cursors:
                    if index.items[c[0]] == pivot:
                        score += float(index.impacts[c[0]])
                        c[0] += 1
                if score >= threshold:
                    out.append((pivot, score))
            else:
                for c in cursors:
                    if index.items[c[0]] < pivot:
                        c[0] += int(np.searchsorted(index.items[c[0] : c[1]], pivot))
            cursors = [c for c in cursors if c[0] < c[1] and index.items[c[0]] < high]
    return out


def retrieve(index: Index, words: np.ndarray, doc: np.ndarray, n_docs: int, threshold: float) -> Iterator[tuple[int, int, float, int, int]]:
    """(document, item, score, first word, end word) for every passage and item that reach the threshold.

    Passages are 2w words long and start every w words, w being the longest item's words, so that an item always lies
    within one of them.
    """
    if not index.longest or not len(words):
        return
    at = np.searchsorted(index.terms, words)
    at[at == len(index.terms)] = 0
    hit = index.terms[at] == words
    first = np.searchsorted(doc, np.arange(n_docs + 1))
    place = np.flatnonzero(hit)
    term, owner = at[place], doc[place]
    slot = (place - first[owner]) // index.longest
    slots = -(-np.diff(first) // index.longest)
    base = np.concatenate([[0], np.cumsum(slots)])
    window = base[owner] + slot
    # a word lies in the passage that starts in its own stretch and in the one that starts a stretch before
    earlier = slot > 0
    pairs = np.unique(np.concatenate([window << 32 | term, window[earlier] - 1 << 32 | term[earlier]]))
    window, term = pairs >> 32, (pairs & 0xFFFFFFFF).astype(np.int64)
    edge = np.flatnonzero(np.r_[True, window[1:] != window[:-1]]) if len(window) else np.zeros(0, np.int64)
    stop = np.r_[edge[1:], len(window)]
    # terms that are in no other passage's bound either way are summed in slices, to hold little at a time
    step = max(1, (8 << 20) // (4 * index.block_max.shape[1]))
    low = 0
    while low < len(edge):
        high = max(low + 1, int(np.searchsorted(stop, edge[low] + step, "right")))
        part = term[edge[low] : stop[high - 1]]
        bounds = np.add.reduceat(index.block_max[part], edge[low:high] - edge[low], axis=0)
        bounds += 1e-5
        for k in np.flatnonzero(bounds.max(axis=1) >= threshold):
            query = term[edge[low + k] : stop[low + k]]
            w = int(window[edge[low + k]])
            d = int(np.searchsorted(base, w, "right")) - 1
            a = int(first[d] + (w - base[d]) * index.longest)
            for item, score in wand(index, query, np.flatnonzero(bounds[k] >= threshold), threshold):
                yield d, item, score, a, int(min(a + 2 * index.longest, first[d + 1]))
        low = high


def parts_of(items: DataFrame, item_text: str, item_key: str) -> Iterator[list[tuple[int, str]]]:
    """Lists of at most PART_ITEMS items, read one after the other."""
    listed = items.select(items[item_key].cast("long").alias("i"), items[item_text].cast("string").alias("t")).dropna().distinct().orderBy("i", "t")
    part: list[tuple[int, str]] = []
    for r in listed.toLocalIterator():
        part.append((r.i, r.t))
        if len(part) == PART_ITEMS:
            yield part
            part = []
    yield part


def verified(index: Index, ids: list, data: np.ndarray, offsets: np.ndarray, shares: tuple[float, float, float]) -> dict[tuple[int, int], tuple[float, float, float]]:
    """(document's number, item's number) to the best (score, question overlap, answer overlap) of a chunk's matches."""
    words, doc = words_of(data, offsets)
    best: dict[tuple[int, int], tuple[float, float, float]] = {}
    for d, item, score, a, b in retrieve(index, words, doc, len(ids), shares[0]):
        parts = index.question[item], index.answer[item]
        grams = {n: _grams(words[a:b], n) for n in {n for n, _ in parts}}
        question, answer = (float(np.isin(own, grams[n]).mean()) for n, own in parts)
        if question >= shares[1] and answer >= shares[2]:
            best[d, item] = max(best.get((d, item), (0.0, 0.0, 0.0)), (score, question, answer))
    return best


def matches(docs: DataFrame, items: DataFrame, shares: tuple[float, float, float] = SHARES, text: str = "text", key: str = "doc_id", item_text: str = "text", item_key: str = "item_id") -> DataFrame:
    """One row for each document and item that it holds: doc_id, item_id, score, question_overlap, answer_overlap.

    Every passage of every text queries all items. A pair is a match if the passage's BM25 score reaches the threshold
    (a share of the item's own) and the passage has enough of the question's and of the answer's runs of three words; a
    part of one or two words is one run, and an item whose parts are both so short is compared as a whole. Of several
    passages the best score is kept. Null and empty texts and items match nothing, repeated rows each give their rows,
    and an empty benchmark gives none.
    """
    rows, out = text_column(docs, text, key), None
    whole = corpus(parts_of(items, item_text, item_key))
    for part in parts_of(items, item_text, item_key):
        index = docs.sparkSession.sparkContext.broadcast(build(part, whole))  # PART_ITEMS items at most

        def run(batches: Iterator[pa.RecordBatch], index=index) -> Iterator[pa.RecordBatch]:
            for ids, data, offsets in chunks(batches):
                best = verified(index.value, ids, data, offsets, shares)
                if best:
                    yield pa.RecordBatch.from_arrays([pa.array([ids[d] for d, _ in best], pa.int64()), pa.array([int(index.value.ids[i]) for _, i in best], pa.int64()), *(pa.array([v[k] for v in best.values()], pa.float64()) for k in range(3))], names=["doc_id", "item_id", "score", "question_overlap", "answer_overlap"])

        found = rows.mapInArrow(run, "doc_id long, item_id long, score double, question_overlap double, answer_overlap double")
        out = found if out is None else out.unionByName(found)
    return out


def clean(docs: DataFrame, items: DataFrame, shares: tuple[float, float, float] = SHARES, text: str = "text", item_text: str = "text", item_key: str = "item_id") -> DataFrame:
    """docs without the documents that hold an item. Each row is judged where it lies; all columns stay."""
    whole = corpus(parts_of(items, item_text, item_key))
    for part in parts_of(items, item_text, item_key):
        index = docs.sparkSession.sparkContext.broadcast(build(part, whole))

        def keep(ids: list, data: np.ndarray, offsets: np.ndarray, index=index) -> np.ndarray:
            out = np.ones(len(ids), bool)
            out[[d for d, _ in verified(index.value, ids, data, offsets, shares)]] = False
            return out

        docs = kept_rows(docs, text, keep)
    return docs
