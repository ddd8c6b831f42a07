"""Similarity join on sets of word shingles by prefixes of token combinations, and the components of its links.

A set of n tokens (shingles) that links with another of 0.8 or more keeps ceil(0.8 n) of its tokens in it, so it may
lose t = n - ceil(0.8 n). Texts of one set are joined as one before all this. Then, in stages whose results are files:

1. Tokens meet by hash range and learn in how many sets they occur. A token of one set alone is lost to every partner;
   sets with more than t of those have no partner and go no further. On ordinary text that leaves the near copies.
2. The tokens of a set that is left are ordered, rare ones first. Its prefix is extended until one signature is kept
   whichever of its tokens are lost: each rare token is a signature by itself; frequent tokens fall into hashed classes of
   a few tokens each, and every pair within a class is one. Linked sets share a signature.
3. Sets that agree in a signature drawn for each set form a cell. Within a cell, a few heads in turn are verified against
   all others, which links a large group of near copies by stars instead of by its pairs.
4. What then lies apart although it shares a signature is verified exactly: the sets outside a signature's largest
   component go to the cell of that component, together with the sets that they share a signature with. Each is looked
   up among their signatures there, verified against those of other components, and one link for each component goes out.

Cells are cut into slices of bounded size, so no task holds an unbounded group, and no row stands for a pair that was
merely looked at.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from joinery.llm.common import U64, as_struct, chunks, from_planes, from_struct, lowered, mix, pieces, place, release, routed, settled, shingles, text_column, to_planes, word_bounds, workspace

#: Tokens in more than FREQUENT sets are frequent.
FREQUENT = 8
PER_CLASS = 8
#: Signatures drawn for each set in step 3, and heads verified in a slice of a cell.
DRAWS, HEADS = 3, 32
#: Numbers gathered before they are sent on; tokens that a hash range, and a slice of a cell, hold on average at most.
FLUSH, RANGE_TOKENS, SLICE_TOKENS = 1 << 19, 1 << 22, 1 << 22
#: A token's count is not told apart beyond this, and its postings are answered as they come.
COUNT_LIMIT = (1 << 16) - 1
#: Bytes that a token is sent in, besides the bits that name its range.
TOKEN_BYTES = 6


def token_sets(batches: Iterator[pa.RecordBatch], n: int = 5) -> Iterator[tuple[int | None, np.ndarray]]:
    """(doc id, sorted distinct shingle hashes) of every row."""
    for ids, data, offsets in chunks(batches):
        low = lowered(data)
        starts, ends, doc = word_bounds(low, offsets)
        prints, owner = shingles(pieces(low, starts, ends), doc, n)
        if len(owner) and (np.diff(owner) < 0).any():
            order = np.argsort(owner, kind="stable")
            prints, owner = prints[order], owner[order]
        edge = np.searchsorted(owner, np.arange(len(ids) + 1)).tolist()
        for d, a, b in zip(ids, edge[:-1], edge[1:], strict=True):
            yield d, np.unique(prints[a:b])


def set_name(tokens: np.ndarray) -> int:
    """A set's name: 64 bits of a digest of its tokens."""
    return int.from_bytes(hashlib.blake2b(tokens.tobytes(), digest_size=8).digest(), "little", signed=True)


def _loss(n):
    """How many of n tokens a set may lose to a partner."""
    return n - -(-80 * n // 100)


def _linked(both, n, m):
    return 100 * both >= 80 * (n + m - both)


def _sizes(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        numbers = pa.array(np.arange(batch.num_rows))
        found = [(len(s), set_name(s) if len(s) else None) for _, s in token_sets(iter([pa.RecordBatch.from_arrays([numbers, batch.column("text")], names=["doc_id", "text"])]))]
        size, name = zip(*found, strict=True) if found else ((), ())
        yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("tie"), pa.array(size, pa.int64()), pa.array(name, pa.int64())], names=["doc_id", "tie", "n_shingles", "name"])


# ---------------------------------------------------------------- step 1: shared tokens


class Runs:
    """Numbers of several sets, to be sent to the partitions that their leading bits (or their set's) name."""

    def __init__(self) -> None:
        self.names: list = []
        self.sizes: list = []
        self.held: list[np.ndarray] = []
        self.total = 0

    def add(self, name: int, size: int, tokens: np.ndarray) -> bool:
        self.names.append(name)
        self.sizes.append(size)
        self.held.append(tokens)
        self.total += len(tokens)
        return self.total >= FLUSH

    def flush(self, bits: int) -> Iterator[pa.RecordBatch]:
        """One row a range: its tokens, set after set, with the sets' names, sizes and numbers of tokens there."""
        if not self.total:
            return
        names, sizes = np.array(self.names, "<i8"), np.array(self.sizes, "<u4")
        doc = np.repeat(np.arange(len(names)), [len(h) for h in self.held])
        tokens = np.concatenate(self.held)
        self.__init__()
        part = (tokens >> U64(64 - bits)).astype(np.uint16 if bits <= 16 else np.int64)
        order = np.argsort(part, kind="stable")
        part, doc, tokens = part[order], doc[order], tokens[order] << U64(bits) >> U64(64 - 8 * TOKEN_BYTES)
        first = np.flatnonzero(np.r_[True, (part[1:] != part[:-1]) | (doc[1:] != doc[:-1])])
        count, doc, part = np.diff(np.r_[first, len(part)]).astype("<u4"), doc[first], part[first]
        opens = np.flatnonzero(np.r_[True, part[1:] != part[:-1]])
        low, high, at = opens.tolist(), [*opens[1:].tolist(), len(part)], [*first.tolist(), len(tokens)]
        columns = [part[opens].astype(np.int32)]
        columns += [[to_planes(x[doc[a:b]]) for a, b in zip(low, high, strict=True)] for x in (names, sizes)]
        columns += [[to_planes(count[a:b]) for a, b in zip(low, high, strict=True)], [to_planes(tokens[at[a] : at[b]], TOKEN_BYTES) for a, b in zip(low, high, strict=True)]]
        yield pa.RecordBatch.from_arrays([pa.array(columns[0], pa.int32()), *(pa.array(c, pa.binary()) for c in columns[1:])], names=["part", "names", "sizes", "counts", "tokens"])


_RUNS = "part int, names binary, sizes binary, counts binary, tokens binary"


def _sent(bits: int):
    """Sends the tokens of every set; sets that a task meets again soon are sent once."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        runs, seen = Runs(), set()
        for _, s in token_sets(batches):
            if len(s) < 4 or (name := set_name(s)) in seen:
                continue  # sets of less than four tokens link with their equals alone
            seen.add(name)
            if runs.add(name, len(s), s):
                yield from runs.flush(bits)
                seen.clear()
        yield from runs.flush(bits)

    return run


def _shared(bits: int):
    """Tells each set which of its tokens in this range other sets hold, and how many do.

    Tokens of more than COUNT_LIMIT sets are answered as soon as they are known and not held, so a token that a third of all
    sets hold takes no more memory than another.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known: dict[int, int] = {}
        names: list[int] = []
        sizes: list[int] = []
        hot = np.zeros(0, "<u8")
        held: list[tuple[np.ndarray, np.ndarray]] = []
        size, limit, part = 0, 2 * RANGE_TOKENS, 0
        for batch in batches:
            for row in zip(*(batch.column(c).to_pylist() for c in ("part", "names", "sizes", "counts", "tokens")), strict=True):
                part = row[0]
                own, n, count = from_planes(row[1], "<i8").tolist(), from_planes(row[2], "<u4").tolist(), from_planes(row[3], "<u4")
                fresh, number = np.zeros(len(own), bool), np.zeros(len(own), np.int32)
                for k, name in enumerate(own):
                    if name not in known:
                        known[name] = len(names)
                        fresh[k], number[k] = True, len(names)
                        names.append(name)
                        sizes.append(n[k])
                kept = np.repeat(fresh, count)
                held.append((from_planes(row[4], "<u8", TOKEN_BYTES)[kept], np.repeat(number, count)[kept]))
                size += len(held[-1][0])
                if size > limit:
                    tokens, doc, df = _counted(held, hot)
                    hot = np.union1d(hot, tokens[df >= COUNT_LIMIT])
                    often = np.isin(tokens, hot)
                    yield from _answers(bits, part, names, sizes, tokens[often], doc[often], np.full(int(often.sum()), COUNT_LIMIT, "<u2"))
                    held = [(tokens[~often], doc[~often])]
                    size = len(held[0][0])
                    limit = max(limit, 2 * size)
        if held:
            tokens, doc, df = _counted(held, hot)
            shared = df > 1
            yield from _answers(bits, part, names, sizes, tokens[shared], doc[shared], df[shared].astype("<u2"))

    return run


def _counted(held: list[tuple[np.ndarray, np.ndarray]], hot: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    tokens, doc = (np.concatenate(c) for c in zip(*held, strict=True))
    held.clear()
    order = np.argsort(tokens, kind="stable")
    tokens, doc = tokens[order], doc[order]
    first = np.flatnonzero(np.r_[True, tokens[1:] != tokens[:-1]]) if len(tokens) else np.zeros(0, np.int64)
    df = np.diff(np.r_[first, len(tokens)])
    df[np.isin(tokens[first], hot)] = COUNT_LIMIT
    return tokens, doc, np.repeat(np.minimum(df, COUNT_LIMIT), np.diff(np.r_[first, len(tokens)]))


def _answers(bits: int, part: int, names: list[int], sizes: list[int], tokens: np.ndarray, doc: np.ndarray, df: np.ndarray) -> Iterator[pa.RecordBatch]:
    """Rows for the partitions that own the sets' names, in slices of bounded size."""
    if not len(tokens):
        return
    order = np.argsort(doc, kind="stable")
    tokens, doc, df = tokens[order], doc[order], df[order]
    first = np.flatnonzero(np.r_[True, doc[1:] != doc[:-1]])
    count, doc = np.diff(np.r_[first, len(doc)]).astype("<u4"), doc[first]
    name = np.array([names[d] for d in doc.tolist()], "<i8")
    size = np.array([sizes[d] for d in doc.tolist()], "<u4")
    to = (name.view("<u8") >> U64(64 - bits)).astype(np.int64)
    order = np.argsort(to, kind="stable")
    edge = np.searchsorted(to[order], np.arange((1 << bits) + 1))
    out: list[list] = [[] for _ in range(7)]
    held = 0
    for p in np.flatnonzero(np.diff(edge)).tolist():
        own = order[edge[p] : edge[p + 1]]
        at = _ranges(first[own], count[own])
        for c, v in zip(out, (p, part, to_planes(name[own]), to_planes(size[own]), to_planes(count[own]), to_planes(tokens[at], TOKEN_BYTES), to_planes(df[at])), strict=True):
            c.append(v)
        held += len(at)
        if held >= FLUSH:
            yield _batch(out)
            out, held = [[] for _ in range(7)], 0
    if out[0]:
        yield _batch(out)


def _batch(columns: list[list]) -> pa.RecordBatch:
    kinds = (pa.int32(), pa.int32(), *[pa.binary()] * 5)
    return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(columns, kinds, strict=True)], names=["part", "source", "names", "sizes", "counts", "tokens", "df"])


_ANSWERS = "part int, source int, names binary, sizes binary, counts binary, tokens binary, df binary"


def _ranges(first: np.ndarray, count: np.ndarray) -> np.ndarray:
    """All numbers first .. first + count - 1, run after run."""
    ends = np.cumsum(count.astype(np.int64))
    total = int(ends[-1]) if len(ends) else 0
    return np.arange(total) + np.repeat(first - (ends - count), count)


def _left(bits: int):
    """The sets that may have a partner, with their shared tokens in order: rarer ones first, then by hash."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple[np.ndarray, ...]] = []
        for batch in batches:
            for source, names, sizes, counts, tokens, df in zip(*(batch.column(c).to_pylist() for c in ("source", "names", "sizes", "counts", "tokens", "df")), strict=True):
                token = from_planes(tokens, "<u8", TOKEN_BYTES) << U64(64 - 8 * TOKEN_BYTES) >> U64(bits) | U64(source) << U64(64 - bits)
                held.append((from_planes(names, "<i8"), from_planes(sizes, "<u4"), from_planes(counts, "<u4"), token, from_planes(df, "<u2")))
        if not held:
            return
        name, size, count, token, df = (np.concatenate(c) for c in zip(*held, strict=True))
        held.clear()
        # a set that may have a partner holds enough shared tokens over all ranges
        every, number = np.unique(name, return_inverse=True)
        whole = np.zeros(len(every), np.int64)
        whole[number] = size
        enough = np.bincount(number, count, len(every)) >= whole - _loss(whole)
        own = np.flatnonzero(enough[number])
        at = _ranges((np.cumsum(count.astype(np.int64)) - count)[own], count[own])
        number, token, df = np.repeat(number[own], count[own]), token[at], df[at]
        order = np.lexsort((token, df, number))
        number, token, df = number[order], token[order], df[order]
        edge = np.searchsorted(number, np.arange(len(every) + 1)).tolist()
        out: list[tuple] = []
        total = 0
        for k in np.flatnonzero(enough).tolist():
            a, b = edge[k], edge[k + 1]
            out.append((int(every[k]), int(whole[k]), token[a:b].tobytes(), int(np.searchsorted(df[a:b], FREQUENT, "right"))))
            total += b - a
            if total >= FLUSH:
                yield _sets(out)
                out, total = [], 0
        if out:
            yield _sets(out)

    return run


_SETS = "name long, size int, tokens binary, rare int"


def _sets(rows: list[tuple]) -> pa.RecordBatch:
    kinds = (pa.int64(), pa.int32(), pa.binary(), pa.int32())
    return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows, strict=True), kinds, strict=True)], names=["name", "size", "tokens", "rare"])


# ---------------------------------------------------------------- step 2: signatures


def signatures(tokens: np.ndarray, rare: int, size: int) -> np.ndarray:
    """Signatures of a set's prefix (even: rare tokens, odd: pairs of frequent ones).

    tokens: those of its `size` tokens that other sets hold, in order; the first `rare` of them are rare. The others are lost
    to any partner, which leaves fewer that may be lost among these.
    """
    loss = _loss(size) - (size - len(tokens))
    if rare > loss:
        return np.unique(mix(tokens[: loss + 1]) & ~U64(1))
    common = tokens[rare:]
    out = [mix(tokens[:rare]) & ~U64(1)]
    # partners of up to 5/4 of this size use the classes of either band
    for band in {size.bit_length(), (5 * size // 4).bit_length()}:
        classes = max(1, (1 << band - 1) // PER_CLASS)
        kind = (mix(common ^ U64(0xA0761D6478BD642F)) % U64(classes)).astype(np.int64)
        # a token adds one survivor unless it is the first of its class
        order = np.argsort(kind, kind="stable")
        opens = np.ones(len(common), bool)
        opens[order[1:]] = kind[order[1:]] != kind[order[:-1]]
        survivors = rare + np.cumsum(~opens)
        stop = int(np.searchsorted(survivors, loss + 1)) + 1
        picked, kind = common[:stop], kind[:stop]
        order = np.argsort(kind, kind="stable")
        picked, kind = picked[order], kind[order]
        salt = mix(np.array([band], U64))
        for gap in range(1, len(picked)):
            same = kind[gap:] == kind[:-gap]
            if not same.any():
                break
            out.append(mix(mix(picked[:-gap][same] + salt) * U64(0x9FB21C651E98DF25) + picked[gap:][same]) | U64(1))
    return np.unique(np.concatenate(out))


def _signed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    def batch() -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([pa.array(np.concatenate(found).view("<i8")), pa.array(np.repeat(np.array(names, "<i8"), [len(f) for f in found])), pa.array(np.repeat(np.array(sizes, "<i4"), [len(f) for f in found]))], names=["signature", "name", "size"])

    found, names, sizes, total = [], [], [], 0
    for name, size, tokens, rare in _rows(batches):
        found.append(signatures(tokens, rare, size))
        names.append(name)
        sizes.append(size)
        total += len(found[-1])
        if total >= 50_000:
            yield batch()
            found, names, sizes, total = [], [], [], 0
    if found:
        yield batch()


def _rows(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[int, int, np.ndarray, int]]:
    for batch in batches:
        for name, size, tokens, rare in zip(*(batch.column(c).to_pylist() for c in ("name", "size", "tokens", "rare")), strict=True):
            yield name, size, np.frombuffer(tokens, "<u8"), rare


# ---------------------------------------------------------------- steps 3 and 4: cells


def _grouped(batches: Iterator[pa.RecordBatch], by: tuple[str, ...], columns: tuple[str, ...]) -> Iterator[list[list]]:
    """The columns' values of each group of rows with equal `by`; rows come sorted by it."""
    last, held = None, None
    for batch in batches:
        keys = zip(*(batch.column(c).to_pylist() for c in by), strict=True)
        for key, *row in zip(keys, *(batch.column(c).to_pylist() for c in columns), strict=True):
            if key != last:
                if held:
                    yield held
                last, held = key, [[] for _ in columns]
            for c, v in zip(held, row, strict=True):
                c.append(v)
    if held:
        yield held


class Slice:
    """Sets whose overlap with one set is counted at a time, over small numbers in place of tokens."""

    def __init__(self, tokens: list[bytes]) -> None:
        raw = np.frombuffer(b"".join(tokens), "<u8")
        self.first = np.cumsum([0, *(len(t) // 8 for t in tokens)])
        self.words, self.at = np.unique(raw, return_inverse=True)
        self.flag = np.zeros(len(self.words) + 1, bool)

    def overlaps(self, tokens: np.ndarray, among: np.ndarray | None = None) -> np.ndarray:
        """How many of the tokens each set holds, of all sets or of those among them."""
        at = np.searchsorted(self.words, tokens)
        at = at[self.words[np.minimum(at, len(self.words) - 1)] == tokens]
        self.flag[at] = True
        if among is None:
            held, first = self.at, self.first[:-1]
        else:
            count = self.first[among + 1] - self.first[among]
            held, first = self.at[_ranges(self.first[among], count)], np.cumsum(count) - count
        out = np.add.reduceat(self.flag[held], first, dtype=np.int64)
        self.flag[at] = False
        return out

    def tokens(self, k: int) -> np.ndarray:
        return self.words[self.at[self.first[k] : self.first[k + 1]]]


def _edges(found: list[tuple[int, int]]) -> pa.RecordBatch:
    a, b = zip(*found, strict=True) if found else ((), ())
    return pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64())], names=["a", "b"])


def _stars(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Links of a few heads with all sets of their slice; each head in turn is a set that no head has linked so far."""
    out: list[tuple[int, int]] = []
    for names, sizes, tokens in _grouped(batches, ("cell", "slice"), ("name", "size", "tokens")):
        if len(names) < 2:
            continue
        here, size, alone = Slice(tokens), np.array(sizes), np.ones(len(names), bool)
        for _ in range(HEADS):
            head = int(np.argmax(alone))
            if not alone[head]:
                break
            ok = _linked(here.overlaps(here.tokens(head)), size, sizes[head])
            alone[ok] = alone[head] = False
            out += [(names[head], names[k]) for k in np.flatnonzero(ok).tolist() if k != head]
        if len(out) >= 10_000:
            yield _edges(out)
            out = []
    yield _edges(out)


def _apart(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """One link for each two components of a block that links join, of all pairs of an asker and a set that share a signature."""
    out: list[tuple[int, int]] = []
    for asks, names, sizes, tokens, components, signed in _grouped(batches, ("cell", "slice", "block"), ("asks", "name", "size", "tokens", "component", "signatures")):
        asks = np.array(asks)
        held, askers = np.flatnonzero(~asks), np.flatnonzero(asks)
        if not len(held) or not len(askers):
            continue
        here, size = Slice([tokens[k] for k in held]), np.array(sizes)[held]
        posted = np.concatenate([np.array(signed[k], "<i8") for k in held])
        owner = np.repeat(np.arange(len(held)), [len(signed[k]) for k in held])
        order = np.argsort(posted, kind="stable")
        posted, owner = posted[order], owner[order]
        distinct, label = np.unique(np.array(components, "<i8"), return_inverse=True)
        own, root = label[held], np.arange(len(distinct))
        for k in askers.tolist():
            want = np.array(signed[k], "<i8")
            low = np.searchsorted(posted, want)
            among = np.unique(owner[_ranges(low, np.searchsorted(posted, want, "right") - low)])
            among = among[(root[own[among]] != root[label[k]]) & (5 * np.minimum(size[among], sizes[k]) >= 4 * np.maximum(size[among], sizes[k]))]
            if not len(among):
                continue
            ok = among[_linked(here.overlaps(np.frombuffer(tokens[k], "<u8"), among), size[among], sizes[k])]
            for x in ok.tolist():
                if root[own[x]] != root[label[k]]:
                    out.append((names[k], names[held[x]]))
                    root[root == root[own[x]]] = root[label[k]]
        if len(out) >= 10_000:
            yield _edges(out)
            out = []
    yield _edges(out)


def components(edges: DataFrame, folder: str) -> DataFrame:
    """(node, component): the smallest node reachable over edges (a, b), by alternating large and small stars.

    Only minima by node move, so a node with any number of edges is pre-aggregated where its edges lie. Each round
    is written to the shared folder; the driver sees a count and a sum.
    """
    edges = settled(edges.where("a <> b").select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).distinct(), f"{folder}/edges-0")
    mark, k = None, 0
    while True:
        k += 1
        both = edges.unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
        low = both.groupBy("u").agg(F.least(F.min("v"), F.first("u")).alias("m"))
        large = both.where("v > u").join(low, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).unionByName(low.where("m < u").select("u", F.col("m").alias("v"))).where("u <> v").distinct()
        low = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(low, "u").where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v")).unionByName(low.select("u", F.col("m").alias("v"))).distinct()
        edges = settled(small, f"{folder}/edges-{k}")
        now = edges.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        if now == mark:
            return edges.select(F.col("u").alias("node"), F.col("v").alias("component"))
        mark = now


def joined(spark: SparkSession, rows: DataFrame, total: int, folder: str) -> DataFrame:
    """(node, component) over the names of sets that link with another; rows: (doc_id, text) with `total` tokens in their sets."""
    bits = max(3, (total // RANGE_TOKENS).bit_length())
    n = 1 << bits
    counted = routed(rows.mapInArrow(_sent(bits), _RUNS), n).mapInArrow(_shared(bits), _ANSWERS)
    sets = settled(routed(counted, n).mapInArrow(_left(bits), _SETS), f"{folder}/sets")
    release(spark)
    signed = settled(sets.mapInArrow(_signed, "signature long, name long, size int"), f"{folder}/signed")
    several = signed.groupBy("signature").agg(F.count("*").alias("n")).where("n > 1")
    postings = settled(signed.join(several, "signature"), f"{folder}/postings")

    # step 3: each set draws its widest signature and, by hash, others
    drawn = postings.groupBy("name", "size").agg(
        F.max(F.struct("n", "signature"))["signature"].alias("d0"),
        *(F.min(F.struct(F.when(F.col("n") > FREQUENT, 0).otherwise(1) if k % 2 else F.lit(0), F.xxhash64(F.lit(k), "signature").alias("h"), "signature"))["signature"].alias(f"d{k}") for k in range(1, DRAWS)),
    )
    drawn = drawn.select("name", "size", F.posexplode(F.array(*(f"d{k}" for k in range(DRAWS))))).select("name", "size", F.xxhash64("pos", "col").alias("cell"))
    slices = drawn.groupBy("cell").agg(F.count("*").alias("n"), F.sum("size").alias("total")).where("n > 1").select("cell", F.ceil(F.col("total") / SLICE_TOKENS).alias("slices"))
    placed = drawn.join(slices, "cell").select("cell", F.pmod(F.xxhash64("cell", "name"), "slices").alias("slice"), "name")
    stars = _dealt(placed.join(sets, "name"), "cell", "slice").mapInArrow(_stars, "a long, b long")
    found = components(stars, f"{folder}/stars")

    # step 4: all pairs that share a signature and still lie apart
    placed = postings.join(found, postings["name"] == found["node"], "left").select("signature", "name", "size", F.coalesce("component", "name").alias("component"))
    main = placed.groupBy("signature", "component").count().groupBy("signature").agg(F.max_by("component", F.struct("count", "component")).alias("cell"), F.count("*").alias("n")).where("n > 1").select("signature", "cell")
    met = placed.join(main, "signature").groupBy("cell", "name", "size", "component").agg(F.sort_array(F.collect_list("signature")).alias("signatures"))  # those of one set's prefix at most
    met = settled(met.withColumn("asks", F.col("component") != F.col("cell")), f"{folder}/met")
    cut = met.groupBy("cell").agg(F.ceil(F.sum("size") / SLICE_TOKENS).alias("slices"), F.ceil(F.sum(F.when(F.col("asks"), F.col("size"))) / SLICE_TOKENS).alias("blocks"))
    met = met.join(cut, "cell").join(sets.select("name", "tokens"), "name")
    numbers = lambda n: F.explode(F.sequence(F.lit(0).cast("long"), F.col(n) - 1))
    facts = ["cell", "name", "size", "component", "tokens", "signatures"]
    held = met.select(*facts, F.lit(False).alias("asks"), F.pmod(F.xxhash64("name"), "slices").alias("slice"), numbers("blocks").alias("block"))
    asking = met.where("asks").select(*facts, F.lit(True).alias("asks"), numbers("slices").alias("slice"), F.pmod(F.xxhash64("name"), "blocks").alias("block"))
    both = held.unionByName(asking)
    more = settled(_dealt(both, "cell", "slice", "block").mapInArrow(_apart, "a long, b long"), f"{folder}/more")
    release(spark)
    if more.isEmpty():
        return found
    inside = found.select(F.col("node").alias("a"), F.col("component").alias("b"))
    return components(inside.unionByName(more), f"{folder}/all")


def _dealt(rows: DataFrame, *keys: str) -> DataFrame:
    return rows.repartition(*keys).sortWithinPartitions(*keys)


def _found(docs: DataFrame, text: str, key: str) -> tuple[DataFrame, DataFrame]:
    """(doc_id, tie, n_shingles, name) of every row, and (name, group, component_id) of every set with tokens.

    A row's tie is a hash of its text, a group the name of its smallest set.
    """
    spark, folder = docs.sparkSession, workspace(docs.sparkSession, "jaccard")
    rows = text_column(docs, text, key)
    made = rows.withColumn("tie", F.xxhash64("text")).mapInArrow(_sizes, "doc_id long, tie long, n_shingles long, name long")
    sizes = settled(made, f"{folder}/sizes")
    classes = settled(sizes.where("n_shingles > 0").groupBy("name").agg(F.min("doc_id").alias("least"), F.first("n_shingles").alias("n")), f"{folder}/classes")
    total = classes.agg(F.sum("n")).first()[0] or 0
    found = joined(spark, rows, total, folder)
    grouped = classes.join(found, classes["name"] == found["node"], "left").select("name", "least", F.coalesce("component", "name").alias("group"))
    least = grouped.groupBy("group").agg(F.min("least").alias("component_id"))
    return sizes, grouped.join(least, "group").select("name", "group", "component_id")


def linked(docs: DataFrame, text: str = "text", key: str = "doc_id") -> DataFrame:
    """Per row: doc_id, n_shingles, component_id.

    A document's set is its distinct 5-word shingles, lower-cased in A-Z; fewer words make one shingle; without words
    or text it is empty and linked with nothing. Documents link at a Jaccard similarity of 0.8 or more; component_id
    is the smallest id that links reach. Rows with a null id take part through their text: links may lead through them,
    and such a row gets the component of those it reaches, or null if all of them lack an id. Rows are documents of their
    own even where they share an id. Repeated rows each give a row.

    Shingles are compared by the leading 51 or more bits of 64-bit hashes, sets by 64-bit digests.
    """
    sizes, groups = _found(docs, text, key)
    full = sizes.where("n_shingles > 0").join(groups, "name").select("doc_id", "n_shingles", "component_id")
    return full.unionByName(sizes.where("n_shingles = 0").select("doc_id", "n_shingles", F.col("doc_id").alias("component_id")))


def one_of_each(docs: DataFrame, text: str = "text", key: str = "doc_id") -> DataFrame:
    """docs with one row of each group of linked texts, that of its smallest id; rows with a null id and empty texts all stay.

    Rows of one id with different texts are different documents. Of repeated rows (one id, one text) one stays.
    """
    sizes, groups = _found(docs, text, key)
    sizes = sizes.where("doc_id IS NOT NULL").select("doc_id", "n_shingles", "name", F.struct("doc_id", "tie").alias("row"))
    full = sizes.where("n_shingles > 0").join(groups, "name").groupBy("group").agg(F.min("row").alias("row")).select("row")
    stay = full.unionByName(sizes.where("n_shingles = 0").select("row").distinct()).select(F.col("row.doc_id").alias("_id"), F.col("row.tie").alias("_tie"))
    rows, own = as_struct(docs, text)
    # a text is told apart by its hash, as in the table of sizes
    rows = rows.select("_row", F.col(f"_row.{place(docs, key)}").cast("long").alias("_id"), F.xxhash64(F.coalesce(F.col(f"_row._{own}"), F.lit(""))).alias("_tie"))
    kept = rows.join(stay, ["_id", "_tie"], "left_semi").dropDuplicates(["_id", "_tie"])
    return from_struct(kept.select("_row").unionByName(rows.where("_id IS NULL").select("_row")), docs.columns)
