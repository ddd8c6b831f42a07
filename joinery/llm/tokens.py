"""Token ids by whole-chunk caching, and two outputs of them: bit-packed shards and best-fit packed sequences.

Invented or natural words repeat, so each distinct chunk of text is encoded once per worker by the tokenizers library
and its ids are reused. Chunks end only where every pre-tokenizer in use ends a piece as well; texts for which that is
not certain (control separators, spelled-out special tokens) are encoded whole.
"""

from __future__ import annotations

import re
import struct
import zlib
from array import array
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark import TaskContext
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from joinery.llm.common import chunks, open_fs, partitions, settled, text_column, workspace, write_file

CACHE_ENTRIES = 320_000
#: Bytes of texts whose distinct chunks are looked up together; a longer text comes alone.
ENCODE_BYTES = 1 << 22
#: By tokenizer file; a worker that is used again keeps what it has learnt.
_CACHES: dict[str, "ChunkCache"] = {}
#: A chunk of letters that are their own normal form, then ASCII marks (no apostrophe): every pre-tokenizer here makes
#: the two runs pieces of their own, so the model alone can encode them.
_PLAIN = re.compile("( ?[A-Za-zÀ-ÖØ-öø-ÿ]+)([!-&(-/:-@\\[-`{-~]*)")
#: Words with single newlines between them, each of which is a piece of its own.
_LINES = re.compile(r"\S+(\n\S+)+")
_LETTERS = frozenset("abcdefghijklmnopqrstuvwxyzABCDEFGHIJKLMNOPQRSTUVWXYZ" + "".join(chr(c) for c in range(0xC0, 0x100) if c not in (0xD7, 0xF7)))
_MARKS = ".,;:!?"
_LAST_LETTER = "[A-Za-zÀ-ÖØ-öø-ÿ]$"
#: What this language and the tokenizers do not both take for white space.
_UNSURE = re.compile("[\x1c-\x1f\x85]")
#: White space that is not one space or one newline between two words: cut by expression then.
_UNEVEN = re.compile(r"[^\S \n]")
_SPACED = re.compile(r" ?\S+|\s+(?!\S)|\s+")


def _byte_level() -> dict[int, str]:
    """Byte to the character that byte-level vocabularies write it as: itself if it is visible, else the next from 256 on."""
    shown = [*range(33, 127), *range(161, 173), *range(174, 256)]
    hidden = [b for b in range(256) if b not in shown]
    return {b: chr(b) for b in shown} | {b: chr(256 + k) for k, b in enumerate(hidden)}


_BYTE_LEVEL = _byte_level()


def _plain_letters(tokenizer) -> bool:
    """Whether the tokenizer treats probes of plain letters and marks as two runs given to the model."""
    try:
        for probe in ("Abc", "abÉÿ,", "zß.)"):
            text = tokenizer.normalizer.normalize_str(probe) if tokenizer.normalizer else probe
            runs = [r for r in _PLAIN.fullmatch(text).groups() if r]
            mapped = [r.encode().decode("latin-1").translate(_BYTE_LEVEL) for r in runs]
            if [p for p, _ in tokenizer.pre_tokenizer.pre_tokenize_str(text)] != mapped:
                return False
            if [t.id for m in mapped for t in tokenizer.model.tokenize(m)] != tokenizer.encode(probe, add_special_tokens=False).ids:
                return False
        return True
    except Exception:  # another kind of model
        return False


class ChunkCache(dict):
    """Chunk of text to its ids as little-endian unsigned 32-bit bytes; when full, it keeps what is used again."""

    @staticmethod
    def of(path: str) -> ChunkCache:
        return _CACHES.get(path) or _CACHES.setdefault(path, ChunkCache(path))

    def __init__(self, path: str, before: str = "", tokenizer=None) -> None:
        super().__init__()
        from tokenizers import Tokenizer

        self.path, self.before, self.spaced, self.marks = path, before, None, self
        self.older: dict[str, bytes] = {}
        self.tokenizer = tokenizer or Tokenizer.from_file(path)
        self.model, self.plain = self.tokenizer.model, _plain_letters(self.tokenizer)
        pre = self.tokenizer.pre_tokenizer
        self.lowers = self.tokenizer.normalizer is not None and self.tokenizer.normalizer.normalize_str("É") == "é"
        # a leading space belongs to the next piece unless the pre-tokenizer drops white space
        self.keeps_space = any(" " in s or "Ġ" in s for s, _ in pre.pre_tokenize_str("a b"))

    def __missing__(self, chunk: str) -> bytes:
        if "\n" in chunk and self.keeps_space and _LINES.fullmatch(chunk):
            first, *rest = chunk.split("\n")
            line = self.marks["\n"]
            return self[first] + b"".join(line + self.marks[r] for r in rest)
        core = chunk.rstrip(_MARKS)
        if len(core) < len(chunk) and core and self.plain and core[-1] in _LETTERS:
            # a letter and a mark never share a piece, so both parts are looked up
            return self[core] + self.marks[chunk[len(core) :]]
        if len(self) >= CACHE_ENTRIES:
            self.older = dict(self)
            self.clear()
        ids = self.older.get(chunk)
        if ids is None:
            ids = self._encoded(self.before, chunk)
        self[chunk] = ids
        return ids

    def _encoded(self, before: str, chunk: str) -> bytes:
        if self.plain and chunk.isascii() and chunk.isalpha():
            run = chunk.lower() if self.lowers else chunk
            return array("I", [t.id for t in self.model.tokenize("Ġ" + run if before else run)]).tobytes()
        whole = before + chunk
        runs = self.plain and _PLAIN.fullmatch(whole)
        if not runs:
            return np.array(self.tokenizer.encode(whole, add_special_tokens=False).ids, "<u4").tobytes()
        out = array("I")
        for run in runs.groups():
            if run:
                run = run.lower() if self.lowers else run
                out.extend([t.id for t in self.model.tokenize(run.encode().decode("latin-1").translate(_BYTE_LEVEL))])
        return out.tobytes()

    def encode(self, text: str) -> bytes:
        """The ids of a whole text, the same as the tokenizer's own."""
        if not self.keeps_space:
            return b"".join(map(self.__getitem__, text.replace("\n", " ").split(" ")))
        uneven = _UNEVEN.search(text)
        if "<|" in text or uneven and _UNSURE.search(text):
            return np.array(self.tokenizer.encode(text, add_special_tokens=False).ids, "<u4").tobytes()
        if uneven or _unevenly_spaced(text):
            return b"".join(map(self.__getitem__, _SPACED.findall(text)))
        parts = text.split(" ")
        return self[parts[0]] + b"".join(map(self.after_space().__getitem__, parts[1:]))

    def after_space(self) -> ChunkCache:
        """The cache of chunks that a space comes before."""
        if self.spaced is None:
            self.spaced = ChunkCache(self.path, " ", self.tokenizer)
            self.spaced.marks = self
        return self.spaced

    def encode_all(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """(ids of all texts in turn, where each text's begin), as encode() gives them; a chunk is looked up once however often it occurs."""
        first, cache = None, self
        if self.keeps_space:
            listed, cache = texts.to_pylist(), self.after_space()
            alone = {k: self.encode(t) for k, t in enumerate(listed) if "<|" in t or _unevenly_spaced(t) or _UNEVEN.search(t)}
            if alone:
                texts = pa.array(["" if k in alone else t for k, t in enumerate(listed)], texts.type)
            first = [alone[k] if k in alone else self[t.split(" ", 1)[0]] for k, t in enumerate(listed)]
        else:
            texts = pc.replace_substring(texts, "\n", " ")
            if self.lowers and not pc.any(pc.match_substring(texts, "<|")).as_py():
                texts = pc.ascii_lower(texts)
        words = pc.split_pattern(texts, " ")
        opens = np.concatenate([[0], np.cumsum(pc.list_value_length(words).to_numpy(zero_copy_only=False))]).astype(np.int64)
        coded = words.flatten().dictionary_encode()
        found, parts = cache._looked_up(coded.dictionary)
        at = coded.indices.to_numpy(zero_copy_only=False)
        ids, ends = _taken(found, parts.ravel())
        found, ends = [ids], ends[::2]
        if first is not None:
            at = at.copy()
            at[opens[:-1]] = np.arange(len(parts), len(parts) + len(first))
            found, ends = [ids, np.frombuffer(b"".join(first), "<u4")], np.concatenate([ends, ends[-1] + np.cumsum([len(f) // 4 for f in first], dtype=np.int64)])
        ids, ends = _taken((np.concatenate(found), ends), at)
        return ids, ends[opens]

    def _looked_up(self, words: pa.Array) -> tuple[tuple[np.ndarray, np.ndarray], np.ndarray]:
        """The ids of what the distinct words consist of, and which two of those each word is: a core and the marks after it."""
        core = pc.utf8_rtrim(words, characters=_MARKS)
        over = pc.subtract(pc.utf8_length(words), pc.utf8_length(core)).to_numpy(zero_copy_only=False)
        # as in __missing__; longer runs of marks are left to it
        cut = (over > 0) & (over <= 3) & pc.match_substring_regex(core, _LAST_LETTER).to_numpy(zero_copy_only=False) if self.plain else np.zeros(len(words), bool)
        cores = pc.if_else(pa.array(cut), core, words).dictionary_encode()
        blobs = [b"", *map(self.__getitem__, _strings(cores.dictionary))]
        parts = np.zeros((len(words), 2), np.int64)
        parts[:, 0] = cores.indices.to_numpy(zero_copy_only=False) + 1
        for n in np.unique(over[cut]).tolist():
            own = cut & (over == n)
            tails = pc.utf8_slice_codeunits(words.filter(pa.array(own)), -n).dictionary_encode()
            parts[own, 1] = tails.indices.to_numpy(zero_copy_only=False) + len(blobs)
            blobs += map(self.marks.__getitem__, _strings(tails.dictionary))
        return (np.frombuffer(b"".join(blobs), "<u4"), np.concatenate([[0], np.cumsum([len(x) // 4 for x in blobs], dtype=np.int64)])), parts


def _strings(values: pa.Array) -> list[str]:
    return values.to_numpy(zero_copy_only=False).tolist()


def _taken(held: tuple[np.ndarray, np.ndarray], at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(values, edges) of the runs that `at` names, one after the other; held: values and edges of all runs."""
    flat, edge = held
    count = edge[at + 1] - edge[at]
    ends = np.concatenate([[0], np.cumsum(count)])
    return flat[np.arange(ends[-1]) + np.repeat(edge[at] - ends[:-1], count)], ends


def _unevenly_spaced(text: str) -> bool:
    return "  " in text or " \n" in text or "\n " in text or text[:1] in " \n" or text[-1:] in " \n"


def _encoded(batches: Iterator[pa.RecordBatch], cache: ChunkCache, end: bytes) -> Iterator[tuple[int | None, bytes]]:
    """(doc id, ids of its text and the end id) of every row."""
    for names, data, offsets in chunks(batches, ENCODE_BYTES):
        texts = pa.LargeStringArray.from_buffers(len(names), pa.py_buffer(offsets), pa.py_buffer(np.ascontiguousarray(data)))
        ids, edge = cache.encode_all(texts)
        edge = edge.tolist()
        for d, a, b in zip(names, edge[:-1], edge[1:], strict=True):
            yield d, ids[a:b].tobytes() + end
        del texts
        # what a pool keeps for itself would add up over all workers of an executor that were ever busy
        pa.default_memory_pool().release_unused()


# ---------------------------------------------------------------- bit-packed shards

#: A shard: magic, version, bits per id, ids per block, numbers of documents and of ids (fixed header); then the
#: documents' ids and lengths (int64 each), the blocks' byte offsets (uint64), then the blocks of packed bits.
MAGIC = b"JNRYBITS"
HEADER = struct.Struct("<8sHHIQQ")
BLOCK_IDS = 1 << 14


def pack_bits(ids: np.ndarray, bits: int) -> bytes:
    """Each id in `bits` bits, lowest first."""
    flat = np.unpackbits(ids.astype("<u4").view(np.uint8).reshape(-1, 4), axis=1, bitorder="little", count=bits)
    return np.packbits(flat.ravel(), bitorder="little").tobytes()


def unpack_bits(blob: bytes, bits: int, n: int) -> np.ndarray:
    """The n ids of a block: each read as eight bytes around its first bit, shifted and masked."""
    at = np.arange(n, dtype=np.int64) * bits
    data = np.frombuffer(blob + b"\0" * 8, np.uint8)
    first, out = at >> 3, np.zeros(n, np.uint64)
    for k in range((bits + 14) // 8):
        out |= data[first + k].astype(np.uint64) << np.uint64(8 * k)
    return ((out >> (at & 7).astype(np.uint64)) & np.uint64((1 << bits) - 1)).astype("<u4")


class ShardReader:
    """Random access by block to a shard, through any pyarrow file system."""

    def __init__(self, uri: str) -> None:
        fs, path = open_fs(uri)
        self.file = fs.open_input_file(path)
        magic, _, self.bits, self.block, self.n_docs, self.n_ids = HEADER.unpack(self.file.read_at(HEADER.size, 0))
        if magic != MAGIC:
            raise ValueError(f"{uri} is no shard")
        docs = np.frombuffer(self.file.read_at(16 * self.n_docs, HEADER.size), "<i8").reshape(2, -1)
        self.doc_ids, self.lengths = docs
        self.starts = np.concatenate([[0], np.cumsum(self.lengths)])
        self.n_blocks = -(-self.n_ids // self.block)
        self.offsets = np.frombuffer(self.file.read_at(8 * (self.n_blocks + 1), HEADER.size + 16 * self.n_docs), "<u8")

    def ids(self, low: int, high: int) -> np.ndarray:
        """Ids low..high-1 of the shard; reads the blocks that hold them and no others."""
        if high <= low:
            return np.zeros(0, "<u4")
        a, b = low // self.block, (high - 1) // self.block
        raw = self.file.read_at(int(self.offsets[b + 1] - self.offsets[a]), int(self.offsets[a]))
        out = []
        for k in range(a, b + 1):
            n = min(self.block, self.n_ids - k * self.block)
            out.append(unpack_bits(raw[int(self.offsets[k] - self.offsets[a]) : int(self.offsets[k + 1] - self.offsets[a])], self.bits, n))
        return np.concatenate(out)[low - a * self.block : high - a * self.block]

    def documents(self, step: int = 1 << 20) -> Iterator[tuple[int, int, np.ndarray]]:
        """(number, start, ids) of every document, reading about `step` ids at a time."""
        k = 0
        while k < self.n_docs:
            last = max(k + 1, int(np.searchsorted(self.starts, self.starts[k] + step, "right")) - 1)
            last = min(last, int(self.n_docs))
            ids = self.ids(int(self.starts[k]), int(self.starts[last]))
            for d in range(k, last):
                yield d, int(self.starts[d]), ids[self.starts[d] - self.starts[k] : self.starts[d + 1] - self.starts[k]]
            k = last


def _shard_head(bits: int, doc_ids: list[int], lengths: list[int], blocks: list[bytes]) -> list[bytes]:
    first = HEADER.size + 16 * len(doc_ids) + 8 * (len(blocks) + 1)
    offsets = np.concatenate([[first], first + np.cumsum([len(b) for b in blocks])]).astype("<u8")
    return [HEADER.pack(MAGIC, 1, bits, BLOCK_IDS, len(doc_ids), sum(lengths)), np.array([doc_ids, lengths], "<i8").tobytes(), offsets.tobytes()]


_MANIFEST = "shard int, uri string, n_docs long, n_ids long, n_bytes long"


def write_shards(docs: DataFrame, tokenizer: str, end_id: int, folder: str | None = None, shards: int | None = None) -> DataFrame:
    """Encodes every text, appends end_id, and writes bit-packed shards in ascending doc_id order.

    Returns the manifest, one row per shard in order. A null text is an empty one; a null doc_id comes first and is
    stored as the smallest 64-bit number; repeated rows are written as often as they occur, equal ids in order of a
    hash of their texts; an empty table gives an empty manifest. A failed task is run again and replaces its file.
    """
    spark = docs.sparkSession
    folder = folder or workspace(spark, "shards")
    n = shards or partitions(spark)
    rows = text_column(docs).select("doc_id", "text", F.xxhash64("text").alias("tie"))
    rows = rows.repartitionByRange(n, "doc_id", "tie").sortWithinPartitions("doc_id", "tie").select("doc_id", "text")

    def write(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cache = ChunkCache.of(tokenizer)
        bits = max(1, (max(cache.tokenizer.get_vocab_size(), end_id + 1) - 1).bit_length())
        shard, end = TaskContext.get().partitionId(), np.array([end_id], "<u4").tobytes()
        doc_ids, lengths, blocks, rest, n_ids = [], [], [], [], 0
        held = 0
        for d, ids in _encoded(batches, cache, end):
            doc_ids.append(-(1 << 63) if d is None else d)
            lengths.append(len(ids) // 4)
            rest.append(ids)
            held += len(ids) // 4
            if held >= 16 * BLOCK_IDS:
                whole = np.frombuffer(b"".join(rest), "<u4")
                full = len(whole) // BLOCK_IDS * BLOCK_IDS
                blocks += [pack_bits(whole[k : k + BLOCK_IDS], bits) for k in range(0, full, BLOCK_IDS)]
                rest, held = [whole[full:].tobytes()], len(whole) - full
        if not doc_ids:
            return
        whole = np.frombuffer(b"".join(rest), "<u4")
        blocks += [pack_bits(whole[k : k + BLOCK_IDS], bits) for k in range(0, len(whole), BLOCK_IDS)]
        n_ids = int(sum(lengths))
        uri, size = write_file(folder, f"shard-{shard:06d}.bits", iter(_shard_head(bits, doc_ids, lengths, blocks) + blocks))
        yield pa.RecordBatch.from_pydict({"shard": pa.array([shard], pa.int32()), "uri": [uri], "n_docs": [len(doc_ids)], "n_ids": [n_ids], "n_bytes": [size]})

    return settled(rows.mapInArrow(write, _MANIFEST), f"{workspace(spark, 'manifest')}/shards")


def read_shards(manifest: DataFrame) -> DataFrame:
    """One row per document from the shards' files: doc_id, start, n_tokens, ids_crc32, shard, position.

    Starts across shards come from the manifest, which has a row per shard.
    """
    before = Window.orderBy("shard").rowsBetween(Window.unboundedPreceding, -1)
    placed = manifest.select("shard", "uri", F.coalesce(F.sum("n_ids").over(before), F.lit(0)).alias("base"))

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for shard, uri, base in zip(*(batch.column(c).to_pylist() for c in ("shard", "uri", "base")), strict=True):
                reader = ShardReader(uri)
                rows = [(int(reader.doc_ids[k]), base + at, len(ids), zlib.crc32(ids.tobytes()), shard, k) for k, at, ids in reader.documents()]
                for low in range(0, len(rows), 10_000):
                    part = list(zip(*rows[low : low + 10_000], strict=True))
                    yield pa.RecordBatch.from_arrays([pa.array([None if d == -(1 << 63) else d for d in part[0]], pa.int64()), *(pa.array(c, pa.int64()) for c in part[1:])], names=["doc_id", "start", "n_tokens", "ids_crc32", "shard", "position"])

    return placed.repartition(partitions(manifest.sparkSession), "shard").mapInArrow(read, "doc_id long, start long, n_tokens long, ids_crc32 long, shard long, position long")


# ---------------------------------------------------------------- best-fit packing


class BestFit:
    """Best-fit decreasing over a histogram of lengths, which gives every piece of a corpus its place.

    Pieces of one length are interchangeable, so bins are kept as ranges of equal bins by remaining capacity, in a
    segment tree over capacities 0..size that finds the tightest non-empty one in logarithmic time. A range of bins
    takes floor(capacity / length) pieces a bin at once, as placing them one by one would. Each time a range is
    used its capacity falls below half, and a length splits at most one range and opens at most two, so there are at
    most log2(size) * (3 * size) runs, however large the corpus is.
    """

    def __init__(self, size: int) -> None:
        self.size, self.leaves = size, 1 << size.bit_length()
        self.tree = bytearray(2 * self.leaves)
        self.open: dict[int, list[tuple[int, int]]] = {}
        self.bins = 0
        self.runs: list[tuple[int, int, int, int, int, int]] = []

    def _mark(self, capacity: int, on: bool) -> None:
        k = self.leaves + capacity
        self.tree[k] = on
        while k > 1:
            k //= 2
            self.tree[k] = self.tree[2 * k] | self.tree[2 * k + 1]

    def tightest(self, length: int) -> int | None:
        """The smallest capacity of an open bin that takes the length."""
        k = self.leaves + length
        if self.tree[k]:
            return length
        while k > 1 and (k & 1 or not self.tree[k + 1]):
            k //= 2
        if k <= 1:
            return None
        k += 1
        while k < self.leaves:
            k = 2 * k if self.tree[2 * k] else 2 * k + 1
        return k - self.leaves

    def _put(self, capacity: int, first: int, count: int) -> None:
        if count and capacity:
            self.open.setdefault(capacity, []).append((first, count))
            self._mark(capacity, True)

    def place(self, length: int, count: int) -> None:
        """All pieces of one length; lengths must come in descending order."""
        rank = 0
        while rank < count:
            capacity = self.tightest(length)
            if capacity is None:
                capacity = self.size
                need = -(-(count - rank) // (capacity // length))
                first, have, self.bins = self.bins, need, self.bins + need
            else:
                first, have = self.open[capacity].pop()
                if not self.open[capacity]:
                    del self.open[capacity]
                    self._mark(capacity, False)
            each = capacity // length
            full = min(have, (count - rank) // each)
            if full:
                self.runs.append((length, rank, rank + full * each, first, each, self.size - capacity))
                self._put(capacity - each * length, first, full)
                rank += full * each
            left = count - rank
            if full < have and 0 < left < each:
                self.runs.append((length, rank, count, first + full, each, self.size - capacity))
                self._put(capacity - left * length, first + full, 1)
                rank, full = count, full + 1
            self._put(capacity, first + full, have - full)


_PIECES = "doc_id long, piece int, start long, length long, ids_crc32 long, part int, part_rank long, ids binary"


def pieces_of(docs: DataFrame, tokenizer: str, end_id: int, size: int, keep_ids: bool) -> DataFrame:
    """One row per piece of at most `size` ids with its rank among the task's pieces of that length."""

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cache, end, part = ChunkCache.of(tokenizer), np.array([end_id], "<u4").tobytes(), TaskContext.get().partitionId()
        ranks: dict[int, int] = {}
        out: list[list] = [[] for _ in range(8)]

        def flush() -> pa.RecordBatch:
            batch = pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(out, (pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.int32(), pa.int64(), pa.binary()), strict=True)], names=["doc_id", "piece", "start", "length", "ids_crc32", "part", "part_rank", "ids"])
            for c in out:
                c.clear()
            return batch

        for d, ids in _encoded(batches, cache, end):
            n, at, k = len(ids) // 4, 0, 0
            length = n % size or size
            while at < n:
                blob = ids[4 * at : 4 * (at + length)]
                rank = ranks.get(length, 0)
                ranks[length] = rank + 1
                for c, v in zip(out, (d, k, at, length, zlib.crc32(blob), part, rank, blob if keep_ids else None), strict=True):
                    c.append(v)
                at, k, length = at + length, k + 1, size
            if len(out[0]) >= 5_000:
                yield flush()
        if out[0]:
            yield flush()

    return text_column(docs).mapInArrow(cut, _PIECES)


def pack(docs: DataFrame, tokenizer: str, end_id: int = 0, size: int = 2048, keep_ids: bool = False) -> DataFrame:
    """Packs all texts into sequences of at most `size` ids by best-fit decreasing over the whole table.

    Only documents of more than `size` ids are cut; their first piece is the short one. Returns a row per piece:
    doc_id, piece, start, length, ids_crc32, sequence_id, offset, and with keep_ids the ids as little-endian
    unsigned 32-bit integers. The driver sees counts by length (at most `size` rows) and nothing else of the corpus.
    A null text is an empty one (its end id alone is packed); null ids and repeated rows are kept as they are, each
    row packed by itself; an empty table gives no rows.
    """
    spark = docs.sparkSession
    found = settled(pieces_of(docs, tokenizer, end_id, size, keep_ids), f"{workspace(spark, 'pieces')}/pieces")
    counts = found.groupBy("part", "length").agg(F.count("*").alias("n"))
    before = Window.partitionBy("length").orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    bases = counts.select("part", "length", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("base"))
    histogram = {r.length: r.n for r in counts.groupBy("length").agg(F.sum("n").alias("n")).collect()}
    fit = BestFit(size)
    for length in sorted(histogram, reverse=True):
        fit.place(length, histogram[length])
    if len(fit.runs) > 3 * size * size.bit_length() + 1:
        raise AssertionError("more runs than best-fit decreasing can make")
    runs = spark.createDataFrame(fit.runs or [(0, 0, 0, 0, 1, 0)], "length long, low long, high long, first long, each long, used long")
    ranked = found.join(bases, ["part", "length"]).withColumn("rank", F.col("base") + F.col("part_rank"))
    placed = ranked.join(F.broadcast(runs), (ranked["length"] == runs["length"]) & (ranked["rank"] >= runs["low"]) & (ranked["rank"] < runs["high"])).drop(runs["length"])
    nth = F.col("rank") - F.col("low")
    columns = ["doc_id", "piece", "start", "length", "ids_crc32", (F.col("first") + F.floor(nth / F.col("each"))).alias("sequence_id"), (F.col("used") + nth % F.col("each") * F.col("length")).alias("offset")]
    return placed.select(*columns, *(["ids"] if keep_ids else []))


def sequences(packed: DataFrame) -> DataFrame:
    """Whole sequences from pack(..., keep_ids=True): sequence_id, n_ids, ids; a group has at most `size` ids."""
    parts = F.sort_array(F.collect_list(F.struct("offset", "ids")))
    return packed.groupBy("sequence_id").agg(F.sum("length").alias("n_ids"), F.concat_ws("", F.transform(parts, lambda p: F.hex(p["ids"]))).alias("hex")).select("sequence_id", "n_ids", F.unhex("hex").alias("ids"))
