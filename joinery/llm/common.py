"""What the text operators share: the shared folder, vectorised byte hashing, binary columns in planes.

Texts reach Python in Arrow batches and are worked through in chunks of a few MB, so a worker's
memory depends on the chunk and on the longest single text, never on the table.
"""

from __future__ import annotations

import gc
import re
import tempfile
import uuid
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

CHUNK_BYTES = 1 << 20
#: Rows of an Arrow batch, where the session leaves Spark's default of 10,000: texts of a few KB and sets stay small.
BATCH_ROWS = 1500
U64 = np.uint64
_BASE = 0x9E3779B97F4A7C15
_INVERSE = pow(_BASE, -1, 1 << 64)
#: \x20 and \x09-\x0D separate words.
SPACE = np.zeros(256, bool)
SPACE[[9, 10, 11, 12, 13, 32]] = True
_BYTE = np.random.default_rng(20240229).integers(1, 1 << 63, 256).astype(U64)


# ---------------------------------------------------------------- shared folder


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: spark.checkpoint.dir, or one of our own on a single machine where it is unset."""
    sc = spark.sparkContext
    root = spark.conf.get("spark.checkpoint.dir", None) or sc.getConf().get("spark.checkpoint.dir", None) or sc.getCheckpointDir()
    if not root:
        if not re.fullmatch(r"local(\[[^-]*\])?", sc.master):
            raise ValueError("spark.checkpoint.dir must name a folder that the driver and all executors share")
        root = "file://" + tempfile.mkdtemp(prefix="joinery-")
    if not sc.getCheckpointDir():
        sc.setCheckpointDir(root)
    return root.rstrip("/")


def workspace(spark: SparkSession, name: str) -> str:
    """A fresh folder below the shared one; Hadoop removes it when the driver's JVM ends."""
    small_batches(spark)
    path = f"{shared_dir(spark)}/joinery/{name}-{uuid.uuid4().hex}"
    jvm = spark.sparkContext._jvm
    at = jvm.org.apache.hadoop.fs.Path(path)
    fs = at.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())
    fs.mkdirs(at)
    fs.deleteOnExit(at)
    return path


def small_batches(spark: SparkSession) -> None:
    rows = "spark.sql.execution.arrow.maxRecordsPerBatch"
    if spark.conf.get(rows) == "10000":
        spark.conf.set(rows, BATCH_ROWS)


def settled(df: DataFrame, path: str) -> DataFrame:
    """df written as Parquet and read again: its lineage ends at files that outlive any executor."""
    df.write.mode("overwrite").parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def release(spark: SparkSession) -> None:
    """Lets Spark's cleaner drop the shuffle files of phases whose results are already written."""
    gc.collect()
    spark.sparkContext._jvm.System.gc()


def partitions(spark: SparkSession) -> int:
    return max(1, int(spark.conf.get("spark.sql.shuffle.partitions")))


def open_fs(uri: str):
    """(file system, path) for a URI of the shared folder, on any machine."""
    from pyarrow import fs

    return fs.FileSystem.from_uri(uri if "://" in uri or not uri.startswith("file:") else "file://" + uri[5:])


def write_file(folder: str, name: str, parts: Iterator[bytes]) -> tuple[str, int]:
    """Writes under a name of its own, then renames: a retried task replaces the file, readers see whole ones only.

    Where a store refuses to rename over a file, the older one, of equal content, is deleted first.
    """
    fs, root = open_fs(folder)
    fs.create_dir(root, recursive=True)
    temporary, size = f"{root}/_{uuid.uuid4().hex}", 0
    with fs.open_output_stream(temporary, compression=None) as out:
        for part in parts:
            out.write(part)
            size += len(part)
    try:
        fs.move(temporary, f"{root}/{name}")
    except OSError:
        fs.delete_file(f"{root}/{name}")
        fs.move(temporary, f"{root}/{name}")
    return f"{folder}/{name}", size


# ---------------------------------------------------------------- texts in chunks


def numbered(docs: DataFrame) -> DataFrame:
    """docs with its columns named _0, _1, ... by place, so that no names clash, not even in case alone."""
    return docs.toDF(*(f"_{k}" for k in range(len(docs.columns))))


def place(docs: DataFrame, name: str) -> str:
    """The name in numbered(docs) of a column: the first spelled so, or else the first that differs by case only."""
    for names, wanted in ((docs.columns, name), ([c.lower() for c in docs.columns], name.lower())):
        if wanted in names:
            return f"_{names.index(wanted)}"
    raise ValueError(f"no column {name} among {docs.columns}")


def text_column(docs: DataFrame, text: str = "text", key: str = "doc_id") -> DataFrame:
    """(key, text) with null texts as empty ones; other columns of any name are left behind."""
    small_batches(docs.sparkSession)
    return numbered(docs).select(F.col(place(docs, key)).cast("long").alias("doc_id"), F.coalesce(F.col(place(docs, text)).cast("string"), F.lit("")).alias("text"))


def chunks(batches: Iterator[pa.RecordBatch], limit: int = CHUNK_BYTES) -> Iterator[tuple[list, np.ndarray, np.ndarray]]:
    """(doc ids, bytes, offsets) of runs of rows with about limit bytes; a longer text comes alone."""
    for batch in batches:
        ids, texts = batch.column("doc_id").to_pylist(), batch.column("text")
        if texts.null_count:
            texts = texts.fill_null("")
        kind = np.int64 if pa.types.is_large_string(texts.type) else np.int32
        offsets = np.frombuffer(texts.buffers()[1], kind)[texts.offset : texts.offset + len(texts) + 1].astype(np.int64)
        data = texts.buffers()[2]
        data = np.frombuffer(data, np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
        low = 0
        while low < len(ids):
            high = max(low + 1, int(np.searchsorted(offsets, offsets[low] + limit, "right")) - 1)
            high = min(high, len(ids))
            yield ids[low:high], data[offsets[low] : offsets[high]], offsets[low : high + 1] - offsets[low]
            low = high


# ---------------------------------------------------------------- hashing


class Powers:
    """Powers of the hash base and of its inverse modulo 2^64, kept as long as needed once."""

    def __init__(self) -> None:
        self.up = self.down = np.ones(1, U64)

    def get(self, n: int) -> tuple[np.ndarray, np.ndarray]:
        if len(self.up) < n:
            self.up = np.multiply.accumulate(np.concatenate([np.ones(1, U64), np.full(n, _BASE, U64)]))
            self.down = np.multiply.accumulate(np.concatenate([np.ones(1, U64), np.full(n, _INVERSE, U64)]))
        return self.up[:n], self.down[:n]


POWERS = Powers()


def mix(x: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser, so that near values have nothing in common."""
    x = x ^ (x >> U64(30))
    x = x * U64(0xBF58476D1CE4E5B9)
    x ^= x >> U64(27)
    x *= U64(0x94D049BB133111EB)
    x ^= x >> U64(31)
    return x


def running(data: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Prefix hashes of the bytes, and the inverse powers that make differences of them comparable."""
    up, down = POWERS.get(len(data) + 1)
    sums = np.empty(len(data) + 1, U64)
    sums[0] = 0
    terms = _BYTE[data]
    terms *= up[:-1]
    np.cumsum(terms, out=sums[1:])
    return sums, down


def pieces(data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """Hashes of the byte strings data[starts:ends]."""
    sums, down = running(data)
    return mix((sums[ends] - sums[starts]) * down[starts] + (ends - starts).astype(U64))


def lowered(data: np.ndarray) -> np.ndarray:
    """A-Z in lower case, all else as it is."""
    return np.where((data >= 65) & (data <= 90), data + np.uint8(32), data)


def word_bounds(data: np.ndarray, offsets: np.ndarray, space: np.ndarray = SPACE) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Starts, ends and document numbers of all words; a document's edge also ends a word."""
    word = ~space[data]
    first = np.zeros(len(data) + 1, bool)
    first[offsets] = True
    begins, ends = word.copy(), word.copy()
    begins[1:] &= ~word[:-1] | first[1:-1]
    ends[:-1] &= ~word[1:] | first[1:-1]
    starts = np.flatnonzero(begins)
    return starts, np.flatnonzero(ends) + 1, np.searchsorted(offsets, starts, "right") - 1


def shingles(words: np.ndarray, doc: np.ndarray, n: int = 5) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of all runs of n words within a document and their document; fewer words make one shingle."""
    salts = mix(np.arange(1, n + 1, dtype=U64) * U64(0xD1B54A32D192ED03)) | U64(1)
    if len(words) >= n:
        last = len(words) - n + 1
        total = words[:last] * salts[0]
        for k in range(1, n):
            total += words[k : last + k] * salts[k]
        whole = doc[:last] == doc[n - 1 :]
        out, owner = mix(total)[whole], doc[:last][whole]
    else:
        out, owner = np.zeros(0, U64), np.zeros(0, doc.dtype)
    low = np.flatnonzero(np.r_[True, doc[1:] != doc[:-1]]) if len(doc) else np.zeros(0, np.int64)
    size = np.diff(np.r_[low, len(doc)])
    for k in np.flatnonzero(size < n):
        run = words[low[k] : low[k] + size[k]]
        total = mix((run * salts[: size[k]]).sum(keepdims=True) + U64(int(size[k])))
        out, owner = np.concatenate([out, total]), np.append(owner, doc[low[k]])
    return out, owner


# ---------------------------------------------------------------- numbers in byte planes


def to_planes(x: np.ndarray, width: int | None = None) -> bytes:
    """Numbers with equal bytes put together: high bytes of sorted hashes or small ids then cost Spark's compression next to nothing.

    With a width, their lowest bytes alone.
    """
    return np.ascontiguousarray(x.view(np.uint8).reshape(len(x), x.itemsize).T[:width]).tobytes() if len(x) else b""


def from_planes(blob: bytes, kind, width: int | None = None) -> np.ndarray:
    kind = np.dtype(kind)
    if not blob:
        return np.zeros(0, kind)
    planes = np.frombuffer(blob, np.uint8).reshape(width or kind.itemsize, -1)
    out = np.zeros((planes.shape[1], kind.itemsize), np.uint8)
    out[:, : len(planes)] = planes.T
    return out.view(kind).ravel()


def owner(keys: np.ndarray, n: int) -> np.ndarray:
    """The partition, of n, that owns a hash."""
    return ((keys >> U64(32)) * U64(n) >> U64(32)).astype(np.int64)


def routed(rows: DataFrame, n: int) -> DataFrame:
    """rows in the partitions that their column `part` names."""
    return rows.repartitionById(n, "part")


def batches_of(columns: dict[str, list], schema: pa.Schema) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(columns[f.name], f.type) for f in schema], schema=schema)


# ---------------------------------------------------------------- whole rows


def as_struct(docs: DataFrame, text: str) -> tuple[DataFrame, int]:
    """(rows, number): each row as a struct of its columns by place, its text as a string, and the text's place."""
    rows, own = numbered(docs), place(docs, text)
    rows = rows.withColumn(own, F.col(own).cast("string"))
    return rows.select(F.struct(*rows.columns).alias("_row")), int(own[1:])


def from_struct(rows: DataFrame, names: list[str], column: str = "_row") -> DataFrame:
    """The columns that as_struct() put away, under their names again."""
    return rows.select(*(F.col(f"{column}._{k}").alias(c) for k, c in enumerate(names)))


def texts_of(batch: pa.RecordBatch, own: int) -> pa.RecordBatch:
    """(doc_id, text) of a batch of structs, with the rows' numbers for ids."""
    return pa.RecordBatch.from_arrays([pa.array(np.arange(batch.num_rows)), pc.struct_field(batch.column("_row"), [own])], names=["doc_id", "text"])


def kept_rows(docs: DataFrame, text: str, keep) -> DataFrame:
    """The rows for which keep(numbers, bytes, offsets) holds, each judged by its text in the task that reads it."""
    small_batches(docs.sparkSession)
    rows, own = as_struct(docs, text)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            flags = [np.zeros(0, bool), *(keep(ids, data, offsets) for ids, data, offsets in chunks(iter([texts_of(batch, own)])))]
            yield batch.filter(pa.array(np.concatenate(flags)))

    return from_struct(rows.mapInArrow(run, rows.schema), docs.columns)
