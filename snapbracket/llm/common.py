"""What the text operators share: reading tables, cutting lineage, words and shingles of a text."""

from __future__ import annotations

import uuid
import zlib
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Longest memo a worker keeps of words it has seen; it starts afresh beyond that, so memory is bounded.
MEMO = 1_000_000


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


_CLEANUP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


def shared_folder(spark: SparkSession) -> str:
    """The folder that all executors share: the cluster's spark.checkpoint.dir; a local one only where that is unset."""
    return spark.conf.get("spark.checkpoint.dir", "") or "file:///tmp/checkpoints"


def cut(df: DataFrame, codec: str = "snappy") -> DataFrame:
    """Writes df as a table in the shared folder and reads it back, so that lost executors cost no rework.

    The shuffle files behind the table are no longer needed once it is written; they are removed then.
    """
    spark = df.sparkSession
    path = f"{shared_folder(spark)}/cut-{uuid.uuid4().hex}"
    before = spark.conf.get(_CLEANUP)
    spark.conf.set(_CLEANUP, "true")
    try:
        df.write.parquet(path, compression=codec)
    finally:
        spark.conf.set(_CLEANUP, before)
    return spark.read.schema(df.schema).parquet(path)


def id_bucket(column: str, n: int):
    """crc32 of the id as text, modulo n; a null id counts as the empty text."""
    return F.crc32(F.coalesce(F.col(column).cast("string"), F.lit("")).cast("binary")) % n


def crc_bucket(ids: list, n: int) -> list[int]:
    return [zlib.crc32(("" if i is None else str(i)).encode()) % n for i in ids]


def small_batches(spark: SparkSession, rows: int = 1000) -> None:
    """Texts are long: batches of the usual ten thousand rows would take tens of MB on both sides of each worker."""
    name = "spark.sql.execution.arrow.maxRecordsPerBatch"
    if int(spark.conf.get(name)) > rows:
        spark.conf.set(name, str(rows))


def light_batches(spark: SparkSession, most: int = 1 << 21) -> None:
    """Groups reach Python in batches of about `most` bytes; an executor otherwise holds whole blocks of texts outside its heap."""
    name = "spark.sql.execution.arrow.maxBytesPerBatch"
    now = spark.conf.get(name)
    if not now.isdigit() or int(now) > most:
        spark.conf.set(name, str(most))


def map_rows(df: DataFrame, f: Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]], schema: str, *columns: str) -> DataFrame:
    """mapInArrow over the named columns only, so that extra columns of the input never reach Python or clash."""
    small_batches(df.sparkSession)
    return df.select(*columns).mapInArrow(f, schema)


def words_of(text: str | None) -> list[bytes]:
    """Words [^\\x20\\x09-\\x0D]+ after lower-casing A-Z; bytes.lower and bytes.split touch exactly those characters."""
    return (text or "").encode("utf-8", "surrogatepass").lower().split()


_ODD = (0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0xD6E8FEB86659FD93, 0xA0761D6478BD642F)


def mix(x: np.ndarray) -> np.ndarray:
    x = x ^ (x >> np.uint64(32))
    x = x * np.uint64(0xD6E8FEB86659FD93)
    x = x ^ (x >> np.uint64(29))
    x = x * np.uint64(0x9E3779B97F4A7C15)
    return x ^ (x >> np.uint64(32))


_BLANK = np.zeros(256, bool)
_BLANK[[9, 10, 11, 12, 13, 32]] = True
_BYTE = mix(np.arange(1, 257, dtype=np.uint64) * np.uint64(0xA24BAED4963EE407)) | np.uint64(1)
_BYTE[65:91] = _BYTE[97:123]
_P = 0x9FB21C651E98DF25
_POWERS = [np.ones(1, np.uint64), np.ones(1, np.uint64)]


def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """Powers of an odd number and of its inverse, modulo 2 ** 64."""
    if len(_POWERS[0]) < n:
        for k, p in enumerate((_P, pow(_P, -1, 1 << 64))):
            x = np.full(n, p, np.uint64)
            x[0] = 1
            _POWERS[k] = np.multiply.accumulate(x)
    return _POWERS[0], _POWERS[1]


def word_spans(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Starts and ends (exclusive) of the words in a buffer of texts one after another, and each text's first word."""
    word = ~_BLANK[data]
    first = np.zeros(len(data) + 1, bool)
    first[offsets] = True
    before = np.empty(len(data), bool)
    before[:1] = True
    np.logical_not(word[:-1], out=before[1:])
    starts = np.flatnonzero(word & (before | first[:-1]))
    after = np.empty(len(data), bool)
    after[-1:] = True
    np.logical_not(word[1:], out=after[:-1])
    ends = np.flatnonzero(word & (after | first[1:])) + 1
    return starts, ends, np.searchsorted(starts, offsets)


def hash_spans(data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """64-bit hashes of stretches of the buffer, A-Z as a-z: polynomial sums over all bytes at once, then mixed."""
    up, down = _powers(len(data) + 1)
    total = np.zeros(len(data) + 1, np.uint64)
    np.cumsum(_BYTE[data] * up[: len(data)], out=total[1:])
    return mix((total[ends] - total[starts]) * down[starts] + (ends - starts).astype(np.uint64))


def text_slices(texts: pa.Array, most: int = 1 << 20) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """Runs of texts of about `most` bytes (a longer text alone): first and last (exclusive) text, bytes, offsets."""
    texts = texts.cast(pa.large_string()).fill_null("")
    if not len(texts):
        return
    off = np.frombuffer(texts.buffers()[1], np.int64)[texts.offset : texts.offset + len(texts) + 1]
    data = np.frombuffer(texts.buffers()[2], np.uint8) if texts.buffers()[2] is not None else np.zeros(0, np.uint8)
    a = 0
    while a < len(texts):
        b = max(a + 1, int(np.searchsorted(off, off[a] + most, side="right")) - 1)
        yield a, b, data[off[a] : off[b]], off[a : b + 1] - off[a]
        a = b


def hashed_words(texts: pa.Array) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """For runs of texts: first and last (exclusive) text, hashes of all their words, each text's first word and the end."""
    for a, b, data, off in text_slices(texts):
        starts, ends, at = word_spans(data, off)
        yield a, b, hash_spans(data, starts, ends), at


def shingle_runs(texts: pa.Array, width: int) -> Iterator[np.ndarray]:
    """Hashes of each text's shingles, in order, text by text."""
    for a, b, h, at in hashed_words(texts):
        every = shingles(h, width) if len(h) >= width else h[:0]
        for k in range(b - a):
            n = at[k + 1] - at[k]
            yield every[at[k] : at[k + 1] - width + 1] if n >= width else shingles(h[at[k] : at[k + 1]], width)


def shingle_sets(texts: pa.Array, width: int) -> Iterator[np.ndarray]:
    """Each text's distinct shingles, sorted."""
    for r in shingle_runs(texts, width):
        r = np.sort(r)
        yield r[np.concatenate([[True], r[1:] != r[:-1]])] if len(r) else r


def shingles(h: np.ndarray, width: int) -> np.ndarray:
    """Hashes of all runs of `width` words in order; fewer words give one run of all of them, none give nothing."""
    n = len(h)
    if not n:
        return h
    width = min(width, n)
    out = np.full(n - width + 1, width, np.uint64)
    for k in range(width):
        out = mix(out * np.uint64(_ODD[k % 5]) + h[k : n - width + 1 + k])
    return out


def signed(x: np.ndarray) -> np.ndarray:
    return x.view(np.int64)


def span_digest(spans: list[tuple[int, int, int, str]]) -> str:
    """kind:start:end of spans given as (start, kind's rank, end, kind), comma-joined in that order."""
    return ",".join(f"{k}:{a}:{b}" for a, _, b, k in sorted(spans))
