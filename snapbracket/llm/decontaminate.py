"""Benchmark decontamination: size-partitioned MinHash search for items inside documents, verified on whole sets.

Items are dealt into classes of nearly equal shingle counts. For each class that occurs, windows of little more than an
item's length slide over every document, so an item inside a document, however long, fills most of some window; the
window's minima under BANDS hash functions are looked up among the items' minima. A document holds an item when at least
`per` hundredths of the item's distinct five-word shingles are among the document's.
Executors get a filter of fixed size that all items' minima are marked in; what passes it is joined to the items by
key, so neither side needs to fit one machine. With r = 1 row a band, a window that holds four fifths of an item misses
all BANDS minima with probability below 0.01; the tests measure recall.

Defined results: null and blank texts hold nothing and blank items are in nothing; an item of fewer than five words
counts as one shingle and is found only in documents of exactly these words; repeated rows each get the same answer;
null ids are kept; other columns are not read.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from snapbracket.llm.common import cut, map_rows, mix, shingle_runs, shingle_sets, signed, table

BANDS, FILTER_BITS, RATIO = 8, 1 << 26, 1.3
#: Shingles that are slid over at once.
CHUNK = 1 << 16
_MAX = np.uint64(0xFFFFFFFFFFFFFFFF)
_SEEDS = np.array([0x9E3779B97F4A7C15 * (2 * k + 3) & 0xFFFFFFFFFFFFFFFF | 1 for k in range(BANDS)], np.uint64)


def size_class(n: int) -> int:
    return int(math.log(n) / math.log(RATIO) + 1e-9)


def window_of(c: int) -> tuple[int, int]:
    """Window length and stride, in shingles, for items of class c."""
    low, high = math.ceil(RATIO**c - 1e-9), math.ceil(RATIO ** (c + 1))
    stride = max(1, low // 8)
    return high + stride, stride


def band_keys(minima: np.ndarray, c: int) -> np.ndarray:
    """minima: BANDS x windows; keys tell band and class apart."""
    return mix(minima + (np.arange(BANDS, dtype=np.uint64) + np.uint64(1) + np.uint64(64 * c))[:, None])


def minhash(s: np.ndarray) -> np.ndarray:
    return (s[None, :] * _SEEDS[:, None]).min(axis=1)


def filter_cells(keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    return (keys % np.uint64(FILTER_BITS)).astype(np.int64), (keys >> np.uint64(38)).astype(np.int64)


def item_rows(items: DataFrame, width: int) -> DataFrame:
    """(item_id, n, cls, s, keys): an item's size, class, distinct shingles and band keys."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            sets = list(shingle_sets(b["text"], width))
            keep = [k for k, s in enumerate(sets) if len(s)]
            sets = [sets[k] for k in keep]
            cls = [size_class(len(s)) for s in sets]
            keys = [signed(band_keys(minhash(s)[:, None], c)[:, 0]).tolist() for s, c in zip(sets, cls, strict=True)]
            yield pa.RecordBatch.from_arrays([b["item_id"].cast(pa.int64()).take(pa.array(keep, pa.int64())), pa.array(map(len, sets), pa.int64()), pa.array(cls, pa.int32()), pa.array([s.tobytes() for s in sets], pa.binary()), pa.array(keys, pa.list_(pa.int64()))], ["item_id", "n", "cls", "s", "keys"])

    return map_rows(items, run, "item_id long, n long, cls int, s binary, keys array<long>", "item_id", "text")


def hit_windows(runs: list[np.ndarray], classes: list[int], marks: np.ndarray) -> dict[int, np.ndarray]:
    """Band keys that pass the filter, by place in runs (each a document's shingles in order)."""
    pad = max(window_of(c)[0] for c in classes)
    starts = np.cumsum([0] + [len(r) + pad for r in runs])
    flat = np.zeros(starts[-1], np.uint64)
    live = np.zeros(starts[-1], bool)
    for a, r in zip(starts, runs, strict=False):
        flat[a : a + len(r)] = r
        live[a : a + len(r)] = True
    hits: dict[int, list[np.ndarray]] = {}
    levels = [np.where(live[None, :], flat[None, :] * _SEEDS[:, None], _MAX)]
    for c in classes:
        w, stride = window_of(c)
        while 2 << (len(levels) - 1) <= w:
            m, k = levels[-1], 1 << (len(levels) - 1)
            levels.append(np.minimum(m, np.concatenate([m[:, k:], np.full((BANDS, k), _MAX)], axis=1)))
        j = w.bit_length() - 1
        at = np.flatnonzero(live[::stride]) * stride
        other = np.minimum(at + w - (1 << j), len(flat) - 1)
        keys = band_keys(np.minimum(levels[j][:, at], levels[j][:, other]), c)
        x, y = filter_cells(keys)
        ok = (marks[x >> 3] >> (x & 7).astype(np.uint8)) & 1 == 1
        ok[ok] = (marks[y[ok] >> 3] >> (y[ok] & 7).astype(np.uint8)) & 1 == 1
        for band, col in np.argwhere(ok):
            doc = int(np.searchsorted(starts, at[col], side="right")) - 1
            hits.setdefault(doc, []).append(keys[band, col])
        # a stride may skip a document's first shingles: its start is a window of its own
        first = starts[:-1][[len(r) > 0 for r in runs]]
        keys = band_keys(np.minimum(levels[j][:, first], levels[j][:, np.minimum(first + w - (1 << j), len(flat) - 1)]), c)
        x, y = filter_cells(keys)
        both = ((marks[x >> 3] >> (x & 7).astype(np.uint8)) & (marks[y >> 3] >> (y & 7).astype(np.uint8)) & 1) == 1
        for band, col in np.argwhere(both):
            hits.setdefault(int(np.searchsorted(starts, first[col], side="right")) - 1, []).append(keys[band, col])
    return {d: np.unique(np.array(k, np.uint64)) for d, k in hits.items()}


def leaks(docs: DataFrame, items: DataFrame, width: int = 5, per: int = 80) -> DataFrame:
    """(doc_id, th, item_id, shared, n) of every document and item with 100 * shared >= per * n; th hashes the text."""
    sc = docs.sparkSession.sparkContext
    rows = cut(item_rows(items, width))
    classes = sorted(r[0] for r in rows.select("cls").distinct().collect())  # logarithmic in the longest item
    marks = np.zeros(FILTER_BITS // 8, np.uint8)
    for r in rows.select(F.explode("keys").alias("k")).distinct().toLocalIterator():
        for cell in filter_cells(np.array([r["k"]], np.int64).view(np.uint64)):
            marks[cell >> 3] |= (1 << (cell & 7)).astype(np.uint8)
    shared = sc.broadcast(marks)
    schema = "doc_id long, th long, keys array<long>, s binary"
    if not classes:
        return docs.sparkSession.createDataFrame([], "doc_id long, th long, item_id long, shared long, n long")

    def search(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def flush(part: list) -> pa.RecordBatch:
            found = hit_windows([r for _, _, r in part], classes, shared.value)
            rows = [(part[k][0], part[k][1], signed(v).tolist(), np.unique(part[k][2]).tobytes()) for k, v in found.items()]
            return pa.RecordBatch.from_arrays([pa.array([r[0] for r in rows], pa.int64()), pa.array([r[1] for r in rows], pa.int64()), pa.array([r[2] for r in rows], pa.list_(pa.int64())), pa.array([r[3] for r in rows], pa.binary())], ["doc_id", "th", "keys", "s"])

        part, total = [], 0
        for b in batches:
            for i, h, r in zip(b["doc_id"].to_pylist(), b["th"].to_pylist(), shingle_runs(b["text"], width), strict=True):
                if len(r):
                    part.append((i, h, r))
                    total += len(r)
                if total >= CHUNK:
                    yield flush(part)
                    part, total = [], 0
        if part:
            yield flush(part)

    def verify(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            both = [len(np.intersect1d(np.frombuffer(x.as_buffer(), np.uint64), np.frombuffer(y.as_buffer(), np.uint64), assume_unique=True)) for x, y in zip(b["s"], b["z"], strict=True)]
            yield pa.RecordBatch.from_arrays([b["doc_id"], b["th"], b["item_id"], pa.array(both, pa.int64()), b["n"]], ["doc_id", "th", "item_id", "shared", "n"])

    texts = docs.select("doc_id", F.coalesce("text", F.lit("")).alias("text")).withColumn("th", F.xxhash64("text"))
    hit = cut(map_rows(texts, search, schema, "doc_id", "th", "text"))
    keyed = rows.select("item_id", F.explode("keys").alias("k"))
    pairs = hit.select("doc_id", "th", F.explode("keys").alias("k")).join(keyed, "k").select("doc_id", "th", "item_id").distinct()
    sets = hit.select(F.col("doc_id").alias("d"), F.col("th").alias("h"), "s").dropDuplicates(["d", "h"])
    full = pairs.join(sets, F.expr("doc_id <=> d and th = h")).join(rows.select(F.col("item_id").alias("i"), "n", F.col("s").alias("z")), F.expr("item_id <=> i"))
    got = map_rows(full, verify, "doc_id long, th long, item_id long, shared long, n long", "doc_id", "th", "item_id", "s", "z", "n")
    return got.where(100 * F.col("shared") >= per * F.col("n")).distinct()


def contaminated(docs: DataFrame, items: DataFrame, width: int = 5, per: int = 80) -> DataFrame:
    """One row a document: doc_id, contaminated, n_items, items (sorted ids) and the largest containment."""
    got = leaks(docs, items, width, per).groupBy("doc_id", "th").agg(F.array_sort(F.collect_set("item_id")).alias("items"), F.max(F.col("shared") / F.col("n")).alias("c"))
    got = got.select(F.col("doc_id").alias("d"), F.col("th").alias("h"), "items", "c")
    base = docs.select("doc_id", F.xxhash64(F.coalesce("text", F.lit(""))).alias("th"))
    j = base.join(got, F.expr("doc_id <=> d and th = h"), "left")
    return j.select("doc_id", F.col("d").isNotNull().alias("found"), "items", "c", F.col("h").isNotNull().alias("contaminated")).select("doc_id", "contaminated", F.coalesce(F.size("items"), F.lit(0)).cast("long").alias("n_items"), F.coalesce("items", F.array().cast("array<long>")).alias("items"), F.coalesce("c", F.lit(0.0)).alias("containment"))


def without_leaks(docs: DataFrame, items: DataFrame, width: int = 5, per: int = 80) -> DataFrame:
    """The documents that hold no item, with their columns."""
    bad = leaks(docs, items, width, per).select(F.col("doc_id").alias("d"), F.col("th").alias("h")).distinct()
    return docs.join(bad, docs["doc_id"].eqNullSafe(bad["d"]) & (F.xxhash64(F.coalesce(docs["text"], F.lit(""))) == bad["h"]), "left_anti")


def op3_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    return contaminated(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


ORACLE = r"""
WITH w AS (SELECT 0 AS kind, doc_id AS id, text FROM documents UNION ALL SELECT 1, item_id, text FROM benchmark),
s AS (SELECT kind, id, list_filter(regexp_split_to_array(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\x20\x09-\x0D]+'), lambda x: x <> '') AS w FROM w),
g AS (SELECT kind, id, CASE WHEN len(w) = 0 THEN [] WHEN len(w) < 5 THEN [len(w) || ':' || array_to_string(w, ' ')]
      ELSE list_distinct(list_transform(range(1, len(w) - 3), lambda i: w[i] || ' ' || w[i + 1] || ' ' || w[i + 2] || ' ' || w[i + 3] || ' ' || w[i + 4])) END AS g FROM s),
t AS (SELECT kind, id, len(g) AS n, unnest(g) AS k FROM g),
p AS (SELECT d.id AS doc_id, i.id AS item_id, count(*) AS c, any_value(i.n) AS n FROM t d JOIN t i ON d.kind = 0 AND i.kind = 1 AND d.k = i.k GROUP BY 1, 2),
h AS (SELECT doc_id, list_sort(list(item_id)) AS items, max(CAST(c AS DOUBLE) / n) AS c FROM p WHERE 100 * c >= 80 * n GROUP BY doc_id)
SELECT d.doc_id, h.doc_id IS NOT NULL AS contaminated, CAST(coalesce(len(h.items), 0) AS BIGINT) AS n_items, coalesce(h.items, []) AS items, coalesce(h.c, 0.0::DOUBLE) AS containment
FROM documents d LEFT JOIN h USING (doc_id)
"""
