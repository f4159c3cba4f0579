"""Vector best-fit packing of token sequences.

A bin has three capacities: tokens, documents and attention cost (sum of squared lengths). Pieces are taken by falling
length; each goes to the open bin it still fits under every capacity, best by the chosen score: `dot` (the largest
weighted dot product of demand and residual capacity relative to the bin's) or `norm` (the smallest weighted residual
norm after placing). Bins in the same state are one group with a count and pieces of the same length are placed in
bulk, so the plan is made from the histogram of lengths alone: its work depends on the number of distinct lengths, not
on the number of pieces. Executors then find each piece's place from its rank among the pieces of its length.

Ranks come from counts by (length, salt), so no length, however frequent, is ranked in one task.

Defined results: a null or empty text is its end token alone; repeated rows are packed apart; a null doc_id is kept;
an empty table gives no rows; columns other than doc_id and text are not read.
"""

from __future__ import annotations

import zlib
from collections import defaultdict
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from snapbracket.llm.common import cut, map_rows, table


@dataclass(frozen=True)
class Capacity:
    tokens: int = 2048
    documents: int = 2048
    cost: int = 2048 * 2048
    weights: tuple[float, float, float] = (1.0, 0.2, 0.2)
    score: str = "norm"


def piece_lengths(n: int, limit: int) -> list[int]:
    """Only the first piece of a cut document may be shorter than the limit."""
    first = n % limit or limit
    return [first] + [limit] * ((n - first) // limit)


class _Groups:
    """Open bins by state (residual tokens, documents, cost); each group is a pattern and how many bins have it."""

    def __init__(self, cap: Capacity) -> None:
        self.cap, self.by = cap, defaultdict(list)

    def rank(self, state: tuple[int, int, int], need: tuple[int, int, int]) -> float:
        full = (self.cap.tokens, self.cap.documents, self.cap.cost)
        if self.cap.score == "dot":
            return -sum(w * (r / f) * (d / f) for w, r, d, f in zip(self.cap.weights, state, need, full, strict=True))
        return sum(w * ((r - d) / f) ** 2 for w, r, d, f in zip(self.cap.weights, state, need, full, strict=True))

    def best(self, need: tuple[int, int, int]) -> tuple[int, int, int] | None:
        fits = [s for s in self.by if s[0] >= need[0] and s[1] >= need[1] and s[2] >= need[2]]
        return min(fits, key=lambda s: (self.rank(s, need), s)) if fits else None


def plan(lengths: dict[int, int], cap: Capacity = Capacity()) -> list[tuple[tuple[tuple[int, int], ...], int]]:
    """Best-fit decreasing on a histogram: (pattern, bins), a pattern being (length, how many) by falling length."""
    g = _Groups(cap)
    done: list[tuple[tuple[tuple[int, int], ...], int]] = []
    order = sorted((n for n in lengths if lengths[n]), reverse=True)
    smallest = order[-1] if order else 0
    fresh = (cap.tokens, cap.documents, cap.cost)

    def put(pattern: tuple, state: tuple[int, int, int], bins: int) -> None:
        if bins:
            if state[0] < smallest or state[1] < 1 or state[2] < smallest * smallest:
                done.append((pattern, bins))
            else:
                g.by[state].append((pattern, bins))

    for n in order:
        left, need = lengths[n], (n, 1, n * n)
        if n > cap.tokens or n * n > cap.cost or cap.documents < 1:
            raise ValueError(f"a piece of {n} tokens fits no bin")
        while left:
            state = g.best(need)
            if state is None:
                each = min(cap.tokens // n, cap.documents, cap.cost // (n * n))
                bins, rest = divmod(left, each)
                put(((n, each),), (fresh[0] - each * n, fresh[1] - each, fresh[2] - each * n * n), bins)
                put(((n, rest),) if rest else (), (fresh[0] - rest * n, fresh[1] - rest, fresh[2] - rest * n * n), 1 if rest else 0)
                left = 0
                break
            # a placed piece leaves the bin best for the next one of its length under either score only if it fits again
            pattern, bins = g.by[state].pop()
            if not g.by[state]:
                del g.by[state]
            each = min(state[0] // n, state[1], state[2] // (n * n)) if cap.score == "norm" else 1
            used = min(bins, left // each)
            if used:
                put((*pattern, (n, each)), (state[0] - each * n, state[1] - each, state[2] - each * n * n), used)
                left -= used * each
                bins -= used
            elif left:
                put((*pattern, (n, left)), (state[0] - left * n, state[1] - left, state[2] - left * n * n), 1)
                left, bins = 0, bins - 1
            put(pattern, state, bins)
    for groups in g.by.values():
        done += groups
    merged: dict[tuple, int] = defaultdict(int)
    for pattern, bins in done:
        total: dict[int, int] = defaultdict(int)
        for n, c in pattern:
            total[n] += c
        merged[tuple(sorted(total.items(), reverse=True))] += bins
    return sorted(merged.items(), reverse=True)


class Layout:
    """Where the piece of a length with a given rank lies: arrays over (length, first rank)."""

    def __init__(self, patterns: list[tuple[tuple[tuple[int, int], ...], int]]) -> None:
        taken: dict[int, int] = defaultdict(int)
        rows, base = [], 0
        for pattern, bins in patterns:
            at = 0
            for n, each in pattern:
                rows.append((n, taken[n], each, base, at))
                taken[n] += each * bins
                at += n * each
            base += bins
        rows.sort()
        self.bins = base
        self.length, self.first, self.each, self.base, self.at = np.array(rows, np.int64).reshape(-1, 5).T
        self.spans = {int(n): (int(np.searchsorted(self.length, n)), int(np.searchsorted(self.length, n, "right"))) for n in np.unique(self.length)}

    def place(self, lengths: np.ndarray, ranks: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        row = np.zeros(len(lengths), np.int64)
        for n in np.unique(lengths):
            a, b = self.spans[int(n)]
            m = lengths == n
            row[m] = a + np.searchsorted(self.first[a:b], ranks[m], "right") - 1
        k = ranks - self.first[row]
        return self.base[row] + k // self.each[row], self.at[row] + k % self.each[row] * lengths


def default_tokenizer() -> str:
    from snapbracket import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.json")


class ByteTokens:
    """Ids of the byte-level vocabulary in a tokenizer file. Ordinary text goes through the ranks of the same vocabulary
    where a file of ranks lies beside it (the same ids, several times faster); texts that name a special token go through
    the tokenizer file itself."""

    def __init__(self, path: str) -> None:
        import base64
        from pathlib import Path

        from tokenizers import Tokenizer

        self.whole = Tokenizer.from_file(path)
        self.special = [t.content for t in self.whole.get_added_tokens_decoder().values()]
        self.fast, ranks = None, Path(path).with_suffix(".tiktoken")
        if ranks.exists():
            from snapbracket import _tokenizer_assets
            import tiktoken

            table = {base64.b64decode(a): int(b) for a, b in map(bytes.split, ranks.read_bytes().splitlines())}
            self.fast = tiktoken.Encoding(Path(path).stem, pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=table, special_tokens={}).encode_ordinary

    def __call__(self, text: str) -> list[int]:
        if self.fast is None or any(s in text for s in self.special):
            return self.whole.encode(text, add_special_tokens=False).ids
        return self.fast(text)


_LOADED: dict[str, ByteTokens] = {}


def pieces(docs: DataFrame, path: str | None = None, limit: int = 2048, end: int = 0, with_ids: bool = False) -> DataFrame:
    """(doc_id, piece, start, length, ids_crc32[, ids]) of every piece of every text."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        where = path or default_tokenizer()
        if where not in _LOADED:
            _LOADED[where] = ByteTokens(where)
        tokens = _LOADED[where]
        for b in batches:
            out = [[], [], [], [], [], []]
            for i, t in zip(b["doc_id"].to_pylist(), b["text"], strict=True):
                ids = np.array([*tokens(t.as_py() or ""), end], "<u4")
                at = 0
                for k, n in enumerate(piece_lengths(len(ids), limit)):
                    own = ids[at : at + n]
                    for column, v in zip(out, (i, k, at, n, zlib.crc32(own.tobytes()), own if with_ids else None), strict=True):
                        column.append(v)
                    at += n
            arrays = [pa.array(out[0], pa.int64()), pa.array(out[1], pa.int32()), *(pa.array(c, pa.int64()) for c in out[2:5])]
            names = ["doc_id", "piece", "start", "length", "ids_crc32"]
            if with_ids:
                arrays, names = [*arrays, pa.array(out[5], pa.list_(pa.int64()))], [*names, "ids"]
            yield pa.RecordBatch.from_arrays(arrays, names)

    return map_rows(docs, run, "doc_id long, piece int, start long, length long, ids_crc32 long" + ", ids array<long>" * with_ids, "doc_id", "text")


def ranked(p: DataFrame, salts: int = 256) -> DataFrame:
    """Adds rank: from 0 among the pieces of each length, any order that depends on the rows alone."""
    s = p.withColumn("salt", F.pmod(F.xxhash64("doc_id", "piece", "ids_crc32"), F.lit(salts)).cast("int"))
    c = s.groupBy("length", "salt").agg(F.count("*").alias("c"))
    before = F.coalesce(F.sum("c").over(Window.partitionBy("length").orderBy("salt").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    c = c.select(F.col("length").alias("l"), F.col("salt").alias("z"), before.alias("before"))
    own = F.row_number().over(Window.partitionBy("length", "salt").orderBy("doc_id", "piece", "ids_crc32", "start")) - 1
    return s.withColumn("own", own).join(c, (F.col("length") == F.col("l")) & (F.col("salt") == F.col("z"))).withColumn("rank", (F.col("before") + F.col("own")).cast("long")).drop("l", "z", "before", "own", "salt")


def packed(docs: DataFrame, path: str | None = None, cap: Capacity = Capacity(), end: int = 0) -> DataFrame:
    """One row a piece: doc_id, piece, start, length, ids_crc32, sequence_id, offset."""
    p = cut(pieces(docs, path, cap.tokens, end))
    histogram = {r["length"]: r["c"] for r in p.groupBy("length").agg(F.count("*").alias("c")).collect()}  # cap.tokens rows at most
    layout = p.sparkSession.sparkContext.broadcast(Layout(plan(histogram, cap)))
    names = ["doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            s, o = layout.value.place(b["length"].to_numpy(zero_copy_only=False), b["rank"].to_numpy(zero_copy_only=False)) if b.num_rows else ([], [])
            yield pa.RecordBatch.from_arrays([b[c] for c in names[:5]] + [pa.array(s, pa.int64()), pa.array(o, pa.int64())], names)

    return map_rows(ranked(p), run, "doc_id long, piece int, start long, length long, ids_crc32 long, sequence_id long, offset long", *names[:5], "rank")


def op10_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packed(table(spark, sf_dir, "documents"))
