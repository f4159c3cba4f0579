"""Prediction by partial matching over bytes: a context trie with escapes and symbol exclusion.

Adaptive: `adaptive_log10` learns while it reads one text. Pretrained: Spark counts the (order + 1)-byte windows of the
training texts, and `Model` scores any text against them, all positions of a batch at once. At each place the longest
context in the trie predicts; an unseen symbol costs an escape to the next shorter context, where the symbols of the
longer one no longer count. Below the empty context all bytes left are equally likely. A byte that UTF-8 never uses
ends each text, so probabilities of all texts sum to one.

Every counted (context, symbol) pair is kept. Windows are dealt into parts by the last SPLIT bytes of their context, so a
part has all pairs of the longer contexts that it needs; those of shorter contexts, of which an alphabet of 256 bytes
allows only so many, are sent to every part. A part scores each of its distinct windows once, and the blocks of texts
that asked for a window get its score back.

Beside it stands the plain word model with add-one counts. A word's count is looked up exactly for the whole
vocabulary: texts are dealt into blocks, each block asks for its distinct words only, and the answers come back to it.
Words are told apart by 64-bit hashes.

Defined results: a null text is empty, and has the end token only; a null doc_id counts as the empty text in crc32;
repeated rows get equal answers; with no training text all counts are 0; an empty table gives no rows; only doc_id and
text are read.
"""

from __future__ import annotations

from collections import defaultdict
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from snapbracket.llm.common import crc_bucket, cut, hashed_words, id_bucket, light_batches, signed, table, words_of

ORDER = 5
#: Documents in a block.
BLOCK = 4096
#: Bytes of context by which windows are dealt into parts, and distinct windows in a part.
SPLIT, PART = 3, 1 << 19
#: Bytes of text whose windows are made at once.
PIECE = 1 << 20


def plain_bytes(text: str | None) -> bytes:
    """What is scored: the lower-cased words, one space between them."""
    return b" ".join(words_of(text))


def windows(texts: list[bytes], order: int = ORDER) -> tuple[np.ndarray, np.ndarray]:
    """For each symbol of each text, its end included, the symbol behind its `order` bytes before as one number (zeros
    before the start); and each text's first place."""
    pad = bytes(order)
    flat = np.frombuffer(b"".join([pad + t + b"\xff" for t in texts]), np.uint8)
    sizes = np.array([len(t) + 1 + order for t in texts], np.int64)
    key = flat.astype(np.uint64)
    for k in range(1, order + 1):
        key[k:] |= flat[: len(flat) - k].astype(np.uint64) << np.uint64(8 * k)
    ends = np.cumsum(sizes)
    real = np.ones(len(flat), bool)
    for k in range(order):
        real[ends - sizes + k] = False
    return key[real], np.concatenate([[0], np.cumsum(sizes - order)])


class Table:
    """Open addressing over numpy arrays: numbers to places in an array."""

    _NONE = np.uint64(0xFFFFFFFFFFFFFFFF)

    def __init__(self, keys: np.ndarray) -> None:
        bits = max(4, int(2 * len(keys)).bit_length())
        self.shift, self.mask = np.uint64(64 - bits), (1 << bits) - 1
        self.keys, self.at = np.full(1 << bits, self._NONE), np.full(1 << bits, -1, np.int32)
        left, slot = np.arange(len(keys)), self._slot(keys)
        while len(left):
            free = self.at[slot] < 0
            _, first = np.unique(np.where(free, slot, -1), return_index=True)
            put = np.zeros(len(left), bool)
            put[first] = True
            put &= free
            self.at[slot[put]], self.keys[slot[put]] = left[put], keys[left[put]]
            left, slot = left[~put], (slot[~put] + 1) & self.mask

    def _slot(self, keys: np.ndarray) -> np.ndarray:
        return ((keys * np.uint64(0x9E3779B97F4A7C15)) >> self.shift).astype(np.int64)

    def find(self, keys: np.ndarray) -> np.ndarray:
        slot = self._slot(keys)
        got = self.keys[slot]
        out = np.where(got == keys, self.at[slot], -1)
        left = np.flatnonzero((got != keys) & (got != self._NONE))
        slot = slot[left]
        while len(left):
            slot = (slot + 1) & self.mask
            got = self.keys[slot]
            hit = got == keys[left]
            out[left[hit]] = self.at[slot[hit]]
            go = ~hit & (got != self._NONE)
            left, slot = left[go], slot[go]
        return out


class Model:
    """Log10 probabilities of symbols behind contexts. pairs[k]: sorted numbers of (context of k bytes, symbol), counts.

    Escape methods: "C" gives a context's escapes the weight of its distinct symbols, "D" takes half a count from each;
    to both comes the count of what followed the context but was left out of the trie.
    """

    def __init__(self, pairs: list[tuple[np.ndarray, np.ndarray]], escape: str = "C") -> None:
        less, share = {"C": (0.0, 1.0), "D": (0.5, 0.5)}[escape]
        self.order = len(pairs) - 1
        self.pair, self.ctx, self.top, self.weight, self.den, self.esc, self.open = [], [], [], [], [], [], []
        before: tuple | None = None
        for k, (keys, counts) in enumerate(pairs):
            counts = counts.astype(np.float64)
            ctx, first = np.unique(keys >> np.uint64(8), return_index=True)
            sums = lambda x: np.add.reduceat(x, first) if len(first) else np.zeros(0)  # noqa: B023, E731
            n, d = sums(counts), sums(np.ones(len(keys)))
            lost = np.zeros(len(ctx))
            if before:  # what follows a context altogether is the count of the context itself, one order below
                table, weights, *_ = before
                at = table.find(ctx)
                lost = np.where(at >= 0, np.maximum(weights[at] - n, 0), 0)
            total = n - less * d + share * d + lost
            own = np.repeat(np.arange(len(ctx)), np.diff(np.append(first, len(keys))))
            with np.errstate(divide="ignore"):
                self.weight.append(np.log10(counts - less))
                self.top.append(self.weight[-1] - np.log10(total)[own])
                den, esc = [np.log10(total)], [np.log10(share * d + lost)]
                opened = np.ones(len(ctx), bool)
                if before:
                    # what the parent context has left once this context's symbols are out
                    table, weights, ptable, pn, pd, plost = before
                    mask = np.uint64((1 << 8 * k) - 1)
                    gone = sums(weights[table.find(keys & mask)])
                    parent = ptable.find(ctx & np.uint64((1 << 8 * (k - 1)) - 1))
                    left = pd[parent] - d
                    den.append(np.log10(np.maximum(pn[parent] - less * pd[parent] - (gone - less * d) + share * left + plost[parent], 1e-300)))
                    esc.append(np.log10(np.maximum(share * left + plost[parent], 1e-300)))
                    opened = left + plost[parent] > 0
            self.pair.append(Table(keys))
            self.ctx.append(Table(ctx))
            self.den.append(den)
            self.esc.append(esc)
            self.open.append(opened)
            before = (self.pair[-1], counts, self.ctx[-1], n, d, lost)
        self.seen = len(pairs[0][0])

    def log10(self, keys: np.ndarray) -> np.ndarray:
        at = self.pair[self.order].find(keys)
        out = np.where(at >= 0, self.top[self.order][at] if len(self.top[self.order]) else 0.0, 0.0)
        left = np.flatnonzero(at < 0)
        key, child = keys[left], np.full(len(left), -1, np.int64)
        for k in range(self.order, -1, -1):
            low = np.uint64((1 << 8 * (k + 1)) - 1)
            ctx = self.ctx[k].find((key & low) >> np.uint64(8)).astype(np.int64)
            sym = self.pair[k].find(key & low).astype(np.int64)
            shut, inner = np.zeros(len(left), bool), child >= 0
            if inner.any():
                shut[inner] = ~self.open[k + 1][child[inner]]
            live = (ctx >= 0) & ~shut
            den, esc = np.zeros(len(left)), np.zeros(len(left))
            new, old = live & (child < 0), live & (child >= 0)
            den[new], esc[new] = self.den[k][0][ctx[new]], self.esc[k][0][ctx[new]]
            if k < self.order:
                den[old], esc[old] = self.den[k + 1][1][child[old]], self.esc[k + 1][1][child[old]]
            hit = live & (sym >= 0)
            out[left[hit]] += self.weight[k][sym[hit]] - den[hit]
            miss = live & ~hit
            out[left[miss]] += esc[miss] - den[miss]
            child = np.where(ctx >= 0, ctx, child)
            go = ~hit
            left, key, child = left[go], key[go], child[go]
        out[left] -= np.log10(256 - self.seen) if self.seen < 256 else 0.0
        return out


def adaptive_log10(text: bytes, order: int = ORDER, share: float = 1.0) -> float:
    """Log10 probability of a text under a model that learns from the text alone while it reads it (method C)."""
    counts: list[dict[bytes, dict[int, int]]] = [defaultdict(lambda: defaultdict(int)) for _ in range(order + 1)]
    data, total = bytes(order) + text + b"\xff", 0.0
    for i in range(order, len(data)):
        s, out = data[i], frozenset()
        for k in range(order, -1, -1):
            own = counts[k].get(data[i - k : i])
            if not own:
                continue
            left = {x: c for x, c in own.items() if x not in out}
            if left:
                whole = sum(left.values()) + share * len(left)
                if s in left:
                    total += np.log10(left[s] / whole)
                    break
                total += np.log10(share * len(left) / whole)
            out = out | own.keys()
        else:
            total -= np.log10(256 - len(out))
        for k in range(order + 1):
            counts[k][data[i - k : i]][s] += 1
    return float(total)


def _blocks(docs: DataFrame, n: int) -> DataFrame:
    return docs.select("doc_id", "text").withColumn("block", F.pmod(F.xxhash64("doc_id", "text"), F.lit(n)).cast("int"))


def _run_lengths(x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    x = np.sort(x)
    first = np.flatnonzero(np.concatenate([[True], x[1:] != x[:-1]])) if len(x) else np.zeros(0, np.int64)
    return x[first], np.diff(np.append(first, len(x)))


def _merged(keys: list[np.ndarray], counts: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    """Sorted distinct keys of several lists and the sums of their counts."""
    if not keys:
        return np.zeros(0, np.uint64), np.zeros(0, np.int64)
    k, c = np.concatenate(keys), np.concatenate(counts)
    order = np.argsort(k, kind="stable")
    k, c = k[order], c[order]
    del order
    first = np.flatnonzero(np.concatenate([[True], k[1:] != k[:-1]])) if len(k) else np.zeros(0, np.int64)
    return k[first], np.add.reduceat(c, first) if len(k) else c


def _together(runs: Iterable[tuple[np.ndarray, np.ndarray]]) -> tuple[np.ndarray, np.ndarray]:
    """As `_merged`, of lists that are brought together as they come, so that what is held is about twice the answer."""
    keys, counts, fresh = [], [], 0
    for k, m in runs:
        keys.append(k)
        counts.append(m)
        fresh += len(k)
        if len(keys) > 1 and fresh > len(keys[0]) // 2:
            k, m = _merged(keys, counts)
            keys, counts, fresh = [k], [m], 0
    return _merged(keys, counts)


def _pieces(texts: Iterable[str | None]) -> Iterator[tuple[int, int, list[bytes]]]:
    """Runs of texts of PIECE bytes or a little more: first and last (exclusive) text, and what is scored of each."""
    a, own, size = 0, [], 0
    for t in texts:
        own.append(plain_bytes(t))
        size += len(own[-1]) + 1
        if size >= PIECE:
            yield a, a + len(own), own
            a, own, size = a + len(own), [], 0
    if own:
        yield a, a + len(own), own


def _each(column: pa.ChunkedArray) -> Iterator[str | None]:
    """The texts of a column, one at a time."""
    return (x.as_py() for x in column)


def _block_windows(texts: Iterable[str | None], train: np.ndarray, order: int) -> tuple[np.ndarray, np.ndarray]:
    """Sorted distinct windows of a block's texts, and how often each occurs in those learned from."""

    def runs():
        for a, b, texts_ in _pieces(texts):
            for learned in (True, False):
                own = [x for x, is_train in zip(texts_, train[a:b], strict=True) if is_train == learned]
                if own:
                    k, m = _run_lengths(windows(own, order)[0])
                    yield k, m * learned

    return _together(runs())


def _block_words(texts: pa.ChunkedArray, train: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Sorted distinct hashes of the words of a block's texts, and how often each occurs in those learned from."""

    def runs():
        for a, b, h, first in hashed_words(texts.combine_chunks()):
            mine = np.repeat(train[a:b], np.diff(first))
            for learned in (True, False):
                k, m = _run_lengths(h[mine == learned])
                yield k, m * learned

    return _together(runs())


def _word_scores(texts: pa.ChunkedArray, h: np.ndarray, total: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Of each text the number of words, of those among h, and the sum of log10(count + 1) of all; total has the counts of h."""
    place, total = Table(h), np.append(total, 0.0)
    n, known, base = (np.zeros(len(texts), kind) for kind in (np.int64, np.int64, np.float64))
    for a, b, words, first in hashed_words(texts.combine_chunks()):
        c = total[place.find(words)]  # place -1: no count
        n[a:b] = np.diff(first)
        some, at = a + np.flatnonzero(n[a:b]), first[:-1][n[a:b] > 0]
        if len(some):
            known[some], base[some] = np.add.reduceat((c > 0).astype(np.int64), at), np.add.reduceat(np.log10(c + 1), at)
    return n, known, base


def _window_scores(texts: pa.ChunkedArray, keys: np.ndarray, x: np.ndarray, order: int) -> np.ndarray:
    """Of each text the sum of its windows' scores x, which keys has all of."""
    place, out = Table(keys), np.zeros(len(texts))
    for a, b, own in _pieces(_each(texts)):
        k, at = windows(own, order)
        out[a:b] = np.add.reduceat(x[place.find(k)], at[:-1])
    return out


def _short_pairs(grams: DataFrame, split: int) -> list[tuple[np.ndarray, np.ndarray]]:
    """Sorted pairs and counts of the orders below `split`: 256 ** (order + 1) pairs an order at most, whatever the corpus."""
    if not split:
        return []
    by_order = grams.where("c > 0").select(F.explode(F.array(*(F.struct(F.lit(k).alias("k"), F.col("h").bitwiseAND((1 << 8 * (k + 1)) - 1).alias("key")) for k in range(split)))).alias("x"), "c")
    t = by_order.groupBy("x").agg(F.sum("c").alias("c")).select("x.k", "x.key", "c").toArrow()
    k, key, c = t["k"].to_numpy(), t["key"].to_numpy().view(np.uint64), t["c"].to_numpy()
    pairs = []
    for o in range(split):
        at = np.flatnonzero(k == o)
        at = at[np.argsort(key[at])]
        pairs.append((key[at], c[at]))
    return pairs


def scored(docs: DataFrame, modulo: int = 7, held: int = 2, order: int = ORDER, escape: str = "C", block: int = BLOCK) -> DataFrame:
    """(doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score) of every row; documents whose id's crc32
    leaves `held` modulo `modulo` are not learned from."""
    spark = docs.sparkSession
    light_batches(spark)
    blocked = _blocks(docs, max(1, -(-docs.count() // block)))

    def gather(t: pa.Table) -> pa.Table:
        train = np.array([r != held for r in crc_bucket(t["doc_id"].to_pylist(), modulo)], bool)
        h, c = _block_words(t["text"], train)
        k, m = _block_windows(_each(t["text"]), train, order)
        own = t["block"][0].as_py()
        kinds = np.concatenate([np.zeros(len(h), np.int32), np.ones(len(k), np.int32)])
        return pa.table({"kind": kinds, "block": np.full(len(kinds), own, np.int32), "h": pa.chunked_array([signed(h), signed(k)]), "c": pa.chunked_array([c, m])})

    asked = cut(blocked.groupBy("block").applyInArrow(gather, "kind int, block int, h long, c long"), "zstd")
    wanted = asked.where("kind = 0").select("block", "h", "c")
    counts = wanted.groupBy("h").agg(F.sum("c").alias("total")).where("total > 0")
    answers = cut(wanted.select("block", "h").join(counts, "h"))
    size = answers.groupBy("h").agg(F.first("total").alias("t")).agg(F.count("*").alias("v"), F.coalesce(F.sum("t"), F.lit(0)).alias("n")).first()
    trained = docs.where(id_bucket("doc_id", modulo) != held).count()
    n, v = size["n"] + trained, size["v"] + (trained > 0)

    split = min(SPLIT, order)
    grams = cut(asked.where("kind = 1").groupBy("h").agg(F.sum("c").alias("c")), "zstd")
    short = spark.sparkContext.broadcast(_short_pairs(grams, split))

    def weigh(t: pa.Table) -> pa.Table:
        h, c = t["h"].to_numpy().view(np.uint64), t["c"].to_numpy()
        pairs, learned = list(short.value), c > 0
        for k in range(split, order + 1):
            key, back = np.unique(h[learned] & np.uint64((1 << 8 * (k + 1)) - 1), return_inverse=True)
            pairs.append((key, np.bincount(back, c[learned], len(key)).astype(np.int64)))
        return pa.table({"h": t["h"], "x": Model(pairs, escape).log10(h)})

    ends = F.shiftrightunsigned("h", 8).bitwiseAND((1 << 8 * split) - 1)
    parted = grams.withColumn("part", F.pmod(F.xxhash64(ends), F.lit(max(1, -(-grams.count() // PART)))))
    weights = cut(parted.groupBy("part").applyInArrow(weigh, "h long, x double"), "zstd")
    told = asked.where("kind = 1").select("block", "h").join(weights, "h").select("block", F.lit(1).alias("kind"), "h", "x")
    told = told.union(answers.select("block", F.lit(0).alias("kind"), "h", F.col("total").cast("double").alias("x")))

    def score(docs_: pa.Table, found: pa.Table) -> pa.Table:
        ids = docs_["doc_id"].to_pylist()
        key, x, gram = found["h"].to_numpy().view(np.uint64), found["x"].to_numpy(), found["kind"].to_numpy() == 1
        words, n_known, base = _word_scores(docs_["text"], key[~gram], x[~gram])
        tokens = words + 1
        base = base + np.log10(trained + 1) - tokens * np.log10(n + v + 1)
        out = _window_scores(docs_["text"], key[gram], x[gram], order)
        rest = [r == held for r in crc_bucket(ids, modulo)]
        return pa.table({"doc_id": pa.array(ids, pa.int64()), "held_out": rest, "n_tokens": tokens, "n_known": n_known + int(trained > 0), "train_tokens": np.full(len(ids), n, np.int64), "base_score": base, "score": out})

    schema = "doc_id long, held_out boolean, n_tokens long, n_known long, train_tokens long, base_score double, score double"
    empty = pa.schema([("doc_id", pa.int64()), ("held_out", pa.bool_()), ("n_tokens", pa.int64()), ("n_known", pa.int64()), ("train_tokens", pa.int64()), ("base_score", pa.float64()), ("score", pa.float64())])
    both = lambda d, f: score(d, f) if d.num_rows else empty.empty_table()
    return blocked.groupBy("block").cogroup(told.groupBy("block")).applyInArrow(both, schema)


def op7_ppm_scoring(spark: SparkSession, sf_dir: str) -> DataFrame:
    return scored(table(spark, sf_dir, "documents"))
