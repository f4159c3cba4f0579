"""Size-aware heavy-light self-join of shingle sets by Jaccard similarity, and the classes that its links make.

Identical sets are collapsed first; a set is named by 64 bits of a digest of its sorted shingles.
Light sets (at most `x` shingles) list all subsets of the size that a partner of each possible size must share, so sets
meeting in a list are linked without a further test. Heavy sets go into inverted lists under the rare end of one global
order of shingles (counts over all texts, in a table of fixed size); lists are scanned for partners whose sizes and
places allow a link, and each such pair is tested on the whole sets. Both kinds reach down to 0.85 (x + 1), so no pair
falls between. `x` is where the counted cost of subsets and lists together is least.
Lists of hundreds of near copies would give all their pairs: so each list's sets are first tested against its least
set, and only lists that these links leave with different classes go on. Short ones give pairs; the sets of long ones
are compared by the block, all overlaps of a block in one product, and only links that join classes come out.

Defined results: a null or blank text has no shingles and is linked with nothing; repeated rows share a class; a null
doc_id gets its class's least id, or null; an empty table gives no rows; only doc_id and text are read.
"""

from __future__ import annotations

from collections.abc import Iterator
from hashlib import blake2b
from itertools import combinations
from math import comb

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from snapbracket.llm.common import cut, map_rows, mix, shingle_sets, shingles, signed, table
from snapbracket.llm.components import components

#: Cells of the table of shingle counts, and its parts when it is summed.
CELLS, PARTS = 1 << 18, 16
#: Bits of the filter that tells which texts' sets a test needs.
FILTER = 1 << 23
LIGHT_LIMIT = 40
#: So many rows of set names are broadcast at most; beyond that they are joined by key.
BROADCAST_ROWS = 1_000_000
#: Lists with more sets than this are not paired; their sets are compared by the block.
LONG_LIST = 8
#: Sets and shingles of one side of a block; shingles that are multiplied at once.
BLOCK_SETS, BLOCK_SHINGLES, COLUMNS = 2048, 2_000_000, 2048


def need(a: int, b: int, per: int) -> int:
    """Least overlap of linked sets of a and b shingles."""
    return -(-per * (a + b) // (100 + per))


def partners(n: int, per: int) -> range:
    return range(-(-per * n // 100), 100 * n // per + 1)


def prefix_length(n: int, per: int) -> int:
    return n - -(-per * n // 100) + 1


def light_rows(n: int, per: int) -> int:
    """Subsets that a light set of n shingles lists."""
    return sum(comb(n, need(n, b, per)) for b in partners(n, per) if need(n, b, per) <= min(n, b) and (b != n or need(n, b, per) < n))


def boundary(sizes: dict[int, int], per: int, weight: float = 8.0) -> int:
    """x of least cost: subset rows of sets up to x, and list rows (each weighing 1 + weight for its scan and tests) beyond."""
    best, at = None, 0
    for x in range(LIGHT_LIMIT + 1):
        cost = sum(c * light_rows(n, per) for n, c in sizes.items() if n <= x) + sum(c * prefix_length(n, per) * (1 + weight) for n, c in sizes.items() if n >= per * (x + 1) / 100)
        if best is None or cost < best:
            best, at = cost, x
    return at


def name_of(s: np.ndarray) -> int:
    return int.from_bytes(blake2b(s.tobytes(), digest_size=8).digest(), "little", signed=True) if len(s) else 0


def names_and_cells(docs: DataFrame, width: int) -> tuple[DataFrame, np.ndarray]:
    """(doc_id, n, fp) of every row, and how many shingles of all sets fall into each of CELLS cells: from the counts
    comes an order of shingles whose table has a fixed size and covers all texts."""
    step = CELLS // PARTS

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        c, salt = np.zeros(CELLS, np.int64), 0
        for b in batches:
            n, fp = [], []
            for s in shingle_sets(b["text"], width):
                n.append(len(s))
                fp.append(name_of(s))
                np.add.at(c, (s % np.uint64(CELLS)).astype(np.int64), 1)
            salt = (salt * 31 + sum(n)) % 32
            k = len(n)
            yield pa.RecordBatch.from_arrays([b["doc_id"].cast(pa.int64()), pa.array(n, pa.int64()), pa.array(fp, pa.int64()), pa.nulls(k, pa.int32()), pa.nulls(k, pa.int32()), pa.nulls(k, pa.binary())], ["doc_id", "n", "fp", "part", "salt", "c"])
        if c.any():
            none = pa.nulls(PARTS, pa.int64())
            yield pa.RecordBatch.from_arrays([none, none, none, pa.array(range(PARTS), pa.int32()), pa.array([salt] * PARTS, pa.int32()), pa.array([c[k * step : (k + 1) * step].tobytes() for k in range(PARTS)], pa.binary())], ["doc_id", "n", "fp", "part", "salt", "c"])

    def add(t: pa.Table) -> pa.Table:
        c = np.zeros(step, np.int64)
        for x in t["c"]:
            c += np.frombuffer(x.as_buffer(), np.int64)
        return pa.table({"part": t["part"][:1], "salt": t["salt"][:1], "c": pa.array([c.tobytes()], pa.binary())})

    both = cut(map_rows(docs, run, "doc_id long, n long, fp long, part int, salt int, c binary", "doc_id", "text"))
    schema = "part int, salt int, c binary"
    parts = both.where("part is not null").select("part", "salt", "c").groupBy("part", "salt").applyInArrow(add, schema).groupBy("part").applyInArrow(add, schema)
    out = np.zeros(CELLS, np.int64)
    for r in parts.collect():  # PARTS rows
        out[r["part"] * step : (r["part"] + 1) * step] = np.frombuffer(r["c"], np.int64)
    return both.where("part is null").select("doc_id", "n", "fp"), out


def lists(docs: DataFrame, cells, x: int, width: int, per: int) -> DataFrame:
    """(key, fp, n, pos, side): side -1 for a heavy set under a rare shingle, with its place; 0 or 1 for a light set under
    a subset that it shares with sets of its own size or with others (0 the smaller, 1 the larger)."""
    least = -(-per * (x + 1) // 100)

    def light(s: np.ndarray, n: int) -> tuple[list[int], list[int]]:
        keys, sides = [], []
        for b in partners(n, per):
            o = need(n, b, per)
            if b > x or o > min(n, b) or (b == n and o == n):
                continue
            tag = np.uint64((min(n, b) << 20) + (max(n, b) << 8) + o)
            for c in combinations(range(n), o):
                keys.append(int(mix(shingles(s[list(c)], o)[-1:] + tag).view(np.int64)[0]))
                sides.append(2 if b == n else int(n > b))
        return keys, sides

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen, order = set(), cells.value
        for b in batches:
            out = [[], [], [], [], []]
            for s in shingle_sets(b["text"], width):
                n, fp = len(s), name_of(s)
                if not n or fp in seen:
                    continue
                seen.add(fp)
                if n <= x:
                    keys, sides = light(s, n)
                    if keys:
                        out[0].append(np.array(keys, np.int64))
                        out[3].append(np.zeros(len(keys), np.int32))
                        out[4].append(np.array(sides, np.int32))
                        out[1].append(np.full(len(keys), fp, np.int64))
                        out[2].append(np.full(len(keys), n, np.int32))
                if n >= least:
                    p = prefix_length(n, per)
                    rank = order[(s % np.uint64(CELLS)).astype(np.int64)]
                    rare = s[np.lexsort((s, rank))[:p]]
                    out[0].append(signed(rare))
                    out[1].append(np.full(p, fp, np.int64))
                    out[2].append(np.full(p, n, np.int32))
                    out[3].append(np.arange(p, dtype=np.int32))
                    out[4].append(np.full(p, -1, np.int32))
            if out[0]:
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(v)) for v in out], ["key", "fp", "n", "pos", "side"])

    return map_rows(docs, run, "key long, fp long, n int, pos int, side int", "text")


def wanted_sets(docs: DataFrame, names: DataFrame, wanted: DataFrame, width: int) -> DataFrame:
    """(fp, s): the sets named in `wanted`, from one text each. A filter of fixed size spares most other texts."""
    rep = wanted.join(names.where("n > 0").groupBy("fp").agg(F.min("doc_id").alias("rep")), "fp")
    cell = rep.where("rep is not null").select(F.pmod("rep", F.lit(FILTER)).cast("int").alias("cell"))
    word = cell.select(F.expr("cell div 32").cast("int").alias("w"), F.expr("shiftleft(1L, cell % 32)").alias("bit"))
    mask = np.zeros(FILTER // 32, np.uint32)
    for r in word.groupBy("w").agg(F.bit_or("bit").alias("bits")).toLocalIterator():  # FILTER / 32 rows at most
        mask[r["w"]] = r["bits"]
    shared = docs.sparkSession.sparkContext.broadcast(mask)

    def pick(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m, seen = shared.value, set()
        for b in batches:
            i = b["doc_id"].cast(pa.int64())
            at = i.fill_null(0).to_numpy(zero_copy_only=False) % FILTER
            keep = pa.array((m[at >> 5] >> (at & 31).astype(np.uint32) & 1).astype(bool) | i.is_null().to_numpy(zero_copy_only=False))
            sets = [(name_of(s), s) for s in shingle_sets(b["text"].filter(keep), width)]
            new = [(f, s) for f, s in dict(sets).items() if f not in seen]
            seen.update(f for f, _ in new)
            yield pa.RecordBatch.from_arrays([pa.array([f for f, _ in new], pa.int64()), pa.array([s.tobytes() for _, s in new], pa.binary())], ["fp", "s"])

    return map_rows(docs, pick, "fp long, s binary", "doc_id", "text")


def small(rows: DataFrame) -> DataFrame:
    """rows (already written), to be broadcast if they are few."""
    return F.broadcast(rows) if rows.count() <= BROADCAST_ROWS else rows


def linked(p: np.ndarray, q: np.ndarray, per: int) -> bool:
    both = len(np.intersect1d(p, q, assume_unique=True))
    return 100 * both >= per * (len(p) + len(q) - both)


def tested(docs: DataFrame, names: DataFrame, pairs: DataFrame, width: int, per: int) -> DataFrame:
    """The pairs (u, v) of set names whose whole sets reach the similarity."""
    pairs = cut(pairs)
    wanted = cut(pairs.select(F.col("u").alias("fp")).union(pairs.select("v")).distinct())

    def test(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            keep = [linked(np.frombuffer(p.as_buffer(), np.uint64), np.frombuffer(q.as_buffer(), np.uint64), per) for p, q in zip(b["s"], b["z"], strict=True)]
            yield pa.RecordBatch.from_arrays([b["u"], b["v"]], ["u", "v"]).filter(pa.array(keep, pa.bool_()))

    sets = cut(wanted_sets(docs, names, wanted, width).join(small(wanted), "fp", "left_semi"))
    joined = sets.withColumnRenamed("fp", "v").withColumnRenamed("s", "z").join(small(pairs), "v").join(sets.withColumnRenamed("fp", "u"), "u")
    return map_rows(joined, test, "u long, v long", "u", "v", "s", "z").distinct()


def tested_stars(docs: DataFrame, names: DataFrame, pairs: DataFrame, width: int, per: int, salts: int = 64, hot: int = 512) -> DataFrame:
    """Like tested(), for pairs in which each v has one u. Sets travel to their centre u once; the centre's own set comes
    first and is kept while the others pass. A centre with more than `hot` others is copied to `salts` places."""
    pairs = cut(pairs)
    size = pairs.groupBy("u").agg(F.count("*").alias("c")).withColumn("k", F.when(F.col("c") > hot, F.lit(salts)).otherwise(F.lit(1)))
    rays = pairs.join(size, "u").select("u", F.col("v").alias("fp"), F.pmod("v", F.col("k")).cast("int").alias("salt"), F.lit(1).alias("own"))
    hubs = size.select("u", F.col("u").alias("fp"), F.explode(F.sequence(F.lit(0), (F.col("k") - 1).cast("int"))).alias("salt"), F.lit(0).alias("own"))
    places = cut(rays.union(hubs))
    sets = wanted_sets(docs, names, places.select("fp").distinct(), width)
    placed = sets.join(small(places), "fp").repartition("u", "salt").sortWithinPartitions("u", "salt", "own")

    def test(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        at, centre = None, None
        for b in batches:
            keep = []
            for u, salt, own, s in zip(b["u"].to_pylist(), b["salt"].to_pylist(), b["own"].to_pylist(), b["s"], strict=True):
                s = np.frombuffer(s.as_buffer(), np.uint64)
                if not own:
                    at, centre = (u, salt), s.copy()
                keep.append(bool(own) and at == (u, salt) and linked(centre, s, per))
            yield pa.RecordBatch.from_arrays([b["u"], b["fp"]], ["u", "v"]).filter(pa.array(keep, pa.bool_()))

    return map_rows(placed, test, "u long, v long", "u", "salt", "own", "fp", "s").distinct()


def block_links(sets: list[np.ndarray], per: int) -> list[tuple[int, int]]:
    """Links that join all sets of a block that links connect: overlaps are products of 0/1 rows over the shingles that
    occur twice or more, a few columns at a time."""
    n = np.array([len(s) for s in sets])
    _, back, c = np.unique(np.concatenate(sets), return_inverse=True, return_counts=True)
    twice = np.cumsum(c > 1) - 1
    owner = np.repeat(np.arange(len(sets)), n)
    used = c[back] > 1
    owner, column = owner[used], twice[back[used]]
    order = np.argsort(column, kind="stable")
    owner, column = owner[order], column[order]
    both = np.zeros((len(sets), len(sets)), np.float32)
    for start in range(0, int(column[-1]) + 1 if len(column) else 0, COLUMNS):
        x, y = np.searchsorted(column, (start, start + COLUMNS))
        m = np.zeros((len(sets), COLUMNS), np.float32)
        m[owner[x:y], column[x:y] - start] = 1
        both += m @ m.T
    root = list(range(len(sets)))

    def top(k: int) -> int:
        while root[k] != k:
            root[k] = root[root[k]]
            k = root[k]
        return k

    out = []
    for i, j in np.argwhere(np.triu(100 * both.astype(np.float64) >= per * (n[:, None] + n[None, :] - both.astype(np.float64)), 1)):
        p, q = top(int(i)), top(int(j))
        if p != q:
            root[q] = p
            out.append((int(i), int(j)))
    return out


def family_links(docs: DataFrame, names: DataFrame, rows: DataFrame, width: int, per: int) -> DataFrame:
    """(u, v): links between sets that share a long list; rows (key, fp, n, m) are all open lists.

    A set's family is its longest list together with a narrow class of sizes. Two families are compared if they meet in
    a long list, their sizes can link, and they meet in as many lists as a link between them needs. Families that such
    pairs connect are one block if that is small; else each family falls into blocks by hash, and every two blocks that
    must be compared meet in one group.
    """
    top = F.max(F.struct("m", "key")).over(Window.partitionBy("fp"))
    rows = rows.withColumn("top", top).where(F.col("top.m") > LONG_LIST)
    rows = cut(rows.select("key", "m", "fp", "n", F.xxhash64("top.key", F.floor(F.log(F.col("n")) / F.log(F.lit(1.05)) + 1e-9)).alias("fam")))
    own = cut(rows.select("fp", "n", "fam").distinct())
    size = cut(own.groupBy("fam").agg(F.ceil(F.greatest(F.count("*") / BLOCK_SETS, F.sum("n") / BLOCK_SHINGLES)).cast("int").alias("k")))
    met = rows.groupBy("key", "fam").agg(F.min("n").alias("lo"), F.max("n").alias("hi"), F.first("m").alias("m"))
    a, b = met.toDF("key", "f1", "lo1", "hi1", "m"), met.drop("m").toDF("key", "f2", "lo2", "hi2")
    fits = (F.col("f1") < F.col("f2")) & (100 * F.col("hi1") >= per * F.col("lo2")) & (100 * F.col("hi2") >= per * F.col("lo1"))
    both = a.join(b, "key").where(fits).groupBy("f1", "f2").agg(F.count("*").alias("c"), F.max("m").alias("m"), F.least(F.min("lo1"), F.min("lo2")).alias("lo"), F.greatest(F.max("hi1"), F.max("hi2")).alias("hi"))
    # a link between sets of lo .. hi shingles needs o - 0.85 n + 1 common lists for one of its two sizes n
    needs = F.col("lo") * per / (100 + per) + F.col("hi") * (per / (100 + per) - per / 100) - 1
    pairs = cut(both.where((F.col("m") > LONG_LIST) & (F.col("c") >= needs)).select("f1", "f2"))
    pairs = cut(pairs.join(small(size.toDF("f1", "k1")), "f1").join(small(size.toDF("f2", "k2")), "f2"))
    zone = components(pairs.select(F.col("f1").alias("u"), F.col("f2").alias("v"))).select(F.col("node").alias("fam"), "label")
    own = own.join(small(size.select("fam", "k")), "fam").join(zone, "fam", "left").withColumn("zone", F.coalesce("label", "fam")).drop("label")
    sums = own.groupBy("zone").agg((F.greatest(F.count("*") / BLOCK_SETS, F.sum("n") / BLOCK_SHINGLES) <= 1).alias("one"))
    own = cut(own.join(sums, "zone").withColumn("sub", F.pmod("fp", "k").cast("int")))
    single = own.where("one").select("fp", F.col("zone").alias("f1"), F.lit(0).alias("b1"), F.col("zone").alias("f2"), F.lit(0).alias("b2"))
    own = own.where("not one")
    upto = lambda k: F.sequence(F.lit(0), F.col(k) - 1)
    inner = own.select("fp", "fam", "sub", F.explode(upto("k")).alias("b")).select("fp", F.col("fam").alias("f1"), F.least("sub", "b").alias("b1"), F.col("fam").alias("f2"), F.greatest("sub", "b").alias("b2"))
    left = own.join(pairs, F.col("fam") == F.col("f1")).select("fp", "f1", F.col("sub").alias("b1"), "f2", F.explode(upto("k2")).alias("b2"))
    right = own.join(pairs, F.col("fam") == F.col("f2")).select("fp", "f1", F.explode(upto("k1")).alias("b1"), "f2", F.col("sub").alias("b2"))
    places = cut(single.union(inner).union(left).union(right))

    def test(t: pa.Table) -> pa.Table:
        fps = t["fp"].to_numpy()
        _, first = np.unique(fps, return_index=True)
        fps = fps[first]
        links = block_links([np.frombuffer(t["s"][int(k)].as_buffer(), np.uint64) for k in first], per)
        return pa.table({"u": pa.array([fps[i] for i, _ in links], pa.int64()), "v": pa.array([fps[j] for _, j in links], pa.int64())})

    sets = wanted_sets(docs, names, places.select("fp").distinct(), width)
    keys = ["f1", "b1", "f2", "b2"]
    return cut(sets.join(small(places), "fp").select(*keys, "fp", "s").groupBy(*keys).applyInArrow(test, "u long, v long"))


def near_classes(docs: DataFrame, width: int = 4, per: int = 85, rounds: int = 2) -> DataFrame:
    """(doc_id, n_shingles, component_id) of every row."""
    sc = docs.sparkSession.sparkContext
    names, cells = names_and_cells(docs, width)
    sizes = {r["n"]: r["c"] for r in names.where(F.col("n").between(1, 100 * LIGHT_LIMIT // per + 1)).groupBy("n").agg(F.approx_count_distinct("fp").alias("c")).collect()}
    by_key = Window.partitionBy("key", F.least("side", F.lit(0)))
    found = lists(docs, sc.broadcast(cells), boundary(sizes, per), width, per)
    found = found.withColumns({"lo": F.min("fp").over(by_key), "hi": F.max("fp").over(by_key), "s0": F.min("side").over(by_key), "s1": F.max("side").over(by_key)})
    found = cut(found.where("lo <> hi").dropDuplicates(["key", "fp", "side"]))
    heavy = found.where("side = -1")
    links = cut(found.where("side = 2 or (side in (0, 1) and s0 <> s1)").where("fp <> lo").select(F.col("lo").alias("u"), F.col("fp").alias("v")).distinct())
    for k in range(rounds):
        done = links.select(F.col("v").alias("fp"))
        star = heavy.where((F.col("pos") == k) & (F.col("fp") != F.col("lo"))).join(done, "fp", "left_anti").groupBy("fp").agg(F.min("lo").alias("u"))
        links = cut(links.union(tested_stars(docs, names, star.select("u", F.col("fp").alias("v")), width, per)))
    label = components(links).withColumnRenamed("node", "fp")
    placed = heavy.select("key", "fp", "n", "pos").join(label, "fp", "left").withColumn("label", F.coalesce("label", "fp"))
    at = Window.partitionBy("key")
    open_ = placed.withColumns({"l0": F.min("label").over(at), "l1": F.max("label").over(at), "m": F.count("*").over(at)})
    open_ = cut(open_.where("l0 <> l1").drop("l0", "l1"))
    blocks = family_links(docs, names, open_.select("key", "fp", "n", "m"), width, per)
    a = open_.where(F.col("m") <= LONG_LIST).drop("m")
    b = a.toDF(*(f"{c}_" if c != "key" else c for c in a.columns))
    over = F.least(F.col("pos"), F.col("pos_")) + F.least(F.col("n") - F.col("pos"), F.col("n_") - F.col("pos_"))
    near = (F.col("label") < F.col("label_")) & (100 * F.least("n", "n_") >= per * F.greatest("n", "n_")) & ((100 + per) * over >= per * (F.col("n") + F.col("n_")))
    # Whichever prefix ends first lies wholly before the other's end, so what it does not share is not in the other set.
    # A pair that also meets in a long list may look worse here than it is, but blocks compare it.
    both = a.join(b, "key").where(near).groupBy(F.col("fp").alias("u"), F.col("fp_").alias("v")).agg(F.count("*").alias("c"), F.first("n").alias("n"), F.first("n_").alias("n_"))
    o = F.ceil((F.col("n") + F.col("n_")) * per / (100 + per) - 1e-9)
    enough = lambda n: F.col("c") >= (n - F.ceil(n * per / 100 - 1e-9) + 1) - (n - o)
    rest = both.where(enough(F.col("n")) | enough(F.col("n_"))).select("u", "v")
    links = links.union(blocks).union(tested(docs, names, rest, width, per))
    label = components(links).select(F.col("node").alias("fp"), "label")
    placed = names.join(label, "fp", "left").withColumn("label", F.when(F.col("n") > 0, F.coalesce("label", "fp")))
    ids = placed.where("n > 0").groupBy("label").agg(F.min("doc_id").alias("component_id"))
    j = placed.join(ids, "label", "left")
    return j.select("doc_id", F.col("n").alias("n_shingles"), F.when(F.col("n") > 0, F.col("component_id")).otherwise(F.col("doc_id")).alias("component_id"))


def representatives(docs: DataFrame, width: int = 4, per: int = 85) -> DataFrame:
    """One document of each class, the one with the least id, with its columns; rows without shingles or id stay."""
    gone = near_classes(docs, width, per).where("n_shingles > 0 and component_id <> doc_id").select(F.col("doc_id").alias("gone_id")).distinct()
    left = docs.join(gone, docs["doc_id"] == gone["gone_id"], "left_anti")
    return left.where("doc_id is not null").dropDuplicates(["doc_id"]).union(left.where("doc_id is null"))


def op9_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_classes(table(spark, sf_dir, "documents"))


ORACLE = r"""
WITH RECURSIVE d AS (SELECT doc_id, list_filter(regexp_split_to_array(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\x20\x09-\x0D]+'), lambda x: x <> '') AS w FROM documents),
s AS (SELECT doc_id, CASE WHEN len(w) = 0 THEN [] WHEN len(w) < 4 THEN [array_to_string(w, ' ')]
      ELSE list_distinct(list_transform(range(1, len(w) - 2), lambda i: w[i] || ' ' || w[i + 1] || ' ' || w[i + 2] || ' ' || w[i + 3])) END AS g FROM d),
t AS (SELECT doc_id, len(g) AS n, unnest(g) AS k FROM s),
p AS (SELECT a.doc_id AS u, b.doc_id AS v, count(*) AS c, any_value(a.n) AS n, any_value(b.n) AS m
      FROM t a JOIN t b ON a.k = b.k AND a.doc_id <> b.doc_id AND 100 * least(a.n, b.n) >= 85 * greatest(a.n, b.n) GROUP BY ALL),
l AS (SELECT u, v FROM p WHERE 100 * c >= 85 * (n + m - c)),
r AS (SELECT u, v FROM l UNION SELECT r.u, l.v FROM r JOIN l ON r.v = l.u)
SELECT s.doc_id, CAST(len(s.g) AS BIGINT) AS n_shingles, least(s.doc_id, coalesce(min(r.v), s.doc_id)) AS component_id
FROM s LEFT JOIN r ON r.u = s.doc_id GROUP BY s.doc_id, s.g
"""
