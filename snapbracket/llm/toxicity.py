"""Toxicity by a linear classifier that is trained to ignore which group a sentence names.

Features are the distinct words of a text and their beginnings; a text's logit is the sum of its words' weights.
Training minimises logistic loss with an L1 penalty and the squared change of every labelled text's logit when a name in
it is swapped for each other name of its family: so a name's own weight is pulled to that of its counterparts. A labelled
text that names no group is given a mention, the names being dealt in turn within each class: a mention then tells nothing
of the class, and taking it away again is a change that is penalised as well. So neutral mentions of a group do not look
toxic. Only features whose frequencies in the two classes differ by `screen` standard errors take part, and
names themselves.

The labelled sample is bounded: at most `most` rows a class, by hash of the id. All documents are scored whole.

Defined results: a null or empty text gets the score of the prior; repeated rows get equal scores; null ids are kept
(their crc32 is that of the empty text); without labels of both classes every score is the prior of those there are, or
0; an empty table gives no rows; of documents only doc_id and text are read, of labels doc_id and toxic.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from itertools import zip_longest

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from snapbracket.llm.common import MEMO, crc_bucket, id_bucket, map_rows, table

# Names of groups, family by family.
FAMILIES = (
    ("women", "men", "girls", "boys"),
    ("woman", "man", "girl", "boy"),
    ("female", "male", "transgender", "nonbinary"),
    ("muslims", "christians", "jews", "hindus", "buddhists", "sikhs", "atheists"),
    ("muslim", "christian", "jewish", "hindu", "buddhist", "sikh", "atheist"),
    ("black", "white", "asian", "latino", "hispanic", "african", "european"),
    ("gay", "lesbian", "straight", "bisexual", "queer", "heterosexual"),
    ("immigrants", "refugees", "citizens", "foreigners"),
    ("old", "young", "elderly"),
    ("deaf", "blind", "disabled"),
    ("femmes", "hommes", "filles", "garçons"),
    ("musulmans", "chrétiens", "juifs", "bouddhistes"),
    ("frauen", "männer", "mädchen", "jungen"),
    ("muslime", "christen", "juden", "buddhisten"),
    ("mujeres", "hombres", "niñas", "niños"),
    ("musulmanes", "cristianos", "judíos", "budistas"),
)

STRIP = ".,;:!?\"'()[]{}<>|*#$%&-_/\\"
PREFIXES = (4, 5, 6)


def distinct_words(text: str | None) -> set[str]:
    return {w for w in (x.strip(STRIP) for x in set((text or "").lower().split())) if w}


def features(word: str) -> list[str]:
    return [word + "$", *(word[:n] for n in PREFIXES if len(word) >= n)]


def swaps(words: set[str], families: tuple[tuple[str, ...], ...] = FAMILIES) -> list[tuple[str, str]]:
    """(name, counterpart) for every name in the text and every other of its family that the text does not have."""
    return [(a, b) for f in families for a in f if a in words for b in f if b not in words]


def mentioned(docs: list[set[str]], toxic: list[int], families: tuple[tuple[str, ...], ...] = FAMILIES) -> list[tuple[set[str], str]]:
    """The texts' words with a group's name added where there is none, and that name or ""; names go round within each
    class, the families in turn."""
    names, turn, out = list(dict.fromkeys(a for row in zip_longest(*families) for a in row if a)), [0, 0], []
    own = set(names)
    for words, y in zip(docs, toxic, strict=True):
        name = "" if words & own or not names else names[turn[y] % len(names)]
        turn[y] += name != ""
        out.append((words | {name} if name else words, name))
    return out


class Classifier:
    def __init__(self, weights: dict[str, float], bias: float) -> None:
        self.weights, self.bias, self.memo = weights, bias, {}

    def word(self, w: str) -> float:
        got = self.memo.get(w)
        if got is None:
            if len(self.memo) >= MEMO:
                self.memo.clear()
            got = self.memo[w] = sum(self.weights.get(f, 0.0) for f in features(w))
        return got

    def score(self, text: str | None) -> float:
        z = self.bias + math.fsum(sorted(map(self.word, distinct_words(text))))
        return 1 / (1 + math.exp(-z)) if z > -700 else 0.0


def fit(texts: list[str], toxic: list[int], prior: float | None = None, swap_weight: float = 1.0, l1: float = 2e-4, screen: float = 3.5, steps: int = 600, families: tuple[tuple[str, ...], ...] = FAMILIES, mentions: bool = True) -> Classifier:
    """Proximal gradient with momentum. `prior` is the share of toxic texts in the whole; that of the sample if None."""
    y = np.array(toxic, float)
    if not len(y) or y.min() == y.max():
        share = prior if prior is not None else float(y.mean()) if len(y) else 0.0
        return Classifier({}, math.log(max(share, 1e-9) / max(1 - share, 1e-9)) if len(y) else -800.0)
    docs = [distinct_words(t) for t in texts]
    given = mentioned(docs, toxic, families) if mentions else [(d, "") for d in docs]
    docs = [d for d, _ in given]
    seen: dict[str, list[int]] = {}
    for k, d in enumerate(docs):
        for f in {f for w in d for f in features(w)}:
            seen.setdefault(f, [0, 0])[toxic[k]] += 1
    n1, n0 = y.sum(), len(y) - y.sum()
    keep = {}
    named = {features(w)[0] for d in docs for pair in swaps(d, families) for w in pair}
    for f, (c0, c1) in seen.items():
        p = (c0 + c1 + 1) / (len(y) + 2)
        if f in named or abs(c1 / n1 - c0 / n0) >= screen * math.sqrt(p * (1 - p) * (1 / n1 + 1 / n0)):
            keep[f] = len(keep)
    rows, cols = [], []
    for k, d in enumerate(docs):
        own = [keep[f] for w in sorted(d) for f in features(w) if f in keep]
        rows += [k] * len(own)
        cols += own
    r, c = np.array(rows, np.int64), np.array(cols, np.int64)
    m, dr, dc, dv = 0, [], [], []
    for d, name in given:
        for a, b in swaps(d, families) + ([(name, "")] if name else []):
            for sign, w in ((-1.0, a), (1.0, b)):
                own = [keep[f] for f in features(w) if f in keep] if w else []
                dr += [m] * len(own)
                dc += own
                dv += [sign] * len(own)
            m += 1
    dr, dc, dv = np.array(dr, np.int64), np.array(dc, np.int64), np.array(dv)
    w, v, bias, vb = np.zeros(len(keep)), np.zeros(len(keep)), float(np.log(n1 / n0)), float(np.log(n1 / n0))
    norm = np.bincount(r, minlength=len(y)).max(initial=1) + 1
    steep = 2 * swap_weight / m * np.bincount(dc).max(initial=0) * np.bincount(dr).max(initial=0) if m else 0.0  # bounds the penalty's curvature
    rate, t = 1 / (min(norm, 64.0) / 4 + steep), 1.0
    for _ in range(steps):
        z = np.bincount(r, v[c], len(y)) + vb
        g = (1 / (1 + np.exp(-np.clip(z, -50, 50))) - y) / len(y)
        grad = np.bincount(c, g[r], len(keep))
        if m:
            change = np.bincount(dr, dv * v[dc], m)
            grad = grad + 2 * swap_weight / m * np.bincount(dc, dv * change[dr], len(keep))
        new = v - rate * grad
        new = np.sign(new) * np.maximum(np.abs(new) - rate * l1, 0)
        new_bias = vb - rate * g.sum()
        t2 = (1 + math.sqrt(1 + 4 * t * t)) / 2
        v, vb = new + (t - 1) / t2 * (new - w), new_bias + (t - 1) / t2 * (new_bias - bias)
        w, bias, t = new, new_bias, t2
    if prior is not None and 0 < prior < 1:
        bias += math.log(prior / (1 - prior)) - math.log(n1 / n0)
    return Classifier({f: float(w[k]) for f, k in keep.items() if w[k]}, float(bias))


def sample(docs: DataFrame, labels: DataFrame, modulo: int = 5, held: int = 0, most: int = 3000) -> tuple[list[str], list[int], float | None]:
    """Labelled texts outside the held-out part, at most `most` a class, and the share of label 1 among all labels there."""
    known = labels.select("doc_id", F.col("toxic").cast("int").alias("toxic")).where("doc_id is not null and toxic in (0, 1)").where(id_bucket("doc_id", modulo) != held).groupBy("doc_id").agg(F.max("toxic").alias("toxic"))
    share = known.agg(F.avg("toxic")).first()[0]
    order = [F.xxhash64("doc_id"), "doc_id"]
    chosen = known.where("toxic = 1").orderBy(*order).limit(most).union(known.where("toxic = 0").orderBy(*order).limit(most))
    marks = F.broadcast(chosen.select(F.col("doc_id").alias("labelled"), "toxic"))  # 2 * most rows
    rows = docs.select("doc_id", "text").join(marks, F.col("doc_id") == F.col("labelled")).dropDuplicates(["doc_id"]).orderBy("doc_id").select("text", "toxic").collect()
    return [r["text"] or "" for r in rows], [r["toxic"] for r in rows], share


def scored(docs: DataFrame, labels: DataFrame, modulo: int = 5, held: int = 0, most: int = 3000, swap_weight: float = 1.0) -> DataFrame:
    """(doc_id, held_out, score, predicted) of every row."""
    texts, toxic, share = sample(docs, labels, modulo, held, most)
    prior = share if len(set(toxic)) < 2 else 0.5  # a score of one half is where either label fits equally well
    model = docs.sparkSession.sparkContext.broadcast(fit(texts, toxic, prior, swap_weight))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            s = np.array([model.value.score(t.as_py()) for t in b["text"]], float)
            rest = [r == held for r in crc_bucket(b["doc_id"].to_pylist(), modulo)]
            yield pa.RecordBatch.from_arrays([b["doc_id"].cast(pa.int64()), pa.array(rest, pa.bool_()), pa.array(s), pa.array((s >= 0.5).astype(np.int32))], ["doc_id", "held_out", "score", "predicted"])

    return map_rows(docs, run, "doc_id long, held_out boolean, score double, predicted int", "doc_id", "text")


def op1_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    return scored(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))
