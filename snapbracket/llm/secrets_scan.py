"""Secrets in whole texts: plain patterns, and stretches that a battery of randomness tests finds.

A candidate is a stretch of 20 or more key characters with digits and letters outside all base spans; "=" only ends it,
as padding. Its encoding is the smallest of several alphabets that has its characters; a stretch that fits none is split
at + and /, at - and _, and at all four, and its parts of 20 or more characters are candidates (of overlapping ones that
are found, the longest stays). Under "drawn uniformly from that alphabet" three statistics
get two-sided p-values: Pearson's chi-squared (with the exact variance for small counts), runs above and below the
middle of the alphabet, and lag-one serial correlation. A candidate that any of them rejects at `level` / 3 is no
random string. Whether the rest could be ordinary text is judged by the log-likelihood ratio of the uniform and the
corpus's own character distribution, whose mean and variance under the corpus grow with length; its p-values go through
a step-up false-discovery rule at rate `rate`, apart for each octave of length, on a histogram of fixed size. Character
counts and p-values cover all documents.

Defined results: a null text is empty and has no spans; repeated rows get equal answers; null ids are kept; an empty
table gives no rows; only doc_id and text are read.
"""

from __future__ import annotations

import math
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from snapbracket.llm.common import cut, map_rows, table, text_slices
from snapbracket.llm.pii import Span, digest

KINDS = ("assign", "access", "hex", "random")
_ASSIGN = re.compile(r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.I | re.A)
_ACCESS = re.compile(r"AKIA[A-Z0-9]+")
_HEX = re.compile(r"[0-9a-f]{24,}")
_LONG = re.compile(r"(?=[A-Za-z0-9+/_=-]{20})[A-Za-z0-9+/_-]+(?:=+(?![A-Za-z0-9+/_=-]))?")
_PARTS = [re.compile(rf"[A-Za-z0-9{kept}]{{20,}}=*") for kept in ("_-", "+/", "")]
_UPPER, _LOWER, _DIGITS = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz", "0123456789"
ALPHABETS = {
    "hex": _DIGITS + "abcdef",
    "hex upper": _DIGITS + "ABCDEF",
    "base32": _UPPER + "234567",
    "upper": _UPPER + _DIGITS,
    "lower": _LOWER + _DIGITS,
    "alphanumeric": _UPPER + _LOWER + _DIGITS,
    "base64": _UPPER + _LOWER + _DIGITS + "+/",
    "base64url": _UPPER + _LOWER + _DIGITS + "-_",
}
_SETS = {k: frozenset(v) for k, v in ALPHABETS.items()}
#: p-values are counted in bins of a twentieth of a power of ten.
BINS, PER = 6001, 20


def base_spans(text: str) -> list[Span]:
    spans: list[Span] = []
    if ":" in text or "=" in text:
        spans += [(m.start(), 0, m.end(), "assign") for m in _ASSIGN.finditer(text) if len(m[2]) >= 6]
    if "AKIA" in text:
        spans += [(m.start(), 1, m.end(), "access") for m in _ACCESS.finditer(text) if len(m[0]) >= 20]
    return spans + [(m.start(), 2, m.end(), "hex") for m in _HEX.finditer(text)]


def encoding(s: str) -> str | None:
    own = set(s.rstrip("="))
    fits = [k for k, v in _SETS.items() if own <= v]
    return min(fits, key=lambda k: len(_SETS[k])) if fits else None


def stretches(text: str) -> list[tuple[int, int]]:
    """Places of the stretches that may be keys, by start; those of a split stretch may overlap."""
    out = set()
    for m in _LONG.finditer(text):
        if len(m[0]) < 20:
            continue
        if encoding(m[0]):
            out.add(m.span())
        else:
            out.update(x.span() for p in _PARTS for x in p.finditer(text, *m.span()))
    return sorted((x, y) for x, y in out if re.search("[0-9]", text[x:y]) and re.search("[A-Za-z]", text[x:y]))


def apart(spans: list[tuple[int, int]]) -> list[tuple[int, int]]:
    """The spans without those that overlap a longer one."""
    out: list[tuple[int, int]] = []
    for x, y in sorted(spans, key=lambda s: (s[0] - s[1], s)):
        if all(y <= a or b <= x for a, b in out):
            out.append((x, y))
    return sorted(out)


def _tail(z: float) -> float:
    return math.erfc(abs(z) / math.sqrt(2))


def battery(s: str, name: str) -> dict[str, float]:
    """Two-sided p-values of the three tests under the uniform distribution on the alphabet."""
    body, alphabet = s.rstrip("="), ALPHABETS[name]
    x = np.array([alphabet.index(c) for c in body])
    n, k = len(x), len(alphabet)
    chi = float(((np.bincount(x, minlength=k) - n / k) ** 2).sum() * k / n)
    out = {"chi": _tail((chi - (k - 1)) / math.sqrt(2 * (k - 1) * (1 - 1 / n)))}
    high = x >= k / 2
    a, b = int(high.sum()), int(n - high.sum())
    runs = 1 + int((high[1:] != high[:-1]).sum())
    if a and b and n > 2:
        mean = 1 + 2 * a * b / n
        var = (mean - 1) * (mean - 2) / (n - 1)
        out["runs"] = _tail((runs - mean) / math.sqrt(var)) if var > 0 else 0.0
    else:
        out["runs"] = 0.5 ** (n - 1) * 2
    d = x - x.mean()
    power = float((d * d).sum())
    out["serial"] = _tail((float((d[1:] * d[:-1]).sum()) / power + 1 / n) * math.sqrt(n)) if power else 0.0
    return out


def text_p(s: str, name: str, logp: dict[str, float], mean: float, sd: float) -> float:
    """Probability that as many characters of the corpus look as uniform as these."""
    body = s.rstrip("=")
    n = len(body)
    u = -math.log(len(ALPHABETS[name]))
    z = (sum(u - logp[c] for c in body) - n * (u + mean)) / (sd * math.sqrt(n))
    return max(0.5 * math.erfc(z / math.sqrt(2)), 1e-300)


def octave(n: int) -> int:
    return n.bit_length()


def step_up(histogram: np.ndarray, rate: float) -> int:
    """The first bin (by falling p) from which on all are discoveries; BINS if none: bin b holds p at most 10 ** (-b / PER)."""
    m = histogram.sum()
    found = np.cumsum(histogram[::-1])[::-1]
    ok = np.flatnonzero((found > 0) & (m * 10.0 ** (-np.arange(BINS) / PER) <= rate * found))
    return int(ok[0]) if len(ok) else BINS


def _distribution(counts: np.ndarray) -> tuple[dict[str, float], float, float]:
    chars = ALPHABETS["base64"] + "-_"
    c = np.array([counts[ord(x)] for x in chars], float) + 1
    p = c / c.sum()
    logp = np.log(p)
    mean = float(-(p * logp).sum())
    return dict(zip(chars, logp.tolist(), strict=True)), mean, max(float(np.sqrt((p * (-logp - mean) ** 2).sum())), 1e-6)


def find(docs: DataFrame, level: float = 0.01, rate: float = 0.01) -> DataFrame:
    """(doc_id, base, added): arrays of (kind, start, end) by start; code points, end exclusive."""
    span = pa.struct([("kind", pa.string()), ("start", pa.int64()), ("end", pa.int64())])
    cand = pa.struct([("s", pa.string()), ("start", pa.int64()), ("end", pa.int64())])

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(256, np.int64)
        digit = np.zeros(256, bool)
        digit[48:58] = True
        for b in batches:
            base, cands, has = [], [], np.zeros(b.num_rows, bool)
            for x, y, data, off in text_slices(b["text"]):
                total += np.bincount(data, minlength=256)
                seen = np.concatenate([[0], np.cumsum(digit[data])])
                has[x:y] = seen[off[1:]] > seen[off[:-1]]
            for t, d in zip(b["text"].to_pylist(), has, strict=True):
                t = t or ""
                own = sorted(base_spans(t))
                base.append([{"kind": k, "start": x, "end": y} for x, _, y, k in own])
                more = stretches(t) if d else []
                cands.append([{"s": t[a:e], "start": a, "end": e} for a, e in more if all(e <= x or y <= a for x, _, y, _ in own)])
            yield pa.RecordBatch.from_arrays([b["doc_id"].cast(pa.int64()), pa.array(base, pa.list_(span)), pa.array(cands, pa.list_(cand)), pa.nulls(b.num_rows, pa.list_(pa.int64()))], ["doc_id", "base", "cands", "counts"])
        yield pa.RecordBatch.from_arrays([pa.nulls(1, pa.int64()), pa.nulls(1, pa.list_(span)), pa.nulls(1, pa.list_(cand)), pa.array([total.tolist()], pa.list_(pa.int64()))], ["doc_id", "base", "cands", "counts"])

    spans, cands = "array<struct<kind:string,start:long,end:long>>", "array<struct<s:string,start:long,end:long>>"
    seen = cut(map_rows(docs, scan, f"doc_id long, base {spans}, cands {cands}, counts array<long>", "doc_id", "text"))
    counts = np.zeros(256, np.int64)
    for r in seen.where("counts is not null").select(F.posexplode("counts")).groupBy("pos").agg(F.sum("col").alias("c")).collect():  # 256 rows
        counts[r["pos"]] = r["c"]
    logp, mean, sd = _distribution(counts)
    rows = seen.where("base is not null")

    def judged(s: str) -> int | None:
        """The bin of the text p-value, or None for what is not random."""
        name = encoding(s)
        if name is None or min(battery(s, name).values()) < level / 3:
            return None
        return min(BINS - 1, int(-math.log10(text_p(s, name, logp, mean, sd)) * PER))

    def binned(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        h: dict[tuple[int, int], int] = {}
        for b in batches:
            for s in b["s"].to_pylist():
                bin_ = judged(s)
                key = (octave(len(s)), 0 if bin_ is None else bin_)
                h[key] = h.get(key, 0) + 1
        yield pa.RecordBatch.from_arrays([pa.array([k[0] for k in h], pa.int32()), pa.array([k[1] for k in h], pa.int32()), pa.array(list(h.values()), pa.int64())], ["o", "bin", "c"])

    each = rows.select(F.explode("cands").alias("x")).select("x.s")
    hist = map_rows(each, binned, "o int, bin int, c long", "s").groupBy("o", "bin").agg(F.sum("c").alias("c"))
    by_octave: dict[int, np.ndarray] = {}
    for r in hist.toLocalIterator():  # octaves of length times BINS rows at most
        by_octave.setdefault(r["o"], np.zeros(BINS, np.int64))[r["bin"]] = r["c"]
    least = {o: step_up(h, rate) for o, h in by_octave.items()}

    def choose(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            added = []
            for row in b["cands"].to_pylist():
                kept = [x for x in row if (bin_ := judged(x["s"])) is not None and bin_ >= least.get(octave(len(x["s"])), BINS)]
                added.append([{"kind": "random", "start": x, "end": y} for x, y in apart([(k["start"], k["end"]) for k in kept])])
            yield pa.RecordBatch.from_arrays([b["doc_id"], b["base"], pa.array(added, pa.list_(span))], ["doc_id", "base", "added"])

    return map_rows(rows, choose, f"doc_id long, base {spans}, added {spans}", "doc_id", "base", "cands")


def op6_secrets(spark: SparkSession, sf_dir: str) -> DataFrame:
    return digest(find(table(spark, sf_dir, "documents")), KINDS).drop("n_random")
