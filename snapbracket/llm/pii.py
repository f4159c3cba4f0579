"""Personal data in whole texts: plain patterns, and spans that a character tagger adds.

The tagger (tagger.py) is trained here from labelled spans: made sentences with e-mail addresses, IP addresses, card
and phone numbers in many spellings, and numbers and keys that are none of them, half of them set into stretches of the
documents (at most `background` stretches of `STRETCH` characters, of the documents whose ids hash lowest).

Overlapping windows cover every character of every text, and all are decoded: a text's windows have one width, one
of WIDTHS, and neighbours share at least OVER characters, which is longer than any span that counts. A
pass over all windows, with a bound on the lead of any other path, finds those whose best tag path is anything but "outside"
throughout; these are decoded again with posteriors. A span cut by a window's edge is left to its neighbour, and of the spans of all windows of a text those of
greatest total weight without overlap stay. What the tagger adds must not touch a base span and needs a mean posterior of
`sure`; beyond that only the two checks of the base patterns remain (a card passes Luhn, an address part is at most 255), and
that it begins and ends with no separator.

Defined results: a null text is empty and gets no spans; repeated rows get equal answers; null ids are kept; an empty
table gives no rows; only doc_id and text are read. Very long texts are windows like any others, LONG x SLICE characters
at a time.
"""

from __future__ import annotations

import random
import re
from collections.abc import Iterator
from functools import cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from snapbracket.llm.common import map_rows, small_batches, table, text_slices
from snapbracket.llm.tagger import KINDS, Tagger, encode, encode_bytes

#: Widths of windows, the longest of them, least overlap of neighbours, windows of one width that are decoded at once
#: in the first pass and in the second, and bytes of text whose windows are brought together for that.
WIDTHS, OVER, SLICE, AGAIN, GATHER = (1024, 896, 768, 640, 512, 384, 256, 128), 96, 1024, 128, 1 << 24
LONG = WIDTHS[0]
#: Characters of a training example and of a stretch of a document behind it.
WINDOW, STRETCH = 96, 160
Span = tuple[int, int, int, str]

_LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
_HOST = re.compile(r"[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+")
#: No match can begin inside a run of digits, so each run is tried once.
_IP = re.compile(r"(?<![0-9])[0-9]++(\.[0-9]++)(\.[0-9]++)(\.[0-9]++)")
_CARD = re.compile(r"[0-9]([\x20-]?[0-9])+")
_PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
_MARKED = re.compile(r"[^ \n]*[0-9@(\[][^ \n]*")


def luhn(digits: str) -> bool:
    total = 0
    for k, c in enumerate(reversed(digits)):
        d = int(c) * (1 + k % 2)
        total += d - 9 * (d > 9)
    return total % 10 == 0


def digits_of(s: str) -> str:
    return "".join(c for c in s if "0" <= c <= "9")


def emails(text: str) -> Iterator[tuple[int, int]]:
    """Leftmost non-overlapping matches, found from the at signs, so long runs without one cost nothing."""
    done, at = 0, text.find("@")
    while at >= 0:
        a = at
        while a > done and text[a - 1] in _LOCAL:
            a -= 1
        m = _HOST.match(text, at + 1) if a < at else None
        if m:
            yield a, m.end()
            done = m.end()
        at = text.find("@", max(at + 1, done))


def base_spans(text: str) -> list[Span]:
    spans = [(a, 0, b, "email") for a, b in emails(text)]
    for m in _IP.finditer(text):
        if all(len(p.lstrip("0")) <= 3 and int(p.lstrip("0") or "0") <= 255 for p in m[0].split(".")):
            spans.append((m.start(), 1, m.end(), "ip"))
    for m in _CARD.finditer(text):
        d = digits_of(m[0])
        if 12 <= len(d) <= 19 and luhn(d):
            spans.append((m.start(), 2, m.end(), "card"))
    for m in _PHONE.finditer(text):
        if 9 <= len(digits_of(m[0])) <= 15:
            spans.append((m.start(), 3, m.end(), "phone"))
    return spans


def possible(kind: str, s: str) -> bool:
    """The checks of the base patterns (Luhn and twelve to nineteen digits, four numbers up to 255), and that a span is
    whole: it ends with a letter or digit and does not begin with a separator."""
    d = digits_of(s)
    if not s[-1].isalnum() or not (s[0].isalnum() or s[0] in "+("):
        return False
    if kind == "ip":
        numbers = re.findall("[0-9]+", s)
        return len(numbers) == 4 and all(len(x) <= 3 and int(x) <= 255 for x in numbers)
    if kind == "card":
        return 12 <= len(d) <= 19 and luhn(d)
    return True


def _pieces(r: random.Random):
    """Makers of words, of things that are no personal data, and of each kind in many spellings."""
    syllables = ["the", "an", "er", "tion", "re", "en", "qui", "sch", "ou", "la", "mente", "ó", "ü", "é", "st", "at", "do", "on", "li"]
    word = lambda: "".join(r.choice(syllables) for _ in range(r.randint(1, 4)))
    num = lambda n: "".join(r.choice("0123456789") for _ in range(n))
    of = lambda letters, n: "".join(r.choice(letters) for _ in range(n))
    hexes, upper, both = "0123456789abcdef", "ABCDEFGHIJKLMNOPQRSTUVWXYZ234567", "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789"

    def card() -> str:
        d = r.choice("3456") + num(r.choice((12, 14, 14, 14, 14, 15, 17)))
        d += str(next(k for k in range(10) if luhn(d + str(k))))
        return r.choice(("", "", "", " ", " ", "-", "-", ".", "/", "_")).join(d[k : k + 4] for k in range(0, len(d), 4))

    def email() -> str:
        at, dot = r.choice((("@", "."), ("@", "."), (" @ ", "."), ("(at)", "."), ("(at)", "(dot)"), (" (at) ", " (dot) "), (" [at] ", " [dot] "), ("[at]", "[dot]")))
        user = r.choice((word(), word() + "." + word(), word()[:5] + "." + num(2), word() + "_" + num(3)))
        return "".join(c for c in user if c.isascii()) + "x" * (user == "") + at + r.choice(("mail", "post", "web", "host", "inbox")) + num(r.randint(0, 2)) + dot + r.choice(("example" + dot + "com", "org", "net", "com", "de", "fr"))

    def phone() -> str:
        a, b, c = num(3), num(3), num(4)
        return r.choice((f"+1 ({a}) {b}-{c}", f"+1 ({a}) {b}-{c}", f"({a}) {b}-{c}", f"{a}-{b}-{c}", f"+1 {a} {b} {c}", f"+49 {num(2)} {num(7)}", f"0049 {num(2)} {num(7)}", f"+33/{num(1)}/{num(2)}/{num(2)}/{num(4)}"))

    def ip() -> str:
        return r.choice((".", ".", ".", " . ", "[.]")).join(str(r.randint(0, 255)) for _ in range(4))

    def other() -> str:
        return r.choice((
            f"{num(4)}-{r.randint(1, 12):02}-{r.randint(1, 28):02}", f"{r.randint(0, 23)}:{r.randint(10, 59)}", f"{num(1)}.{num(1)}.{num(2)}", num(r.randint(1, 9)), f"{num(2)}.{num(2)}", f"#{num(5)}", f"v{num(1)}.{num(1)}",
            f"@{word()}", "AKIA" + of(upper, 16), "AKIA" + of(upper, 16), f"{num(3)}%", f"password={of(hexes, 18)}", f'token = "{of(hexes, 40)}"', of(hexes, 32), "at", "dot", "(at)", "(a)", f"{num(4)}/{num(4)}", num(25), of(both, 24),
            f"version {num(1)}.", f"Version {num(1)}.{num(1)}.", f"BY-NC {num(1)}.{num(1)}.", f"${num(2)},{num(3)}.{num(2)}", f"{num(1)}.{num(1)}.{num(1)}", f"{num(3)}.{num(3)}", f"{word()}.{word()}", f"{word()}{num(2)}", f"[{num(2)}]",
            (word() + r.choice((". ", " ", "-", "_", ", "))) * r.randint(3, 9), f"{word()}. {word()}@", f"{word()} @ {num(2)}", f"{word()} at {word()}.", r.choice(("_", "-", ".", "*", "=", "...")) * r.randint(2, 20), "".join(r.choice(("x", "a", ".", "/", "-", "1")) for _ in range(20)),
        ))

    return word, other, {"email": email, "ip": ip, "card": card, "phone": phone}


def _made(r: random.Random, background: list[str] = []) -> tuple[str, list[int]]:  # noqa: B006
    """A text and its tags: made pieces between made words, or between words of a stretch of a document."""
    word, other, kinds = _pieces(r)
    around = [x for x in re.split("([ \n]+)", r.choice(background)) if x] if background and r.random() < 0.6 else None
    text, tags = "", []

    def put(piece: str, k: int = -1) -> None:
        nonlocal text, tags
        text += piece
        tags += [0] * len(piece) if k < 0 else [1 + 2 * k] + [2 + 2 * k] * (len(piece) - 1)

    def own(s: str) -> None:
        """A stretch of a document with the tags of its base spans; other words with signs, which may be personal data
        that nobody has labelled, are left out."""
        at = 0
        for a, k, b, _ in sorted(base_spans(s)):
            if a >= at:
                put(_MARKED.sub("", s[at:a]))
                put(s[a:b], k)
                at = b
        put(_MARKED.sub("", s[at:]))

    if around:
        cut, more = r.randint(0, len(around)), r.choice((0, 1, 1, 2, 3))
        own("".join(around[:cut]))
        for _ in range(more):
            kind = r.choices(("other", *KINDS), (4, 1, 1, 1, 1))[0]
            put(r.choice((" ", " ", " ", "\n", ": ", " (", ", ")))
            put(other() if kind == "other" else kinds[kind](), KINDS.index(kind) if kind in KINDS else -1)
        if more:
            put(r.choice((" ", " ", " ", ".", ", ", "\n", ") ")))
        own("".join(around[cut:]))
    else:
        for _ in range(r.randint(6, 11)):
            kind = r.choices((None, "other", *KINDS), (9, 4, 1, 1, 1, 1))[0]
            put(word() if kind is None else other() if kind == "other" else kinds[kind](), KINDS.index(kind) if kind in KINDS else -1)
            put(r.choice((" ", " ", " ", " ", " ", ", ", ". ", "\n", " | ", ": ")))
    return text, tags


def examples(count: int, seed: int, background: tuple[str, ...] = ()) -> tuple[np.ndarray, np.ndarray]:
    """Codes and tags of `count` windows that no span is cut by at their start."""
    r, behind = random.Random(seed), list(background)
    ids, tags = np.zeros((count, WINDOW), np.int64), np.zeros((count, WINDOW), np.int64)
    for k in range(count):
        text, own = _made(r, behind)
        a = r.randint(0, max(0, len(text) - WINDOW))
        while a < len(own) and own[a] and own[a] % 2 == 0:
            a += 1
        part = encode(text[a : a + WINDOW])
        ids[k, : len(part)], tags[k, : len(part)] = part, own[a : a + WINDOW]
    return ids, tags


@cache
def trained(background: tuple[str, ...] = (), count: int = 5000, epochs: int = 10, seed: int = 5) -> Tagger:
    """The tagger, trained from `count` made windows; the same seed and background give the same weights."""
    tagger = Tagger()
    tagger.fit(*examples(count, seed, background), epochs)
    return tagger


def background(docs: DataFrame, most: int = 1000) -> tuple[str, ...]:
    """Stretches of STRETCH characters of the `most` documents whose ids hash lowest, from a place that the hash gives."""
    h = F.xxhash64(F.col("doc_id").cast("string"))
    place = F.expr(f"cast(pmod(h, greatest(n - {STRETCH}, 1)) as int) + 1")
    few = docs.select("doc_id", F.coalesce("text", F.lit("")).alias("text")).withColumn("h", h).withColumn("n", F.length("text"))
    few = few.select("h", "doc_id", F.substring("text", place, F.lit(STRETCH)).alias("s")).orderBy("h", "doc_id", "s").limit(most)
    return tuple(r["s"] for r in few.collect() if r["s"])  # `most` rows of STRETCH characters


def layout(lengths: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Text, start and width of the windows that cover texts of these lengths: of each text the width that takes the
    fewest characters in all, the longest of equals."""
    texts = np.flatnonzero(lengths > 0)
    n, widths = lengths[texts], np.array(WIDTHS)
    every = np.maximum(1, -(-(n[:, None] - OVER) // (widths - OVER)))
    best = np.argmin(every * widths, axis=1)
    k, width = every[np.arange(len(texts)), best], widths[best]
    row = np.repeat(np.arange(len(texts)), k)
    nth = np.arange(len(row)) - np.repeat(np.cumsum(k) - k, k)
    room = np.maximum(n - width, 0)
    return texts[row], nth * room[row] // np.maximum(k[row] - 1, 1), width[row]


def reconciled(spans: list[tuple[int, int, str, float]]) -> list[tuple[int, int, str]]:
    """Of weighted spans, the set without overlap that weighs most."""
    spans = sorted(set(spans), key=lambda s: (s[1], s[0], s[2]))
    ends, best = [s[1] for s in spans], [(0.0, ())]
    for k, (a, b, kind, w) in enumerate(spans):
        j = int(np.searchsorted(ends[:k], a, side="right"))
        taken = (best[j][0] + w, (best[j][1], (a, b, kind)))
        best.append(max(best[k], taken, key=lambda x: x[0]))
    out, at = [], best[-1][1]
    while at:
        out.append(at[1])
        at = at[0]
    return out[::-1]


def tagged(tagger: Tagger, emissions: np.ndarray, starts: np.ndarray, lengths: np.ndarray) -> Iterator[tuple[int, int, int, str, float, float]]:
    """(row, start, end, kind, weight, mean posterior) of the spans on the best paths of windows that their edges do not
    cut; starts and lengths place the windows in their texts."""
    path, post = tagger.decoded(emissions)
    width = emissions.shape[1]
    for row in np.flatnonzero(path.any(axis=1)):
        tags, p, a, length = path[row], post[row], int(starts[row]), int(lengths[row])
        n, s = min(width, length - a), 0
        while s < n:
            if not tags[s]:
                s += 1
                continue
            e = s + 1
            while e < n and tags[e] == (tags[s] | 1) + 1 and tags[e] % 2 == 0:
                e += 1
            if (s > 0 or a == 0) and (e < width or a + e == length):
                yield int(row), a + s, a + e, KINDS[(tags[s] - 1) // 2], round(float(p[s:e].sum()), 3), float(p[s:e].mean())
            s = e


def candidates(codes: np.ndarray, at: np.ndarray, tagger: Tagger, sure: float = 0.9) -> tuple[dict[int, list], np.ndarray]:
    """Spans (start, end, kind, weight) by text, and the number of each text's windows. Text k's codes are
    codes[at[k] : at[k + 1]]; every one of them lies in a window, and every window is decoded."""
    text, start, width = layout(np.diff(at))
    length = np.diff(at)[text]
    found: dict[int, list] = {}
    padded = np.concatenate([codes, np.zeros(LONG, np.uint8)])
    for w in np.unique(width):
        same, steps, rows, waiting = np.flatnonzero(width == w), np.arange(w)[:, None], [], []
        for a in range(0, len(same), SLICE):
            part = same[a : a + SLICE]
            ids = padded[(at[text[part]] + start[part])[None, :] + steps]
            ids[steps >= (length[part] - start[part])[None, :]] = 0
            maybe, emissions = tagger.suspected(ids)
            rows += part[maybe].tolist()
            waiting.append(emissions)
            if len(rows) < AGAIN and a + SLICE < len(same):
                continue
            emissions = np.concatenate(waiting)
            hot = tagger.beaten(emissions)
            rows, emissions = [rows[k] for k in hot.tolist()], emissions[hot]
            for b in range(0, len(rows), AGAIN):
                own = rows[b : b + AGAIN]
                for row, s, e, kind, weight, mean in tagged(tagger, emissions[b : b + AGAIN], start[own], length[own]):
                    if mean >= sure:
                        found.setdefault(int(text[own[row]]), []).append((s, e, kind, weight))
            rows, waiting = [], []
    return found, np.bincount(text, minlength=len(at) - 1)


def spans_of(texts: pa.Array, tagger: Tagger, sure: float = 0.9) -> tuple[list[list[Span]], list[list[Span]], np.ndarray, np.ndarray]:
    """Base spans, added spans, and the numbers of windows and of characters decoded, of each text."""
    n = len(texts)
    base, added, windows, chars = [[] for _ in range(n)], [[] for _ in range(n)], np.zeros(n, np.int64), np.zeros(n, np.int64)
    signs = with_signs(texts)
    for x, y, data, off in text_slices(texts, GATHER):
        at = counts_before(data.view(np.int8) >= -64, off)
        found, windows[x:y] = candidates(encode_bytes(data), at, tagger, sure)
        chars[x:y] = np.diff(at)
        for k in sorted(set(np.flatnonzero(signs[x:y]).tolist()) | set(found)):
            t = texts[x + k].as_py()
            base[x + k] = own = sorted(base_spans(t)) if signs[x + k] else []
            for a, b, kind in reconciled([s for s in found.get(k, ()) if possible(s[2], t[s[0] : s[1]])]):
                if all(b <= p or q <= a for p, _, q, _ in own):
                    added[x + k].append((a, KINDS.index(kind), b, kind))
    return base, added, windows, chars


def with_signs(texts: pa.Array) -> np.ndarray:
    """Which texts hold a digit, an at sign or a bracket at all."""
    sign = np.zeros(256, bool)
    sign[[*range(48, 58), 64, 40, 91]] = True
    out = np.zeros(len(texts), bool)
    for a, b, data, off in text_slices(texts):
        out[a:b] = np.diff(counts_before(sign[data], off)) > 0
    return out


def counts_before(mark: np.ndarray, off: np.ndarray) -> np.ndarray:
    """How many places are marked before each of the offsets."""
    return np.cumsum([0, *(np.count_nonzero(mark[a:b]) for a, b in zip(off[:-1].tolist(), off[1:].tolist()))])


def gathered(batches: Iterator[pa.RecordBatch], most: int = GATHER) -> Iterator[pa.RecordBatch]:
    """The same rows in batches of about `most` bytes."""
    own, size = [], 0
    for b in batches:
        own.append(b)
        size += b.nbytes
        if size >= most:
            yield pa.concat_batches(own)
            own, size = [], 0
    if own:
        yield pa.concat_batches(own)


def find(docs: DataFrame) -> DataFrame:
    """(doc_id, base, added, n_windows, n_decoded): arrays of (kind, start, end) by start, code points, end exclusive; and
    how many windows and characters of the text were decoded."""
    weights = docs.sparkSession.sparkContext.broadcast(trained(background(docs)).p)
    kind = pa.struct([("kind", pa.string()), ("start", pa.int64()), ("end", pa.int64())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tagger = Tagger()
        tagger.p = weights.value
        for b in gathered(batches):
            base, added, windows, chars = spans_of(b["text"], tagger)
            show = lambda spans: pa.array([[{"kind": k, "start": x, "end": y} for x, _, y, k in s] for s in spans], pa.list_(kind))
            yield pa.RecordBatch.from_arrays([b["doc_id"].cast(pa.int64()), show(base), show(added), pa.array(windows), pa.array(chars)], ["doc_id", "base", "added", "n_windows", "n_decoded"])

    spans = "array<struct<kind:string,start:long,end:long>>"
    return map_rows(docs, run, f"doc_id long, base {spans}, added {spans}, n_windows long, n_decoded long", "doc_id", "text")


def _joined(column: str, kinds: tuple[str, ...]):
    rank = "CASE x.kind " + " ".join(f"WHEN '{k}' THEN {i}" for i, k in enumerate(kinds)) + " END"
    return F.expr(f"array_join(transform(array_sort(transform({column}, x -> struct(x.start as a, {rank} as r, x.end as e, x.kind as k))), y -> concat(y.k, ':', y.a, ':', y.e)), ',')")


def digest(found: DataFrame, kinds: tuple[str, ...]) -> DataFrame:
    """The digest columns of found spans: a count for each kind of base span, base_sha256, spans and n_added; then what
    else found has."""
    counts = [F.expr(f"cast(size(filter(base, x -> x.kind = '{k}')) as long)").alias(f"n_{k}") for k in kinds]
    all_spans, more = found.withColumn("both", F.concat("base", "added")), [c for c in found.columns if c not in ("doc_id", "base", "added")]
    return all_spans.select("doc_id", *counts, F.sha2(_joined("base", kinds).cast("binary"), 256).alias("base_sha256"), _joined("both", kinds).alias("spans"), F.size("added").cast("long").alias("n_added"), *more)


def op5_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    return digest(find(table(spark, sf_dir, "documents")), KINDS)


def hide(text: str | None, spans: list[Span]) -> str | None:
    """The text with each span replaced by its kind; where spans overlap, the one that begins first counts."""
    if text is None:
        return None
    out, at = [], 0
    for a, _, b, kind in sorted(spans):
        if a >= at:
            out += [text[at:a], f"[{kind.upper()}]"]
        at = max(at, b)
    return "".join([*out, text[at:]])


def redacted(docs: DataFrame) -> DataFrame:
    """The documents with personal data replaced in text, and n_chars, if there, as the new length; other columns as they are."""
    weights, names, schema = docs.sparkSession.sparkContext.broadcast(trained(background(docs)).p), docs.columns, docs.schema

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tagger = Tagger()
        tagger.p = weights.value
        for b in gathered(batches):
            texts = b["text"].to_pylist()
            base, added, _, _ = spans_of(b["text"], tagger)
            for k, (s, more) in enumerate(zip(base, added, strict=True)):
                if s or more:
                    texts[k] = hide(texts[k], s + more)
            columns = {c: b[c] for c in names} | {"text": pa.array(texts, pa.string())}
            if "n_chars" in columns:
                columns["n_chars"] = pa.array([n if t is None else len(t) for t, n in zip(texts, b["n_chars"].to_pylist(), strict=True)], b["n_chars"].type)
            yield pa.RecordBatch.from_arrays([columns[c] for c in names], names)

    small_batches(docs.sparkSession)
    return docs.mapInArrow(run, schema)
