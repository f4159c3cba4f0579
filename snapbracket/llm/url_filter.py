"""URL filtering: rules on host and path, and for all other addresses naive Bayes on segmented names.

Hosts are made of names run together. A unigram Viterbi search splits each label into the most probable words, with
word counts from the pages' own visible text (every page; exact for each word that occurs in a label of a host, however
rare, as no other word can be asked for) and from the labelled names below; an unknown stretch costs ten times more for each
character. Words of host and path then go to a multinomial naive Bayes classifier fitted on labelled names.

Defined results: a null url or one without :// has empty host and path, which no rule fits, and has no words, so the
prior decides (allow); repeated rows get equal verdicts; a null page_id is kept; an empty table gives no rows; of pages
only page_id, url and html are read.
"""

from __future__ import annotations

import math
import re
from collections import Counter
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from snapbracket.llm.common import MEMO, cut, map_rows, table

# The rules of the query, and labelled names for the classifier.
RULES = (("org/", "allow"), ("example.org/es/", "block"), ("example.org/en/1", "block"), ("com/fr/", "allow"), ("com/de/", "block"))
BLOCK_NAMES = (
    "casino win", "free bets", "cheap pills", "spam farm", "ads track", "poker slots", "lottery jackpot", "online casino", "bet win cash", "payday loans",
    "cheap viagra", "pharmacy pills discount", "replica watches", "porn tube", "xxx videos", "adult cams", "escort girls", "click ads", "ad tracker", "tracking pixel",
    "popup banner", "free spins bonus", "malware download", "crack warez", "torrent free", "spam mail", "phish login", "win prize", "fast cash loan", "hot singles",
)
ALLOW_NAMES = (
    "news", "daily news", "wiki", "open library", "school", "university", "science review", "research lab", "museum", "city council", "weather",
    "travel guide", "recipe book", "music", "garden", "photo album", "history", "language learning", "health service", "sport club", "art gallery", "code forum",
    "developer docs", "data archive", "journal", "book shop", "film review", "community", "mail", "support", "about", "help",
)


def parts(url: str | None) -> tuple[str, str]:
    """Host and path of an address."""
    if url is None or "://" not in url:
        return "", ""
    m = re.match(r"([^/?#]*)([^?#]*)", url[url.index("://") + 3 :], re.S)
    host = "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in m[1])
    return host, m[2]


class Rules:
    """The longest rule that fits a host (or one it is a subdomain of) and the start of a path; the first of equal ones."""

    def __init__(self, rules: tuple[tuple[str, str], ...]) -> None:
        self.by_host: dict[str, list[tuple[str, str, str]]] = {}
        for rule, verdict in sorted(rules, key=lambda r: -len(r[0])):
            host, slash, path = rule.partition("/")
            self.by_host.setdefault(host, []).append((slash + path, rule, verdict))

    def find(self, host: str, path: str) -> tuple[str, str] | None:
        best, name = None, host
        while name:
            for start, rule, verdict in self.by_host.get(name, ()):
                if path.startswith(start):
                    if best is None or len(rule) > len(best[0]):
                        best = rule, verdict
                    break
            name = name.partition(".")[2]
        return best


#: The longest word that a label is split into.
LONGEST = 24


def labels(host: str) -> list[str]:
    """Names run together in a host."""
    return re.findall("[a-z]+", host)


class Segmenter:
    """`total` is the number of words that the counts were taken from, if counts has not all of them."""

    def __init__(self, counts: dict[str, int], longest: int = LONGEST, total: int | None = None) -> None:
        self.total = total or sum(counts.values()) or 1
        self.log = {w: math.log10(c / self.total) for w, c in counts.items()}
        self.longest, self.memo = longest, {}

    def cost(self, w: str) -> float:
        return self.log.get(w) or math.log10(10 / self.total) - len(w)

    def split(self, label: str) -> tuple[str, ...]:
        """The most probable words of a label, by Viterbi search over its end places."""
        got = self.memo.get(label)
        if got is None:
            best: list[tuple[float, int]] = [(0.0, 0)]
            for e in range(1, len(label) + 1):
                best.append(max((best[s][0] + self.cost(label[s:e]), s) for s in range(max(0, e - self.longest), e)))
            words, e = [], len(label)
            while e:
                words.append(label[best[e][1] : e])
                e = best[e][1]
            if len(self.memo) >= MEMO:
                self.memo.clear()
            got = self.memo[label] = tuple(reversed(words))
        return got

    def words(self, host: str, path: str) -> list[str]:
        """Words of an address: labels of the host are split, the path is taken apart at what is no letter."""
        out = []
        for label in labels(host):
            out += self.split(label)
        return out + re.findall("[a-z]+", path.lower())


class NaiveBayes:
    def __init__(self, examples: list[tuple[list[str], str]], prior_block: float = 0.4) -> None:
        counts = {"block": Counter(), "allow": Counter()}
        for words, label in examples:
            counts[label].update(words)
        known = set(counts["block"]) | set(counts["allow"])
        size = {k: sum(c.values()) + len(known) + 1 for k, c in counts.items()}
        self.odds = {w: math.log((counts["block"][w] + 1) / size["block"]) - math.log((counts["allow"][w] + 1) / size["allow"]) for w in known}
        self.prior = math.log(prior_block / (1 - prior_block))

    def score(self, words: list[str]) -> float:
        """Log odds of block; words of neither class say nothing."""
        return self.prior + sum(self.odds.get(w, 0.0) for w in words)


def word_parts(pages: DataFrame, longest: int = LONGEST) -> DataFrame:
    """(w): the distinct stretches of at most `longest` letters of all labels of the pages' hosts."""

    def own(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            found = {x for url in b["url"].to_pylist() for x in labels(parts(url)[0])}
            yield pa.RecordBatch.from_arrays([pa.array(found, pa.string())], ["label"])

    def stretches(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            found = {x[s:e] for x in b["label"].to_pylist() for s in range(len(x)) for e in range(s + 1, min(s + longest, len(x)) + 1)}
            yield pa.RecordBatch.from_arrays([pa.array(found, pa.string())], ["w"])

    return map_rows(map_rows(pages, own, "label string", "url").distinct(), stretches, "w string", "label").distinct()


def word_counts(pages: DataFrame) -> tuple[dict[str, int], int]:
    """Exact counts of those ASCII words of all pages' visible text that occur in a label of a host; the number of all words."""
    seen = F.regexp_replace(F.regexp_replace(F.lower(F.coalesce("html", F.lit(""))), "<(script|style)[^>]*>[^<]*", " "), "<[^>]*>", " ")
    c = cut(pages.select(F.explode(F.regexp_extract_all(seen, F.lit("[a-z]+"), F.lit(0))).alias("w")).groupBy("w").agg(F.count("*").alias("c")))
    total = c.agg(F.coalesce(F.sum("c"), F.lit(0))).first()[0]
    return {r["w"]: r["c"] for r in c.join(word_parts(pages), "w", "left_semi").toLocalIterator()}, total


def judged(pages: DataFrame, rules: tuple[tuple[str, str], ...] = RULES, names: tuple[tuple[str, ...], tuple[str, ...]] = (BLOCK_NAMES, ALLOW_NAMES)) -> DataFrame:
    """(page_id, host, path, rule, verdict, words, score) of every row; words and score are those of the classifier."""
    counts, total = word_counts(pages)
    counts, weight = Counter(counts), max(10, total // 10_000)
    examples = [(n.split(), label) for own, label in zip(names, ("block", "allow"), strict=True) for n in own]
    for words, _ in examples:
        for w in words:
            counts[w] += weight
            total += weight
    shared = pages.sparkSession.sparkContext.broadcast((Rules(rules), Segmenter(dict(counts), total=total), NaiveBayes(examples)))
    names_ = ["page_id", "host", "path", "rule", "verdict", "words", "score"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        found, segmenter, bayes = shared.value
        for b in batches:
            out = [[] for _ in range(6)]
            for url in b["url"].to_pylist():
                host, path = parts(url)
                rule = found.find(host, path)
                words = segmenter.words(host, path)
                score = bayes.score(words)
                for column, v in zip(out, (host, path, rule and rule[0], rule[1] if rule else "block" if score > 0 else "allow", " ".join(words), score), strict=True):
                    column.append(v)
            yield pa.RecordBatch.from_arrays([b["page_id"].cast(pa.int64()), *(pa.array(c, pa.string()) for c in out[:5]), pa.array(out[5], pa.float64())], names_)

    return map_rows(pages, run, "page_id long, host string, path string, rule string, verdict string, words string, score double", "page_id", "url")


def op4_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    return judged(table(spark, sf_dir, "pages"))
