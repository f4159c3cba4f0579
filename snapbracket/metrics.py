"""What a run cost and how exact it was."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def pruned_share(answers: DataFrame, probes: int = 0) -> float:
    """Per cent of (pair, snapshot) that needed no search on the snapshot; with `probes`, those searches count as well."""
    n, r = answers.agg(F.count("*"), F.count(F.when(F.col("rule") == "recompute", 1))).first()
    return 100.0 * (1 - (r + probes) / n) if n else 100.0


def rule_breakdown(answers: DataFrame) -> DataFrame:
    """(rule, answers, share)."""
    total = answers.agg(F.count("*").alias("t"))
    return answers.groupBy("rule").agg(F.count("*").alias("answers")).crossJoin(total).select("rule", "answers", (100 * F.col("answers") / F.col("t")).alias("share"))


def second_search_share(answers: DataFrame, segments: DataFrame) -> float:
    """Per cent of (segment, pair) that went on to the two full hull searches."""
    s = F.broadcast(segments.select("segment_id", F.col("first").alias("a"), F.col("last").alias("b")))
    late = F.col("rule").isin("core_path_unbeaten", "detour_splice", "recompute")
    g = answers.join(s, F.col("snap").between(F.col("a"), F.col("b"))).groupBy("segment_id", "qid").agg(F.max(late.cast("int")).alias("late"))
    return 100.0 * (g.agg(F.avg("late")).first()[0] or 0.0)


def relative_errors(approximate: DataFrame, exact: DataFrame, keys: list[str], value: str) -> DataFrame:
    """One row: the worst and mean of |approximate / exact - 1|, and how many were compared."""
    j = approximate.select(*keys, F.col(value).alias("a")).join(exact.select(*keys, F.col(value).alias("b")), keys).where("a is not null and b is not null and b <> 0")
    e = F.abs(F.col("a") / F.col("b") - 1)
    return j.agg(F.max(e).alias("worst"), F.avg(e).alias("mean"), F.count("*").alias("compared"))


def measure(f: Callable[[], DataFrame]) -> tuple[list, dict]:
    """Rows of a result and what it took: seconds and rows."""
    t = time.perf_counter()
    rows = f().collect()
    return rows, {"seconds": time.perf_counter() - t, "rows": len(rows)}


def speed_up(baseline: float, method: float) -> float:
    return baseline / method if method else float("inf")
