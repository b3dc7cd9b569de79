"""Cost and accuracy measures."""

from __future__ import annotations

import math
import time

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def timed(df: DataFrame) -> tuple[float, int]:
    """Seconds and rows of running df (M1, M2); its rows are counted on the way, not kept."""
    from pyspark.sql import Observation

    seen = Observation()
    t = time.perf_counter()
    df.observe(seen, F.count(F.lit(1)).alias("n")).write.format("noop").mode("overwrite").save()
    return time.perf_counter() - t, seen.get["n"]


PHASES = ("expand", "index", "bound", "distance")


def phase_times(trace: DataFrame) -> dict[str, float]:
    """Seconds by phase (M3): ontology traversal, index access, bounds, distances. Phases are shared by all queries of a run, so each level counts once."""
    level = trace.groupBy("level").agg(*(F.max(f"seconds_{p}").alias(p) for p in PHASES))
    r = level.agg(*(F.sum(p).alias(p) for p in PHASES)).collect()[0]
    return {k: r[k] or 0.0 for k in PHASES}


def probe_count(trace: DataFrame) -> DataFrame:
    """query_id, probes, covered (M4)."""
    return trace.groupBy("query_id").agg(F.max("probes").alias("probes"), F.max("covered").alias("covered"))


def probe_precision(trace: DataFrame) -> DataFrame:
    """query_id, precision (M5): share of the probed documents that are among the results; null where none was probed."""
    last = trace.groupBy("query_id").agg(F.max("probes").alias("probes"), F.max_by("probe_hits", "level").alias("hits"))
    return last.select("query_id", F.when(F.col("probes") > 0, F.col("hits") / F.col("probes")).alias("precision"))


def trace_profile(trace: DataFrame) -> DataFrame:
    """query_id, levels, frontier_peak, candidates_peak (M6)."""
    return trace.groupBy("query_id").agg((F.max("level") + 1).alias("levels"), F.max("frontier").alias("frontier_peak"), F.max("candidates").alias("candidates_peak"))


def search_figures(trace: DataFrame) -> dict[str, float | None]:
    """Means over queries of probes, covered, levels and precision, the largest frontier (M4 to M6), and seconds by phase (M3).

    A phase is shared by all queries of a run: a level's seconds count once. A trace comes from the driver, a row for a query
    and a level, and is summed up there, without a job.
    """
    phases = [f"seconds_{p}" for p in PHASES]
    queries: dict[int, list] = {}
    levels: dict[int, dict[str, float]] = {}
    for r in trace.collect():
        queries.setdefault(r["query_id"], []).append(r)
        level = levels.setdefault(r["level"], dict.fromkeys(phases, 0.0))
        for p in phases:
            level[p] = max(level[p], r[p] or 0.0)
    mean = lambda x: sum(x) / len(x) if x else None
    most = lambda c: [max(r[c] for r in rows) for rows in queries.values()]
    last = [max(rows, key=lambda r: r["level"]) for rows in queries.values()]
    precision = [r["probe_hits"] / n for r, n in zip(last, most("probes")) if n > 0]
    figures = {"probes": mean(most("probes")), "covered": mean(most("covered")), "levels": mean([n + 1 for n in most("level")]), "frontier_peak": float(max(most("frontier"))) if queries else None, "precision": mean(precision)}
    return figures | {p: sum(level[p] for level in levels.values()) for p in phases}


def speedup(seconds: float, base: float) -> tuple[float, float]:
    """Times faster, and per cent faster (M7)."""
    return base / seconds, 100 * (1 - seconds / base)


def welch_t(times: DataFrame, a: str, b: str) -> tuple[float, float]:
    """Statistic and two-tailed probability for unequal variances (M8) of times (method, seconds).

    The tail is Student's, by its continued-fraction-free series: the density is integrated numerically.
    """
    r = {x["method"]: x for x in times.where(F.col("method").isin(a, b)).groupBy("method").agg(F.avg("seconds").alias("m"), F.var_samp("seconds").alias("v"), F.count(F.lit(1)).alias("n")).collect()}
    (ma, va, na), (mb, vb, nb) = ((r[x]["m"], r[x]["v"] or 0.0, r[x]["n"]) for x in (a, b))
    sa, sb = va / na, vb / nb
    if sa + sb == 0:
        return (0.0, 1.0) if ma == mb else (math.copysign(math.inf, ma - mb), 0.0)
    t = (ma - mb) / math.sqrt(sa + sb)
    df = (sa + sb) ** 2 / ((sa * sa / (na - 1) if na > 1 else 0) + (sb * sb / (nb - 1) if nb > 1 else 0))
    return t, student_tail(abs(t), df)


def student_tail(t: float, df: float, steps: int = 20_000) -> float:
    """P(|T| > t): with x = t tan-like substitution the integral is over a bounded range."""
    c = math.exp(math.lgamma((df + 1) / 2) - math.lgamma(df / 2)) / math.sqrt(math.pi)
    lo, hi = math.atan(t / math.sqrt(df)), math.pi / 2
    h = (hi - lo) / steps
    f = [math.cos(lo + h * (i + 0.5)) ** (df - 1) for i in range(steps)]
    return min(1.0, 2 * c * h * sum(f))


def growth_slope(times: DataFrame) -> DataFrame:
    """method, slope of log seconds on log n (M9): 1 for in proportion, 2 for quadratic."""
    return times.groupBy("method").agg(F.round(F.regr_slope(F.ln("seconds"), F.ln("n")), 3).alias("slope"))


def exactness(got: DataFrame, want: DataFrame) -> float:
    """Share of (query_id, rank) with the distance of the reference answer."""
    w = want.select("query_id", "rank", F.col("dist").alias("want"))
    return w.join(got, ["query_id", "rank"], "left").agg(F.avg((F.abs(F.coalesce("dist", F.lit(math.inf)) - F.col("want")) < 1e-9).cast("double"))).collect()[0][0]


def access_counts(cost: DataFrame) -> DataFrame:
    """sorted_accesses, random_accesses in all."""
    return cost.agg(F.sum("sorted_accesses").alias("sorted_accesses"), F.sum("random_accesses").alias("random_accesses"))
