"""Predicted block transfers of every method, and the conditions they hold under."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, SparkSession


def sort_term(n: int, p: int, block: int, cache: int) -> float:
    return n / (p * block) * max(1.0, math.log(max(2.0, n / block), max(2.0, cache / block)))


def io_model(n: int, k: int, p: int, block: int, cache: int, d: int) -> dict[str, float]:
    """Transfers by the busiest of ``p`` workers, without constants."""
    scan, out, log_p = n / (p * block), k / (p * block), math.log2(max(2, p))
    srt = sort_term(n, p, block, cache)
    levels = max(1.0, math.log(max(2, p), max(2, d)))
    return {
        "prefix_sum": scan + log_p,
        "compaction": scan + log_p,
        "sort": srt,
        "balance": scan + log_p,
        "count_sorted": scan + out + log_p,
        "count_unsorted": srt + out,
        "light_phase": scan + log_p,
        "heavy_phase": scan + out + log_p,
        "split": srt,
        "report_linear_space": srt + out,
        "report_more_space": srt + out,
        "base_enumerate": (n + k) / block,
        "base_pairing_sort": 2 * srt,
        "base_full_search": k / (d * p * block) * math.log2(max(2, n)),
        "base_old_sweep": srt * levels + out,
    }


def heavy_constant(d: int) -> float:
    """Sum over rounds of (h + 1) log2(d) / d^h: the factor in front of the output term."""
    return math.log2(d) * (2 * d - 1) / (d - 1) ** 2


def regime(n: int, p: int, block: int) -> str:
    """Cost form of counting sorted lists: ``scan``, ``scan and log`` (more workers) or ``beyond`` the bounds."""
    log_n = max(1.0, math.log2(max(2, n)))
    if p <= min(n / (block * log_n**2), n / block**2):
        return "scan"
    return "scan and log" if p <= min(n / (block * log_n), n / block**2) else "beyond"


def check(n: int, p: int, block: int, cache: int, d: int, instances: int = 1) -> dict[str, bool]:
    """Which bounds on the number of workers hold; a failed one never fails a query.

    The cache is taken to be polynomial in the block if it is at most its fourth power.
    """
    log_n = math.log2(max(2, n))
    return {
        "sort_bound": p <= n / block**2,
        "one_pass_bound": p <= min(n / (block * log_n), n / block**2),
        "linear_space_bound": p <= min(n / (block * log_n**2), n / block**2),
        "fan_out_bound": d <= cache / block,
        "cache_bound": cache <= block**4,
        "instances_bound": instances <= p,
    }


def terms(spark: SparkSession, n: int, k: int, p: int, block: int, cache: int, d: int) -> DataFrame:
    rows = [(m, float(v)) for m, v in io_model(n, k, p, block, cache, d).items()]
    return spark.createDataFrame(rows, "method string, transfers double")


def conditions(spark: SparkSession, n: int, p: int, block: int, cache: int, d: int, instances: int = 1) -> DataFrame:
    return spark.createDataFrame(list(check(n, p, block, cache, d, instances).items()), "condition string, holds boolean")
