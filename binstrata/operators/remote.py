"""Cost of analysing data at a distance: time to sample, to send and to analyse."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame


def timed(df: DataFrame) -> float:
    """Seconds to work a plan out fully, its rows going nowhere."""
    began = time.perf_counter()
    df.write.format("noop").mode("overwrite").save()
    return time.perf_counter() - began


def transfer_seconds(size: int, mb_per_s: float) -> float:
    return size / (mb_per_s * 1e6)


def remote_cost(rows: int, row_bytes: int, mb_per_s: float, sample_s: float, client_s: float) -> float:
    return sample_s + transfer_seconds(rows * row_bytes, mb_per_s) + client_s


def total_time(generate_s: float, error_s: float, rounds: int, predicted: bool) -> float:
    """Rounds of predict (then one sample), or rounds of sample and measure."""
    return rounds * error_s + generate_s if predicted else rounds * (generate_s + error_s)


def speedups(run: Callable[[int], float], workers: list[int]) -> list[tuple[int, float, float]]:
    """(workers, seconds, speedup over the first) for a job run with each number of workers."""
    base, out = None, []
    for w in workers:
        s = run(w)
        base = base or s
        out.append((w, s, base / s))
    return out


def cost_counters(n: int, bins: int, sectors: int, sample_rows: int) -> dict[str, int]:
    """What each step visits: evidence for its complexity."""
    return {"sample_generation": n, "predict_moments": bins, "predict_sectors": bins * sectors, "measure_moments": sample_rows}
