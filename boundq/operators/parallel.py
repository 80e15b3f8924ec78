"""Redundant chunks: more jobs than needed over disjoint random chunks, of which the slowest are cancelled."""

from __future__ import annotations

import threading
import uuid
from collections.abc import Callable
from concurrent.futures import FIRST_COMPLETED, ThreadPoolExecutor, wait

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def chunks_needed(m: int, redundancy: float = 0.1) -> int:
    """Chunks to start so that m may end first."""
    return m + -(-m * round(redundancy * 1000) // 1000)


def first_chunks(spark: SparkSession, chunk: Callable[[int], DataFrame], m: int, redundancy: float = 0.1, threads: int = 8) -> tuple[list[tuple[int, list]], list[int]]:
    """Results of the first m chunks to end, and the chunks that were cancelled.

    chunk(i) must aggregate to few rows. Chunks are disjoint random parts, so any m of them are a random sample; if
    slowness depends on values rather than machines, leaving out the slowest biases the answer.
    """
    total, sc = chunks_needed(m, redundancy), spark.sparkContext
    tag, done, stop = uuid.uuid4().hex, [], threading.Event()

    def one(i: int) -> tuple[int, list] | None:
        if stop.is_set():
            return None
        sc.setJobGroup(f"{tag}-{i}", f"chunk {i}", interruptOnCancel=True)
        return i, chunk(i).collect()

    with ThreadPoolExecutor(min(threads, total)) as pool:
        left = {pool.submit(one, i): i for i in range(total)}
        while left and len(done) < m:
            ended, _ = wait(left, return_when=FIRST_COMPLETED)
            for f in ended:
                left.pop(f)
                if not f.exception() and f.result() is not None and len(done) < m:
                    done.append(f.result())
                elif f.exception() and not left:
                    raise f.exception()
        stop.set()
        late = sorted(left.values())
        for i in late:
            sc.cancelJobGroup(f"{tag}-{i}")
    return done, late


def merged_average(results: list[tuple[int, list]]) -> tuple[float, float, int]:
    """(mean, deviation, n) from chunk rows (s, q, n): sums, sums of squares and counts."""
    s, q, n = (sum(r[k] or 0 for _, rows in results for r in rows) for k in ("s", "q", "n"))
    mean = s / n
    return mean, max(0.0, q / n - mean * mean) ** 0.5, n


def average_state(rows: DataFrame, x) -> DataFrame:
    return rows.agg(F.sum(x).alias("s"), F.sum(x * x).alias("q"), F.count(x).alias("n"))
