"""Timed experiments: response times of both queries, by block size, data size and cores, beside the exact answers' times."""

from __future__ import annotations

import shutil
import tempfile
import time
from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from progagg import workloads as w
from progagg.plans import baselines, join, metrics
from progagg.query import BlockLayout, ProgressiveQuery, Schedule
from progagg.sources.blocks import BlockStore
from progagg.streaming.progressive import interactive

GROUPS = {"dominant": "L00", "rare": "L01"}


def _best(run, times: int = 2) -> float:
    return min(metrics.timed(run)[0] for _ in range(times))


def first_acceptable(q: ProgressiveQuery, layout: BlockLayout, exact: dict[str, float], group: str, every: int = 2, error: float = 0.01, interval: float = 0.05) -> tuple[float, float]:
    """(progress, seconds) at which the loop of growing samples first gives the group an error and an interval below the bounds."""
    start = time.perf_counter()
    progress = 1.0
    for report in interactive(q, layout, Schedule(every=every)):
        r = report.where(F.col("lang10") == group).head()
        if r is not None:
            progress = r["progress"]
            if r["rel_interval"] is not None and r["rel_interval"] < interval and abs(r["estimate"] - exact[group]) < error * exact[group]:
                break
    return progress, time.perf_counter() - start


def single_table(spark: SparkSession, sf: str, rows: int = 250, share: int = 100, groups: dict[str, str] = GROUPS) -> dict[str, float]:
    """Q1: exact seconds, and progress and seconds to the first acceptable answer, from a block store of ``share`` percent of the log."""
    folder = tempfile.mkdtemp(prefix="progagg-bench-")
    try:
        visits = w._visits(spark, sf)
        part = visits if share == 100 else w._first_share(visits, share)
        store = BlockStore.write(part, BlockLayout("event_id", rows), f"{folder}/log")
        q = ProgressiveQuery(store.rows(), "sum", "views", group_by=["lang10"])
        exact = {r.lang10: r.exact for r in baselines.exact(q).collect()}
        out = {"exact_s": _best(lambda: baselines.exact(q).collect())}
        for name, g in groups.items():
            out[f"{name}_progress"], out[f"{name}_response_s"] = first_acceptable(q, store.layout(), exact, g)
        return out
    finally:
        shutil.rmtree(folder, ignore_errors=True)


def acceptable(curve: DataFrame, exact: DataFrame, group: str) -> float | None:
    """First progress of a curve with error below 1 % and interval below 5 % for one group."""
    own = metrics.with_errors(curve, exact, ["lang10"])
    r = metrics.response_progress(own, ["lang10"]).where(F.col("lang10") == group).head()
    return None if r is None else r["response_progress"]


def two_tables(spark: SparkSession, sf: str, m: int = 10, rows: int = 250, share: int = 100, groups: dict[str, str] = GROUPS) -> dict[str, float | None]:
    """Q2: exact seconds, progress to a 5 % interval and to an acceptable answer, and seconds of the estimate there."""
    q = w.visit_join(spark, sf)
    q = replace(q, left_blocks=BlockLayout("event_id", rows))
    if share < 100:
        left = w._first_share(q.left, share)
        q = replace(q, left=left)
    opts = join.TwoPhase(m=m, fpc=True)
    exact = baselines.exact_join(q).cache()
    curve = join.progressive_join(q, Schedule(every=2), opts).cache()
    out: dict[str, float | None] = {"exact_s": _best(lambda: baselines.exact_join(q).collect()), "online_curve_s": _best(lambda: join.progressive_join(q, Schedule(every=2), opts).collect(), 1)}
    to = {r.lang10: r.progress_to for r in metrics.progress_to(curve, ["lang10"], "rel_interval", 0.05).collect()}
    for name, g in groups.items():
        out[f"{name}_progress_to_5pc_interval"] = to.get(g)
        out[f"{name}_progress"] = at = acceptable(curve, exact, g)
        if at:
            out[f"{name}_response_s"] = _best(lambda share=at: join.join_estimate_at(q, share, opts).collect(), 1)
    exact.unpersist()
    curve.unpersist()
    return out
