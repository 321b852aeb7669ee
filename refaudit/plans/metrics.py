"""What a plan does: joins, exchanges, scans and Python nodes of the executed plan; jobs, shuffle and spill of a run."""

from __future__ import annotations

import re
import uuid

from pyspark.sql import DataFrame

PARTS = {
    "scans": r"\b(?:File)?Scan\b", "broadcast_joins": r"\bBroadcastHashJoin\b", "sort_merge_joins": r"\bSortMergeJoin\b", "shuffled_hash_joins": r"\bShuffledHashJoin\b", "nested_loops": r"\bBroadcastNestedLoopJoin\b|\bCartesianProduct\b",
    "exchanges": r"(?<!Broadcast)(?<!Reused)\bExchange\b", "broadcasts": r"\bBroadcastExchange\b", "reused": r"\bReusedExchange\b", "aggregates": r"\b(?:Hash|Sort|ObjectHash)Aggregate\b", "python": r"\b\w*(?:Python|Pandas|Arrow)\w*\b",
}


def plan_metrics(df: DataFrame) -> dict[str, int]:
    text = df._jdf.queryExecution().executedPlan().toString()
    text = text.split("== Initial Plan ==")[0]
    return {name: len(re.findall(pattern, text)) for name, pattern in PARTS.items()}


def scans_of(df: DataFrame, table: str) -> int:
    """How often the executed plan reads the files of `table`."""
    text = df._jdf.queryExecution().executedPlan().toString().split("== Initial Plan ==")[0]
    return len(re.findall(rf"FileScan [^\n]*{re.escape(table)}", text))


def pushed_filters(df: DataFrame) -> list[str]:
    return re.findall(r"PushedFilters: \[([^\]]*)\]", df._jdf.queryExecution().executedPlan().toString())


def run_metrics(df: DataFrame) -> dict[str, int]:
    """Runs the plan to its end, keeps nothing, and gives its jobs, stages, bytes read and shuffled, and bytes spilled."""
    context = df.sparkSession.sparkContext
    tag = f"run-{uuid.uuid4().hex}"
    context.addJobTag(tag)
    try:
        df.write.format("noop").mode("overwrite").save()
    finally:
        context.removeJobTag(tag)
    store = context._jsc.sc().statusStore()
    context._jsc.sc().listenerBus().waitUntilEmpty()
    jobs = store.jobsList(None)
    found = {"jobs": 0, "stages": 0, "read": 0, "shuffled": 0, "spilled": 0}
    stages = set()
    for i in range(jobs.size()):
        job = jobs.apply(i)
        if any(tag in str(job.jobTags().apply(k)) for k in range(job.jobTags().size())):
            found["jobs"] += 1
            stages |= {job.stageIds().apply(k) for k in range(job.stageIds().size())}
    for stage in stages:
        data = store.lastStageAttempt(stage)
        if data.numCompleteTasks():
            found["stages"] += 1
            found["read"] += data.inputBytes()
            found["shuffled"] += data.shuffleWriteBytes()
            found["spilled"] += data.diskBytesSpilled()
    return found
