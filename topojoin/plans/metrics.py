"""Measures of a run: latency, CPU, bytes, balance, operators."""

from __future__ import annotations

import re
import time
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, functions as F


@dataclass
class Run:
    latency_s: float
    cpu_s: float = 0.0
    python_cpu_s: float = 0.0
    shuffle_bytes: int = 0
    input_bytes: int = 0
    spill_bytes: int = 0
    stages: int = 0
    tasks: int = 0
    completed: bool = True
    operators: dict = field(default_factory=dict)

    def speedup(self, original: "Run") -> float:
        return original.latency_s / self.latency_s

    def overhead(self, original: "Run") -> float:
        return self.latency_s / original.latency_s - 1

    def read_amplification(self, table_bytes: int) -> float:
        return self.input_bytes / max(1, table_bytes)


def run(df: DataFrame, timeout: float | None = None) -> Run:
    """Run to a sink that keeps nothing, and read the task metrics, with the CPU and reads of fragment joins in Python workers. A run beyond ``timeout`` seconds is cancelled and censored."""
    import threading

    from . import pcg

    sc, tag = df.sparkSession.sparkContext, f"topojoin-{time.time_ns()}"
    store = sc._jsc.sc().statusStore()
    before = {s.stageId() for s in _stages(sc, store)}
    worked = [x.value for x in pcg.work(df.sparkSession)]
    done = True
    timer = None
    if timeout:
        timer = threading.Timer(timeout, lambda: sc.cancelJobsWithTag(tag))
        sc.addJobTag(tag)
        timer.start()
    began = time.perf_counter()
    try:
        df.write.format("noop").mode("overwrite").save()
    except Exception:
        if timeout is None or time.perf_counter() - began < timeout:
            raise
        done = False
    finally:
        if timer:
            timer.cancel()
            sc.removeJobTag(tag)
    out = Run(time.perf_counter() - began, completed=done, operators=operators(df))
    cpu, read = (x.value - y for x, y in zip(pcg.work(df.sparkSession), worked))
    out.cpu_s, out.python_cpu_s, out.input_bytes = cpu, cpu, int(read)  # of fragment joins, which run outside the engine's own threads
    sc._jsc.sc().listenerBus().waitUntilEmpty(10_000)
    for s in _stages(sc, store):
        if s.stageId() in before:
            continue
        out.cpu_s += s.executorCpuTime() / 1e9
        out.shuffle_bytes += s.shuffleWriteBytes()
        out.input_bytes += s.inputBytes()
        out.spill_bytes += s.diskBytesSpilled()
        out.stages += s.numCompleteTasks() > 0
        out.tasks += s.numCompleteTasks()
    return out


def _stages(sc, store) -> list:
    jvm = sc._jvm
    empty = jvm.java.util.ArrayList()
    quantiles = sc._gateway.new_array(jvm.double, 0)
    found = store.stageList(empty, False, False, quantiles, empty)
    return [found.apply(i) for i in range(found.size())]


def operators(df: DataFrame) -> dict:
    """Counts of the joins, exchanges and sorts of the plan."""
    text = df._jdf.queryExecution().executedPlan().toString()
    names = re.findall(r"\b(SortMergeJoin|BroadcastHashJoin|ShuffledHashJoin|CartesianProduct|BroadcastNestedLoopJoin|Exchange|BroadcastExchange|Sort|Generate|MapInArrow|Union)\b(?=[ \[(,]|$)", text)
    return {n: names.count(n) for n in sorted(set(names))}


def imbalance(df: DataFrame) -> float:
    """Rows of the fullest task over the mean of all tasks of the last stage."""
    counts = df.select(F.spark_partition_id().alias("p")).groupBy("p").count().agg(F.max("count"), F.sum("count")).first()
    if not counts[1]:
        return 1.0
    return counts[0] * df.rdd.getNumPartitions() / counts[1]


def balance(df: DataFrame) -> dict:
    """Rows of the fullest join task over the mean, in and out: the busiest stage with a join, from its own task metrics."""
    sc = df.sparkSession.sparkContext
    store, out = sc._jsc.sc().statusStore(), imbalance(df)
    before = {s.stageId() for s in _stages(sc, store)}
    df.write.format("noop").mode("overwrite").save()
    sc._jsc.sc().listenerBus().waitUntilEmpty(10_000)
    worst = {"in": 1.0, "out": out}
    for s in _stages(sc, store):
        if s.stageId() in before or not s.shuffleReadRecords() or s.numCompleteTasks() < 2:
            continue
        tasks = store.taskList(s.stageId(), s.attemptId(), 100_000)
        rows = [tasks.apply(i).taskMetrics().get().shuffleReadMetrics().recordsRead() for i in range(tasks.size()) if tasks.apply(i).taskMetrics().isDefined()]
        if sum(rows) and len(rows) > 1:
            worst["in"] = max(worst["in"], max(rows) * len(rows) / sum(rows))
    return worst


def selectivity(left: DataFrame, right: DataFrame, on) -> float:
    """Share of left rows that have a partner."""
    from ..operators.reduce import semi_join

    total = left.count()
    return semi_join(left, right, on).count() / total if total else 0.0


def replicated(left: DataFrame, right: DataFrame, on, how: str = "inner", **options) -> dict:
    """Rows that variant f (or its grid) copies and witnesses that it adds, counted behind the partitioner."""
    from ..keys import Sides, kind_of
    from ..operators import costs as c, detect, skew

    grid, n = options.pop("grid", False), options.pop("n", None) or int(left.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    costs, threshold = options.pop("costs", None) or c.CostModel(), options.pop("threshold", None)
    s = Sides.of(left, right, on)
    table, rows = detect.sides_hot(s, costs, n, options.pop("mode", "exact"), options.pop("dop_rule", "paper"), threshold, "m_only", **options)
    core = skew._Core(s, kind_of(how), n, "none", "always", "row_hash", True, "salt", None, "never")
    core.small, core.sources = rows is not None, None
    if grid:
        table, core.grid = skew._with_cells(table, costs, n, costs.min_m(2) if threshold is None else threshold), True
    own = {x: df.count() for x, df in (("L", s.left), ("R", s.right))}
    dealt = {x: core.dealt(df, table, x) for x, df in (("L", s.left), ("R", s.right))}
    lost = {x: 0 if x in skew.OUTER.get(kind_of(how), {"L"}) else own[x] - skew.present(df, s.keys).count() for x, df in (("L", s.left), ("R", s.right))}
    copies = sum(dealt[x].count() - own[x] + lost[x] for x in "LR")
    both = (F.col("p") > 1) & (F.col("q") > 1) if grid else F.lit(False)
    added = 0
    for x in "LR":
        if witness_needed(how, x):
            hot = table.where((F.col("source") == x) | both)
            from ..operators import witness

            flag = witness.add(dealt[x], hot, s.keys, n, "_w", "always", True, grid)
            added += flag.where("_w").count()
    return {"replicated_rows": copies, "witness_rows": added}


def witness_needed(how: str, source: str) -> bool:
    from ..keys import kind_of
    from ..operators import witness

    return witness.needed(kind_of(how), source)


def compare(runs: dict[str, Run], original: str = "original") -> list[dict]:
    """Speed-up and overhead of each run over the original; a run that was cut off bounds its ratio from one side."""
    base, out = runs[original], []
    for name, r in runs.items():
        ratio = r.speedup(base)
        out.append({
            "plan": name, "latency_s": round(r.latency_s, 3), "completed": r.completed, "speedup": round(ratio, 3), "overhead": round(r.overhead(base), 3),
            "bound": "exact" if r.completed and base.completed else "at least" if r.completed else "at most" if base.completed else "unknown",
        })
    return out


def detection_quality(found: DataFrame, truth: DataFrame, keys: list[str]) -> dict:
    """Recall and precision of a list of hot keys."""
    a, b = found.select(*keys).distinct(), truth.select(*keys).distinct()
    hit, n, m = a.join(b, keys, "left_semi").count(), a.count(), b.count()
    return {"recall": hit / m if m else 1.0, "precision": hit / n if n else 1.0}
