"""What a run did, from Spark's own metrics: rows that each kind of operator put out, shuffle, spill and memory."""

from __future__ import annotations

import re
import time
from collections import Counter
from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import SparkSession


@dataclass(frozen=True)
class Measured:
    """rows and operators are by operator name; bytes are sums over stages, memory is the greatest execution memory of a stage."""

    seconds: float
    executions: int
    rows: dict[str, int]
    operators: dict[str, int]
    shuffle_bytes: int
    spill_bytes: int
    peak_memory: int

    def scanned(self, of: str = "InMemoryTableScan") -> int:
        """Rows that scans put out; kept points are scans in memory."""
        return sum(n for name, n in self.rows.items() if of in name)

    def scans(self, of: str = "InMemoryTableScan") -> int:
        return sum(n for name, n in self.operators.items() if of in name)


def _each(seq):
    return [seq.apply(i) for i in range(seq.size())]


def measure(spark: SparkSession, run: Callable[[], object]) -> Measured:
    """Run something and read the metrics of all queries and stages it started. Nothing else may run in the session meanwhile;
    the status store must keep as many queries as the run has."""
    sc = spark.sparkContext._jsc.sc()
    queries, stages = spark._jsparkSession.sharedState().statusStore(), sc.statusStore()
    none = spark._sc._gateway.new_array(spark._jvm.double, 0)
    known = lambda: _each(stages.stageList(None, False, False, none, None))
    sc.listenerBus().waitUntilEmpty()
    last = max((e.executionId() for e in _each(queries.executionsList())), default=-1)
    last_stage = max((s.stageId() for s in known()), default=-1)
    t = time.time()
    run()
    seconds = time.time() - t
    sc.listenerBus().waitUntilEmpty()
    rows, operators, executions = Counter(), Counter(), 0
    for e in _each(queries.executionsList()):
        if e.executionId() <= last:
            continue
        executions += 1
        values, seen = queries.executionMetrics(e.executionId()), set()
        for node in _each(queries.planGraph(e.executionId()).allNodes().toSeq()):
            for m in _each(node.metrics().toSeq()):
                value = values.get(m.accumulatorId())
                if m.name() != "number of output rows" or m.accumulatorId() in seen or value.isEmpty():
                    continue
                seen.add(m.accumulatorId())
                name = re.split(r"[ (]", node.name().strip())[0]
                rows[name] += int(value.get().replace(",", ""))
                operators[name] += 1
    own = [s for s in known() if s.stageId() > last_stage]
    return Measured(
        seconds, executions, dict(rows), dict(operators), sum(s.shuffleWriteBytes() for s in own),
        sum(s.diskBytesSpilled() for s in own), max((s.peakExecutionMemory() for s in own), default=0),
    )
