"""What the scans of a stretch of work read, from Spark's own counters of its SQL executions."""

from __future__ import annotations

from pyspark.sql import SparkSession

RUN = "spark.foresweep.run"  # names the run that a session is for, where runs go side by side
EDGES, STATES = ".edges_", ".state_"  # names of tables that layouts and engine write


def number(text: str) -> float:
    """A formatted counter: '1,204', '3.1 MiB' or 'total (min, med, max ..)' over '12.3 s (..)'."""
    text = text.split("\n")[-1].split("(")[0].strip().replace(",", "")
    value, _, unit = text.partition(" ")
    scale = {"": 1, "ms": 0.001, "s": 1, "m": 60, "h": 3600, "B": 1, "KiB": 2**10, "MiB": 2**20, "GiB": 2**30, "TiB": 2**40}
    return float(value or 0) * scale[unit]


class Meter:
    """Rows that scans of edge tables, and of written states, have read since the last step.

    Counters are summed up over the SQL executions that ended since then, those of its own session alone where that is for one
    run; a scan under a persisted table
    shows in every plan that uses the table but has one counter, and counts once."""

    def __init__(self, spark: SparkSession, measured: bool = True):
        self.spark, self.measured = spark, measured
        self.seen: dict[int, float] = {}
        self.run = spark.conf.get(RUN, None)
        self.seconds = self.bytes = 0.0  # in scans of edges, over all steps
        if measured:
            self.store = spark._jsparkSession.sharedState().statusStore()
            self.at = self.last()

    def last(self) -> int:
        self.spark.sparkContext._jsc.sc().listenerBus().waitUntilEmpty()
        n = self.store.executionsCount()
        found = self.store.executionsList(max(0, n - 1), 1)
        return found.last().executionId() if found.nonEmpty() else -1

    def step(self, edges: int, rows: int) -> tuple[int, int]:
        """(edges, state rows) read since the last step. The blocks that were to be read have `edges` in `rows`; a scan that
        read more or fewer rows counts for more or fewer edges. Where nothing is measured: (edges, 0)."""
        if not self.measured:
            return edges, 0
        end, got, states = self.last(), 0, 0
        for i in range(self.at + 1, end + 1):
            found = self.store.execution(i)
            if found.isEmpty() or self.run and not found.get().modifiedConfigs().get(RUN).contains(self.run):
                continue
            values = self.store.executionMetrics(i)
            nodes = self.store.planGraph(i).allNodes()
            for k in range(nodes.size()):
                name = nodes.apply(k).name()
                if not name.startswith("Scan parquet") or EDGES not in name and STATES not in name:
                    continue
                metrics = nodes.apply(k).metrics()
                for j in range(metrics.size()):
                    what, key = metrics.apply(j).name(), metrics.apply(j).accumulatorId()
                    if what not in ("number of output rows", "scan time", "size of files read"):
                        continue
                    found = values.get(key)
                    value = number(found.get()) if found.nonEmpty() else 0.0
                    new = max(0.0, value - self.seen.get(key, 0.0))
                    self.seen[key] = max(value, self.seen.get(key, 0.0))
                    if what == "number of output rows":
                        got, states = (got + int(new), states) if EDGES in name else (got, states + int(new))
                    elif EDGES in name and what == "scan time":
                        self.seconds += new
                    elif EDGES in name:
                        self.bytes += new
        self.at = end
        return (round(edges * got / rows) if rows else got), states
