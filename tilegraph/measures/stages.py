"""What the stages of some jobs really read, shuffled, spilled and computed, from the session's own status store."""

from __future__ import annotations

from pyspark.sql import SparkSession

#: Reported name, and the getter of a stage's record.
FIELDS = {
    "input_bytes": "inputBytes", "input_rows": "inputRecords", "shuffle_bytes": "shuffleWriteBytes", "shuffle_rows": "shuffleWriteRecords", "spilled_bytes": "diskBytesSpilled",
    "cpu_ns": "executorCpuTime", "run_ms": "executorRunTime", "gc_ms": "jvmGcTime", "result_bytes": "resultSize",
}


class StageMeter:
    """Sums over the stages that ended since the last reading.

    ``peak_bytes`` is the largest execution memory of one of them. Sessions keep
    the last ``spark.ui.retainedStages`` stages, so read it step by step.
    """

    def __init__(self, spark: SparkSession):
        self._sc = spark.sparkContext._jsc.sc()
        self._seen = -1
        self.read()

    def read(self) -> dict[str, int]:
        self._sc.listenerBus().waitUntilEmpty()
        gateway = self._sc.statusStore()
        quantiles = _double_array(self._sc)
        stages = gateway.stageList(None, False, False, quantiles, None)
        out, last = dict.fromkeys([*FIELDS, "peak_bytes", "stages"], 0), self._seen
        for i in range(stages.size()):
            s = stages.apply(i)
            if s.stageId() <= self._seen or s.status().toString() != "COMPLETE":
                continue
            last = max(last, s.stageId())
            for name, getter in FIELDS.items():
                out[name] += getattr(s, getter)()
            out["peak_bytes"] = max(out["peak_bytes"], s.peakExecutionMemory())
            out["stages"] += 1
        self._seen = last
        return out


def _double_array(jsc):
    from pyspark import SparkContext

    gateway = SparkContext._gateway
    return gateway.new_array(gateway.jvm.double, 0)
