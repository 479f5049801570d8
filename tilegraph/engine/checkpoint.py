"""Named snapshots of the vertex state, for recovery from the last complete step."""

from __future__ import annotations

from concurrent.futures import Future, ThreadPoolExecutor
from dataclasses import dataclass, field

from pyspark import inheritable_thread_target
from pyspark.sql import DataFrame, SparkSession


@dataclass
class Snapshots:
    """``path/step=N`` in a folder that all executors share; a step counts once its _SUCCESS file is there.

    With ``beside`` a snapshot is written by a job of its own while the next step
    runs; at most one is under way, and ``wait`` ends it.
    """

    path: str
    every: int = 1
    beside: bool = False
    _pool: ThreadPoolExecutor | None = field(default=None, repr=False)
    _under_way: Future | None = field(default=None, repr=False)

    def save(self, state: DataFrame, step: int) -> None:
        def write() -> None:
            state.write.mode("overwrite").parquet(f"{self.path}/step={step}")

        if not self.beside:
            write()
            return
        self.wait()
        self._pool = self._pool or ThreadPoolExecutor(1)
        self._under_way = self._pool.submit(inheritable_thread_target(state.sparkSession)(write))

    def wait(self) -> None:
        """Until the last snapshot is complete; its error is raised here."""
        if self._under_way is not None:
            under_way, self._under_way = self._under_way, None
            under_way.result()

    def _complete(self, spark: SparkSession) -> list[int]:
        jvm, conf = spark._jvm, spark._jsc.hadoopConfiguration()
        root = jvm.org.apache.hadoop.fs.Path(self.path)
        fs = root.getFileSystem(conf)
        if not fs.exists(root):
            return []
        found = []
        for s in fs.listStatus(root):
            name = s.getPath().getName()
            if name.startswith("step=") and fs.exists(jvm.org.apache.hadoop.fs.Path(s.getPath(), "_SUCCESS")):
                found.append(int(name[5:]))
        return sorted(found)

    def resume(self, spark: SparkSession) -> tuple[DataFrame, int] | None:
        """The state of the last complete step, or None."""
        steps = self._complete(spark)
        return (spark.read.parquet(f"{self.path}/step={steps[-1]}"), steps[-1]) if steps else None
