"""Settings that the strategies were sized for, to be given to a session before it starts."""

from __future__ import annotations


def recommended(cores: int, machines: int = 1) -> dict[str, str]:
    """For executors of ``cores`` cores: tasks are the parallelism, so array libraries get one thread each; workers and what they hold are used
    again; joins of skewed keys are split while running; shuffle partitions are three a core."""
    return {
        "spark.executorEnv.OMP_NUM_THREADS": "1",
        "spark.executorEnv.OPENBLAS_NUM_THREADS": "1",
        "spark.python.worker.reuse": "true",
        "spark.sql.adaptive.enabled": "true",
        "spark.sql.adaptive.skewJoin.enabled": "true",
        "spark.sql.adaptive.advisoryPartitionSizeInBytes": "64m",
        "spark.sql.files.maxPartitionBytes": "128m",
        "spark.sql.shuffle.partitions": str(3 * cores * machines),
        "spark.sql.execution.arrow.maxRecordsPerBatch": "10000",
    }
