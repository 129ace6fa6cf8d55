"""How a job's cores are laid out: few workers of many threads share edges and broadcasts, many of one thread don't."""

from __future__ import annotations

from dataclasses import dataclass


@dataclass(frozen=True)
class ClusterShape:
    """`workers` executor processes of `threads` task slots each. (1, 1) is the single-threaded baseline, (n, 1) a process per core."""

    workers: int
    threads: int
    memory_mb: int = 1024

    @property
    def slots(self) -> int:
        return self.workers * self.threads

    def local_master(self) -> str:
        """A master that runs the shape on one machine: threads of one process, or a process for each worker."""
        return f"local[{self.threads}]" if self.workers == 1 else f"local-cluster[{self.workers},{self.threads},{self.memory_mb}]"

    def conf(self, tasks_per_slot: int = 2) -> dict[str, str]:
        """Settings for a session of this shape; to be given when it is built."""
        return {"spark.executor.instances": str(self.workers), "spark.executor.cores": str(self.threads), "spark.executor.memory": f"{self.memory_mb}m",
                "spark.task.cpus": "1", "spark.sql.shuffle.partitions": str(max(2, tasks_per_slot * self.slots))}

    def copies(self, bytes_broadcast: int) -> int:
        """Bytes that broadcasts take on all workers together."""
        return self.workers * bytes_broadcast
