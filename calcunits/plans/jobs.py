"""Job graphs: named jobs with inputs, steps and outputs, run in the order of their dependencies, independent ones at the same time."""

from __future__ import annotations

from collections.abc import Callable
from concurrent.futures import FIRST_COMPLETED, Future, ThreadPoolExecutor, wait
from dataclasses import dataclass, field
from graphlib import TopologicalSorter

from pyspark import InheritableThread  # noqa: F401  (threads of a graph inherit the caller's local properties)
from pyspark.sql import DataFrame, SparkSession
from pyspark.util import inheritable_thread_target

Step = Callable[..., DataFrame]


@dataclass
class Job:
    name: str
    inputs: tuple[str, ...]
    steps: list[Step] = field(default_factory=list)
    store: str | None = None
    fmt: str = "parquet"

    def then(self, step: Step) -> Job:
        """The first step gets all inputs; each later one the result before it."""
        self.steps.append(step)
        return self


@dataclass
class JobGraph:
    """Inputs are names of other jobs or of tables given to :meth:`run`."""

    spark: SparkSession
    jobs: dict[str, Job] = field(default_factory=dict)

    def job(self, name: str, *inputs: str, store: str | None = None, fmt: str = "parquet") -> Job:
        if name in self.jobs:
            raise ValueError(f"job {name!r} exists")
        self.jobs[name] = Job(name, inputs, [], store, fmt)
        return self.jobs[name]

    @classmethod
    def from_dict(cls, spark: SparkSession, spec: dict, steps: dict[str, Step]) -> JobGraph:
        """``spec``: {"jobs": [{"name", "inputs", "steps": [names in ``steps``], "store", "format"}]}."""
        graph = cls(spark)
        for j in spec["jobs"]:
            job = graph.job(j["name"], *j.get("inputs", ()), store=j.get("store"), fmt=j.get("format", "parquet"))
            for s in j.get("steps", ()):
                job.then(steps[s])
        return graph

    def order(self) -> list[str]:
        """A cycle is an error (``graphlib.CycleError``)."""
        return list(TopologicalSorter({n: [i for i in j.inputs if i in self.jobs] for n, j in self.jobs.items()}).static_order())

    def _run(self, job: Job, made: dict[str, DataFrame]) -> DataFrame:
        missing = [i for i in job.inputs if i not in made]
        if missing:
            raise KeyError(f"job {job.name!r} needs {missing}")
        out = [made[i] for i in job.inputs]
        for k, step in enumerate(job.steps):
            out = [step(*out)] if k == 0 else [step(out[0])]
        if job.store:
            out[0].write.mode("overwrite").format(job.fmt).save(job.store)
            return self.spark.read.schema(out[0].schema).format(job.fmt).load(job.store)
        return out[0]

    def run(self, tables: dict[str, DataFrame], parallel: bool = True, threads: int = 4) -> dict[str, DataFrame]:
        """Results by job. Jobs that store their output run when their inputs are there; a failed job ends the run."""
        sorter = TopologicalSorter({n: [i for i in j.inputs if i in self.jobs] for n, j in self.jobs.items()})
        sorter.prepare()
        made = dict(tables)
        with ThreadPoolExecutor(threads if parallel else 1) as pool:
            running: dict[Future, str] = {}
            while sorter.is_active():
                for name in sorter.get_ready():
                    running[pool.submit(inheritable_thread_target(self.spark)(self._run), self.jobs[name], dict(made))] = name
                for f in wait(running, return_when=FIRST_COMPLETED).done:
                    name = running.pop(f)
                    made[name] = f.result()
                    sorter.done(name)
        return {n: made[n] for n in self.jobs}
