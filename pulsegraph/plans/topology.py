"""Operator graphs, the split-process-merge pipeline, and the parallelisation modes that are compared."""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass, field

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..sources.tables import stored

Step = Callable[[DataFrame], DataFrame]
Batches = Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]


@dataclass
class OperatorGraph:
    """Named operators (functions from DataFrames to a DataFrame) and the streams between them."""

    operators: dict[str, Callable[..., DataFrame]] = field(default_factory=dict)
    inputs: dict[str, list[str]] = field(default_factory=dict)

    def add(self, name: str, operator: Callable[..., DataFrame], *inputs: str) -> OperatorGraph:
        if name in self.operators:
            raise ValueError(f"{name} is there already")
        self.operators[name], self.inputs[name] = operator, list(inputs)
        return self

    def run(self, consumer: str, sources: dict[str, DataFrame]) -> DataFrame:
        """The consumer's stream; every operator is planned once."""
        made = dict(sources)

        def need(name: str, path: tuple[str, ...]) -> DataFrame:
            if name in path:
                raise ValueError(f"cycle at {name}")
            if name not in made:
                made[name] = self.operators[name](*[need(i, (*path, name)) for i in self.inputs[name]])
            return made[name]

        return need(consumer, ())


@dataclass
class Pipeline:
    """What a domain expert gives: how to split, what to compute on a piece, and how to merge."""

    split: Step
    process: Step
    merge: Step

    def run(self, events: DataFrame) -> DataFrame:
        return self.merge(self.process(self.split(events)))


def run(pipeline: Pipeline, events: DataFrame, instances: int = 1, mode: str = "data", key: str = "worker") -> DataFrame:
    """sequential (one worker) or data (instances workers by key); answers are the same. Steps over batches of one worker can run
    beside each other as well, by pipelined()."""
    if mode == "sequential" or instances == 1:
        return pipeline.merge(pipeline.process(pipeline.split(events).coalesce(1)))
    if mode == "data":
        return pipeline.merge(pipeline.process(pipeline.split(events).repartition(instances, F.col(key))))
    raise ValueError(f"unknown mode {mode!r}")


def one_after_another(events: DataFrame, steps: list[tuple[Batches, str]]) -> DataFrame:
    """All steps of an operator in one worker process: a batch goes through the last step before the next one is begun."""

    def whole(batches):
        for step, _ in steps:
            batches = step(batches)
        yield from batches

    return events.coalesce(1).mapInArrow(whole, steps[-1][1])


def pipelined(events: DataFrame, steps: list[tuple[Batches, str]]) -> DataFrame:
    """Intra-operator parallelism: each step (a function over Arrow batches, and the schema it gives) runs in a worker process of its
    own, all inside one task, and takes a batch while the step after it works on the one before. The steps of an operator bound
    the gain, which is why key-based workers are the mode for large streams."""
    out = events.coalesce(1)
    for step, schema in steps:
        out = out.mapInArrow(step, schema)
    return out


@dataclass
class Elastic:
    """As many workers as the load asks for: a slice of the stream is dealt to enough of them for at most rows_per_worker events
    each, between least and most. State is kept by key and handed from slice to slice as a table, so it moves with its keys when
    the number of workers changes."""

    rows_per_worker: int
    least: int = 1
    most: int = 1_024
    used: list[int] = field(default_factory=list)

    def workers(self, rows: int) -> int:
        return max(self.least, min(self.most, -(-rows // self.rows_per_worker)))

    def run(self, slices: list[DataFrame], process: Callable[[DataFrame, DataFrame | None, int], tuple[DataFrame, DataFrame]]) -> DataFrame:
        """process(slice, state, workers) gives (output, next state); outputs of all slices, in order of slices."""
        out = state = None
        for part in slices:
            n = self.workers(part.count())
            self.used.append(n)
            made, state = process(part, state, n)
            made, state = stored(made, "slice"), stored(state, "state")
            out = made if out is None else out.unionByName(made)
        return out


def snapshot(events: DataFrame, at_us: int, us: str = "us") -> DataFrame:
    """What a load-run-store engine sees: everything up to a time."""
    return events.where(F.col(us) <= at_us)


def stages(df: DataFrame) -> int:
    """Shuffle boundaries of df's plan plus one: how far it can be pipelined."""
    return 1 + df._jdf.queryExecution().executedPlan().toString().count("Exchange ")
