"""User-defined hidden-variable models: declare the parts, the engine runs sweeps, synchronisation, storage and snapshots."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F


@dataclass
class ModelSpec:
    """A model whose local variables hang off single records and share global statistics.

    ``width`` numbers form the global state, an additive group.  ``sample(record, z, state, u)`` gives a
    record's new local value given the state without its own part; ``part(record, z)`` is that part.
    """

    name: str
    width: int
    local: list[str]
    shared: list[str]
    sample: Callable[[dict, int, np.ndarray, float], int]
    part: Callable[[dict, int], np.ndarray]
    edges: list[tuple[str, str]] = field(default_factory=list)

    def check(self) -> None:
        """Locals depend on shared variables and on their record only; shared ones not on one another through a local."""
        names = set(self.local) | set(self.shared) | {"record"}
        for a, b in self.edges:
            if a not in names or b not in names:
                raise ValueError(f"edge {a} -> {b} names an unknown variable")
            if a in self.local and b in self.local:
                raise ValueError(f"local variables {a} and {b} of different records would be coupled")
        if not self.local or not self.shared:
            raise ValueError("a model needs local and shared variables")

    def describe(self) -> str:
        plate = ", ".join(self.local)
        return f"{self.name}: for every record [{plate}]; shared {', '.join(self.shared)}; " + "; ".join(f"{a} -> {b}" for a, b in self.edges)


def fit(spec: ModelSpec, data: DataFrame, epochs: int, workers: int = 4, first: int = 0, seed: int = 1, cut=None, snapshot: Callable | None = None) -> tuple[DataFrame, np.ndarray]:
    """Sweeps with live state in each worker and differences merged between epochs.

    ``data``: (id, ...).  Returns (id, z) and the global state.
    """
    from latentspark.operators.snapshot import materialiser

    spec.check()
    cut = cut or materialiser(data.sparkSession)
    names = data.columns
    state = np.zeros(spec.width)
    z = cut(data.withColumn("z", F.lit(first).cast("int")).repartition(workers, F.xxhash64("id")))

    def parts(df: DataFrame) -> np.ndarray:
        def run(batches):
            total = np.zeros(spec.width)
            for b in batches:
                for r in b.to_pylist():
                    total += spec.part(r, r["z"])
            yield pa.record_batch([pa.array([total.tolist()], pa.list_(pa.float64()))], ["s"])

        rows = df.mapInArrow(run, "s array<double>").select(F.posexplode("s").alias("i", "v")).groupBy("i").agg(F.sum("v").alias("v")).collect()  # ``width`` rows
        out = np.zeros(spec.width)
        for r in rows:
            out[r["i"]] = r["v"]
        return out

    state = parts(z)
    kinds = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in data.schema)
    for epoch in range(1, epochs + 1):
        frozen = state

        def sweep(batches, frozen=frozen, epoch=epoch):
            live = frozen.copy()
            for b in batches:
                rows = b.to_pylist()
                for r in rows:
                    u = float(np.random.Generator(np.random.Philox(key=[seed * 1_000_003 + epoch, r["id"]])).random())
                    live -= spec.part(r, r["z"])
                    r["z"] = int(spec.sample(r, r["z"], live, u))
                    live += spec.part(r, r["z"])
                yield pa.RecordBatch.from_arrays([pa.array([r[n] for r in rows], b.schema.field(n).type) for n in [*names, "z"]], [*names, "z"])

        z = cut(z.mapInArrow(sweep, f"{kinds}, z int"))
        state = parts(z)
        if snapshot is not None:
            snapshot(epoch, z, state)
    return z.select("id", "z"), state
