"""The main method: sorted units, pairs of units in reach, and the recursive run join on each batch of units (section 3)."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gridjoin.operators.order import assign_units, point_cuts, unit_catalog, unit_pairs
from gridjoin.operators.grid import with_cells
from gridjoin.operators.points import dims_of
from gridjoin.operators.runs import Run, RunJoin
from gridjoin.runtime import settle

SCHEMA = "id_a bigint, id_b bigint, dist double"
COUNTERS = ("visited", "excluded", "leaves", "distances", "steps_natural", "steps_ranked", "depth", "pairs")
#: Probing units that a task takes in at a time.
PROBE_UNITS = 32


def ordered_units(left: DataFrame, right: DataFrame | None, eps: float, metric: str = "l2", unit_rows: int = 2048, buffer_units: int = 8, leaf_capacity: int = 16, exclusion: str = "fixed+spread", partitions: int | None = None, counters: bool = False, **_) -> DataFrame:
    """(id_a, id_b, dist). Units are built once and written; the pair list stays a table.

    buffer_units - 1 units of the build side make a batch, which one task holds while it takes in PROBE_UNITS of the units that have to meet it: each of these is
    shipped once for each batch, which is what the pinned-batch schedule loads, and a batch once for each PROBE_UNITS of them. So a
    group has at most buffer_units - 1 + PROBE_UNITS units, whatever the reach and the data. The sort has as many ranges as the session's shuffles have partitions,
    cut between points, so that a full cell is no task's whole work. With counters, rows of COUNTERS come back, one a group, in place of pairs.
    """
    partitions = partitions or int(left.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    cuts = point_cuts(with_cells(left if right is None else left.unionByName(right), eps), partitions)
    d = dims_of(left)
    a = assign_units(left, eps, unit_rows, partitions, cuts)
    b = a if right is None else assign_units(right, eps, unit_rows, partitions, cuts)
    tight = "box" if exclusion == "fixed+spread" else exclusion
    pairs = unit_pairs(unit_catalog(a), tight, None if right is None else unit_catalog(b))
    pairs = pairs.withColumn("batch", F.expr(f"v div {max(1, buffer_units - 1)}")).withColumn("part", F.expr(f"u div {PROBE_UNITS}"))
    columns = ["id", "unit_no", "rank", *[f"x{i}" for i in range(d)]]
    build = b.select(*[F.col(c).alias(c) for c in columns]).withColumn("batch", F.expr(f"unit_no div {max(1, buffer_units - 1)}"))
    links = settle(pairs.groupBy("batch", "part", "u").agg(F.collect_set("v").alias("vs")), "links")
    build = build.join(links.select(F.col("batch").alias("batch"), F.col("part").alias("part")).distinct(), "batch")
    probe = a.select(*columns).join(links, F.col("unit_no") == F.col("u")).drop("u")
    same_file = right is None

    def run_of(frame: pd.DataFrame) -> tuple[Run, dict[int, tuple[int, int]]]:
        """All units of a frame one after the other, and where each starts and ends."""
        frame = frame.sort_values("rank")
        units = frame["unit_no"].to_numpy()
        edges = np.flatnonzero(np.r_[True, units[1:] != units[:-1], True])
        x = np.ascontiguousarray(frame[[f"x{i}" for i in range(d)]].to_numpy(np.float64))
        return Run(frame["id"].to_numpy(), x, np.floor(x / eps).astype(np.int64)), {int(units[s]): (int(s), int(e)) for s, e in zip(edges, edges[1:])}

    def meet(probes: pd.DataFrame, builds: pd.DataFrame) -> pd.DataFrame:
        found, kernel = [], RunJoin(eps, leaf_capacity, exclusion, metric, count_steps=counters)
        if len(probes) and len(builds):
            wanted = probes.drop_duplicates("unit_no").set_index("unit_no")["vs"]
            (mine, at), (held, to) = run_of(probes), run_of(builds)
            block = np.array([(*span, *to[v], int(same_file and u == v)) for u, span in at.items() for v in wanted[u]], np.int64)
            found = list(kernel.join_all(mine, held, block))
        if counters:
            return pd.DataFrame([kernel.counts | {"pairs": sum(len(f[0]) for f in found)}], columns=COUNTERS)
        columns = [np.concatenate(c) for c in zip(*found)] if found else [np.empty(0, np.int64), np.empty(0, np.int64), np.empty(0)]
        if same_file:
            columns[:2] = np.minimum(*columns[:2]), np.maximum(*columns[:2])
        return pd.DataFrame(dict(zip(("id_a", "id_b", "dist"), columns)))

    schema = ", ".join(f"{c} bigint" for c in COUNTERS) if counters else SCHEMA
    return probe.groupBy("batch", "part").cogroup(build.groupBy("batch", "part")).applyInPandas(meet, schema)


def reference_counts(ids: np.ndarray, x: np.ndarray, eps: float, **options) -> dict:
    """Counters of the run join on a whole small set as one run, with its result count."""
    from gridjoin.operators.runs import sorted_run

    kernel = RunJoin(eps, count_steps=True, **options)
    pairs = sum(len(f[0]) for f in kernel.join(sorted_run(ids, x, eps)))
    return kernel.counts | {"pairs": pairs}
