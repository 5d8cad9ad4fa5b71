"""Single link clusters with their spanning forest, and the reachability order of a density hierarchy."""

from __future__ import annotations

import heapq
import tempfile
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gridjoin.mining.components import connect
from gridjoin.mining.density import in_pages, links_within
from gridjoin.operators.pages import PAIRS, cut_pages, found_pairs, meet_blocks
from gridjoin.operators.points import dims_of
from gridjoin.plans.join import similarity_self_join
from gridjoin.runtime import settle

#: A neighbouring place and its distance, as they are packed, and rows that a task gives back together.
NEAR = np.dtype([("q", np.int64), ("d", np.float64)])
NEAR_SCHEMA = "component bigint, place bigint, near binary"
REACH_NAMES = ["component", "pos", "id", "core_dist", "reach_dist"]
RESULT_ROWS = 10_000


def single_link(points: DataFrame, eps: float, **options) -> DataFrame:
    """(id, component) at the cut eps; a point without partners is a component of its own."""
    groups = connect(similarity_self_join(points, eps, **options))
    return points.select("id").join(groups, "id", "left").select("id", F.coalesce("component", "id").alias("component"))


def spanning_forest(points: DataFrame, eps: float, **options) -> DataFrame:
    """(id_a, id_b, dist): the least spanning forest of the pairs within eps, edges ordered by (dist, id_a, id_b), hence unique.

    Each round every component takes its least edge to another one, and components merge; at most log2 n rounds, each one equi joins and sums.
    """
    edges = settle(similarity_self_join(points, eps, **options), "edges")
    labels = points.select("id", F.col("id").alias("c"))
    forest = None
    while True:
        a, b = labels.select(F.col("id").alias("id_a"), F.col("c").alias("ca")), labels.select(F.col("id").alias("id_b"), F.col("c").alias("cb"))
        open_ = settle(edges.join(a, "id_a").join(b, "id_b").where("ca <> cb"), "open")
        ends = open_.select(F.explode(F.array("ca", "cb")).alias("c"), F.struct("dist", "id_a", "id_b", "ca", "cb").alias("e"))
        picked = settle(ends.groupBy("c").agg(F.min("e").alias("e")).select("e.*").distinct(), "picked")
        if picked.isEmpty():
            break
        part = picked.select("id_a", "id_b", "dist")
        forest = part if forest is None else forest.unionAll(part)
        merged = connect(picked.select("ca", "cb"), "ca", "cb").select(F.col("id").alias("c"), "component")
        labels = settle(labels.join(merged, "c", "left").select("id", F.coalesce("component", "c").alias("c")), "labels")
        edges = open_.select("id_a", "id_b", "dist")
    return edges.select("id_a", "id_b", "dist") if forest is None else forest


def expand(members: dict[int, list[int]], a: np.ndarray, b: np.ndarray, dist: np.ndarray, min_pts: int) -> list[tuple]:
    """(pos, id, core_dist, reach_dist) of one component, from the least id on; of equal reaches the least id is next.

    members: the points at each place, by the place's name; a, b, dist: pairs of places, both ways. What the points of a place can reach is
    looked at once, so that a group of n equal points costs n steps.
    """
    near: dict[int, list[tuple[float, int]]] = {p: [(0.0, p)] for p in members}
    for p, q, x in zip(a.tolist(), b.tolist(), dist.tolist()):
        near[p].append((x, q))
    place = {q: p for p, ids in members.items() for q in ids}
    core: dict[int, float | None] = {}
    for p, found in near.items():
        found.sort()
        count, core[p] = 0, None
        for x, q in found:
            count += len(members[q])
            if count >= min_pts:
                core[p] = x
                break
    reach: dict[int, float] = {}
    done: set[int] = set()
    spread: set[int] = set()
    out = []
    for start in sorted(place):
        heap: list[tuple[float, int]] = []
        front = None if start in done else start
        while front is not None:
            done.add(front)
            p = place[front]
            out.append((len(out), front, core[p], reach.get(front)))
            if core[p] is not None and p not in spread:
                spread.add(p)
                for x, at in near[p]:
                    r = max(core[p], x)
                    for q in members[at]:
                        if q not in done and r < reach.get(q, float("inf")):
                            reach[q] = r
                            heapq.heappush(heap, (r, q))
            front = None
            while heap:
                r, q = heapq.heappop(heap)
                if q not in done and r == reach[q]:
                    front = q
                    break
    return out


def expand_places(ends: np.ndarray, ids: np.ndarray, near: Callable[[int], tuple[np.ndarray, np.ndarray]], min_pts: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(positions in ids, core distance of each place, reach of each position in that order; inf for none): what expand gives, with one entry of the heap for a place.

    ids: the points of place 0, then of place 1, ...; those of place p end before ends[p + 1]. near(p): other places within eps, and how far. It is asked once for
    each place, so pairs may lie anywhere. All that a place holds has one reach, so its least point that is left stands for it.
    """
    n, inf = len(ends) - 1, float("inf")
    weight, head, reach, core = np.diff(ends), ends[:-1].copy(), np.full(n, inf), np.full(n, inf)
    left, seen, heap, most = np.ones(n, bool), np.zeros(n, bool), [], 1 << 16
    place, order, told, at = np.repeat(np.arange(n), weight), np.empty(len(ids), np.int64), np.empty(len(ids)), 0

    def reached(p: int) -> None:
        q, d = near(p)
        if weight[p] >= min_pts:
            core[p] = 0.0
        else:
            by = np.argsort(d)
            upto = weight[p] + np.cumsum(weight[q[by]])
            if not len(upto) or upto[-1] < min_pts:
                return
            core[p] = d[by[np.searchsorted(upto, min_pts)]]
        r = np.maximum(core[p], d)
        nearer = np.flatnonzero((r < reach[q]) & left[q])
        q, r = q[nearer], r[nearer]
        reach[q] = r
        reach[p] = min(reach[p], core[p])
        for entry in zip(r.tolist(), ids[head[q]].tolist(), q.tolist()):
            heapq.heappush(heap, entry)

    for start in np.argsort(ids).tolist():
        p = int(place[start])
        front = p if start >= head[p] else None
        while front is not None:
            p, front = front, None
            order[at], told[at] = head[p], reach[p]
            at += 1
            head[p] += 1
            left[p] = head[p] < ends[p + 1]
            if not seen[p]:
                seen[p] = True
                reached(p)
            if left[p] and reach[p] < inf:
                heapq.heappush(heap, (float(reach[p]), int(ids[head[p]]), p))
            if len(heap) > most:
                heap = [e for e in heap if left[e[2]] and reach[e[2]] == e[0] and ids[head[e[2]]] == e[1]]
                heapq.heapify(heap)
                most = 2 * len(heap) + (1 << 16)
            while heap:
                r, name, q = heapq.heappop(heap)
                if left[q] and reach[q] == r and ids[head[q]] == name:
                    front = q
                    break
    return order, core, told


def _neighbours(pages: DataFrame, eps: float) -> DataFrame:
    """(component, place, near): the other places within eps of each, with their distances, packed; a place may have several rows."""

    def work(block, it):
        for b, s, e, strips in found_pairs(block, it, eps, False, True):
            ids, component, held = b["id"].to_numpy()[s:e], b["component"].to_numpy()[s:e], []

            def out():
                r, q, d = (np.concatenate(x) for x in zip(*held))
                by = np.argsort(r, kind="stable")
                found = np.empty(len(r), NEAR)
                found["q"], found["d"] = q[by], d[by]
                own, n = np.unique(r, return_counts=True)
                offsets = pa.py_buffer(np.r_[0, np.cumsum(n * NEAR.itemsize)].astype(np.int32))
                near = pa.BinaryArray.from_buffers(pa.binary(), len(own), [None, offsets, pa.py_buffer(found)])
                return pa.RecordBatch.from_arrays([pa.array(component[own]), pa.array(ids[own]), near], ["component", "place", "near"])

            for r, c, d in strips:
                q = block.ids[c]
                other = np.flatnonzero(q != ids[r])
                if len(other):
                    held.append((r[other], q[other], d[other]))
                if sum(len(h[0]) for h in held) > PAIRS:
                    yield out()
                    held.clear()
            if held:
                yield out()

    found = meet_blocks(pages, pages, work, NEAR_SCHEMA, False)
    return pages.sparkSession.createDataFrame([], NEAR_SCHEMA) if found is None else found


def _expanded(min_pts: int) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """The expansion of all components of a task. What the task keeps in memory are its points; pairs go to a file of its own, from which each place's are read once."""

    def run(it):
        with tempfile.TemporaryFile() as file:
            points, parts, size = [np.empty((3, 0), np.int64)], [np.empty((4, 0), np.int64)], 0
            for b in it:
                paired = b["near"].is_valid()
                own, near = b.filter(pc.invert(paired)), b.filter(paired)
                points.append(np.stack([own[c].to_numpy() for c in ("component", "place", "id")]))
                if near.num_rows:
                    packed = near["near"].cast(pa.large_binary())
                    at = np.frombuffer(packed.buffers()[1], np.int64)[packed.offset : packed.offset + len(packed) + 1]
                    file.write(memoryview(packed.buffers()[2])[at[0] : at[-1]])
                    starts = size + (at - at[0]) // NEAR.itemsize
                    parts.append(np.stack([near["component"].to_numpy(), near["place"].to_numpy(), starts[:-1], starts[1:]]))
                    size = int(starts[-1])
            file.flush()
            pairs = np.asarray(np.memmap(file, NEAR, "r", shape=(size,))) if size else np.empty(0, NEAR)
            points, parts = np.concatenate(points, axis=1), np.concatenate(parts, axis=1)
            points, parts = points[:, np.lexsort(points[::-1])], parts[:, np.lexsort(parts[1::-1])]
            for columns in _in_order(points, parts, pairs, min_pts):
                component, pos, ids, core, reach = (np.concatenate(c) for c in zip(*columns))
                yield pa.RecordBatch.from_arrays([pa.array(component), pa.array(pos), pa.array(ids), pa.array(core, mask=np.isinf(core)), pa.array(reach, mask=np.isinf(reach))], REACH_NAMES)

    return run


def _in_order(points: np.ndarray, parts: np.ndarray, pairs: np.ndarray, min_pts: int) -> Iterator[list[tuple]]:
    """Parts of the result. Components of one place need no expansion: their points follow each other at distance 0."""
    component, place, ids = points
    edges = lambda x: np.flatnonzero(np.r_[True, x[1:] != x[:-1], True]) if len(x) else np.zeros(1, np.int64)
    ends = edges(component)
    sizes, paired = np.diff(ends), np.isin(component[ends[:-1]], parts[0])
    alone = np.repeat(~paired, sizes)
    pos = np.arange(len(ids)) - np.repeat(ends[:-1], sizes)
    core = np.where(np.repeat(sizes, sizes) >= min_pts, 0.0, np.inf)
    held, rows = [(component[alone], pos[alone], ids[alone], core[alone], np.where(pos > 0, core, np.inf)[alone])], int(alone.sum())
    for s, e in zip(ends[:-1][paired].tolist(), ends[1:][paired].tolist()):
        mine = parts[:, slice(*np.searchsorted(parts[0], [component[s], component[s] + 1]))]
        starts = edges(place[s:e])
        names = place[s:e][starts[:-1]]
        first, last = np.searchsorted(mine[1], names), np.searchsorted(mine[1], names, "right")

        def near(p):
            found = [pairs[a:b] for a, b in mine[2:, first[p] : last[p]].T.tolist()]
            found = found[0] if len(found) == 1 else np.concatenate([pairs[:0], *found])
            return np.searchsorted(names, found["q"]), found["d"]

        order, core, reach = expand_places(starts, ids[s:e], near, min_pts)
        held.append((component[s:e], np.arange(e - s), ids[s:e][order], np.repeat(core, np.diff(starts))[order], reach))
        rows += e - s
        if rows > RESULT_ROWS:
            yield held
            held, rows = [], 0
    if rows:
        yield held


def reachability_plot(points: DataFrame, eps: float, min_pts: int) -> DataFrame:
    """(component, pos, id, core_dist, reach_dist): the ordered expansion of each component of the pairs within eps.

    Equal points are one place, so a group of copies of any size makes no pairs. The expansion is sequential by nature: a component is one task's work. Its
    memory grows with the points of the component; the pairs of places are found beside it by all tasks, reach it packed, and wait in a file.
    """
    xs = [f"x{i}" for i in range(dims_of(points))]
    places = settle(points.groupBy(*xs).agg(F.min("id").alias("id")).select("id", *xs), "places")
    pages = cut_pages(places)
    links = links_within(pages, eps, False)
    if links is None:
        named = pages.withColumn("component", F.col("id"))
    else:
        groups = connect(links, "u", "v").withColumnRenamed("component", "least")
        named = pages.join(groups, "id", "left").withColumn("component", F.coalesce("least", "id")).drop("least")
    named = in_pages(named, "named")
    own = points.join(named.select("component", F.col("id").alias("place"), *xs), xs).select("component", "place", F.lit(None).cast("binary").alias("near"), "id")
    rows = own.unionByName(_neighbours(named, eps).withColumn("id", F.lit(None).cast("bigint")))
    tasks = int(points.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    return rows.repartition(tasks, "component").mapInArrow(_expanded(min_pts), "component bigint, pos bigint, id bigint, core_dist double, reach_dist double")
