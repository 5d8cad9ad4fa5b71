"""Density clustering on one self join, and by range queries; outliers (introduction of the reference)."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gridjoin.mining.components import connect, forest
from gridjoin.mining.neighbours import range_query
from gridjoin.operators.pages import Block, cut_pages, found_pairs, matrix, meet_blocks, pass_blocks, runs
from gridjoin.operators.points import dims_of
from gridjoin.plans.join import similarity_self_join
from gridjoin.runtime import settle


def neighbour_pairs(points: DataFrame, eps: float, method: str = "join", **options) -> DataFrame:
    """(id_a, id_b) in both directions, without the point itself; from one self join, or from one range query for each point."""
    if method == "join":
        found = similarity_self_join(points, eps, ordered=False, **options)
    elif method == "range_queries":
        found = range_query(points, points, eps).where("query_id <> id").select(F.col("query_id").alias("id_a"), F.col("id").alias("id_b"))
    else:
        raise ValueError(method)
    return found.select("id_a", "id_b")


def core_points(points: DataFrame, eps: float, min_pts: int, pairs: DataFrame | None = None, **options) -> DataFrame:
    """(id, n_within) of points with at least min_pts points within eps, themselves counted."""
    pairs = neighbour_pairs(points, eps, **options) if pairs is None else pairs
    counted = pairs.groupBy(F.col("id_a").alias("id")).agg((F.count("*") + 1).alias("n_within"))
    if min_pts <= 1:
        counted = points.select("id").join(counted, "id", "left").select("id", F.coalesce("n_within", F.lit(1)).alias("n_within"))
    return counted.where(F.col("n_within") >= min_pts)


def _degrees(pages: DataFrame, eps: float) -> DataFrame:
    """(id, n): points within eps of each place, itself counted; every place asks for itself."""

    def work(block, it):
        for b, s, e, strips in found_pairs(block, it, eps, False):
            own = np.zeros(e - s, np.int64)
            for r, c, _ in strips:
                np.add.at(own, r, block.extra[c])
            yield pa.RecordBatch.from_arrays([b["id"][s:e], pa.array(own)], ["id", "n"])

    parts = meet_blocks(pages, pages, work, "id bigint, n bigint", False, extra="weight", done=lambda f: settle(f, "degrees"))
    return pages.select("id", F.lit(0).cast("bigint").alias("n")).limit(0) if parts is None else parts.groupBy("id").agg(F.sum("n").alias("n"))


def _first_near(block, x: np.ndarray, page: int, n: np.ndarray, most: int, eps: float):
    """(rows of x, rows of the block) within eps of rows that still have n < most. n grows by the weights that are found, and a row that has enough asks no more:
    its own page is looked at first, then the others, those that follow it first."""
    first, end = np.searchsorted(block.page, [page, page + 1])

    def others(rows):
        rows = rows[(rows < first) | (rows >= end)]
        at = int(np.searchsorted(rows, first))
        return np.r_[rows[at:], rows[:at]]

    for keep in (lambda _: np.arange(first, end), others):
        asks = np.flatnonzero(n < most)
        if not len(asks):
            return
        for r, c, _ in block.near(x[asks], eps, keep=keep, live=lambda: n[asks] < most):
            r = asks[r]
            np.add.at(n, r, block.extra[c])
            few = n[r] < most
            yield r[few], c[few]


def _asked(pages: DataFrame, eps: float, min_pts: int) -> DataFrame:
    """pages with n and near: at least min_pts for a core; else the points within eps, itself counted, and the other places there, fewer than min_pts. Written."""

    def work(block, it):
        for b in it:
            ids, page, x, n = b["id"].to_numpy(), b["page"].to_numpy(), matrix(b, block.x.shape[1]), b["n"].to_numpy().copy()
            rows, near = [np.repeat(np.arange(len(ids)), b["near"].value_lengths().to_numpy())], [b["near"].flatten().to_numpy()]
            for s, e in runs(page):
                for r, c in _first_near(block, x[s:e], page[s], n[s:e], min_pts, eps):
                    other = block.ids[c] != ids[s + r]
                    rows.append(s + r[other])
                    near.append(block.ids[c[other]])
            rows, near = np.concatenate(rows), np.concatenate(near)
            few = np.flatnonzero(n[rows] < min_pts)
            few = few[np.argsort(rows[few], kind="stable")]
            ends = np.cumsum(np.bincount(rows[few], minlength=len(ids)))
            lists = pa.ListArray.from_arrays(pa.array(np.r_[0, ends], pa.int32()), pa.array(near[few], pa.int64()))
            yield pa.RecordBatch.from_arrays([*b.columns[:-2], pa.array(n), lists], b.schema.names)

    begun = pages.withColumns({"n": F.lit(0).cast("bigint"), "near": F.array().cast("array<bigint>")})
    return pass_blocks(begun, pages, work, "weight", "asked")


def _root(parent: np.ndarray, v: np.ndarray) -> np.ndarray:
    p = parent[v]
    while True:
        q = parent[p]
        if (p == q).all():
            return p
        p = q


def links_within(pages: DataFrame, eps: float, each: bool) -> DataFrame | None:
    """(u, v): edges that connect what the pairs within eps connect. A task merges as it looks, and tells for each place of a merged group the group's first one."""

    def work(block, it):
        ids, parent, held = [block.ids], np.arange(len(block.ids)), len(block.ids)
        for b, s, e, strips in found_pairs(block, it, eps, not each):
            at, held = held, held + e - s
            if held > len(parent):
                parent = np.r_[parent, np.arange(len(parent), 2 * held)]
            ids.append(b["id"].to_numpy()[s:e])
            for r, c, _ in strips:
                p, q = _root(parent, at + r), _root(parent, c)
                apart = p != q
                if apart.any():
                    rest, roots = forest(p[apart], q[apart])
                    parent[rest] = roots
        names, roots = np.concatenate(ids), _root(parent, np.arange(held))
        u, v = names, names[roots]
        apart = u != v
        yield pa.RecordBatch.from_arrays([pa.array(u[apart]), pa.array(v[apart])], ["u", "v"])

    return meet_blocks(pages, pages, work, "u bigint, v bigint", not each, done=lambda f: settle(f, "links"))


class _Groups:
    """Names, and which of them hang together; a group goes by the place of its first one."""

    def __init__(self, names: np.ndarray):
        self.names, self.inverse = np.unique(names, return_inverse=True)
        self.parent, self.more = np.arange(len(self.names)), {}

    def places(self, names: np.ndarray) -> np.ndarray:
        """Where names stand; unknown ones are put behind the others."""
        at = np.searchsorted(self.names, names)
        new = np.flatnonzero(self.names[np.minimum(at, len(self.names) - 1)] != names)
        for i in new.tolist():
            at[i] = self.more.setdefault(int(names[i]), len(self.names) + len(self.more))
        grown = len(self.names) + len(self.more)
        if grown > len(self.parent):
            self.parent = np.r_[self.parent, np.arange(len(self.parent), grown)]
        return at

    def roots(self, v: np.ndarray) -> np.ndarray:
        return _root(self.parent, v)

    def merge(self, v: np.ndarray, w: np.ndarray) -> None:
        p, q = self.roots(v), self.roots(w)
        apart = p != q
        if apart.any():
            rest, roots = forest(p[apart], q[apart])
            self.parent[rest] = roots

    def moved(self) -> tuple[np.ndarray, np.ndarray]:
        names = np.r_[self.names, np.array(list(self.more), np.int64)]
        roots = self.roots(np.arange(len(self.parent)))
        apart = np.flatnonzero(roots != np.arange(len(roots)))
        return names[apart], names[roots[apart]]


def _grouped(block, it, eps: float, seed: str, inside: bool) -> _Groups:
    """What hangs together by pairs of passing rows with those of the block that follow them: inside their region or, with seeds that tell that, in later ones.
    Places that hang together already are not compared."""
    groups = _Groups(block.extra)
    own, ends = groups.inverse, block.levels[0][1]
    for b in it:
        page, x, at = b["page"].to_numpy(), matrix(b, block.x.shape[1]), groups.places(b[seed].to_numpy())
        for s, e in runs(page):
            first, end = np.searchsorted(block.page, [page[s], page[s] + 1])
            if first == len(block.page):
                continue
            after = first
            if inside:
                for r, c, _ in block.near(x[s:e], eps, keep=lambda _: np.arange(first, end)):
                    groups.merge(at[s + r], own[c])
            elif first < end:
                after = int(ends[np.searchsorted(ends, first, "right")])
            roots = groups.roots(at[s:e])
            names, counts = np.unique(roots, return_counts=True)
            main = names[np.argmax(counts)]
            for part in (np.flatnonzero(roots == main), np.flatnonzero(roots != main)):
                if len(part):
                    one = len(set(groups.roots(at[s + part]).tolist())) == 1
                    mine = groups.roots(at[s + part[:1]])[0]
                    keep = (lambda rows: rows[groups.roots(own[rows]) != mine]) if one else None
                    for r, c, _ in block.near(x[s + part], eps, after=after, keep=keep):
                        groups.merge(at[s + part[r]], own[c])
    return groups


def _seeded(cores: DataFrame, eps: float) -> DataFrame:
    """cores with seed, the least id of those that hang together with a place by the cores of its region. Written."""
    d = dims_of(cores)

    def work(table: pa.Table) -> pa.Table:
        table = table.combine_chunks().sort_by("page")
        groups = _grouped(Block(table, d, ["top", "page"], "id"), table.to_batches(), eps, "id", True)
        return table.append_column("seed", pa.array(groups.names[groups.roots(groups.places(table["id"].to_numpy()))]))

    schema = ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in cores.schema)
    return settle(cores.repartition(64, "top").groupBy("top").applyInArrow(work, schema + ", seed bigint"), "cores")


def _known_by_join(pages: DataFrame, eps: float, min_pts: int) -> DataFrame:
    """(id, kind, cluster_id) of the places that are cores or borders."""
    is_core = F.col("n") >= min_pts
    asked = _asked(pages, eps, min_pts)
    cores = _seeded(asked.where(is_core).drop("n", "near"), eps)

    def work(block, it):
        yield pa.RecordBatch.from_arrays([pa.array(x) for x in _grouped(block, it, eps, "seed", False).moved()], ["u", "v"])

    links = meet_blocks(cores, cores, work, "u bigint, v bigint", True, extra="seed", done=lambda f: settle(f, "links"))
    labels = cores.select("id", "seed", F.col("seed").alias("cluster_id"))
    if links is not None:
        groups = connect(links, "u", "v").select(F.col("id").alias("seed"), "component")
        labels = cores.select("id", "seed").join(groups, "seed", "left").withColumn("cluster_id", F.coalesce("component", "seed"))
    near = asked.where(~is_core).select("id", F.explode("near").alias("core")).join(labels.select(F.col("id").alias("core"), "cluster_id"), "core")
    rim = near.groupBy("id").agg(F.min("cluster_id").alias("cluster_id"))
    return labels.select("id", F.lit("core").alias("kind"), "cluster_id").unionAll(rim.select("id", F.lit("border").alias("kind"), "cluster_id"))


def _rims(pages: DataFrame, cores: DataFrame, eps: float) -> DataFrame | None:
    """(id, cluster_id): the least cluster with a core within eps of a place."""

    def work(block, it):
        none = np.iinfo(np.int64).max
        for b, s, e, strips in found_pairs(block, it, eps, False):
            low = np.full(e - s, none)
            for r, c, _ in strips:
                np.minimum.at(low, r, block.extra[c])
            near = np.flatnonzero(low < none)
            yield pa.RecordBatch.from_arrays([b["id"][s:e].take(pa.array(near)), pa.array(low[near])], ["id", "cluster_id"])

    found = meet_blocks(pages, cores, work, "id bigint, cluster_id bigint", False, extra="cluster_id", done=lambda f: settle(f, "rims"))
    return None if found is None else found.groupBy("id").agg(F.min("cluster_id").alias("cluster_id"))


def in_pages(places: DataFrame, name: str) -> DataFrame:
    return settle(places.repartition(64, "top").sortWithinPartitions("page"), name)


def _known_by_queries(pages: DataFrame, eps: float, min_pts: int) -> DataFrame:
    """The same; every place asks for all of its neighbours."""
    is_core = F.col("n") >= min_pts
    counted = settle(pages.join(_degrees(pages, eps), "id"), "counted")
    cores = in_pages(counted.where(is_core).drop("n"), "cores")
    links = links_within(cores, eps, True)
    groups = None if links is None else connect(links, "u", "v").withColumnRenamed("component", "cluster_id")
    labels = cores.withColumn("cluster_id", F.col("id")) if groups is None else cores.join(groups, "id", "left").withColumn("cluster_id", F.coalesce("cluster_id", "id"))
    labels = settle(labels, "labels")
    rim = _rims(in_pages(counted.where(~is_core).drop("n"), "others"), labels, eps)
    known = labels.select("id", F.lit("core").alias("kind"), "cluster_id")
    return known if rim is None else known.unionAll(rim.select("id", F.lit("border").alias("kind"), "cluster_id"))


def density_clusters(points: DataFrame, eps: float, min_pts: int, method: str = "join") -> DataFrame:
    """(id, kind, cluster_id): core and border points with the least core id of their cluster, noise with null.

    A border point goes to the least of the clusters that it can reach. Equal points are one place with a weight. No pair leaves the task that finds it, but those
    of places that are no cores. With method "join" places are joined with places until each has min_pts neighbours or has met all, which also tells what a border
    touches; cores are joined inside their regions, then with later regions, where they do not hang together yet. With "range_queries" each place asks for
    all of its neighbours, and each core for those that it expands to.
    """
    known_by = {"join": _known_by_join, "range_queries": _known_by_queries}
    if method not in known_by:
        raise ValueError(method)
    xs = [f"x{i}" for i in range(dims_of(points))]
    places = points.groupBy(*xs).agg(F.min("id").alias("id"), F.count("*").alias("weight")).select("id", "weight", *xs)
    pages = cut_pages(places, source=points)
    known = known_by[method](pages, eps, min_pts).withColumnRenamed("id", "place")
    placed = points.join(pages.withColumnRenamed("id", "place"), xs).select("id", "place")
    return placed.join(known, "place", "left").select("id", F.coalesce("kind", F.lit("noise")).alias("kind"), "cluster_id")


def distance_outliers(points: DataFrame, eps: float, max_partners: int, **options) -> DataFrame:
    """(id, n_within) of points with at most max_partners others within eps."""
    counted = neighbour_pairs(points, eps, **options).groupBy(F.col("id_a").alias("id")).agg(F.count("*").alias("n"))
    return points.select("id").join(counted, "id", "left").select("id", F.coalesce("n", F.lit(0)).alias("n_within")).where(F.col("n_within") <= max_partners)
