"""Cost and accuracy measures (sections 3.2, 4 and 5 of the reference), each a small table."""

from __future__ import annotations

from itertools import accumulate

import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from gridjoin.operators.blocks import chunks, dealt_self, meet, staged_steps
from gridjoin.operators.candidates import NODES, bucketed, leaf_pairs, node_levels, packed, z_key
from gridjoin.operators.distance import total
from gridjoin.operators.grid import first_difference, shifted, with_cells
from gridjoin.operators.order import assign_units, range_cuts, range_of, unit_catalog
from gridjoin.operators.ordered_units import COUNTERS, ordered_units
from gridjoin.operators.pages import counts_within
from gridjoin.operators.points import dims_of, sided
from gridjoin.operators.schedule import grouped_pair_loads, lowest_units, nested_loop_loads, schedule_totals
from gridjoin.plans.join import similarity_self_join
from gridjoin.runtime import settle


def dense_ranks(cells: DataFrame, parts: int = 8) -> DataFrame:
    """(cell, cell_rank) of distinct cells in their order: a row number in each range, and the sizes of the ranges before."""
    cuts = range_cuts(cells, parts)
    dealt = cells.withColumn("r", range_of(F.col("cell"), cuts))
    sizes, at, bases = sorted((r.r, r["count"]) for r in dealt.groupBy("r").count().collect()), 0, []
    for r, n in sizes:
        bases.append((r, at))
        at += n
    base = cells.sparkSession.createDataFrame(bases or [(0, 0)], "r int, base bigint")
    own = F.row_number().over(Window.partitionBy("r").orderBy("cell"))
    return dealt.withColumn("k", own).join(F.broadcast(base), "r").select("cell", (F.col("base") + F.col("k")).alias("cell_rank"))


def reach_counts(points: DataFrame, eps: float) -> DataFrame:
    """(id, n_in_reach): how many points, itself included, lie in the reach interval of each.

    Cells are in one total order, so that is the number of points up to the interval's end less those before its start: both are running sums in the
    order of cells, in ranges of about equal size with the sums of the ranges before. No pair is formed.
    """
    celled = with_cells(points, eps).select("id", "cell")
    cells = settle(celled.groupBy("cell").agg(F.count("*").alias("n")), "cells")
    # of equal cells a start comes before the points, an end behind them
    mark = lambda by, at, n: cells.select(F.col("cell"), shifted(F.col("cell"), by).alias("mark"), F.lit(at).alias("at"), n.alias("n"))
    none = F.lit(0).cast("bigint")
    marks = mark(-1, 0, none).unionAll(mark(0, 1, F.col("n"))).unionAll(mark(1, 2, none))
    cuts = range_cuts(cells, int(points.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    dealt = settle(marks.withColumn("r", range_of(F.col("mark"), cuts)), "marks")
    bases, sum_before = [], 0
    for r, n in sorted(tuple(x) for x in dealt.groupBy("r").agg(F.sum("n")).collect()):
        bases.append((r, sum_before))
        sum_before += n
    base = points.sparkSession.createDataFrame(bases or [(0, 0)], "r int, base bigint")
    own = F.sum("n").over(Window.partitionBy("r").orderBy("mark", "at").rowsBetween(Window.unboundedPreceding, 0))
    upto = dealt.withColumn("k", own).where("at <> 1").join(F.broadcast(base), "r").select("cell", "at", (F.col("base") + F.col("k")).alias("k"))
    counted = upto.groupBy("cell").agg(F.sum(F.when(F.col("at") == 2, F.col("k")).otherwise(-F.col("k"))).alias("n_in_reach"))
    return celled.join(counted, "cell").select("id", "n_in_reach")


def order_axioms(points: DataFrame, eps: float) -> DataFrame:
    """Violations of a strict order among the cells of all pairs, with the next id as third.

    All pairs and triples are judged, none is formed. Two cells compare by their values at their first difference, so they are the pairs of children (j, prefix, v) of one
    prefix of j dimensions, with the points below each as weights. A triple has a row b, the next id c and such a child of b's path for a: it shares c's
    path up to where b and c part, so there a's value, behind it b's, is what compares with c's.
    """
    c = with_cells(points, eps).select("id", "cell")
    irreflexive = c.where("cell < cell").agg(F.count("*").alias("n_irreflexive"))
    cells = settle(c.groupBy("cell").agg(F.count("*").alias("n")), "cells")
    path = lambda f: f.select("*", F.posexplode("cell").alias("j", "v")).withColumn("prefix", F.slice("cell", F.lit(1), F.col("j")))
    children = settle(path(cells).groupBy("j", "prefix", "v").agg(F.sum("n").alias("n")), "children")
    other = children.select("j", "prefix", F.col("v").alias("w"), F.col("n").alias("m"))
    count = lambda x, name: F.coalesce(F.sum(x), F.lit(0)).cast("bigint").alias(name)
    asymmetric = children.join(other, ["j", "prefix"]).where("v < w and w < v").agg(count(F.col("n") * F.col("m"), "n_asymmetric"))
    following = c.select((F.col("id") - 1).alias("id"), F.col("cell").alias("c_cell"))
    steps = c.join(following, "id").where("cell < c_cell").groupBy("cell", "c_cell").agg(F.count("*").alias("n_steps"))
    steps = path(steps.withColumn("part", first_difference(F.col("cell"), F.col("c_cell"))))
    triples = steps.join(other, ["j", "prefix"]).where("w < v")
    # a value that is b's and c's common next one, or less than b's where b's is less than c's, is never c's own: what is not less is a violation
    a_value = F.when(F.col("j") <= F.col("part"), F.col("w")).otherwise(F.get("cell", "part"))
    violated = triples.where(~(a_value < F.get("c_cell", F.least("j", "part"))))
    return irreflexive.crossJoin(asymmetric).crossJoin(violated.agg(count(F.col("m") * F.col("n_steps"), "n_transitive")))


def _catalog(points: DataFrame, eps: float, unit_rows: int):
    """(rows of each unit, first unit in its reach), units in order. Whole numbers come as Arrow columns, not as rows of Python objects."""
    d = dims_of(points)
    units = assign_units(points, eps, unit_rows, int(points.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    flat = unit_catalog(units).select("unit_no", "n", *[F.get(end, F.lit(i)).alias(f"{end}{i}") for end in ("first", "last") for i in range(d)])
    rows = flat.toArrow().sort_by("unit_no")
    first, last = ([rows[f"{end}{i}"].to_pylist() for i in range(d)] for end in ("first", "last"))
    return rows["n"].to_pylist(), lowest_units(list(zip(*first)), list(zip(*last)))


def schedule_costs(points: DataFrame, eps: float, unit_rows: int, buffers: tuple[int, ...] = (4, 10, 15), policies: tuple[str, ...] = ("lru", "adaptive", "pinned_batch", "all_pairs")) -> DataFrame:
    """(policy, buffer_units, loads, pairs) of joining the units of a set with itself. The catalog, one row a unit, comes to the driver, as a scheduler's input."""
    _, lowest = _catalog(points, eps, unit_rows)
    out = [(p, b, *schedule_totals(lowest, b, p)) for p in policies for b in buffers]
    return points.sparkSession.createDataFrame(out, "policy string, buffer_units int, loads bigint, pairs bigint")


def residency(points: DataFrame, eps: float, unit_rows: int) -> DataFrame:
    """(max_units, max_reach_rows, two_stripe_rows): the widest reach interval in units and rows, and the rows of the two fullest neighbouring stripes."""
    sizes, lowest = _catalog(points, eps, unit_rows)
    upto = [0, *accumulate(sizes)]
    units = max((i - low + 1 for i, low in enumerate(lowest)), default=0)
    reach = max((upto[i + 1] - upto[low] for i, low in enumerate(lowest)), default=0)
    stripes = with_cells(points, eps).groupBy("c0").agg(F.count("*").alias("n"))
    both = stripes.select(F.explode(F.array("c0", F.col("c0") + 1)).alias("s"), "n").groupBy("s").agg(F.sum("n").alias("n"))
    return both.agg(F.lit(units).alias("max_units"), F.lit(reach).cast("bigint").alias("max_reach_rows"), F.max("n").alias("two_stripe_rows"))


def _gaps(points: DataFrame, eps: float) -> DataFrame:
    c = with_cells(points, eps).drop("cell")
    d = dims_of(points)
    return sided(c, "a").join(sided(c, "b"), F.col("a_id") < F.col("b_id")).select(
        *[f"{s}_x{i}" for s in "ab" for i in range(d)], *[F.abs(F.col(f"a_c{i}") - F.col(f"b_c{i}")).alias(f"g{i}") for i in range(d)]
    )


def candidate_counts(points: DataFrame, eps: float) -> DataFrame:
    """Pairs that each filter leaves: all, neighbouring stripes, two dimensions, all cells; and results."""
    d = dims_of(points)
    near = F.lit(True)
    for i in range(d):
        near = near & (F.col(f"g{i}") <= 1)
    n = lambda cond: F.count(F.when(cond, 1))
    return _gaps(points, eps).agg(F.count("*").alias("n_pairs"), n(F.col("g0") <= 1).alias("in_stripes"), n((F.col("g0") <= 1) & (F.col("g1") <= 1)).alias("in_prefix2"), n(near).alias("in_cells"), n(total(d) <= float(eps) ** 2).alias("results"))


def coordinate_steps(points: DataFrame, eps: float) -> DataFrame:
    """(n_pairs, steps_natural, steps_ranked) of staged distances over pairs in neighbouring cells: coordinates added until the sum exceeds
    eps squared, all of them if it never does; ranked puts dimensions of neighbouring cells before aligned ones."""
    parts = chunks(points.count())

    def work(p, x, q, y, one):
        counted = staged_steps(x, y, eps, one) if len(p) and len(q) else (0, 0, 0)
        return pd.DataFrame([counted] if counted[0] else [], columns=["n_pairs", "natural", "ranked"], dtype="int64")

    each = meet(*dealt_self(points, parts), work, "n_pairs bigint, natural bigint, ranked bigint", True)
    return each.agg(F.coalesce(F.sum("n_pairs"), F.lit(0)).cast("bigint").alias("n_pairs"), F.sum("natural").alias("steps_natural"), F.sum("ranked").alias("steps_ranked"))


def exclusion_rates(points: DataFrame, eps: float) -> DataFrame:
    """(dim, gap, n_pairs, n_excluded): how often one dimension alone excludes a pair in the same cell (gap 0), neighbouring (1), or further (2)."""
    d = dims_of(points)
    rows = _gaps(points, eps).select(F.posexplode(F.array(*[F.struct(F.least(F.col(f"g{i}"), F.lit(2)).cast("int").alias("gap"), ((F.col(f"a_x{i}") - F.col(f"b_x{i}")) * (F.col(f"a_x{i}") - F.col(f"b_x{i}")) > float(eps) ** 2).alias("out")) for i in range(d)])).alias("dim", "s"))
    return rows.groupBy("dim", F.col("s.gap").alias("gap")).agg(F.count("*").alias("n_pairs"), F.count(F.when(F.col("s.out"), 1)).alias("n_excluded"))


def selectivity(points: DataFrame, eps: float) -> DataFrame:
    n = points.agg(F.count("*").alias("n"))
    pairs = similarity_self_join(points, eps).agg(F.count("*").alias("pairs"))
    return n.crossJoin(pairs).select("n", "pairs", F.round(F.col("pairs") * 2.0 / (F.col("n") * (F.col("n") - 1)), 9).alias("selectivity"))


def eps_sweep(points: DataFrame, eps: tuple[float, ...]) -> DataFrame:
    """(eps, pairs): results for several thresholds from one join at the largest, counted where they are found."""
    told = points.sparkSession.createDataFrame([(i, float(e)) for i, e in enumerate(eps)], "i bigint, eps double")
    return told.join(F.broadcast(counts_within(points, eps)), "i").select("eps", F.col("n").alias("pairs"))


def size_sweep(points: DataFrame, eps: float, steps: int = 4) -> DataFrame:
    """(quarter, n, pairs): results among the first n points by id for growing n, from one join of all of them."""
    n = points.count()
    marks = [n * i // steps for i in range(1, steps + 1)]
    ids = dense_ranks(points.select(F.array("id").alias("cell"))).select(F.get("cell", F.lit(0)).alias("id"), F.col("cell_rank").alias("k"))
    a, b = ids.select(F.col("id").alias("id_a"), F.col("k").alias("ka")), ids.select(F.col("id").alias("id_b"), F.col("k").alias("kb"))
    last = similarity_self_join(points, eps).join(a, "id_a").join(b, "id_b").select(F.greatest("ka", "kb").alias("k"))
    row = last.agg(*[F.count(F.when(F.col("k") <= m, 1)).alias(f"m{i}") for i, m in enumerate(marks)])
    return row.select(F.inline(F.array(*[F.struct(F.lit(i + 1).alias("quarter"), F.lit(m).cast("bigint").alias("n"), F.col(f"m{i}").alias("pairs")) for i, m in enumerate(marks)])))


def run_join_counters(points: DataFrame, eps: float, leaves: tuple[int, ...] = (8, 64), exclusions: tuple[str, ...] = ("fixed", "fixed+spread"), unit_rows: int = 2048) -> DataFrame:
    """Counters of the recursive run join for leaf sizes and exclusion rules, summed over the tasks of all unit pairs of the set; depth is the deepest stack."""
    out = None
    for leaf in leaves:
        for rule in exclusions:
            each = ordered_units(points, None, eps, unit_rows=unit_rows, leaf_capacity=leaf, exclusion=rule, counters=True)
            row = each.agg(*[(F.max if c == "depth" else F.sum)(c).alias(c) for c in COUNTERS]).select(F.lit(leaf).alias("leaf_capacity"), F.lit(rule).alias("exclusion"), *[F.coalesce(c, F.lit(0)).cast("bigint").alias(c) for c in COUNTERS])
            out = row if out is None else out.unionAll(row)
    return out


def zorder_costs(points: DataFrame, eps: float, page_rows: int, buffers: tuple[int, ...] = (4, 10, 15)) -> DataFrame:
    """(buffer_units, leaves, pairs, loads) of the tree join with its pairs of leaves taken in Z order of the leaves' places, under LRU. For
    each leaf the number of its pairs and a few of them, the first and the last, pass through the driver, a partition at a time."""
    x = settle(packed(points, page_rows), "packed")
    levels = node_levels(dims_of(points))
    keys = levels[-1]
    key = lambda side: z_key([F.col(f"{side}_{k}") for k in keys], 16).alias(side)
    most = max(buffers)
    each = leaf_pairs(x, x, eps, "l2", levels, True).select(key("a"), key("b")).groupBy("a").agg(F.sort_array(F.collect_list("b")).alias("bs")).select("a", F.size("bs").alias("n"), "bs")
    short = F.col("n") <= 3 * most
    each = each.select("a", "n", F.when(short, F.col("bs")).otherwise(F.slice("bs", 1, 2 * most)).alias("head"), F.when(short, F.array().cast("array<bigint>")).otherwise(F.slice("bs", -most, most)).alias("tail"))
    pairs, loads = grouped_pair_loads(settle(each, "groups").orderBy("a").toLocalIterator(), buffers)
    n = x.select(*keys).distinct().count()
    return points.sparkSession.createDataFrame([(b, n, pairs, m) for b, m in zip(buffers, loads)], "buffer_units int, leaves bigint, pairs bigint, loads bigint")


def box_bytes(points: DataFrame, page_rows: int, bucket_rows: tuple[int, ...] = (4, 8, 16, 64)) -> DataFrame:
    """(bucket_rows, buckets, box_bytes, share): bytes of the buckets' boxes, two doubles a dimension, and their share of the points' own bytes."""
    d, out = dims_of(points), None
    for rows in bucket_rows:
        x = bucketed(points, page_rows, rows)
        row = x.groupBy(*NODES, "bucket").agg(F.count("*").alias("n")).agg(F.count("*").alias("buckets"), F.sum("n").alias("n"))
        row = row.select(F.lit(rows).alias("bucket_rows"), "buckets", (F.col("buckets") * (16 * d)).alias("box_bytes"), F.round(F.col("buckets") * (16.0 * d) / (F.col("n") * (8 * d + 8)), 6).alias("share"))
        out = row if out is None else out.unionAll(row)
    return out


def schedule_example(points: DataFrame, eps: float, unit_rows: int) -> DataFrame:
    """(columns, policy, units, loads, pairs) of the units of a set as a long band of so many columns, with four buffers: where the reach fits, where LRU reloads, and pinned batches."""
    n = unit_catalog(assign_units(points, eps, unit_rows)).count()
    rows = [(w, policy, n, *schedule_totals([max(0, i - w + 1) for i in range(n)], 4, policy)) for w, policy in ((4, "single_pass"), (6, "lru"), (6, "pinned_batch"))]
    return points.sparkSession.createDataFrame(rows, "columns int, policy string, units bigint, loads bigint, pairs bigint")


def method_sweep(points: DataFrame, eps: tuple[float, ...], strategies: tuple[str, ...], options: dict | None = None) -> DataFrame:
    """(strategy, eps, pairs): every strategy at every threshold, each a join of its own, counted before the next one is planned: one plan of all joins,
    with what each has pinned, would be held by the driver at once."""
    out = None
    for strategy in strategies:
        for e in eps:
            found = similarity_self_join(points, e, strategy=strategy, **(options or {}).get(strategy, {}))
            row = settle(found.agg(F.count("*").alias("pairs")).select(F.lit(strategy).alias("strategy"), F.lit(float(e)).alias("eps"), "pairs"), "swept")
            out = row if out is None else out.unionAll(row)
    return out


def baseline_costs(points: DataFrame, unit_rows: int, buffers: tuple[int, ...] = (4, 10, 15)) -> DataFrame:
    """(buffer_units, units, loads, distances) of the quadratic block nested loop, calculated."""
    n = points.count()
    units = -(-n // unit_rows)
    return points.sparkSession.createDataFrame([(b, units, nested_loop_loads(units, None, b), n * (n - 1) // 2) for b in buffers], "buffer_units int, units bigint, loads bigint, distances bigint")


def nearest_before(events: DataFrame) -> DataFrame:
    """(event_id, before_id): the user's event before each, ties by id."""
    return events.select("event_id", F.lag("event_id").over(Window.partitionBy("user_id").orderBy("ts", "event_id")).alias("before_id"))
