import random

import numpy as np
import pytest
from conftest import DATA, SMALL
from pyspark.sql import functions as F

from gridjoin import functions, sources, streaming, workloads
from gridjoin.mining import density, hierarchy, neighbours
from gridjoin.operators.candidates import STRATEGIES
from gridjoin.operators.grid import cell_less, classify_dimensions, edge, in_reach, runs_excluded, separation_estimate, separation_rank, with_cells
from gridjoin.operators.ordered_units import reference_counts
from gridjoin.operators.points import as_points, min_max_scale, unit_norm, z_score
from gridjoin.operators.runs import RunJoin, rank_dims, sorted_run, spread_of
from gridjoin.operators.schedule import pinned_loads, schedule_totals, simulate_schedule
from gridjoin.plans.join import explain_strategy, similarity_join, similarity_self_join


def ids(pairs):
    return sorted((r.id_a, r.id_b) for r in pairs.select("id_a", "id_b").collect())


def frame(spark, rows, d=2):
    return spark.createDataFrame([(i, *map(float, x)) for i, x in rows], "id bigint, " + ", ".join(f"x{k} double" for k in range(d)))


def brute(x, eps):
    return [(i, j) for i in range(len(x)) for j in range(i + 1, len(x)) if sum((a - b) ** 2 for a, b in zip(x[i], x[j])) <= eps * eps]


@pytest.mark.parametrize("strategy", [*STRATEGIES, "ordered_units", "auto"])
def test_every_strategy_equals_brute_force(spark, strategy):
    rng = np.random.default_rng(3)
    x = np.concatenate([rng.uniform(-1, 1, (120, 3)), rng.normal(0.2, 0.02, (60, 3)), [[0.2, -0.4, 0.0]] * 5]).tolist()
    options = {"unit_rows": 20, "leaf_capacity": 4} if strategy == "ordered_units" else {}
    points = frame(spark, enumerate(x), 3)
    assert ids(similarity_self_join(points, 0.2, strategy=strategy, **options)) == brute(x, 0.2)
    even, odd = points.where("id % 2 = 0"), points.where("id % 2 = 1")
    want = sorted((a, b) if a % 2 == 0 else (b, a) for a, b in brute(x, 0.2) if (a + b) % 2)
    assert ids(similarity_join(even, odd, 0.2, strategy=strategy, **options)) == want
    assert ids(similarity_join(even.limit(0), odd, 0.2, strategy=strategy, **options)) == []


@pytest.mark.parametrize(("name", "eps", "count"), [("cube8", 0.15, 91), ("cube8", 0.2, 780), ("emb8", 0.15, 50), ("emb8", 0.25, 1950), ("docs16", 0.005, 135), ("emb16", 0.35, 65), ("orders2", 0.001, 336), ("events2", 0.0005, 195)])
def test_pair_counts_of_the_workloads(spark, name, eps, count):
    assert similarity_self_join(workloads.SETS[name][0](spark, DATA), eps).count() == count


def test_inclusive_threshold_and_negative_cells(spark):
    points = frame(spark, [(1, (0, 0)), (2, (3, 4))])
    assert ids(similarity_self_join(points, 5.0, strategy="cell_probe")) == [(1, 2)] and ids(similarity_self_join(points, 4.999, strategy="cell_probe")) == []
    assert with_cells(frame(spark, [(1, (-0.05,))], 1), 0.2).first().cell == [-1]
    with pytest.raises(ValueError):
        edge(0)


def test_invalid_points_take_no_part(spark):
    rows = [(1, [0.0, 0.0]), (2, None), (3, [float("nan"), 0.0]), (4, [1.0]), (5, [float("inf"), 1.0]), (None, [0.0, 0.0]), (6, [0.1, None]), (7, [0.0, 0.1])]
    df = spark.createDataFrame(rows, "k bigint, v array<double>")
    assert [r.id for r in as_points(df, "k", v="v", dims=2).orderBy("id").collect()] == [1, 7]
    with pytest.raises(Exception, match="invalid coordinate"):
        as_points(df, "k", v="v", dims=2, on_invalid="fail").collect()
    scaled = min_max_scale(frame(spark, [(1, (2, 5)), (2, (4, 5))])).orderBy("id").collect()
    assert [tuple(r) for r in scaled] == [(1, 0.0, 0.0), (2, 1.0, 0.0)]
    assert z_score(frame(spark, [(1, (2, 5)), (2, (4, 5))])).first().x1 == 0.0 and unit_norm(frame(spark, [(1, (3, 4))])).first().x0 == 0.6


def cells(spark, *values):
    return spark.range(1).select(*[F.lit(list(v)).cast("array<bigint>").alias(n) for n, v in zip("abcd", values)])


def test_kinds_exclusion_and_rank(spark):
    kinds = lambda a, b: cells(spark, a, b).select(classify_dimensions(F.col("a"), F.col("b")).alias("k")).first().k
    assert (kinds((0, 0), (5, 0)).spread, list(kinds((1, 2, 0), (1, 2, 7)).kinds)) == (0, ["fixed", "fixed", "spread"])
    assert list(kinds((4, 9), (4, 9)).kinds) == ["fixed", "fixed"] and list(kinds((0, 1, 2), (0, 2, 0)).kinds) == ["fixed", "spread", "open"]
    out = lambda a, sa, b, sb: cells(spark, a, b).select(runs_excluded(F.col("a"), F.lit(sa), F.col("b"), F.lit(sb)).alias("x")).first().x
    assert not out((0, 0), 0, (4, 9), 2) and out((1, 2, 0), 2, (1, 4, 0), 3) and not out((1, 2, 0), 2, (1, 3, 5), 3)
    rank = cells(spark, (1, 2, 0, 0, 0), (1, 3, 5, 0, 0)).select(separation_rank(F.col("a"), F.lit(2), F.col("b"), F.lit(3)).alias("r")).first().r
    assert list(rank) == [1, 4, 2, 3, 0] == rank_dims((1, 2, 0, 0, 0), 2, (1, 3, 5, 0, 0), 3)
    assert separation_estimate("neighbouring") == (0.5, 0.5) and spread_of(np.array([1, 2]), np.array([1, 2])) == 2
    r = cells(spark, (2, 2), (2, 99), (1, 0), (3, 4)).select(in_reach(F.col("a"), F.col("b")).alias("i"), in_reach(F.col("a"), F.col("c")).alias("j"), in_reach(F.col("a"), F.col("d")).alias("k"), cell_less("c", "a").alias("l")).first()
    assert tuple(r) == (True, False, False, True)


@pytest.mark.parametrize("leaf", [1, 2, 8, 64, 10_000])
@pytest.mark.parametrize("rule", ["fixed", "fixed+spread"])
def test_run_join_loses_nothing(leaf, rule):
    rng = np.random.default_rng(leaf)
    x = np.concatenate([rng.uniform(-1, 1, (150, 3)), np.zeros((6, 3))])
    kernel = RunJoin(0.25, leaf, rule)
    found = sorted((min(a, b), max(a, b)) for p, q, _ in kernel.join(sorted_run(np.arange(len(x)), x, 0.25)) for a, b in zip(p.tolist(), q.tolist()))
    assert found == brute(x.tolist(), 0.25)


def test_run_join_anchors(spark):
    f = workloads.SETS["emb8"][0](spark, DATA).orderBy("id").toPandas()
    x = f[[f"x{i}" for i in range(8)]].to_numpy()
    for eps, rule, leaf, want in ((0.15, "fixed", 8, (2522, 328, 1548, 91962, 218930, 175058, 50)), (0.15, "fixed+spread", 8, (2318, 273, 1450, 86131, 211308, 163107, 50)), (0.15, "fixed", 64, (50, 0, 36, 124750, 263027, 259761, 50)), (0.2, "fixed", 8, (2602, 109, 1827, 109371, 320256, 248891, 412)), (0.2, "fixed+spread", 8, (2590, 110, 1817, 108763, 319374, 247287, 412))):
        c = reference_counts(f["id"].to_numpy(), x, eps, leaf_capacity=leaf, exclusion=rule)
        assert tuple(c[k] for k in ("visited", "excluded", "leaves", "distances", "steps_natural", "steps_ranked", "pairs")) == want


def band(n, w):
    return [max(0, i - w + 1) for i in range(n)]


def test_schedules():
    for w, policy, want in ((4, "single_pass", (6, 24)), (4, "lru", (6, 24)), (4, "adaptive", (6, 24)), (6, "lru", (36, 36)), (6, "pinned_batch", (16, 36)), (6, "adaptive", (16, 36))):
        steps = simulate_schedule(band(60, w), 4, policy)[12:18]
        assert (sum(s["loads"] for s in steps), sum(len(s["pairs"]) for s in steps)) == want
    for w, pairs in ((5, 140), (6, 165), (8, 212), (10, 255)):
        assert {schedule_totals(band(30, w), 4, p)[1] for p in ("lru", "adaptive", "pinned_batch")} == {pairs}
    rng = random.Random(1)
    for _ in range(200):
        low, lowest = 0, []
        for i in range(rng.randint(1, 40)):
            low = min(i, low + rng.choice((0, 0, 1, 2)))
            lowest.append(low)
        want = sorted((j, i) for i, low in enumerate(lowest) for j in range(low, i + 1))
        for policy in ("lru", "adaptive", "pinned_batch"):
            steps = simulate_schedule(lowest, rng.randint(2, 7), policy)
            assert sorted(p for s in steps for p in s["pairs"]) == want
    for w in (2, 3, 4):
        assert schedule_totals(band(50, w), 4, "adaptive")[0] == 50
    assert pinned_loads(6, 6, 4) == 16
    with pytest.raises(ValueError):
        simulate_schedule(band(10, 6), 4, "single_pass")


def test_density_on_a_line_and_anchors(spark):
    points = frame(spark, [(0, (0,)), (1, (1,)), (2, (2,)), (3, (10,))], 1)
    got = {r.id: (r.kind, r.cluster_id) for r in density.density_clusters(points, 1.0, 3).collect()}
    assert got == {0: ("border", 1), 1: ("core", 1), 2: ("border", 1), 3: ("noise", None)}
    for name, eps, want in (("docs16", 0.02, (697, 61, 242, 8)), ("emb8", 0.2, (78, 118, 304, 7)), ("emb8", 0.25, (311, 123, 66, 1))):
        rows = density.density_clusters(workloads.SETS[name][0](spark, DATA), eps, 5).collect()
        kinds = [r.kind for r in rows]
        assert (*map(kinds.count, ("core", "border", "noise")), len({r.cluster_id for r in rows} - {None})) == want


def test_forest_and_reachability(spark):
    points = frame(spark, [(0, (0,)), (1, (1,)), (2, (2.5,)), (3, (10,)), (4, (10.5,)), (5, (99,))], 1)
    assert sorted((r.id_a, r.id_b) for r in hierarchy.spanning_forest(points, 3.0).collect()) == [(0, 1), (1, 2), (3, 4)]
    rows = sorted((r.component, r.pos, r.id, r.core_dist, r.reach_dist) for r in hierarchy.reachability_plot(points, 3.0, 2).collect())
    assert rows == [(0, 0, 0, 1.0, None), (0, 1, 1, 1.0, 1.0), (0, 2, 2, 1.5, 1.5), (3, 0, 3, 0.5, None), (3, 1, 4, 0.5, 0.5), (5, 0, 5, None, None)]
    assert neighbours.suggest_eps(workloads.SETS["emb8"][0](spark, SMALL), 4, 0.1) > 0 and neighbours.suggest_eps(points, 1, 1.0, "knee") > 0


def test_plans(spark):
    points = workloads.SETS["emb8"][0](spark, DATA)
    plan = similarity_self_join(points, 0.2, strategy="cell_probe", prefix=2)._jdf.queryExecution().executedPlan().toString()
    assert "Cartesian" not in plan and "NestedLoop" not in plan
    assert explain_strategy(points, 0.2)["strategy"] == "nested_loop"
    assert explain_strategy(sources.uniform_points(spark, 200_000, 8), 0.1)["strategy"] in ("cell_probe", "ordered_units")


def test_sources_and_sql(spark, tmp_path):
    points = sources.uniform_points(spark, 500, 3)
    want = ids(similarity_self_join(points, 0.1))
    for fmt in sources.FORMATS:
        points.write.format(fmt).save(f"{tmp_path}/{fmt}")
        assert ids(similarity_self_join(sources.read_points(spark, f"{tmp_path}/{fmt}", fmt, "id", ["x0", "x1", "x2"]), 0.1)) == want
    sources.write_sorted(points, 0.1, f"{tmp_path}/store", unit_rows=50, partitions=4)
    units, catalog, about = sources.read_sorted(spark, f"{tmp_path}/store", 0.05)
    assert units.count() == 500 and catalog.count() == 10 and about["dims"] == 3
    with pytest.raises(ValueError):
        sources.read_sorted(spark, f"{tmp_path}/store", 0.2)
    sources.write_pairs(similarity_self_join(points, 0.1))
    functions.register(spark)
    points.select("id", F.array("x0", "x1", "x2").alias("v")).createOrReplaceTempView("pts")
    found = spark.sql("SELECT a.id AS id_a, b.id AS id_b FROM pts a JOIN pts b ON a.id < b.id AND l2_within(a.v, b.v, 0.1D)")
    assert ids(found) == want and functions.explain_rewrite(found)
    assert spark.sql("SELECT * FROM explode_neighbour_cells(array(1L, 2L, 3L), 2)").count() == 9
    assert spark.sql("SELECT count(*) FROM pts a JOIN pts b ON in_reach(cell_of(a.v, 0.1D), cell_of(b.v, 0.1D)) WHERE l2_within(a.v, b.v, 0.1D) AND a.id < b.id").first()[0] == len(want)
    assert spark.table("pts").select(functions.l2("v", "v").alias("d")).agg(F.max("d")).first()[0] == 0.0


def test_streams_equal_batches(spark, tmp_path):
    points = sources.uniform_points(spark, 400, 2)
    want = ids(similarity_self_join(points, 0.05))
    for k in range(4):
        points.where(f"id % 4 = {k}").coalesce(1).write.mode("append").parquet(f"{tmp_path}/in")
    stream = spark.readStream.schema(points.schema).option("maxFilesPerTrigger", 1).parquet(f"{tmp_path}/in")
    streaming.incremental_self_join(stream, f"{tmp_path}/store", f"{tmp_path}/out", 0.05, f"{tmp_path}/c1").awaitTermination()
    assert ids(spark.read.parquet(f"{tmp_path}/out")) == want
    out = streaming.join_stream_static(stream, points, 0.05).where("id_a < id_b")
    out.writeStream.format("memory").queryName("arrived").option("checkpointLocation", f"{tmp_path}/c2").trigger(availableNow=True).start().awaitTermination()
    assert ids(spark.table("arrived")) == want
    timed = lambda f: f.withColumn("ts", F.timestamp_seconds(F.col("id")))
    joined = streaming.join_stream_stream(timed(stream), timed(stream), 0.05, 100)
    joined.writeStream.format("memory").queryName("timed").option("checkpointLocation", f"{tmp_path}/c3").trigger(availableNow=True).start().awaitTermination()
    pairs = {p for p in ids(spark.table("timed")) if p[0] < p[1]}
    assert pairs <= set(want) and all(abs(a - b) <= 100 for a, b in pairs)
    assert streaming.windowed_counts(timed(points), 0.1, "1 minute").agg(F.sum("n")).first()[0] == 400


def test_queries_have_oracles_and_run_without_the_text_part():
    import __spark_entry__ as entry

    assert set(entry.oracle_sql()) <= set(entry.queries()) and len(workloads.oracle_sql()) > 60


def test_connect_raises_rather_than_stops_early(spark):
    """A path whose vertices lie apart in the order of edges needs several rounds; one round is refused, all of them give one component."""
    import numpy as np
    import pytest

    from gridjoin.mining import components

    order = np.random.default_rng(3).permutation(65).tolist()
    path = spark.createDataFrame([(order[k], order[k + 1]) for k in range(64)], "id_a bigint, id_b bigint").repartition(16)
    assert {r.component for r in components.connect(path).collect()} == {0}
    with pytest.MonkeyPatch.context() as patch:
        patch.setattr(components, "LOCAL_EDGES", 8)
        assert {r.component for r in components.connect(path).collect()} == {0}
        assert len(components.connect(path).collect()) == 65
        with pytest.raises(RuntimeError):
            components.connect(path, max_rounds=1)
    words = spark.createDataFrame([("b", "c"), ("c", "a"), ("x", "x"), (None, "a")], "id_a string, id_b string")
    assert {(r.id, r.component) for r in components.connect(words).collect()} == {("a", "a"), ("b", "a"), ("c", "a")}
    rng = np.random.default_rng(4)
    a, b = rng.integers(0, 400, 300), rng.integers(0, 400, 300)
    u, v = components.forest(a, b)
    least = dict(zip(u.tolist(), v.tolist()))
    groups = {k: {k} for k in range(400)}
    for x, y in zip(a.tolist(), b.tolist()):
        if groups[x] is not groups[y]:
            groups[x] |= groups[y]
            for z in groups[y]:
                groups[z] = groups[x]
    assert all(least.get(k, k) == min(groups[k]) for k in range(400))


def test_stateful_stream_finds_all_pairs(spark, tmp_path):
    points = sources.uniform_points(spark, 200, 2)
    want = ids(similarity_self_join(points, 0.08))
    for k in range(3):
        points.where(f"id % 3 = {k}").coalesce(1).write.mode("append").parquet(f"{tmp_path}/in")
    stream = spark.readStream.schema(points.schema).option("maxFilesPerTrigger", 1).parquet(f"{tmp_path}/in")
    found = streaming.remembered_neighbours(stream, 0.08)
    found.writeStream.format("memory").queryName("remembered").option("checkpointLocation", f"{tmp_path}/c").trigger(availableNow=True).start().awaitTermination()
    assert ids(spark.table("remembered")) == want and want
    timed = stream.withColumn("ts", F.timestamp_seconds(F.col("id")))
    joined = streaming.join_stream_stream(timed, timed, 0.08, 60, delay="1000 seconds")
    joined.writeStream.format("memory").queryName("timed60").option("checkpointLocation", f"{tmp_path}/c2").trigger(availableNow=True).start().awaitTermination()
    assert sorted(p for p in ids(spark.table("timed60")) if p[0] < p[1]) == [p for p in want if p[1] - p[0] <= 60]


def test_full_cells_are_cut_and_groups_bounded(spark, monkeypatch):
    """A third of all points in one cell fills several ranges; small groups of units give the same pairs, for copies too."""
    from gridjoin.operators import order, ordered_units

    rng = np.random.default_rng(8)
    x = np.concatenate([rng.uniform(0, 1, (400, 3)), np.full((200, 3), 0.55) + rng.uniform(0, 0.001, (200, 3)), np.full((20, 3), 0.31)]).tolist()
    points = frame(spark, enumerate(x), 3)
    cuts = order.point_cuts(with_cells(points, 0.1), 16)
    assert len(cuts) == 15
    sizes = [r["count"] for r in order.sort_by_cell(points, 0.1, 16).groupBy("range_no").count().collect()]
    assert max(sizes) < 2 * len(x) / 16
    monkeypatch.setattr(ordered_units, "PROBE_UNITS", 2)
    assert ids(similarity_self_join(points, 0.1, strategy="ordered_units", unit_rows=10, leaf_capacity=4)) == brute(x, 0.1)
    for metric in ("l1", "linf"):
        want = ids(similarity_self_join(points, 0.1, strategy="nested_loop", metric=metric))
        for strategy in ("mbr_tree", "bucket_index", "ordered_units"):
            options = {"unit_rows": 20} if strategy == "ordered_units" else {"page_rows": 16}
            assert ids(similarity_self_join(points, 0.1, strategy=strategy, metric=metric, **options)) == want


def test_unit_boxes_join_equals_all_pairs(spark):
    from gridjoin.operators.order import assign_units, unit_catalog, unit_pairs

    points = sources.uniform_points(spark, 600, 4)
    a = unit_catalog(assign_units(points, 0.15, 20))
    b = unit_catalog(assign_units(sources.uniform_points(spark, 300, 4, seed=9), 0.15, 20))
    near = lambda p, q: all(x - y < 2 and z - w < 2 for x, y, z, w in zip(p.lo, q.hi, q.lo, p.hi))
    reach = lambda p, q: list(q.first) <= [c + 1 for c in p.last]
    rows, others = a.collect(), b.collect()
    assert sorted(map(tuple, unit_pairs(a, "box").collect())) == sorted((p.unit_no, q.unit_no) for p in rows for q in rows if p.unit_no <= q.unit_no and near(p, q) and reach(p, q))
    assert sorted(map(tuple, unit_pairs(a, "box", b).collect())) == sorted((p.unit_no, q.unit_no) for p in rows for q in others if near(p, q) and reach(p, q) and reach(q, p))


def test_reachability_of_copies(spark):
    """Copies are reached one after the other at their core distance; as by expanding all pairs of points."""
    rng = np.random.default_rng(5)
    x = np.round(rng.uniform(0, 1, (60, 2)), 1).tolist() + [[0.5, 0.5]] * 30
    points = frame(spark, enumerate(x))
    got = sorted((r.component, r.pos, r.id, r.core_dist, r.reach_dist) for r in hierarchy.reachability_plot(points, 0.15, 4).collect())
    dist = np.sqrt(((np.array(x)[:, None] - np.array(x)[None]) ** 2).sum(axis=2))
    pairs = [(i, j) for i in range(90) for j in range(90) if i != j and dist[i, j] <= 0.15]
    group = list(range(90))
    for _ in range(90):
        for i, j in pairs:
            group[i] = min(group[i], group[j])
    want = []
    for c in sorted(set(group)):
        own = [i for i in range(90) if group[i] == c]
        some = [(i, j) for i, j in pairs if group[i] == c]
        a, b = np.array([p for p, _ in some], int), np.array([q for _, q in some], int)
        want += [(c, *r) for r in hierarchy.expand({i: [i] for i in own}, a, b, dist[a, b] if len(a) else np.empty(0), 4)]
    assert [r[:3] for r in got] == [r[:3] for r in want]
    assert np.allclose([r[3] or 0 for r in got], [r[3] or 0 for r in want]) and np.allclose([r[4] or 0 for r in got], [r[4] or 0 for r in want])


def test_refusals(spark):
    far = frame(spark, [(0, (0, 0)), (1, (1e9, 0))])
    with pytest.raises(RuntimeError):
        neighbours.k_distance_profile(far, 1, 1e-3, rounds=2)
    assert neighbours.k_distance_profile(far, 2, 1.0).where("k_dist is not null").count() == 0


def test_counters_of_units_sum_to_all_pairs(spark):
    from gridjoin import measures

    points = workloads.SETS["emb8"][0](spark, DATA)
    rows = {(r.leaf_capacity, r.exclusion): r for r in measures.run_join_counters(points, 0.15).collect()}
    assert rows[8, "fixed"].pairs == 50 and (rows[8, "fixed"].visited, rows[8, "fixed"].distances) == (2522, 91962)
    cut = {(r.leaf_capacity, r.exclusion): r for r in measures.run_join_counters(points, 0.15, unit_rows=64).collect()}
    assert {r.pairs for r in cut.values()} == {50}
