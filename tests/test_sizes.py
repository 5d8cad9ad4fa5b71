"""What larger tables broke: each of these failed, or took far too long, before its change."""

import random

import numpy as np
import pytest
from conftest import DATA, SMALL
from pyspark.sql import functions as F

from gridjoin import measures, workloads
from gridjoin.mining import hierarchy
from gridjoin.operators import blocks
from gridjoin.operators.grid import separation_rank, separation_text
from gridjoin.operators.schedule import grouped_pair_loads, pair_list_loads, schedule_totals, simulate_schedule
from gridjoin.plans import join
from gridjoin.plans.join import similarity_join, similarity_self_join


def plan(df):
    return df._jdf.queryExecution().optimizedPlan().toString()


@pytest.mark.parametrize("policy", ["lru", "adaptive", "pinned_batch", "all_pairs"])
def test_totals_of_a_schedule_need_no_list_of_pairs(policy):
    rng = random.Random(5)
    for _ in range(60):
        n, lowest = rng.randrange(60), []
        for i in range(n):
            lowest.append(min(i, max(lowest[-1] if lowest else 0, i - rng.randrange(40))))
        for b in (2, 3, 4, 10, 15):
            steps = simulate_schedule(lowest, b, policy)
            assert schedule_totals(lowest, b, policy) == (sum(s["loads"] for s in steps), sum(len(s["pairs"]) for s in steps))
    n = 60_000  # a list of 180 million pairs would not fit the driver
    assert schedule_totals([max(0, i - 3000) for i in range(n)], 15, policy)[1] == (n * (n + 1) // 2 if policy == "all_pairs" else 3001 * n - 3000 * 3001 // 2)


def test_schedule_pinned_costs_at_size_is_its_closed_form():
    n, w, b = 60_000, 3000, 10
    lowest = [max(0, i - w) for i in range(n)]
    assert schedule_totals(lowest, b, "pinned_batch")[0] == n + sum(i - lowest[i] for i in range(0, n, b - 1))


def test_schedule_example_reads_orders(spark):
    found = workloads.queries()["schedule_example"](spark, SMALL).collect()
    n = -(-spark.read.parquet(f"{SMALL}/orders.parquet").count() // workloads.UNIT)
    assert {(r.policy, r.units) for r in found} == {("single_pass", n), ("lru", n), ("pinned_batch", n)}
    twice = measures.schedule_example(workloads.orders2(spark, DATA), 0.02, workloads.UNIT).collect()
    assert all(r.units == 100 for r in twice) and {r.loads for r in twice} == {100, 579, 263}


def test_order_axioms_form_no_pairs(spark):
    points = workloads.emb(spark, DATA, 8)
    found = measures.order_axioms(points, 0.2)
    assert [tuple(r) for r in found.collect()] == [(0, 0, 0)]
    joins = [line for line in plan(found).split("\n") if "Join" in line]
    assert all("Cross" in line or "(j#" in line or "(id#" in line for line in joins), joins


def test_reach_counts_form_no_pairs(spark):
    x = np.random.default_rng(2).integers(-2, 2, (300, 3)) + 0.5
    points = spark.createDataFrame([(i, *map(float, r)) for i, r in enumerate(x)], "id bigint, x0 double, x1 double, x2 double")
    cells = [tuple(int(v) for v in np.floor(r)) for r in x]
    want = {i: sum(tuple(v - 1 for v in c) <= other <= tuple(v + 1 for v in c) for other in cells) for i, c in enumerate(cells)}
    found = measures.reach_counts(points, 1.0)
    assert {r.id: r.n_in_reach for r in found.collect()} == want
    assert "Generate" not in plan(found)  # neither a probe for each neighbouring stripe, nor two rows for each pair


def test_separation_text_is_the_rank_without_arrays(spark):
    rng = random.Random(4)
    rows = [([rng.randrange(3) for _ in range(8)], rng.randrange(9), [rng.randrange(3) for _ in range(8)], rng.randrange(9)) for _ in range(300)]
    t = spark.createDataFrame(rows, "a array<bigint>, sa int, b array<bigint>, sb int")
    args = [F.col(c) for c in ("a", "sa", "b", "sb")]
    want = F.array_join(F.transform(separation_rank(*args), lambda x: x.cast("string")), ",")
    assert t.where(want != separation_text(8, *args)).count() == 0
    assert "transform(" not in plan(workloads.queries()["separation_rank"](spark, SMALL))


def test_pivot_distances_are_columns_of_points(spark):
    assert "POWER(" not in (told := plan(similarity_self_join(workloads.emb(spark, SMALL, 8), 0.2, strategy="cell_probe", pivot=True)).upper()) and "NORM" in told


def _small_chunks(monkeypatch, spark, d=3):
    monkeypatch.setattr(blocks, "CHUNK", 40)
    x = np.concatenate([np.random.default_rng(3).normal(0.0, 0.3, (150, d)), np.zeros((10, d))])
    return x, spark.createDataFrame([(i, *map(float, r)) for i, r in enumerate(x)], "id bigint, " + ", ".join(f"x{i} double" for i in range(d)))


def test_coordinate_steps_by_chunks(spark, monkeypatch):
    x, points = _small_chunks(monkeypatch, spark)
    found, cells, want = measures.coordinate_steps(points, 0.2), np.floor(x / 0.2), [0, 0, 0]
    for i in range(160):
        for j in range(i + 1, 160):
            gaps = np.abs(cells[i] - cells[j])
            if gaps.max() <= 1:
                want[0] += 1
                for k, order in enumerate((range(3), sorted(range(3), key=lambda c: (-gaps[c], c))), 1):
                    upto = np.cumsum([(x[i, c] - x[j, c]) ** 2 for c in order])
                    want[k] += min(3, 1 + int((upto <= 0.2 * 0.2).sum()))
    assert list(found.first()) == want
    assert "Join" not in plan(found)


@pytest.mark.parametrize("strategy", ["level_files", "interval"])
def test_a_full_cell_is_the_work_of_many_tasks(spark, monkeypatch, strategy):
    x, points = _small_chunks(monkeypatch, spark)
    want = sorted((i, j) for i in range(160) for j in range(i + 1, 160) if ((x[i] - x[j]) ** 2).sum() <= 0.04)
    found = similarity_self_join(points, 0.2, strategy=strategy)
    assert sorted((r.id_a, r.id_b) for r in found.collect()) == want
    assert "pmod(xxhash64(id" in plan(found)
    even, odd = points.where("id % 2 = 0"), points.where("id % 2 = 1")
    both = similarity_join(even, odd, 0.2, strategy=strategy).collect()
    assert sorted((min(r.id_a, r.id_b), max(r.id_a, r.id_b)) for r in both) == [p for p in want if sum(p) % 2]


def test_all_pairs_by_chunks(spark, monkeypatch):
    x, points = _small_chunks(monkeypatch, spark, 64)
    monkeypatch.setattr(join, "LOOP_PAIRS", 0)
    for scale in (1.0, 1e-22):
        eps, scaled = 3.2 * scale, points.select("id", *[(F.col(f"x{i}") * scale).alias(f"x{i}") for i in range(64)])
        y = x * scale
        want = sorted((i, j) for i in range(160) for j in range(i + 1, 160) if sum((a - b) ** 2 for a, b in zip(y[i], y[j])) <= eps * eps)
        found = similarity_self_join(scaled, eps)
        assert want and "FlatMapGroupsInPandas" in plan(found) and sorted((r.id_a, r.id_b) for r in found.collect()) == want
    even, odd = points.where("id % 2 = 0"), points.where("id % 2 = 1")
    assert blocks.all_pairs(even, odd, 3.2).count() == sum((i + j) % 2 for i in range(160) for j in range(i + 1, 160) if ((x[i] - x[j]) ** 2).sum() <= 3.2 * 3.2)


def test_loads_of_grouped_pairs_equal_the_whole_list():
    rng, buffers = random.Random(6), (4, 10, 15)
    for spread in (5, 60, 200):
        pairs = sorted({(a, b) for a in range(90) for b in [a, *(rng.randrange(90) for _ in range(rng.randrange(spread)))]})
        groups = []
        for a in range(90):
            bs = [b for x, b in pairs if x == a]
            groups.append((a, len(bs), bs[:30], bs[-15:]) if len(bs) > 45 else (a, len(bs), bs, []))
        assert grouped_pair_loads(groups, buffers) == (len(pairs), [pair_list_loads(pairs, b) for b in buffers])


def test_strategies_of_the_exception_are_joined_once(spark):
    assert "Join" not in plan(workloads.queries()["op_set_except_strategies"](spark, SMALL))


def test_places_expand_as_their_points_do():
    rng = np.random.default_rng(8)
    for turn in range(30):
        n, min_pts, eps = int(rng.integers(1, 60)), int(rng.integers(1, 7)), 0.3
        x = np.round(rng.random((n, 2)) * 2, 1 + turn % 2)
        names, place = np.unique(x, axis=0, return_inverse=True)
        ids = [np.sort(np.flatnonzero(place.ravel() == p) * 7 % 61) for p in range(len(names))]
        dist = np.sqrt(((names[:, None] - names[None]) ** 2).sum(axis=2))
        a, b = np.nonzero((dist <= eps) & ~np.eye(len(names), dtype=bool))
        want = hierarchy.expand({p: i.tolist() for p, i in enumerate(ids)}, a, b, dist[a, b], min_pts)
        flat, ends = np.concatenate(ids), np.r_[0, np.cumsum([len(i) for i in ids])]
        order, core, reach = hierarchy.expand_places(ends, flat, lambda p: (b[a == p], dist[p, b[a == p]]), min_pts)
        none = lambda v: None if np.isinf(v) else float(v)
        core = np.repeat(core, np.diff(ends))
        assert want == [(k, int(flat[o]), none(core[o]), none(r)) for k, (o, r) in enumerate(zip(order, reach))]


def test_reachability_refuses_no_component(spark, monkeypatch):
    monkeypatch.setattr(hierarchy, "PAIRS", 50)  # pairs of a place come in several rows
    rng = np.random.default_rng(4)
    x = np.round(np.concatenate([rng.random((250, 2)), [[5.0, 5.0]] * 9, [[9.0, 9.0], [9.0, 9.1], [12.0, 1.0]]]), 2)
    points = spark.createDataFrame([(int(i * 3), *map(float, r)) for i, r in enumerate(x)], "id bigint, x0 double, x1 double")
    assert "most" not in hierarchy.reachability_plot.__code__.co_varnames
    got = sorted(tuple(r) for r in hierarchy.reachability_plot(points, 0.3, 4).collect())
    dist = np.sqrt(((x[:, None] - x[None]) ** 2).sum(axis=2))
    want, left = [], set(range(len(x)))
    while left:
        own = {min(left)}
        while (more := set(np.flatnonzero((dist[sorted(own)] <= 0.3).any(axis=0)).tolist()) - own):
            own |= more
        left -= own
        a, b = np.nonzero(dist <= 0.3)
        keep = np.isin(a, sorted(own)) & (a != b)
        found = hierarchy.expand({i: [i] for i in own}, a[keep], b[keep], dist[a[keep], b[keep]], 4)
        want += [(min(own) * 3, pos, i * 3, core, reach) for pos, i, core, reach in found]
    assert [r[:3] for r in got] == [r[:3] for r in sorted(want)]
    assert all(g == pytest.approx(w) for r, t in zip(got, sorted(want)) for g, w in zip(r[3:], t[3:]))
    assert hierarchy.reachability_plot(points.limit(0), 0.3, 4).count() == 0
