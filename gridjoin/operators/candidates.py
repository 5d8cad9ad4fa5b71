"""Candidate pairs of the join's strategies. Each gives rows with a_id, a_x.., b_id, b_x.. that contain every pair within
eps; for self joins each unordered pair at most once. The staged distance follows in plans.join."""

from __future__ import annotations

from itertools import product

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from gridjoin.operators.blocks import chunks, dealt
from gridjoin.operators.grid import shifted, with_cells
from gridjoin.operators.points import dims_of, sided

#: Points that a leaf of the packed tree, and a small bucket inside it, hold.
PAGE_ROWS, BUCKET_ROWS = 256, 8
LEVELS = 8


def _both(left: DataFrame, right: DataFrame | None) -> tuple[DataFrame, DataFrame, bool]:
    return left, left if right is None else right, right is None


def _equal(on: tuple[str, ...]) -> Column:
    out = F.lit(True)
    for c in on:
        out = out & (F.col(f"a_{c}") == F.col(f"b_{c}"))
    return out


def _in_chunks(x: DataFrame, y: DataFrame, a: DataFrame, b: DataFrame) -> tuple[DataFrame, DataFrame]:
    """x and y, made of a and b, with chunk numbers s and t that pairs agree in: a key with a large share of all points is many tasks' work."""
    m = chunks(a.count())
    return dealt(x, y, m, m if a is b else chunks(b.count()))


def nested_loop(left: DataFrame, right: DataFrame | None, eps: float, on=(), **_) -> DataFrame:
    a, b, same = _both(left, right)
    return sided(a, "a").join(sided(b, "b"), _equal(on) & (F.col("a_id") < F.col("b_id") if same else F.lit(True)))


def cell_probe(left: DataFrame, right: DataFrame | None, eps: float, on=(), prefix: int = 2, residual: int | None = None, slack: float = 0.0, **_) -> DataFrame:
    """Equality on each neighbour cell in the first `prefix` dimensions, at most one cell of difference in the others.

    One exchange a side (or a broadcast). The left side is copied 3 ** prefix times, for a self join only to its own and the
    lexicographically later half of the neighbours.
    """
    a, b, same = _both(left, right)
    d = dims_of(a)
    k = max(1, min(prefix, d))
    celled = lambda f: with_cells(f, eps, slack).drop("cell")
    steps = [s for s in product((-1, 0, 1), repeat=k) if not same or s >= (0,) * k]
    probes = F.array(*[F.struct(*[(F.col(f"c{i}") + s[i]).alias(f"k{i}") for i in range(k)], F.lit(not any(s)).alias("own")) for s in steps])
    probe = celled(a).select("*", F.explode(probes).alias("p"))
    x = sided(probe.select(*[c for c in probe.columns if c != "p"], *[F.col(f"p.k{i}") for i in range(k)], "p.own"), "a")
    y = sided(celled(b), "b")
    cond = _equal(on)
    for i in range(k):
        cond = cond & (F.col(f"a_k{i}") == F.col(f"b_c{i}"))
    for i in range(k, d if residual is None else min(d, residual)):
        cond = cond & (F.abs(F.col(f"a_c{i}") - F.col(f"b_c{i}")) <= 1)
    if same:
        cond = cond & (~F.col("a_own") | (F.col("a_id") < F.col("b_id")))
    return x.join(y, cond)


def stripes(left, right, eps, on=(), levels: int = 2, **_):
    """Stripes of width eps in dimension 0, two neighbouring ones at a time, each divided alike in the next dimensions."""
    return cell_probe(left, right, eps, on, prefix=1, residual=max(1, levels))


def interval(left: DataFrame, right: DataFrame | None, eps: float, on=(), **_) -> DataFrame:
    """Only the reach interval as a filter: b's cell between a's cell less and plus one, in the order of cells."""
    a, b, same = _both(left, right)
    steps = (0, 1) if same else (-1, 0, 1)
    # the bounds are columns of each point, not worked out for each pair; few stripes hold many points, so chunks of them meet
    kept = lambda f: with_cells(f, eps).drop(*[f"c{i}" for i in range(1, dims_of(f))])
    p, q = _in_chunks(kept(a).withColumns({"lo": shifted(F.col("cell"), -1), "hi": shifted(F.col("cell"), 1)}), kept(b), a, b)
    x = sided(p.withColumn("key", F.explode(F.array(*[F.col("c0") + s for s in steps]))), "a")
    y = sided(q, "b")
    cond = (F.col("a_key") == F.col("b_c0")) & (F.col("b_cell") <= F.col("a_hi")) & _equal((*on, "s", "t"))
    if same:
        cond = cond & ((F.col("a_cell") < F.col("b_cell")) | ((F.col("a_cell") == F.col("b_cell")) & (F.col("a_id") < F.col("b_id"))))
    else:
        cond = cond & (F.col("b_cell") >= F.col("a_lo"))
    return x.join(y, cond)


def level_of(points: DataFrame, eps: float, lows: list[float], size: float, levels: int = LEVELS) -> DataFrame:
    """level: the finest dyadic grid of which one cell holds the cube of edge eps around a point; key: that cell."""
    d = dims_of(points)
    at = lambda i, sign, level: F.floor((F.col(f"x{i}") + F.lit(sign * eps / 2 - lows[i])) / F.lit(size / 2**level)).cast("bigint")
    out = points
    level = F.lit(0)
    for k in range(1, levels + 1):
        fits = F.lit(True)
        for i in range(d):
            fits = fits & (at(i, -1, k) == at(i, 1, k))
        level = F.when(fits, F.lit(k)).otherwise(level)
    out = out.withColumn("level", level)
    return out.withColumn("keys", F.array(*[F.array(*[at(i, -1, k) for i in range(d)]) if k else F.array(*[F.lit(0).cast("bigint")] * d) for k in range(levels + 1)]))


def level_files(left: DataFrame, right: DataFrame | None, eps: float, on=(), levels: int = LEVELS, **_) -> DataFrame:
    """Points by level and cell; a pair meets in the cell of the coarser of the two."""
    a, b, same = _both(left, right)
    d = dims_of(a)
    r = a.unionByName(b).agg(*[f(f"x{i}").alias(f"{n}{i}") for i in range(d) for n, f in (("a", F.min), ("b", F.max))]).first()
    lows = [(r[f"a{i}"] or 0.0) - eps for i in range(d)]
    size = max((r[f"b{i}"] or 0.0) - low + eps for i, low in enumerate(lows))
    x = level_of(a, eps, lows, size, levels)
    y = x if same else level_of(b, eps, lows, size, levels)
    own = lambda f: f.withColumn("key", F.element_at("keys", F.col("level") + 1)).drop("keys")
    above = lambda f: f.withColumn("at", F.explode(F.sequence(F.lit(0), F.col("level")))).withColumn("key", F.element_at("keys", F.col("at") + 1)).drop("keys")
    # the coarsest cell holds all points whose cubes lie across its middle, which may be most of them, so chunks of a cell meet
    p, q = (sided(f, s) for f, s in zip(_in_chunks(above(x), own(y), a, b), "ab"))
    cond = (F.col("a_at") == F.col("b_level")) & (F.col("a_key") == F.col("b_key")) & _equal((*on, "s", "t"))
    if same:
        return p.join(q, cond & ((F.col("a_level") > F.col("b_level")) | (F.col("a_id") < F.col("b_id"))))
    first = p.join(q, cond)
    p, q = (sided(f, s) for f, s in zip(_in_chunks(above(y), own(x), b, a), "ba"))
    second = p.join(q, (F.col("b_at") == F.col("a_level")) & (F.col("b_key") == F.col("a_key")) & _equal((*on, "s", "t")) & (F.col("b_level") > F.col("a_level")))
    cols = [f"{s}_{c}" for s in "ab" for c in points_of(x)]
    return first.select(*cols).unionByName(second.select(*cols))


def points_of(f: DataFrame) -> list[str]:
    return [c for c in f.columns if c == "id" or c.startswith("x") and c[1:].isdigit()]


NODES = ("slice", "tile", "leaf")


def packed(points: DataFrame, rows: int) -> DataFrame:
    """points with the path of a leaf of about so many rows: quantile slices of dimension 0, tiles along dimension 1 in each, leaves along dimension 2
    in those (as far as there are dimensions; what is left out is 1).

    Slice bounds are approximate quantiles, a bounded sketch; tiles and leaves come from windows inside a slice and a tile.
    """
    n, d = points.count(), dims_of(points)
    pages, k = max(1, -(-n // rows)), min(d, 3)
    slices = max(1, round(pages ** (1 / k)))
    cuts = sorted(set(points.approxQuantile("x0", [k / slices for k in range(1, slices)], 0.1 / slices))) if slices > 1 else []
    at = F.size(F.filter(F.lit(cuts).cast("array<double>"), lambda c: c <= F.col("x0"))) if cuts else F.lit(0)
    out = points.withColumn("slice", at.cast("int"))
    each = -(-pages // (len(cuts) + 1))
    tiles = max(1, round(each**0.5)) if k == 3 else each
    split = lambda by, axis, parts: F.ntile(max(1, parts)).over(Window.partitionBy(*by).orderBy(axis, "id")) if parts > 1 else F.lit(1)
    out = out.withColumn("tile", split(["slice"], "x1", tiles) if k > 1 else F.lit(1))
    return out.withColumn("leaf", split(["slice", "tile"], "x2", -(-each // tiles)) if k > 2 else F.lit(1))


def boxes(packed_points: DataFrame, by: list[str]) -> DataFrame:
    """Bounding boxes lo0.., hi0.. of the nodes of one level."""
    d = dims_of(packed_points)
    return packed_points.groupBy(*by).agg(F.count("*").alias("n"), *[f(f"x{i}").alias(f"{n}{i}") for i in range(d) for n, f in (("lo", F.min), ("hi", F.max))])


def boxes_near(d: int, eps: float, metric: str = "l2") -> Column:
    """Are boxes a and b within eps of each other? Their least distance, by the metric, with room for rounding."""
    zero = F.lit(0.0)
    gaps = [F.greatest(zero, F.col(f"a_lo{i}") - F.col(f"b_hi{i}"), F.col(f"b_lo{i}") - F.col(f"a_hi{i}")) for i in range(d)]
    if metric == "linf":
        return F.greatest(*gaps, zero) <= eps * (1 + 1e-12)
    terms = [g * g for g in gaps] if metric == "l2" else gaps
    return sum(terms[1:], terms[0]) <= (eps * eps if metric == "l2" else eps) * (1 + 1e-12)


def leaf_pairs(x: DataFrame, y: DataFrame, eps: float, metric: str, levels: list[list[str]], same: bool) -> DataFrame:
    """Pairs of nodes of the last level whose boxes come within eps, by a synchronised descent, breadth first: only slices, whose
    number is a root of that of the leaves, meet all others; surviving pairs of one level meet the children of both before the next."""
    d = dims_of(x)
    pairs = None
    for depth, keys in enumerate(levels):
        p, q = sided(boxes(x, keys), "a"), sided(boxes(y, keys), "b")
        # The box distance implies the test in dimension 0, which comes first and cheaply.
        cond = (F.col("a_lo0") - F.col("b_hi0") <= eps) & (F.col("b_lo0") - F.col("a_hi0") <= eps) & boxes_near(d, eps, metric)
        if same:
            cond = cond & (F.struct(*[F.col(f"a_{k}") for k in keys]) <= F.struct(*[F.col(f"b_{k}") for k in keys]))
        if pairs is None:
            near = p.join(q, cond)
        else:
            up = levels[depth - 1]
            near = p.join(pairs, [f"a_{k}" for k in up]).join(q, [f"b_{k}" for k in up]).where(cond)
        pairs = near.select(*[f"{s}_{k}" for s in "ab" for k in keys])
    return pairs


def _descend(left, right, eps, on, metric, levels: list[list[str]], pack) -> DataFrame:
    a, b, same = _both(left, right)
    x = pack(a)
    y = x if same else pack(b)
    keys = levels[-1]
    pairs = leaf_pairs(x, y, eps, metric, levels, same)
    met = sided(x, "a").join(pairs, [f"a_{k}" for k in keys]).join(sided(y, "b"), [f"b_{k}" for k in keys]).where(_equal(on))
    if same:
        one = F.lit(True)
        for k in keys:
            one = one & (F.col(f"a_{k}") == F.col(f"b_{k}"))
        met = met.where(~one | (F.col("a_id") < F.col("b_id")))
    return met


def node_levels(d: int) -> list[list[str]]:
    return [list(NODES[: k + 1]) for k in range(min(d, 3))]


def mbr_tree(left, right, eps, on=(), metric: str = "l2", page_rows: int = PAGE_ROWS, **_):
    """A packed tree of bounding boxes on each side: slices, tiles inside them, leaves inside those."""
    return _descend(left, right, eps, on, metric, node_levels(dims_of(left)), lambda f: packed(f, page_rows))


def bucketed(points: DataFrame, page_rows: int = PAGE_ROWS, bucket_rows: int = BUCKET_ROWS) -> DataFrame:
    """packed() with small buckets inside each leaf, along dimension 3, or 0 where there are fewer."""
    inner = "x3" if dims_of(points) > 3 else "x0"
    each = max(1, -(-page_rows // bucket_rows))
    return packed(points, page_rows).withColumn("bucket", F.ntile(each).over(Window.partitionBy(*NODES).orderBy(inner, "id")))


def bucket_index(left, right, eps, on=(), metric: str = "l2", page_rows: int = PAGE_ROWS, bucket_rows: int = BUCKET_ROWS, **_):
    """Large pages for reading, found level by level, small buckets with boxes of their own inside them for comparing."""
    levels = [*node_levels(dims_of(left)), [*NODES, "bucket"]]
    return _descend(left, right, eps, on, metric, levels, lambda f: bucketed(f, page_rows, bucket_rows))


def z_key(cells: list[Column], bits: int = 8) -> Column:
    """Interleaved bits of small non-negative cells, the most significant first: Z order."""
    out = F.lit(0).cast("bigint")
    for bit in range(bits - 1, -1, -1):
        for c in cells:
            out = F.shiftleft(out, 1).bitwiseOR(F.shiftright(c.cast("bigint"), bit).bitwiseAND(F.lit(1)))
    return out


STRATEGIES = {"nested_loop": nested_loop, "cell_probe": cell_probe, "interval": interval, "stripes": stripes, "level_files": level_files, "mbr_tree": mbr_tree, "bucket_index": bucket_index}
