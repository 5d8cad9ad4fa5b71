"""The reference's experiments on the given tables: point sets, named queries, and the same in DuckDB's SQL."""

from __future__ import annotations

from collections.abc import Callable
from hashlib import md5

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from gridjoin import functions, measures
from gridjoin.mining import density, hierarchy, neighbours, relations
from gridjoin.operators.grid import classify_dimensions, first_difference, ranges_excluded, reach_bounds, runs_excluded, separation_text, with_cells
from gridjoin.operators.order import assign_units, unit_catalog, unit_pairs
from gridjoin.operators.points import as_points
from gridjoin.plans.join import similarity_join, similarity_self_join
from gridjoin.runtime import load_table, settle

#: The letters whose shares make a document's 16 coordinates.
LETTERS = "etaoinshrdlucmfw"
UNIT = 150


def seconds_since(column: str, day: str):
    """Seconds since a day of a time without zone, free of the session's zone."""
    c = F.col(column)
    return (F.datediff(c.cast("date"), F.lit(day).cast("date")) * 86400 + F.hour(c) * 3600 + F.minute(c) * 60).cast("double") + F.expr(f"cast(extract(SECOND FROM {column}) AS DOUBLE)")


def _seconds_sql(column: str, day: str) -> str:
    return f"((date_diff('day', DATE '{day}', {column}::DATE) * 86400 + hour({column}) * 3600 + minute({column}) * 60)::DOUBLE + (microsecond({column}) / 1e6)::DOUBLE)"


def emb(spark, sf, d: int) -> DataFrame:
    return as_points(load_table(spark, sf, "embeddings"), "vec_id", v="embedding", dims=64).select("id", *[f"x{i}" for i in range(d)])


def _emb_sql(d: int) -> str:
    return f"SELECT vec_id AS id, {', '.join(f'embedding[{i + 1}]::DOUBLE AS x{i}' for i in range(d))} FROM embeddings"


def _cube(it):
    """k and eight numbers in [0, 1): the first 32 bits of the MD5 of "k:0" to "k:7"."""
    for b in it:
        keys = b["k"].drop_null()
        found = b"".join(md5(f"{k}:{i}".encode()).digest()[:4] for k in keys.to_pylist() for i in range(8))
        x = np.frombuffer(found, ">u4").reshape(len(keys), 8) / 4294967296.0
        yield pa.RecordBatch.from_arrays([keys, *[pa.array(x[:, i]) for i in range(8)]], ["k", *[f"y{i}" for i in range(8)]])


def cube8(spark, sf) -> DataFrame:
    """Written once: eight hashes of a key are dearer than eight numbers."""
    keys = load_table(spark, sf, "orders").select(F.col("o_orderkey").cast("bigint").alias("k"))
    xs = [f"y{i}" for i in range(8)]
    return settle(as_points(keys.mapInArrow(_cube, "k bigint, " + ", ".join(f"{x} double" for x in xs)), "k", coords=xs), "cube")


CUBE_SQL = "SELECT o_orderkey AS id, " + ", ".join(f"('0x' || substr(md5(o_orderkey::VARCHAR || ':{i}'), 1, 8))::BIGINT / 4294967296.0::DOUBLE AS x{i}" for i in range(8)) + " FROM orders"


def letter_counts(texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """How often each of LETTERS stands in each lower-cased text, and the texts' code points, from one count of its bytes (İ, C4 B0, becomes an i and a dot)."""
    offsets, data = texts.buffers()[1:]
    at = np.frombuffer(offsets, np.int64 if pa.types.is_large_string(texts.type) else np.int32)[texts.offset : texts.offset + len(texts) + 1]
    text = np.frombuffer(data, np.uint8) if data is not None else np.empty(0, np.uint8)
    found = np.array([np.bincount(text[s:e], minlength=256) for s, e in zip(at[:-1].tolist(), at[1:].tolist())]).reshape(len(texts), 256)
    out = found[:, [ord(c) for c in LETTERS]] + found[:, [ord(c.upper()) for c in LETTERS]]
    for row in np.flatnonzero((found[:, 0xC4] > 0) & (found[:, 0xB0] > 0)).tolist():
        out[row, LETTERS.index("i")] += text[at[row] : at[row + 1]].tobytes().count(b"\xc4\xb0")
    return out, found.sum(axis=1) - found[:, 0x80:0xC0].sum(axis=1)


def letters(df: DataFrame, id_col: str, text_col: str, *more: str) -> DataFrame:
    """Shares of 16 letters in a text."""
    kept = df.select(id_col, *more)

    def share(it):
        for b in it:
            counts, size = letter_counts(b[text_col])
            none = (size == 0) | b[text_col].is_null().to_numpy(zero_copy_only=False)
            xs = [pa.array(counts[:, i] / np.maximum(size, 1), mask=none) for i in range(len(LETTERS))]
            yield pa.RecordBatch.from_arrays([*b.columns[:-1], *xs], [*b.schema.names[:-1], *[f"y{i}" for i in range(len(LETTERS))]])

    schema = ", ".join([*[f"{f.name} {f.dataType.simpleString()}" for f in kept.schema], *[f"y{i} double" for i in range(len(LETTERS))]])
    shares = df.select(id_col, *more, text_col).mapInArrow(share, schema)
    return as_points(shares, id_col, coords=[f"y{i}" for i in range(16)])


def docs16(spark, sf) -> DataFrame:
    """Written once: the joins read 16 numbers for each document, not its text."""
    return settle(letters(load_table(spark, sf, "documents"), "doc_id", "text"), "letters")


def _letters_sql(key: str, table: str) -> str:
    return f"SELECT {key} AS id, " + ", ".join(f"(length(text) - length(replace(lower(text), '{c}', '')))::DOUBLE / nullif(length(text), 0)::DOUBLE AS x{i}" for i, c in enumerate(LETTERS)) + f" FROM {table} WHERE length(text) > 0"


def orders2(spark, sf) -> DataFrame:
    t = load_table(spark, sf, "orders").select("o_orderkey", (seconds_since("o_orderdate", "1995-01-01") / 86400.0 / 2405.0).alias("y0"), (F.col("o_totalprice") / 500000.0).alias("y1"))
    return as_points(t, "o_orderkey", coords=["y0", "y1"])


def events2(spark, sf) -> DataFrame:
    t = load_table(spark, sf, "events").select("event_id", (seconds_since("ts", "2024-01-01") / 2592000.0).alias("y0"), (F.col("value") / 500.0).alias("y1"))
    return as_points(t, "event_id", coords=["y0", "y1"])


def items5(spark, sf) -> DataFrame:
    """lineitem has no short key: ids are 60 bits of a hash of the columns that tell its rows apart."""
    t = load_table(spark, sf, "lineitem")
    key = F.concat_ws("|", "l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", F.round(F.col("l_extendedprice") * 100).cast("bigint"))
    ys = [F.col("l_quantity") / 50.0, F.col("l_extendedprice") / 105000.0, F.col("l_discount") / 0.1, F.col("l_tax") / 0.08, seconds_since("l_shipdate", "1995-01-01") / 86400.0 / 2500.0]
    return as_points(t.select(F.conv(F.substring(F.md5(key), 1, 15), 16, 10).cast("bigint").alias("k"), *[y.alias(f"y{i}") for i, y in enumerate(ys)]), "k", coords=[f"y{i}" for i in range(5)])


SETS: dict[str, tuple[Callable[[SparkSession, str], DataFrame], str, int]] = {
    "cube8": (cube8, CUBE_SQL, 8),
    "emb2": (lambda s, d: emb(s, d, 2), _emb_sql(2), 2),
    "emb8": (lambda s, d: emb(s, d, 8), _emb_sql(8), 8),
    "emb16": (lambda s, d: emb(s, d, 16), _emb_sql(16), 16),
    "emb64": (lambda s, d: emb(s, d, 64), _emb_sql(64), 64),
    "docs16": (docs16, _letters_sql("doc_id", "documents"), 16),
    "orders2": (orders2, f"SELECT o_orderkey AS id, {_seconds_sql('o_orderdate', '1995-01-01')} / 86400.0::DOUBLE / 2405.0::DOUBLE AS x0, o_totalprice / 500000.0::DOUBLE AS x1 FROM orders", 2),
    "events2": (events2, f"SELECT event_id AS id, {_seconds_sql('ts', '2024-01-01')} / 2592000.0::DOUBLE AS x0, value / 500.0::DOUBLE AS x1 FROM events", 2),
    "items5": (items5, "SELECT ('0x' || substr(md5(concat_ws('|', l_orderkey, l_linenumber, l_partkey, l_suppkey, round(l_extendedprice * 100)::BIGINT)), 1, 15))::BIGINT AS id, l_quantity / 50.0::DOUBLE AS x0, l_extendedprice / 105000.0::DOUBLE AS x1, l_discount / 0.1::DOUBLE AS x2, l_tax / 0.08::DOUBLE AS x3, " + _seconds_sql("l_shipdate", "1995-01-01") + " / 86400.0::DOUBLE / 2500.0::DOUBLE AS x4 FROM lineitem", 5),
}
EPS = {"cube8": 0.2, "emb8": 0.2, "emb16": 0.4, "emb64": 1.2, "docs16": 0.01, "orders2": 0.002, "events2": 0.001, "items5": 0.0205, "emb2": 0.02}


def _sum_sql(d: int, metric: str = "l2") -> str:
    if metric == "l1":
        return " + ".join(f"abs(a.x{i} - b.x{i})" for i in range(d))
    if metric == "linf":
        return "greatest(" + ", ".join(f"abs(a.x{i} - b.x{i})" for i in range(d)) + ")"
    return " + ".join(f"(a.x{i} - b.x{i}) * (a.x{i} - b.x{i})" for i in range(d))


def pairs_sql(points: str, d: int, eps: float, metric: str = "l2", other: str | None = None, more: str = "") -> str:
    """CTEs p (and q), and `pairs` (id_a, id_b, d) within eps."""
    s = _sum_sql(d, metric)
    limit, dist = (f"{eps}::DOUBLE * {eps}::DOUBLE", f"sqrt({s})") if metric == "l2" else (f"{eps}::DOUBLE", s)
    both = "a.id < b.id AND " if other is None else ""
    return f"p AS ({points}), " + (f"q AS ({other}), " if other else "") + f"pairs AS (SELECT a.id AS id_a, b.id AS id_b, {dist} AS d FROM p a JOIN {'q' if other else 'p'} b ON {both}abs(a.x0 - b.x0) <= {eps}::DOUBLE {more} WHERE {s} <= {limit})"


def rounded(pairs: DataFrame) -> DataFrame:
    return pairs.select("id_a", "id_b", F.round("dist", 6).alias("dist"))


PAIR_SELECT = " SELECT id_a, id_b, round(d, 6) AS dist FROM pairs"
_BOTH = "both_ways AS (SELECT id_a, id_b, d FROM pairs UNION ALL SELECT id_b, id_a, d FROM pairs)"

_QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
_SQL: dict[str, str] = {}


def add(name: str, query: Callable[[SparkSession, str], DataFrame], sql: str | None = None) -> None:
    _QUERIES[name] = query
    if sql:
        _SQL[name] = sql


def pts(name: str):
    return SETS[name][0]


def _register_joins() -> None:
    for name, eps in EPS.items():
        make, sql, d = SETS[name]
        add(f"self_join_{name}", lambda s, sf, m=make, e=eps: rounded(similarity_self_join(m(s, sf), e)), "WITH " + pairs_sql(sql, d, eps) + PAIR_SELECT)
    emb8 = "WITH " + pairs_sql(_emb_sql(8), 8, 0.2) + PAIR_SELECT
    for strategy in ("ordered_units", "cell_probe", "interval", "stripes", "mbr_tree", "bucket_index", "level_files", "nested_loop"):
        options = {"unit_rows": 128} if strategy == "ordered_units" else {}
        add(f"join_{strategy}_emb8", lambda s, sf, k=strategy, o=options: rounded(similarity_self_join(pts("emb8")(s, sf), 0.2, strategy=k, **o)), emb8)
    add("join_pivot_emb8", lambda s, sf: rounded(similarity_self_join(pts("emb8")(s, sf), 0.2, strategy="cell_probe", pivot=True)), emb8)
    for order in ("selective", "spread"):
        add(f"join_{order}_order_emb8", lambda s, sf, o=order: rounded(similarity_self_join(pts("emb8")(s, sf), 0.2, strategy="cell_probe", dim_order=o)).select("id_a", "id_b"), "WITH " + pairs_sql(_emb_sql(8), 8, 0.2) + " SELECT id_a, id_b FROM pairs")
    for strategy in ("mbr_tree", "bucket_index"):
        add(f"join_{strategy}_docs16", lambda s, sf, k=strategy: rounded(similarity_self_join(docs16(s, sf), 0.01, strategy=k)), "WITH " + pairs_sql(SETS["docs16"][1], 16, 0.01) + PAIR_SELECT)
    add("join_ordered_units_docs16", lambda s, sf: rounded(similarity_self_join(docs16(s, sf), 0.01, strategy="ordered_units", unit_rows=256)), "WITH " + pairs_sql(SETS["docs16"][1], 16, 0.01) + PAIR_SELECT)
    add("join_ordered_units_orders2", lambda s, sf: rounded(similarity_self_join(orders2(s, sf), 0.002, strategy="ordered_units")), "WITH " + pairs_sql(SETS["orders2"][1], 2, 0.002) + PAIR_SELECT)

    c, p = "SELECT c_custkey AS id, c_nationkey AS nation, c_acctbal::DOUBLE AS x0 FROM customer", "SELECT s_suppkey AS id, s_nationkey AS nation, s_acctbal::DOUBLE AS x0 FROM supplier"

    def balances(s, sf):
        return (
            as_points(load_table(s, sf, "customer").withColumn("nation", F.col("c_nationkey")), "c_custkey", coords=["c_acctbal"], keep=("nation",)),
            as_points(load_table(s, sf, "supplier").withColumn("nation", F.col("s_nationkey")), "s_suppkey", coords=["s_acctbal"], keep=("nation",)),
        )

    add("two_set_balances", lambda s, sf: rounded(similarity_join(*balances(s, sf), 10.0, strategy="cell_probe", prefix=1)), "WITH " + pairs_sql(c, 1, 10.0, other=p) + PAIR_SELECT)
    add("two_set_balances_nation", lambda s, sf: rounded(similarity_join(*balances(s, sf), 100.0, strategy="cell_probe", prefix=1, on=("nation",))), "WITH " + pairs_sql(c, 1, 100.0, other=p, more="AND a.nation = b.nation") + PAIR_SELECT)
    add("two_set_balances_interval", lambda s, sf: rounded(similarity_join(*[f.drop("nation") for f in balances(s, sf)], 10.0)), "WITH " + pairs_sql(c, 1, 10.0, other=p) + PAIR_SELECT)

    def halves(s, sf):
        t = load_table(s, sf, "embeddings")
        return [as_points(t.where(x), "vec_id", v="embedding", dims=64).select("id", *[f"x{i}" for i in range(8)]) for x in ("label < 5", "label >= 5")]

    low, high = _emb_sql(8) + " WHERE label < 5", _emb_sql(8) + " WHERE label >= 5"
    two = "WITH " + pairs_sql(low, 8, 0.2, other=high)
    add("two_set_labels_emb8", lambda s, sf: rounded(similarity_join(*halves(s, sf), 0.2)), two + PAIR_SELECT)
    add("two_set_labels_ordered_units", lambda s, sf: rounded(similarity_join(*halves(s, sf), 0.2, strategy="ordered_units", unit_rows=64)), two + PAIR_SELECT)
    add("join_semi", lambda s, sf: similarity_join(*halves(s, sf), 0.2, how="left_semi"), two + " SELECT DISTINCT id_a FROM pairs")
    add("join_anti", lambda s, sf: similarity_join(*halves(s, sf), 0.2, how="left_anti"), two + " SELECT id AS id_a FROM p WHERE id NOT IN (SELECT id_a FROM pairs)")
    add("join_left_outer", lambda s, sf: rounded(similarity_join(*halves(s, sf), 0.2, how="left_outer")), two + " SELECT p.id AS id_a, id_b, round(d, 6) AS dist FROM p LEFT JOIN pairs ON p.id = id_a")
    add("join_full_outer", lambda s, sf: rounded(similarity_join(*halves(s, sf), 0.2, how="full_outer")), two + " SELECT p.id AS id_a, id_b, round(d, 6) AS dist FROM p LEFT JOIN pairs ON p.id = id_a UNION ALL SELECT NULL, id, NULL FROM q WHERE id NOT IN (SELECT id_b FROM pairs)")
    for metric, eps in (("l1", 0.45), ("linf", 0.1)):
        add(f"join_{metric}", lambda s, sf, m=metric, e=eps: rounded(similarity_self_join(pts("emb8")(s, sf), e, metric=m)), "WITH " + pairs_sql(_emb_sql(8), 8, eps, metric) + PAIR_SELECT)
    weights = [1.0, 0.25, 4.0, 1.0, 1.0, 0.25, 1.0, 2.25]
    scaled = "SELECT id, " + ", ".join(f"x{i} * {w**0.5}::DOUBLE AS x{i}" for i, w in enumerate(weights)) + f" FROM ({_emb_sql(8)})"
    add("join_weighted", lambda s, sf: rounded(similarity_self_join(pts("emb8")(s, sf), 0.2, weights=weights)), "WITH " + pairs_sql(scaled, 8, 0.2) + PAIR_SELECT)


def _cells_sql(d: int, eps: float) -> str:
    return ", ".join(f"floor(x{i} / {eps}::DOUBLE)::BIGINT AS c{i}" for i in range(d))


def _units_sql(points: str, d: int, eps: float, rows: int) -> str:
    cs = ", ".join(f"c{i}" for i in range(d))
    lists = lambda f: "[" + ", ".join(f"{f}(c{i})" for i in range(d)) + "]"
    return (
        f"p AS ({points}), g AS (SELECT *, {_cells_sql(d, eps)} FROM p), r AS (SELECT *, [{cs}] AS cell, row_number() OVER (ORDER BY {cs}, id) - 1 AS rnk FROM g), "
        f"un AS (SELECT *, rnk // {rows} AS unit_no FROM r), cat AS (SELECT unit_no, count(*) AS n, min(cell) AS first, max(cell) AS last, {lists('min')} AS lo, {lists('max')} AS hi FROM un GROUP BY unit_no), "
        f"k AS (SELECT *, (SELECT coalesce(min(i), {d}) FROM range({d}) t(i) WHERE first[i + 1] <> last[i + 1])::INT AS spread FROM cat)"
    )


def _register_order() -> None:
    emb8, sql8, eps = pts("emb8"), _emb_sql(8), 0.2
    grid = f"WITH p AS ({sql8}), g AS (SELECT id, {_cells_sql(8, eps)} FROM p)"
    cs = [f"c{i}" for i in range(8)]
    add("cell_vectors", lambda s, sf: with_cells(emb8(s, sf), eps).select("id", *cs), f"{grid} SELECT * FROM g")
    # a rank over all rows is a count of distinct cells before: cells are few, rows are not ranked in one task
    def cell_rank(s, sf):
        celled = with_cells(emb8(s, sf), eps)
        ranked = measures.dense_ranks(celled.select("cell").distinct())
        return celled.join(ranked, "cell").select("id", "cell_rank")

    add("cell_rank", cell_rank, f"{grid} SELECT id, dense_rank() OVER (ORDER BY {', '.join(cs)}) AS cell_rank FROM g")
    add("reach_bounds", lambda s, sf: reach_bounds(with_cells(emb8(s, sf), eps)).select("id", *[F.get("lo_cell", F.lit(i)).alias(f"lo{i}") for i in range(8)], *[F.get("hi_cell", F.lit(i)).alias(f"hi{i}") for i in range(8)]), f"{grid} SELECT id, " + ", ".join(f"c{i} - 1 AS lo{i}, c{i} + 1 AS hi{i}" for i in range(8)) + " FROM g")
    lists = f"{grid}, l AS (SELECT id, [{', '.join(cs)}] AS cell, [{', '.join(c + ' - 1' for c in cs)}] AS lo, [{', '.join(c + ' + 1' for c in cs)}] AS hi FROM g)"
    add("reach_counts", lambda s, sf: measures.reach_counts(emb8(s, sf), eps), f"{lists} SELECT a.id, count(*) AS n_in_reach FROM l a JOIN l b ON b.cell >= a.lo AND b.cell <= a.hi GROUP BY a.id")
    add("order_axioms", lambda s, sf: measures.order_axioms(emb8(s, sf), eps), f"{lists} SELECT (SELECT count(*) FROM l WHERE cell < cell) AS n_irreflexive, (SELECT count(*) FROM l a, l b WHERE a.cell < b.cell AND b.cell < a.cell) AS n_asymmetric, (SELECT count(*) FROM l a, l b, l c WHERE c.id = b.id + 1 AND a.cell < b.cell AND b.cell < c.cell AND NOT a.cell < c.cell) AS n_transitive")

    units = lambda s, sf: unit_catalog(assign_units(orders2(s, sf), 0.02, UNIT))
    base = "WITH " + _units_sql(SETS["orders2"][1], 2, 0.02, UNIT)
    text = lambda c: F.array_join(F.transform(c, lambda x: x.cast("string")), ",")
    add("unit_catalog", lambda s, sf: units(s, sf).select("unit_no", "n", text("first").alias("first_cell"), text("last").alias("last_cell"), "spread"), base + " SELECT unit_no, n, array_to_string(first, ',') AS first_cell, array_to_string(last, ',') AS last_cell, spread FROM k")
    reach = "a.unit_no <= b.unit_no AND b.first <= [a.last[1] + 1, a.last[2] + 1]"
    add("unit_pairs", lambda s, sf: unit_pairs(units(s, sf)), base + f" SELECT a.unit_no AS u, b.unit_no AS v FROM k a JOIN k b ON {reach}")
    fixed = "EXISTS (SELECT 1 FROM range(2) t(i) WHERE i < least(a.spread, b.spread) AND abs(a.first[i + 1] - b.first[i + 1]) >= 2)"
    add("unit_pairs_fixed", lambda s, sf: unit_pairs(units(s, sf), "fixed"), base + f" SELECT a.unit_no AS u, b.unit_no AS v FROM k a JOIN k b ON {reach} WHERE NOT {fixed}")
    add("unit_pairs_excluded", lambda s, sf: unit_pairs(units(s, sf), "box"), base + f" SELECT a.unit_no AS u, b.unit_no AS v FROM k a JOIN k b ON {reach} WHERE a.lo[1] - b.hi[1] < 2 AND b.lo[1] - a.hi[1] < 2 AND a.lo[2] - b.hi[2] < 2 AND b.lo[2] - a.hi[2] < 2")
    add("schedule_costs", lambda s, sf: measures.schedule_costs(orders2(s, sf), 0.05, UNIT))
    wide = "WITH " + _units_sql(SETS["orders2"][1], 2, 0.05, UNIT)
    low = "w AS (SELECT i.unit_no AS i, min(j.unit_no) AS low FROM k i JOIN k j ON j.unit_no <= i.unit_no AND i.first <= [j.last[1] + 1, j.last[2] + 1] GROUP BY i.unit_no)"
    add("reach_residency", lambda s, sf: measures.residency(orders2(s, sf), 0.05, UNIT), wide + f", {low}, s AS (SELECT c0, count(*) AS n FROM g GROUP BY c0), t AS (SELECT a.c0, a.n + coalesce(b.n, 0) AS n FROM s a LEFT JOIN s b ON b.c0 = a.c0 - 1) SELECT (SELECT max(i - low + 1) FROM w)::INT AS max_units, (SELECT max(n) FROM (SELECT sum(k.n) AS n FROM w JOIN k ON unit_no BETWEEN low AND i GROUP BY i))::BIGINT AS max_reach_rows, (SELECT max(n) FROM t)::BIGINT AS two_stripe_rows")
    # pinned batches alone have a closed form: each unit once, and for each batch of buffers less one the units before it that its first one reaches
    add("schedule_pinned_costs", lambda s, sf: measures.schedule_costs(orders2(s, sf), 0.05, UNIT, policies=("pinned_batch", "all_pairs")), wide + f", {low}, b(policy, b) AS (SELECT * FROM (VALUES ('pinned_batch'), ('all_pairs')) x(p), (VALUES (4), (10), (15)) y(b)), v AS (SELECT policy, b, i, CASE policy WHEN 'all_pairs' THEN 0 ELSE low END AS low FROM w, b) SELECT policy, b::INT AS buffer_units, (count(*) + sum(CASE WHEN i % (b - 1) = 0 THEN i - low ELSE 0 END))::BIGINT AS loads, sum(i - low + 1)::BIGINT AS pairs FROM v GROUP BY ALL")
    add("schedule_example", lambda s, sf: measures.schedule_example(orders2(s, sf), 0.02, UNIT), f"WITH t AS (SELECT (count(*) + {UNIT - 1}) // {UNIT} AS n FROM orders), u AS (SELECT unnest(range(n)) AS i FROM t), s AS (SELECT 4 AS columns, 'single_pass' AS policy, i, 1 AS loads FROM u UNION ALL SELECT 6, 'lru', i, CASE WHEN i < 4 THEN 1 WHEN i = 4 THEN 5 ELSE 6 END FROM u UNION ALL SELECT 6, 'pinned_batch', i, 1 + CASE WHEN i % 3 = 0 THEN least(i, 5) ELSE 0 END FROM u) SELECT columns, policy, count(*) AS units, sum(loads)::BIGINT AS loads, sum(least(i, columns - 1) + 1)::BIGINT AS pairs FROM s GROUP BY columns, policy")
    add("schedule_zorder", lambda s, sf: measures.zorder_costs(orders2(s, sf), 0.05, UNIT))
    add("bucket_box_bytes", lambda s, sf: measures.box_bytes(emb8(s, sf), 256))

    small = lambda s, sf: unit_catalog(assign_units(emb8(s, sf), eps, 8))
    base8 = "WITH " + _units_sql(sql8, 8, eps, 8)
    kind = "CASE WHEN i < spread THEN 'fixed' WHEN i = spread THEN 'spread' ELSE 'open' END"
    add("dimension_kinds", lambda s, sf: small(s, sf).select("unit_no", F.posexplode("kinds").alias("dim", "kind")), base8 + f" SELECT unit_no, i::INT AS dim, {kind} AS kind FROM k, range(8) t(i)")

    def run_pairs(s, sf):
        a = small(s, sf)
        a = settle(a.select("unit_no", "first", "last", "spread"), "units")
        b = a.select(*[F.col(c).alias(f"b_{c}") for c in a.columns])
        # a few units come in one part: dealt out, all cores form pairs
        return a.repartition(int(s.conf.get("spark.sql.shuffle.partitions")), "unit_no").join(b, F.col("unit_no") < F.col("b_unit_no"))

    both = "k a JOIN k b ON a.unit_no < b.unit_no"
    ex8 = fixed.replace("range(2)", "range(8)")
    at = "least(a.spread, b.spread, 7) + 1"
    add("run_exclusion", lambda s, sf: run_pairs(s, sf).select(F.col("unit_no").alias("u"), F.col("b_unit_no").alias("v"), runs_excluded(F.col("first"), F.col("spread"), F.col("b_first"), F.col("b_spread")).alias("fixed"), ranges_excluded(F.col("first"), F.col("last"), F.col("spread"), F.col("b_first"), F.col("b_last"), F.col("b_spread")).alias("with_spread")), base8 + f" SELECT a.unit_no AS u, b.unit_no AS v, {ex8} AS fixed, ({ex8} OR a.first[{at}] - b.last[{at}] >= 2 OR b.first[{at}] - a.last[{at}] >= 2) AS with_spread FROM {both}")
    cls = "CASE WHEN i < a.spread AND i < b.spread THEN CASE WHEN a.first[i + 1] = b.first[i + 1] THEN 3 ELSE 0 END WHEN i = a.spread OR i = b.spread THEN 2 ELSE 1 END"
    add("separation_rank", lambda s, sf: run_pairs(s, sf).select(F.col("unit_no").alias("u"), F.col("b_unit_no").alias("v"), separation_text(8, F.col("first"), F.col("spread"), F.col("b_first"), F.col("b_spread")).alias("dims")), base8 + f" SELECT a.unit_no AS u, b.unit_no AS v, (SELECT string_agg(i::VARCHAR, ',' ORDER BY {cls}, i) FROM range(8) t(i)) AS dims FROM {both}")
    add("first_difference", lambda s, sf: small(s, sf).select("unit_no", first_difference(F.col("first"), F.col("last")).alias("dim")), base8 + " SELECT unit_no, spread AS dim FROM k")

    cells = f"WITH p AS ({sql8}), g AS (SELECT *, {_cells_sql(8, eps)} FROM p), c AS (SELECT a.id AS id_a, b.id AS id_b, " + ", ".join(f"abs(a.c{i} - b.c{i}) AS g{i}, (a.x{i} - b.x{i}) * (a.x{i} - b.x{i}) AS t{i}" for i in range(8)) + " FROM g a JOIN g b ON a.id < b.id)"
    near = " AND ".join(f"g{i} <= 1" for i in range(8))
    add("candidate_counts", lambda s, sf: measures.candidate_counts(emb8(s, sf), eps), f"{cells} SELECT count(*) AS n_pairs, count(*) FILTER (WHERE g0 <= 1) AS in_stripes, count(*) FILTER (WHERE g0 <= 1 AND g1 <= 1) AS in_prefix2, count(*) FILTER (WHERE {near}) AS in_cells, count(*) FILTER (WHERE {' + '.join(f't{i}' for i in range(8))} <= {eps}::DOUBLE * {eps}::DOUBLE) AS results FROM c")
    steps = f"{cells}, u AS (SELECT id_a, id_b, i, [{', '.join(f'g{i}' for i in range(8))}][i + 1] AS g, [{', '.join(f't{i}' for i in range(8))}][i + 1] AS t FROM c, range(8) r(i) WHERE {near}), w AS (SELECT id_a, id_b, sum(t) OVER (PARTITION BY id_a, id_b ORDER BY i) AS n, sum(t) OVER (PARTITION BY id_a, id_b ORDER BY g DESC, i) AS r FROM u), z AS (SELECT id_a, id_b, least(8, 1 + count(*) FILTER (WHERE n <= {eps}::DOUBLE * {eps}::DOUBLE)) AS n, least(8, 1 + count(*) FILTER (WHERE r <= {eps}::DOUBLE * {eps}::DOUBLE)) AS r FROM w GROUP BY ALL)"
    add("coordinate_steps", lambda s, sf: measures.coordinate_steps(emb8(s, sf), eps), steps + " SELECT count(*) AS n_pairs, sum(n)::BIGINT AS steps_natural, sum(r)::BIGINT AS steps_ranked FROM z")
    rate = f"{cells}, u AS (SELECT i, [{', '.join(f'g{i}' for i in range(8))}][i + 1] AS g, [{', '.join(f't{i}' for i in range(8))}][i + 1] AS t FROM c, range(8) r(i))"
    add("neighbour_exclusion_rate", lambda s, sf: measures.exclusion_rates(emb8(s, sf), eps), rate + f" SELECT i::INT AS dim, least(g, 2)::INT AS gap, count(*) AS n_pairs, count(*) FILTER (WHERE t > {eps}::DOUBLE * {eps}::DOUBLE) AS n_excluded FROM u GROUP BY ALL")
    add("nested_loop_costs", lambda s, sf: measures.baseline_costs(orders2(s, sf), UNIT), f"WITH t AS (SELECT count(*) AS n, (count(*) + {UNIT - 1}) // {UNIT} AS u FROM orders) SELECT b::INT AS buffer_units, u AS units, u + u * u // (2 * (b - 1)) AS loads, n * (n - 1) // 2 AS distances FROM t, (VALUES (4), (10), (15)) x(b)")


def _recursive(pairs: str, more: str, d_cte: str = "") -> str:
    return f"WITH RECURSIVE {pairs}, {_BOTH}, {d_cte} {more}"


def _cluster_ctes(eps: float, min_pts: int) -> str:
    return (
        f"deg AS (SELECT id_a AS id, count(*) + 1 AS n FROM both_ways GROUP BY id_a HAVING count(*) + 1 >= {min_pts}), "
        "links AS (SELECT id_a, id_b FROM both_ways WHERE id_a IN (SELECT id FROM deg) AND id_b IN (SELECT id FROM deg)), "
        "walk(id, r) AS (SELECT id, id FROM deg UNION SELECT l.id_b, w.r FROM walk w JOIN links l ON l.id_a = w.id WHERE w.r < l.id_b OR w.r < w.id), "
        "core AS (SELECT id, min(r) AS cluster_id FROM walk GROUP BY id), "
        "rim AS (SELECT id_a AS id, min(cluster_id) AS cluster_id FROM both_ways JOIN core ON core.id = id_b WHERE id_a NOT IN (SELECT id FROM core) GROUP BY id_a), "
        "clusters AS (SELECT p.id, CASE WHEN core.id IS NOT NULL THEN 'core' WHEN rim.id IS NOT NULL THEN 'border' ELSE 'noise' END AS kind, coalesce(core.cluster_id, rim.cluster_id) AS cluster_id FROM p LEFT JOIN core USING (id) LEFT JOIN rim USING (id))"
    )


def _register_mining() -> None:
    docs, e, m = SETS["docs16"][1], 0.01, 5
    p16 = pairs_sql(docs, 16, e)
    clusters = _recursive(p16, " SELECT id, kind, cluster_id FROM clusters", _cluster_ctes(e, m))
    add("core_points_docs16", lambda s, sf: density.core_points(docs16(s, sf), e, m), f"WITH {p16}, {_BOTH} SELECT id_a AS id, count(*) + 1 AS n_within FROM both_ways GROUP BY id_a HAVING count(*) + 1 >= {m}")
    add("density_clusters_docs16", lambda s, sf: density.density_clusters(docs16(s, sf), e, m), clusters)
    add("density_by_range_queries_docs16", lambda s, sf: density.density_clusters(docs16(s, sf), e, m, method="range_queries"), clusters)
    p8 = pairs_sql(_emb_sql(8), 8, 0.2)
    add("density_clusters_emb8", lambda s, sf: density.density_clusters(pts("emb8")(s, sf), 0.2, m), _recursive(p8, " SELECT id, kind, cluster_id FROM clusters", _cluster_ctes(0.2, m)))
    add("distance_outliers_docs16", lambda s, sf: density.distance_outliers(docs16(s, sf), e, 1), f"WITH {p16}, {_BOTH}, n AS (SELECT id_a AS id, count(*) AS n FROM both_ways GROUP BY 1) SELECT p.id, coalesce(n, 0) AS n_within FROM p LEFT JOIN n USING (id) WHERE coalesce(n, 0) <= 1")
    walk = "walk(id, r) AS (SELECT id, id FROM p UNION SELECT b.id_b, w.r FROM walk w JOIN both_ways b ON b.id_a = w.id)"
    add("single_link_emb8", lambda s, sf: hierarchy.single_link(pts("emb8")(s, sf), 0.2), _recursive(pairs_sql(_emb_sql(8), 8, 0.2), " SELECT id, min(r) AS component FROM walk GROUP BY id", walk))
    # an edge is in the least forest unless its ends hang together by lesser edges
    lesser = "lesser(a, b, here) AS (SELECT id_a, id_b, id_a FROM pairs UNION SELECT w.a, w.b, o.id_b FROM lesser w JOIN pairs e ON e.id_a = w.a AND e.id_b = w.b JOIN both_ways o ON o.id_a = w.here WHERE (o.d, least(o.id_a, o.id_b), greatest(o.id_a, o.id_b)) < (e.d, e.id_a, e.id_b))"
    add("spanning_forest_emb8", lambda s, sf: rounded(hierarchy.spanning_forest(pts("emb8")(s, sf), 0.2)), _recursive(p8, " SELECT id_a, id_b, round(d, 6) AS dist FROM pairs WHERE NOT EXISTS (SELECT 1 FROM lesser WHERE a = id_a AND b = id_b AND here = id_b)", lesser))
    nn = "nn AS (SELECT id_a AS id, arg_min(id_b, (d, id_b)) AS nn_id, min(d) AS dist FROM both_ways GROUP BY id_a), g AS (SELECT id AS a, nn_id AS b FROM nn UNION SELECT nn_id, id FROM nn), walk(id, r) AS (SELECT id, id FROM p UNION SELECT g.b, w.r FROM walk w JOIN g ON g.a = w.id), c AS (SELECT id, min(r) AS cluster_id FROM walk GROUP BY id)"
    add("nearest_neighbour_chain_emb8", lambda s, sf: neighbours.nearest_neighbour_chain(pts("emb8")(s, sf), 0.2).select("id", "nn_id", F.round("dist", 6).alias("dist"), "cluster_id"), _recursive(p8, " SELECT p.id, nn_id, round(dist, 6) AS dist, cluster_id FROM p LEFT JOIN nn USING (id) JOIN c USING (id)", nn))
    add("reachability_docs16", lambda s, sf: hierarchy.reachability_plot(docs16(s, sf), 0.005, 3))
    items = _letters_sql("item_id", "benchmark")

    def proximity(s, sf):
        points = docs16(s, sf)
        found = density.density_clusters(points, e, m)
        features = letters(load_table(s, sf, "benchmark"), "item_id", "text")
        return relations.proximity_features(points, found, features, 0.03, 3).select("cluster_id", "feature_id", F.round("dist", 6).alias("dist"), "rank")

    gap = _sum_sql(16)
    add("proximity_docs16", proximity, _recursive(p16, f" , f AS ({items}), near AS (SELECT cluster_id, b.id AS feature_id, min(sqrt({gap})) AS d FROM p a JOIN clusters c ON c.id = a.id AND cluster_id IS NOT NULL JOIN f b ON {gap} <= 0.03::DOUBLE * 0.03::DOUBLE GROUP BY ALL), ranked AS (SELECT *, row_number() OVER (PARTITION BY cluster_id ORDER BY d, feature_id)::INT AS rank FROM near) SELECT cluster_id, feature_id, round(d, 6) AS dist, rank FROM ranked WHERE rank <= 3", _cluster_ctes(e, m)))
    ev = pairs_sql(SETS["events2"][1], 2, 0.001)
    add("colocation_events", lambda s, sf: relations.colocation_rules(events2(s, sf), load_table(s, sf, "events").select(F.col("event_id").alias("id"), F.col("event_type").alias("category")), 0.001, 5, 0.01).select("cat_a", "cat_b", "support", F.round("confidence", 6).alias("confidence")), f"WITH {ev}, {_BOTH}, t AS (SELECT event_id AS id, event_type AS c FROM events), s AS (SELECT a.c AS cat_a, b.c AS cat_b, count(DISTINCT id_a) AS support FROM both_ways JOIN t a ON a.id = id_a JOIN t b ON b.id = id_b GROUP BY ALL), z AS (SELECT c, count(*) AS n FROM t GROUP BY c) SELECT cat_a, cat_b, support, round(support::DOUBLE / n, 6) AS confidence FROM s JOIN z ON z.c = cat_a WHERE support >= 5 AND support::DOUBLE / n >= 0.01")
    all8 = f"WITH p AS ({_emb_sql(8)}), x AS (SELECT a.id AS query_id, b.id, sqrt({_sum_sql(8)}) AS d FROM p a JOIN p b ON a.id <> b.id {{}}), r AS (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY d, id)::INT AS rank FROM x)"
    add("k_distance_emb8", lambda s, sf: neighbours.k_distance_profile(pts("emb8")(s, sf), 4, 0.2).select("id", F.round("k_dist", 6).alias("k_dist")), all8.format("") + " SELECT query_id AS id, round(d, 6) AS k_dist FROM r WHERE rank = 4")
    add("knn_emb8", lambda s, sf: neighbours.knn(pts("emb8")(s, sf), pts("emb8")(s, sf).where("id % 20 = 0"), 5).select("query_id", "id", "rank", F.round("dist", 6).alias("dist")), all8.format("WHERE a.id % 20 = 0") + " SELECT query_id, id, rank, round(d, 6) AS dist FROM r WHERE rank <= 5")
    s16 = _sum_sql(16)
    add("range_scan_docs16", lambda s, sf: neighbours.range_query(docs16(s, sf), docs16(s, sf).where("id % 20 = 0"), e, "scan").select("query_id", "id", F.round("dist", 6).alias("dist")), f"WITH p AS ({docs}) SELECT a.id AS query_id, b.id, round(sqrt({s16}), 6) AS dist FROM p a JOIN p b ON a.id % 20 = 0 AND {s16} <= {e}::DOUBLE * {e}::DOUBLE")

    def ranged(s, sf):
        points = docs16(s, sf)
        return neighbours.range_query(points, points.where("id % 20 = 0"), e).select("query_id", "id", F.round("dist", 6).alias("dist"))

    add("range_query_docs16", ranged, f"WITH p AS ({docs}) SELECT a.id AS query_id, b.id, round(sqrt({s16}), 6) AS dist FROM p a JOIN p b ON a.id % 20 = 0 AND {s16} <= {e}::DOUBLE * {e}::DOUBLE")


def _register_sweeps() -> None:
    emb8 = pts("emb8")
    add("join_selectivity", lambda s, sf: measures.selectivity(emb8(s, sf), 0.2), "WITH " + pairs_sql(_emb_sql(8), 8, 0.2) + " SELECT (SELECT count(*) FROM p) AS n, count(*) AS pairs, round(count(*) * 2.0::DOUBLE / ((SELECT count(*) FROM p) * ((SELECT count(*) FROM p) - 1)), 9) AS selectivity FROM pairs")
    sweep = (0.15, 0.2, 0.25)
    add("eps_sweep_cube8", lambda s, sf: measures.eps_sweep(cube8(s, sf), sweep), "WITH " + pairs_sql(CUBE_SQL, 8, 0.25) + " SELECT e AS eps, (SELECT count(*) FROM pairs WHERE d <= e) AS pairs FROM (VALUES " + ", ".join(f"({e}::DOUBLE)" for e in sweep) + ") t(e)")
    add("size_sweep_emb8", lambda s, sf: measures.size_sweep(emb8(s, sf), 0.2), "WITH " + pairs_sql(_emb_sql(8), 8, 0.2) + ", t AS (SELECT count(*) AS n FROM p), r AS (SELECT id, row_number() OVER (ORDER BY id) AS k FROM p), q AS (SELECT greatest(a.k, b.k) AS k FROM pairs JOIN r a ON a.id = id_a JOIN r b ON b.id = id_b) SELECT i::INT AS quarter, (n * i) // 4 AS n, (SELECT count(*) FROM q WHERE q.k <= (n * i) // 4) AS pairs FROM t, range(1, 5) s(i)")
    add("run_join_counters_emb8", lambda s, sf: measures.run_join_counters(emb8(s, sf), 0.15))
    methods = ("ordered_units", "cell_probe", "mbr_tree", "bucket_index", "nested_loop")
    for name, sizes in (("emb8", (0.15, 0.2)), ("docs16", (0.005, 0.01))):
        make, sql, d = SETS[name]
        told = ", ".join(f"('{m}')" for m in methods), ", ".join(f"({e}::DOUBLE)" for e in sizes)
        add(f"method_sweep_{name}", lambda s, sf, m=make, e=sizes: measures.method_sweep(m(s, sf), e, methods, {"ordered_units": {"unit_rows": 256}}), "WITH " + pairs_sql(sql, d, max(sizes)) + f" SELECT strategy, eps, (SELECT count(*) FROM pairs WHERE d <= eps) AS pairs FROM (VALUES {told[0]}) m(strategy), (VALUES {told[1]}) e(eps)")
    pairs8 = "WITH " + pairs_sql(_emb_sql(8), 8, 0.2)
    lab = ", l AS (SELECT vec_id AS id, label FROM embeddings)"

    def rollup(s, sf):
        t = load_table(s, sf, "embeddings").select("vec_id", "label")
        a, b = t.select(F.col("vec_id").alias("id_a"), F.col("label").alias("label_a")), t.select(F.col("vec_id").alias("id_b"), F.col("label").alias("label_b"))
        return similarity_self_join(emb8(s, sf), 0.2).join(a, "id_a").join(b, "id_b").rollup("label_a", "label_b").agg(F.count("*").alias("n_pairs"))

    add("op_agg_rollup_label_pairs", rollup, pairs8 + lab + " SELECT a.label AS label_a, b.label AS label_b, count(*) AS n_pairs FROM pairs JOIN l a ON a.id = id_a JOIN l b ON b.id = id_b GROUP BY ROLLUP (a.label, b.label)")

    def labelled(s, sf):
        t = load_table(s, sf, "embeddings").select("vec_id", "label")
        a, b = t.select(F.col("vec_id").alias("id_a"), F.col("label").alias("label_a")), t.select(F.col("vec_id").alias("id_b"), F.col("label").alias("label_b"))
        return similarity_self_join(emb8(s, sf), 0.2).join(a, "id_a").join(b, "id_b")

    joined = " FROM pairs JOIN l a ON a.id = id_a JOIN l b ON b.id = id_b "
    add("op_agg_cube_label_pairs", lambda s, sf: labelled(s, sf).cube("label_a", "label_b").agg(F.count("*").alias("n_pairs")), pairs8 + lab + f" SELECT a.label AS label_a, b.label AS label_b, count(*) AS n_pairs{joined}GROUP BY CUBE (a.label, b.label)")

    def grouping_sets(s, sf):
        labelled(s, sf).createOrReplaceTempView("gridjoin_labelled")
        return s.sql("SELECT label_a, label_b, count(*) AS n_pairs FROM gridjoin_labelled GROUP BY GROUPING SETS ((label_a), (label_b))")

    add("op_agg_grouping_sets_label_pairs", grouping_sets, pairs8 + lab + f" SELECT a.label AS label_a, b.label AS label_b, count(*) AS n_pairs{joined}GROUP BY GROUPING SETS ((a.label), (b.label))")
    add("op_agg_pivot_label_pairs", lambda s, sf: labelled(s, sf).groupBy("label_a").pivot("label_b", [0, 1, 2]).agg(F.count(F.lit(1))).select("label_a", *[F.coalesce(F.col(str(k)), F.lit(0)).alias(f"with_{k}") for k in range(3)]), pairs8 + lab + " SELECT a.label AS label_a, " + ", ".join(f"count(*) FILTER (WHERE b.label = {k}) AS with_{k}" for k in range(3)) + f"{joined}GROUP BY a.label")
    by_user = lambda: Window.partitionBy("user_id").orderBy(F.unix_micros(F.col("ts").cast("timestamp"))).rangeBetween(-3_600_000_000, 0)
    add("op_window_range_events", lambda s, sf: load_table(s, sf, "events").select("event_id", F.count("*").over(by_user()).alias("n_hour")), "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY ts RANGE BETWEEN INTERVAL 1 HOUR PRECEDING AND CURRENT ROW) AS n_hour FROM events")
    last3 = lambda: Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(-2, 0)
    add("op_window_rows_events", lambda s, sf: load_table(s, sf, "events").select("event_id", F.max("value").over(last3()).alias("top3")), "SELECT event_id, max(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 2 PRECEDING AND CURRENT ROW) AS top3 FROM events")

    def excepted(s, sf):
        ids = ["id_a", "id_b"]
        found = [settle(similarity_self_join(emb8(s, sf), 0.2, strategy=k).select(*ids), "pairs") for k in ("cell_probe", "interval")]
        return found[0].exceptAll(found[1]).unionAll(found[1].exceptAll(found[0])).agg(F.count("*").alias("n_different"))

    add("op_set_except_strategies", excepted, "SELECT 0::BIGINT AS n_different")
    add("op_topk_closest_pairs", lambda s, sf: rounded(neighbours.closest_pairs(emb8(s, sf), 10, 0.25)), "WITH " + pairs_sql(_emb_sql(8), 8, 0.25) + " SELECT id_a, id_b, round(d, 6) AS dist FROM pairs ORDER BY d, id_a, id_b LIMIT 10")
    add("op_asof_events", lambda s, sf: measures.nearest_before(load_table(s, sf, "events")), "SELECT event_id, lag(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS before_id FROM events")
    add("op_semi_dense_cells", lambda s, sf: with_cells(emb8(s, sf), 0.2).groupBy("c0", "c1").agg(F.count("*").alias("n")).where("n > 1"), f"WITH p AS ({_emb_sql(8)}), g AS (SELECT {_cells_sql(2, 0.2)} FROM p) SELECT c0, c1, count(*) AS n FROM g GROUP BY ALL HAVING count(*) > 1")

    units = lambda s, sf: unit_catalog(assign_units(orders2(s, sf), 0.02, UNIT))

    def unit_gaps(s, sf):
        c = units(s, sf).select("unit_no", F.get("first", F.lit(0)).alias("f"), F.get("last", F.lit(0)).alias("t"))
        before = c.select((F.col("unit_no") + 1).alias("unit_no"), F.col("t").alias("b"))
        return c.join(before, "unit_no", "left").select("unit_no", (F.col("f") - F.col("b")).alias("gap"))

    add("op_window_lag_unit_gap", unit_gaps, "WITH " + _units_sql(SETS["orders2"][1], 2, 0.02, UNIT) + " SELECT unit_no, first[1] - lag(last[1]) OVER (ORDER BY unit_no) AS gap FROM k")

    def intervals(s, sf):
        e = load_table(s, sf, "events").select("event_id", "user_id", "ts")
        a, b = e.select("user_id", F.col("event_id").alias("id_a"), F.col("ts").alias("ta")), e.select("user_id", F.col("event_id").alias("id_b"), F.col("ts").alias("tb"))
        near = (F.col("tb") >= F.col("ta")) & (F.col("tb") <= F.col("ta") + F.expr("interval 1 hour")) & (F.col("id_a") != F.col("id_b"))
        return a.join(b, "user_id").where(near).select("id_a", "id_b")

    add("op_interval_events", intervals, "SELECT a.event_id AS id_a, b.event_id AS id_b FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR AND a.event_id <> b.event_id")

    def neighbour_rows(s, sf):
        functions.register(s)
        with_cells(emb8(s, sf), 0.2).select("id", "cell").createOrReplaceTempView("gridjoin_cells")
        return s.sql("SELECT id, n.cell[0] AS n0, n.cell[1] AS n1 FROM gridjoin_cells, LATERAL explode_neighbour_cells(cell, 2) n")

    add("op_udtf_neighbour_cells", neighbour_rows, f"WITH p AS ({_emb_sql(8)}), g AS (SELECT id, {_cells_sql(2, 0.2)} FROM p) SELECT id, c0 + i - 1 AS n0, c1 + j - 1 AS n1 FROM g, range(3) a(i), range(3) b(j)")
    add("op_json_props_coordinate", lambda s, sf: load_table(s, sf, "events").select("event_id", F.floor(F.get_json_object("props", "$.k").cast("double") / 5.0).cast("bigint").alias("cell")), "SELECT event_id, floor((props::JSON ->> '$.k')::DOUBLE / 5.0::DOUBLE)::BIGINT AS cell FROM events")


_register_joins()
_register_order()
_register_mining()
_register_sweeps()


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return dict(_QUERIES)


def oracle_sql() -> dict[str, str]:
    return dict(_SQL)


__all__ = ["SETS", "EPS", "classify_dimensions", "oracle_sql", "queries"]
