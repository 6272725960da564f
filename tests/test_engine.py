"""The engine against worked examples, plain predicates and brute force."""

import random
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from spanvalue import registry
from spanvalue.functions import codecs, curves, sqlsurface
from spanvalue.operators import baselines, batch, maintain, meter, search, temporal, workloads
from spanvalue.plans import backbone, domain, planner, probes
from spanvalue.plans.query import CombinedQuery
from spanvalue.sources import datasets, layouts, uniform


def spans(spark, n=300, top=255, seed=3):
    r = random.Random(seed)
    rows = []
    for i in range(n):
        lo = r.randint(1, top)
        rows.append((f"s{i}", lo, min(top, lo + r.choice((0, 1, 3, 20, 90))), "fixed", r.randint(0, 40)))
    rows += [("dup", 7, 9, "fixed", 3), ("dup", 7, 9, "fixed", 3), ("null", None, 9, "fixed", 3), ("nohi", 4, None, "fixed", 3), ("bad", 9, 7, "fixed", 3), ("noval", 1, 200, "fixed", None), ("all", 1, top, "fixed", 0), ("end", top, top, "fixed", 40)]
    df = spark.createDataFrame(rows, "id string, lo long, hi long, hi_kind string, value long")
    return rows, df.withColumn("node", backbone.fork_node(F.col("lo"), F.col("hi")))


def answer(rows, q):
    return sorted(i for i, lo, hi, _, v in rows if lo is not None and hi is not None and lo <= hi and (q.q_lo is None or (lo <= q.q_hi and hi >= q.q_lo)) and (q.v1 is None or (v is not None and q.v1 <= v <= q.v2)))


def ids(df):
    return sorted(r.id for r in df.select("id").collect())


def test_fork_nodes_equal_the_descent():
    for lo in range(1, 128):
        for hi in range(lo, 128):
            assert backbone.fork(lo, hi) == backbone.fork_by_descent(lo, hi, 7) == backbone.fork_by_descent(lo, hi, 9)


def test_worked_example(spark):
    assert {r.id: r.node for r in datasets.contracts(spark).collect()} == {"C1": 4, "C2": 8, "C3": 16, "C4": 16, "C5": 24}
    assert probes.prepare(11, 13, 5) == probes.NodeSets((8, 10), (14, 16), (11, 13))
    assert probes.prepare(3, 6, 5) == probes.NodeSets((2,), (8, 16), (3, 6))
    ix = search.in_memory(datasets.contracts(spark), 5, ("nvb", "n_vb_z", "nv_b_h"))
    for n in ix.available:
        assert ids(search.combined(ix, CombinedQuery(11, 13), n)) == ["C3"]
        assert ids(search.combined(ix, CombinedQuery(3, 6, 1, 12), n)) == ["C1", "C2"]


def test_every_overlap_is_found_by_one_branch():
    r = random.Random(1)
    for _ in range(5000):
        lo, a = r.randint(1, 255), r.randint(1, 255)
        hi, b = r.randint(lo, 255), r.randint(a, 255)
        node, sets = backbone.fork(lo, hi), probes.prepare(a, b, 8)
        assert lo <= node <= hi and sets.probes <= 2 * 8
        hits = [node in sets.left and hi >= a, node in sets.right and lo <= b, a <= node <= b]
        assert sum(hits) == (lo <= b and hi >= a)


def test_native_columns_equal_integers(spark):
    df = spark.range(1, 256).withColumnRenamed("id", "p")
    rows = df.select("p", F.array_sort(backbone.root_path(F.col("p"), 8)).alias("path"), backbone.level(F.col("p")).alias("level")).collect()
    assert all(r.path == sorted(backbone.path(r.p, 8)) and r.level == (r.p & -r.p).bit_length() - 1 for r in rows)


@pytest.mark.parametrize("layout", sorted(layouts.LAYOUTS))
def test_layouts_answer_every_query_type(spark, layout):
    rows, rel = spans(spark)
    ix = search.in_memory(rel, 8, (layout,))
    for q in (CombinedQuery(40, 40, 7, 7), CombinedQuery(40, 90, 7, 7), CombinedQuery(40, 40, 3, 20), CombinedQuery(40, 90, 3, 20), CombinedQuery(1, 255, 0, 40), CombinedQuery(255, 255, 40, 40), CombinedQuery(40, 90), CombinedQuery(7, 9, 9, 8), CombinedQuery(None, None, 3, 5)):
        if q.q_lo is None:
            valid = [r for r in rows if r[1] is not None and r[2] is not None and r[1] <= r[2]]
            assert ids(search.combined(ix, q, layout)) == sorted(r[0] for r in valid if r[4] is not None and 3 <= r[4] <= 5)
        else:
            assert ids(search.combined(ix, q, layout)) == answer(rows, q), q


def test_query_checks():
    with pytest.raises(ValueError):
        CombinedQuery(9, 8)
    with pytest.raises(ValueError):
        CombinedQuery(9, None)
    with pytest.raises(ValueError):
        CombinedQuery()
    assert [CombinedQuery(1, 1, 2, 2).kind, CombinedQuery(1, 2, 2, 2).kind, CombinedQuery(1, 1, 2, 3).kind, CombinedQuery(1, 2, 2, 3).kind, CombinedQuery(1, 2).kind, CombinedQuery(v1=1, v2=2).kind] == ["VS", "VI", "RS", "RI", "I", "V"]


def test_baselines_and_mixes_agree(spark):
    rows, rel = spans(spark)
    rel = rel.filter("lo <= hi AND value IS NOT NULL").filter("id <> 'dup'")
    rows = [r for r in rows if r[4] is not None and r[0] != "dup"]
    ix = search.in_memory(rel, 8, ("nb", "vnb", "nvb", "n_vb_z", "nv_b_z", "c_luv", "c_vlu", "by_value", "by_id"))
    q = CombinedQuery(40, 90, 3, 20)
    packed = baselines.pack_rectangles(rel, leaf=16)
    boxes = baselines.page_boxes(packed)
    assert sum(r.n for r in boxes.collect()) == len(answer(rows, CombinedQuery(1, 255)))
    found = [baselines.full_scan(rel, q), baselines.bounds_first(ix, q), baselines.value_first(ix, q), baselines.intersect_lists(ix, q), baselines.value_then_span(ix, q), baselines.span_then_value(ix, q), baselines.packed_rectangles(packed, boxes, q, 4), baselines.spatial_segments(baselines.segment_pieces(rel), q, 8), search.planned(ix, q), search.mixed(ix, q, planner.IndexMix("n_vb_z", "vnb", "nv_b_z"))]
    assert all(ids(f) == answer(rows, q) for f in found)
    assert baselines.segment_pieces(rel).groupBy("id").count().agg(F.max("count")).first()[0] <= 9


def test_planner_table():
    for kind in ("VS", "VI"):
        assert planner.choose(kind) == planner.IndexMix("vnb", "vnb", "vnb")
    assert planner.choose("RS") == planner.IndexMix("n_vb_z", "n_vb_z", "nvb")
    assert planner.choose("RI") == planner.IndexMix("n_vb_z", "n_vb_z", "nv_b_z")
    assert planner.choose("RI", {"n_vb_h", "vnb"}).left == "n_vb_h" and planner.cheapest("RI", 3, {"nvb": (5, 1), "vnb": (5, 1)}) == "nvb"
    assert planner.choose("RI", {"nvb"}) == planner.IndexMix("nvb", "nvb", "nvb")
    with pytest.raises(ValueError):
        planner.choose("V", {"nvb"})


def test_curves_round_trip(spark):
    r = np.random.default_rng(2)
    x, y = r.integers(0, 2**25, 500), r.integers(0, 2**25, 500)
    key = curves.hilbert_array(x, y, 25)
    ux, uy = curves.un_hilbert_array(key, 25)
    assert (ux == x).all() and (uy == y).all()
    grid = np.array([(a, b) for a in range(16) for b in range(16)])
    path = grid[np.argsort(curves.hilbert_array(grid[:, 0], grid[:, 1], 4))]
    assert (np.abs(np.diff(path, axis=0)).sum(axis=1) == 1).all()
    df = spark.createDataFrame([(int(a), int(b)) for a, b in zip(x, y)], "x long, y long")
    zx, zy = curves.un_zorder(F.col("z"))
    rows = df.withColumns({"z": curves.zorder(F.col("x"), F.col("y")), "h": curves.hilbert(F.col("x"), F.col("y"), 25), "n": curves.hilbert_native(F.col("x"), F.col("y"), 25)}).select("*", zx.alias("zx"), zy.alias("zy")).collect()
    for k in rows:
        assert k.z == curves.z_int(k.x, k.y) and (k.zx, k.zy) == (k.x, k.y) and k.h == k.n


@pytest.mark.parametrize("curve", ["z", "h"])
def test_rectangle_runs(curve):
    code = curves.z_int if curve == "z" else lambda x, y: int(curves.hilbert_array(np.array([x]), np.array([y]), 5)[0])
    r = random.Random(4)
    for _ in range(60):
        x1, y1 = r.randint(0, 31), r.randint(0, 31)
        x2, y2 = r.randint(x1, 31), r.randint(y1, 31)
        want = sorted(code(x, y) for x in range(x1, x2 + 1) for y in range(y1, y2 + 1))
        exact = curves.rect_runs(x1, x2, y1, y2, 5, curve)
        assert [k for a, b in exact for k in range(a, b + 1)] == want
        assert all(exact[i][1] + 1 < exact[i + 1][0] for i in range(len(exact) - 1))
        capped = curves.rect_runs(x1, x2, y1, y2, 5, curve, 4)
        assert len(capped) <= 4 and set(want) <= {k for a, b in capped for k in range(a, b + 1)}
    assert len(curves.rect_runs(8, 15, 16, 23, 5, curve)) == 1
    assert curves.rect_runs(3, 2, 0, 1, 5, curve) == []


def test_rectangle_of_the_worked_example():
    assert len(curves.rect_runs(1, 12, 1, 6, 5, "z")) == 26
    assert len(curves.rect_runs(0, 11, 0, 5, 5, "z")) == 6
    assert len(curves.rect_runs(1, 12, 0, 6, 5, "z")) == 18
    assert len(curves.rect_runs(0, 11, 0, 5, 5, "h")) in (3, 4)


def test_thirteen_relations(spark):
    rows, rel = spans(spark)
    valid = [r for r in rows if r[1] is not None and r[2] is not None and r[1] <= r[2]]
    ix = search.in_memory(rel, 8, ("nb",))
    for a, b in ((40, 90), (7, 9), (1, 255)):
        for name in temporal.RELATIONS:
            test = eval(f"lambda lo, hi: {temporal.RELATION_SQL[name].format(a=a, b=b).replace(' = ', ' == ').replace('AND', 'and')}")
            assert ids(temporal.relate(ix, name, a, b, layout="nb")) == sorted(r[0] for r in valid if test(r[1], r[2])), name


@pytest.mark.parametrize("now", [30, 70, 100, None])
def test_open_ends(spark, now):
    rows = [("a", 10, None, "now", 1), ("b", 60, None, "now", 1), ("c", 10, None, "infinity", 1), ("d", 200, None, "infinity", 1), ("e", 20, 50, "fixed", 1), ("f", 65, 90, "fixed", 9)]
    rel = temporal.register_open_ends(spark.createDataFrame(rows, "id string, lo long, hi long, hi_kind string, value long").withColumn("node", backbone.fork_node(F.col("lo"), F.col("hi"))))
    end = {"now": now if now is not None else -1, "infinity": 10**9}
    want = sorted(i for i, lo, hi, k, v in rows if (h := hi if hi is not None else end[k]) >= max(40, lo) and lo <= 80 and v == 1)
    for layout in ("nvb", "vnb", "n_vb_z", "nv_b_h"):
        assert ids(temporal.search(search.in_memory(rel, 8, (layout,)), 40, 80, now, 1, 1, layout)) == want, layout


def test_maintenance(spark):
    rows, rel = spans(spark)
    ix = search.in_memory(rel, 8, ("nvb",))
    q = CombinedQuery(40, 90, 3, 20)
    new = [("n1", 50, 60, "fixed", 4), ("n2", 300, 400, "fixed", 4)]
    grown, dom = maintain.grow(ix, domain.SpanDomain(height=8), 400)
    both = maintain.insert(grown, spark.createDataFrame(new, "id string, lo long, hi long, hi_kind string, value long"))
    assert dom.height == 9 and ids(search.combined(both, q, "nvb")) == answer(rows + new, q)
    assert ids(search.combined(both, CombinedQuery(310, 310, 4, 4), "nvb")) == ["n2"]
    assert ids(search.combined(maintain.delete(both, spark.createDataFrame([("n1",), ("n2",)], "id string")), q, "nvb")) == answer(rows, q)
    assert maintain.update_cost({"vnb", "nvb"}, 8, 10**6) == 12


def test_batch_equals_single_queries(spark):
    rows, rel = spans(spark)
    qs = [(1, 40, 90, 3, 20), (2, 7, 7, 3, 3), (3, 1, 255, None, None), (4, 128, 128, 0, 40)]
    frame = spark.createDataFrame(qs, "q_id int, q_lo long, q_hi long, v1 long, v2 long")
    for small in (True, False):
        got = sorted((r.q_id, r.id) for r in batch.join(frame, search.in_memory(rel, 8, ("nvb",)), small=small).collect())
        assert got == sorted((k, i) for k, a, b, v1, v2 in qs for i in answer(rows, CombinedQuery(a, b, v1, v2)))


def test_joins_of_whole_relations_equal_brute_force(spark, sf):
    rows, rel = spans(spark)
    more, other = spans(spark, 200, seed=9)
    meet = lambda x, y: x[1] <= y[2] and x[2] >= y[1]
    valid = lambda rs: [x for x in rs if x[1] is not None and x[2] is not None and x[1] <= x[2]]
    mine, theirs = valid(rows), valid(more)

    def by_id(test):
        want = Counter(x[0] for x in mine for y in theirs if test(x, y))
        return dict(want)

    got = lambda df: {r.id: r.n for r in df.collect()}
    assert got(batch.overlap_counts(rel, other, 8)) == by_id(meet)
    assert got(batch.inside_counts(rel, other, 8)) == by_id(lambda x, y: x[1] < y[1] and x[2] > y[2])
    near = lambda x, y: meet(x, y) and x[4] is not None and y[4] is not None and abs(x[4] - y[4]) < 6
    pairs = Counter((r.id_a, r.id_b) for r in batch.overlap_value_join(rel, other, 6, 16).collect())
    assert pairs == Counter((x[0], y[0]) for x in mine for y in theirs if near(x, y))
    for cell in (16, 300, None):  # the same pairs, counted and never made
        assert got(batch.overlap_value_counts(rel, other, 6, cell)) == by_id(near)
        assert got(batch.overlap_value_counts(rel, other, None, cell)) == by_id(meet)
    # registered queries: whole relations, not slices
    found = registry.QUERIES
    supp, life, ship = ([(r.id, r.lo, r.hi, None, r.value) for r in datasets.relation(spark, sf, n).collect()] for n in ("ship_supp", "life", "ship"))

    def over(a, b, test):
        lo, hi, v = (np.array([x[k] for x in b]) for k in (1, 2, 4))
        every = Counter()
        for x in a:  # an id may stand in several rows
            every[x[0]] += int(test(x, lo, hi, v).sum())
        return {k: n for k, n in every.items() if n}

    assert got(found["join_interval"](spark, sf)) == over(supp, life, lambda x, lo, hi, v: (x[1] <= hi) & (x[2] >= lo))
    assert got(found["join_theta"](spark, sf)) == over(life, life, lambda x, lo, hi, v: (x[1] < lo) & (x[2] > hi))
    assert got(found["join_interval_value"](spark, sf)) == over(ship, ship, lambda x, lo, hi, v: (x[1] <= hi) & (x[2] >= lo) & (abs(x[4] - v) < 500000))


def test_joins_of_whole_relations_make_no_pair(spark, sf, monkeypatch):
    r = np.random.default_rng(2)
    for n in (0, 1, 7, 64, 1000):
        x, y, px, py = (r.integers(0, 50, k) for k in (n, n, 90, 90))
        assert batch.dominated(x, y, px, py).tolist() == [int(((x <= a) & (y <= b)).sum()) for a, b in zip(px, py, strict=True)]
    _, rel = spans(spark)
    whole = sorted(map(tuple, batch.overlap_value_counts(rel, rel, 6).collect()))
    monkeypatch.setattr(batch, "PROBES", 8)  # a cell in many parts
    assert sorted(map(tuple, batch.overlap_value_counts(rel, rel, 6).collect())) == whole
    monkeypatch.setattr(batch, "overlap_value_join", None)
    monkeypatch.setattr(batch, "overlap_join", None)
    for name in ("join_interval_value", "join_interval_pairs"):
        assert registry.QUERIES[name](spark, sf).count() > 0


def test_a_large_build_side_is_not_broadcast(spark, sf, monkeypatch):
    from spanvalue.operators import relational

    plan = lambda: registry.QUERIES["join_broadcast"](spark, sf)._jdf.queryExecution().executedPlan().toString()
    small, want = plan(), sorted(map(tuple, registry.QUERIES["join_broadcast"](spark, sf).collect()))
    monkeypatch.setattr(relational, "MAX_BROADCAST_ROWS", 10)
    assert "BroadcastHashJoin" in small and "BroadcastHashJoin" not in plan()
    assert sorted(map(tuple, registry.QUERIES["join_broadcast"](spark, sf).collect())) == want


def test_a_large_build_side_is_broadcast_in_blocks(spark, sf, monkeypatch):
    """Whatever its size, the build side is broadcast: in blocks that hold each order once."""
    from spanvalue.operators import relational

    orders, items = datasets.table(spark, sf, "orders"), datasets.table(spark, sf, "lineitem")
    rows = lambda made: sorted(map(tuple, made.collect()))
    want = rows(registry.QUERIES["join_sort_merge"](spark, sf))
    for most in (10**6, 1500, 400):
        monkeypatch.setattr(relational, "MAX_BROADCAST_ROWS", most)
        made = relational.broadcast_blocks(orders, items)
        assert len(made) == -(-orders.count() // most)
        for part in made:
            assert "BroadcastHashJoin" in part._jdf.queryExecution().executedPlan().toString()
        assert sum(r.n for part in made for r in part.collect()) == items.count()
        assert rows(registry.QUERIES["join_broadcast"](spark, sf)) == want


def test_standing_spans_are_stabbed_once_a_point(spark, sf):
    found = registry.QUERIES["stream_stab"](spark, sf)
    assert all("run=" in f for f in found.inputFiles())  # a run a micro-batch, no running state
    depth = Counter(r.n for r in found.collect())
    days = datasets.table(spark, sf, "events").filter("event_type = 'purchase'").select((F.datediff("ts", F.lit("2024-01-01").cast("date")) * 80 + 1).alias("p"))
    want = Counter(r.n for r in days.withColumn("k", F.monotonically_increasing_id()).join(datasets.relation(spark, sf, "ship_supp"), (F.col("lo") <= F.col("p")) & (F.col("hi") >= F.col("p"))).groupBy("k").agg(F.count("*").alias("n")).collect())
    assert depth == want


def test_measured_datasets_do_not_stay_on_disk(spark, sf):
    import pathlib

    from spanvalue.plans.shared import folder

    root = pathlib.Path(folder(spark).removeprefix("file:"))
    taken = lambda: sum(f.stat().st_size for f in root.rglob("*") if f.is_file())
    before = taken()
    assert workloads.figure(spark, sf, "uniform", "RI", 3, ["nvb"]).count() == 3
    assert taken() - before < 100_000 and not list(root.glob("stored-*"))


def test_dyadic_cover():
    for a in range(1, 64):
        for b in range(a, 64):
            cover = probes.dyadic_cover(a, b)
            assert sorted(p for k, x in cover for p in range(x << k, (x + 1) << k)) == list(range(a, b + 1)) and len(cover) <= 2 * 6


def test_written_layout_is_sorted_and_complete(spark, tmp_path):
    rows, rel = spans(spark)
    for layout in (layouts.NVB, layouts.NV_B_Z):
        paths = layouts.write_layout(rel, layout, str(tmp_path), height=8)
        df = spark.read.parquet(paths["hi"])
        assert df.count() == len(answer(rows, CombinedQuery(1, 255))) and df.columns[-1:] == ["bound" if layout.merged is None else "key"]
        files = layouts.manifest(spark, paths["hi"], layout).collect()
        assert sum(f.n_rows for f in files) == df.count()
        plain = lambda k: tuple((x is not None, x or 0) for x in k)  # noqa: E731  nulls first, as Spark sorts
        spans_of = sorted((plain(f.min_key), plain(f.max_key)) for f in files)
        assert all(spans_of[i][1] <= spans_of[i + 1][0] for i in range(len(spans_of) - 1))
    placed = layouts.positions(layouts.entries(rel, "lo"), ["node", "value", "bound", "id"]).collect()
    assert sorted(r.pos for r in placed) == list(range(len(placed)))
    assert [r.pos for r in sorted(placed, key=lambda r: (r.node, r.value is not None, r.value or 0, r.bound, r.id))] == list(range(len(placed)))


def test_plans_prune_and_do_not_shuffle(spark, tmp_path):
    _, rel = spans(spark)
    ix = search.write_index(rel, 8, str(tmp_path), ("nvb",))
    spark.conf.set("spark.sql.maxMetadataStringLength", "4000")
    plan = search.combined(ix, CombinedQuery(40, 90, 3, 20), "nvb")._jdf.queryExecution().toString()
    assert "In(node" in plan and "GreaterThanOrEqual(bound,40)" in plan and "Exchange" not in plan and "CartesianProduct" not in plan


def test_the_manifest_chooses_files(spark, tmp_path):
    rows, rel = spans(spark, 2000)
    for n in ("nvb", "vnb", "nv_b_z", "nv_b_h", "c_vlu"):
        layouts.write_layout(rel, layouts.KNOWN[n], str(tmp_path), 16, 8)
    ix = search.open_index(spark, 8, str(tmp_path), ("nvb", "vnb", "nv_b_z", "nv_b_h"))
    q = CombinedQuery(40, 44, 3, 4)
    for n in ix.available:
        b = search.branch_plan(ix.layouts[n], q, probes.prepare(40, 44, 8), 3, 8)
        few = ix.narrowed(n, b.tree, b.ranges)
        assert 0 < len(few.inputFiles()) <= 6 < len(ix.scan(n, b.tree).inputFiles())
        assert ids(search.combined(ix, q, n)) == answer(rows, q)
    assert ids(search.planned(ix, q)) == answer(rows, q) and search.plan(ix, CombinedQuery(1, 255, 3, 4)).inner == "vnb"
    empty = ix.narrowed("nvb", "lo", [(300, 400)])
    assert empty.count() == 0 and empty.columns == ix.scan("nvb", "lo").columns


@pytest.mark.parametrize("seed", range(4))
def test_curve_layouts_keep_every_row_of_any_domain(spark, tmp_path, seed):
    """Values and bounds past 2**25 and 2**31, negative values, growth after the index was written."""
    r = random.Random(seed)
    low, high = [(-50, 10), (30_000_000, 40_000_000), (-(2**40), 2**40), (2**33, 2**33 + 9)][seed]
    height = (8, 27, 33, 20)[seed]
    top = (1 << height) - 1
    rows = []
    for i in range(300):
        lo = r.randint(1, top)
        rows.append((f"s{i}", lo, min(top, lo + r.choice((0, 3, top // 50, top // 3))), "fixed", r.randint(low, high)))
    rel = spark.createDataFrame(rows, "id string, lo long, hi long, hi_kind string, value long").withColumn("node", backbone.fork_node(F.col("lo"), F.col("hi")))
    names = ("n_vb_z", "n_vb_h", "nv_b_z", "nv_b_h")
    ix = search.write_index(rel, height, str(tmp_path), names)
    more = [("past", top + 5, 2 * top, "fixed", high + 10_000_000), ("below", 1, top, "fixed", low - 77)]
    grown, _ = maintain.grow(ix, domain.SpanDomain(height=height), 2 * top)
    wider = maintain.insert(grown, spark.createDataFrame(more, "id string, lo long, hi long, hi_kind string, value long"))
    for _ in range(3):
        a, v = r.randint(1, top), r.randint(low, high)
        q = CombinedQuery(a, min(top, a + r.choice((0, top // 9))), v, min(high, v + (high - low) // r.choice((3, 10**6))))
        for n in names:
            assert ids(search.combined(ix, q, n)) == answer(rows, q), (n, q)
    q = CombinedQuery(top // 2, 2 * top, low - 100, high + 10_000_001)
    for n in names:
        assert ids(search.combined(wider, q, n)) == answer(rows + more, q), n


def test_model_bounds_observed_runs(spark):
    _, rel = spans(spark)
    rel = rel.filter("lo <= hi AND value IS NOT NULL")
    got = meter.profile(rel, [(1, "VI", 40, 90, 7, 7), (1, "RS", 40, 40, 3, 20)], 8, ["vnb", "nvb", "n_vb_z"], ["VI", "RS"]).collect()
    for r in got:
        assert r.runs <= r.n_results <= r.candidates and r.skip_pages <= r.pages <= r.candidates and r.cold_pages >= r.pages
    vi = [r for r in got if r.q_type == "VI" and r.technique == "vnb"]
    assert all(r.runs <= (len(probes.prepare(40, 90, 8).left) if r.branch == 1 else 8) for r in vi)
    per = {}
    for r in got:
        per[(r.technique, r.q_type)] = per.get((r.technique, r.q_type), 0) + r.n_results
    assert len({per.get((t, "VI"), 0) for t in ("vnb", "nvb", "n_vb_z")}) == 1


def test_experiments_draw_100_queries_over_the_data_and_all_steps(spark, sf):
    rel = datasets.relation(spark, sf, "ship_supp").collect()
    lo, hi, v = (np.array([r[c] for r in rel]) for c in ("lo", "hi", "value"))
    top, v_top = workloads.extent(datasets.relation(spark, sf, "ship_supp"))
    assert (top, v_top) == (hi.max(), v.max())
    wide = spark.createDataFrame([("a", 1, 5, 3), ("b", 2, 90, 70000), ("bad", 99, 1, 10**9)], "id string, lo long, hi long, value long")
    assert workloads.extent(wide) == (90, 70000)
    made, rows = workloads.experiment(spark, sf, "ship_supp", ["VI"], ["vnb", "c_vlu", meter.RECTANGLES])
    assert len(rows) == 100 and max(r[4] for r in rows) >= 0.9 * v_top
    want = {r[0]: int(((lo <= r[3]) & (hi >= r[2]) & (v >= r[4]) & (v <= r[5])).sum()) for r in rows}
    for t in ("vnb", "c_vlu", meter.RECTANGLES):
        assert {r.q_id: r.n_results for r in workloads.by_query(made.filter(F.col("technique") == t)).collect()} == want
    shown = registry.QUERIES["w_fig23_values"](spark, sf).collect()
    for j in workloads.STEPS:
        of = [r for r in shown if r.step == j]
        assert {r.technique for r in of} == {*workloads.PLAIN, *workloads.MIXES}
        queries = workloads.query_rows(top, ["VI"], 100, top * j // 100, None, v_top)
        mean = sum(int(((lo <= r[3]) & (hi >= r[2]) & (v == r[4])).sum()) for r in queries) / 100
        assert {r.avg_n_results for r in of} == {round(mean, 4)}


def test_figures_hold_all_techniques_and_both_relations(spark):
    _, rel = spans(spark)
    rel = rel.filter("lo <= hi AND value IS NOT NULL AND id <> 'dup'")
    rows = [(r.id, r.lo, r.hi, r.value) for r in rel.collect()]
    q = (40, 90, 3, 20)
    got = workloads.measured(rel, [(1, "RI", *q)], 8, workloads.ALL, ["RI"], True)
    by = {r.technique: r for r in workloads.by_query(got).collect()}
    meets = [x for x in rows if x[1] <= q[1] and x[2] >= q[0]]
    valued = [x for x in rows if q[2] <= x[3] <= q[3]]
    assert set(by) == {*workloads.ALL, *workloads.MIXES}
    assert {r.n_results for t, r in by.items() if t != meter.SPATIAL} == {len(set(meets) & set(valued))} and by[meter.SPATIAL].n_results >= len(set(meets) & set(valued))
    assert by["intersection"].candidates == len(meets) + len(valued)
    assert by["pipe_value_first"].candidates == 2 * len(valued) and by["pipe_interval_first"].candidates == 2 * len(meets)
    for name, of in workloads.MIXES.items():
        assert by[name].pages <= min(by[t].pages for t in of)
    for n, other in (("w_fig17", "uniform"), ("w_fig18", "uniform"), ("w_fig19", "ship_supp"), ("w_fig20", "ship_supp")):
        assert {n + a + b for a in ("", f"_{other}") for b in ("", "_hilbert", "_spatial")} <= set(registry.QUERIES)


def test_orderings_of_the_comparison(spark):
    """Which method reads the fewest pages, at 60,000 uniform spans and 100 queries a type."""
    sf = "/root/testdata/sf0.01"
    pages = {}
    for kind, name in (("VI", "ship_supp"), ("RS", "uniform"), ("RI", "uniform")):
        m = workloads.experiment(spark, sf, name, [kind], [*workloads.PLAIN, "c_luv", "c_vlu", "pipe_interval_first"], mixes=True)[0]
        pages[kind] = {r.technique: r.avg_pages for r in workloads.means(m, workloads.COUNT).collect()}
    plain = lambda kind: {t: pages[kind][t] for t in workloads.PLAIN}
    assert min(plain("VI"), key=plain("VI").get) == "vnb"
    for kind in ("RS", "RI"):
        assert pages[kind]["n_vb_z"] < pages[kind]["nvb"] < pages[kind]["vnb"]
        assert pages[kind]["mix_n_vb_z+nv_b_z"] <= pages[kind]["n_vb_z"]
        three = min(v for t, v in pages[kind].items() if t.count("+") == 2)
        assert three <= min(v for t, v in pages[kind].items() if t.count("+") == 1) and three <= min(plain(kind).values())
        assert pages[kind]["n_vb_z"] < min(pages[kind]["c_luv"], pages[kind]["pipe_interval_first"])
    assert pages["RI"]["mix_n_vb_z+nv_b_z"] < pages["RI"]["n_vb_z"]


def test_codecs(spark):
    rel = spark.createDataFrame([("b",), ("a",), ("b",), (None,), ("ab",)], "value string")
    assert {r.value: r.code for r in codecs.dictionary(rel).collect()} == {"a": 1, "ab": 2, "b": 3}
    numbers = spark.createDataFrame([(-5,), (2**30,)], "value long")
    codec = codecs.fit(numbers, bits=12)
    assert [r.c for r in numbers.select(codec.encode(F.col("value")).alias("c")).collect()][0] == 0 and codec.bounds(-5, 2**30)[1] < 2**12
    assert codecs.fit(numbers.limit(0)) == codecs.ValueCodec()
    assert codec.code(-(2**62)) == 0 and codec.code(2**62) == codec.top


def test_sql_recogniser(spark):
    rows, rel = spans(spark)
    text = "select id from t where value between 3 and 20 and (lo, hi) overlaps (40, 90)"
    assert ids(sqlsurface.combined_search(spark, text, {"t": (rel, 8)})) == answer(rows, CombinedQuery(40, 90, 3, 20))
    assert sqlsurface.parse("select 1") is None
    assert sqlsurface.combined_search(spark, "select 1 as x", {}).first().x == 1


def test_golden_counts(spark):
    sf = "/root/testdata/sf0.01"
    ship = search.in_memory(datasets.relation(spark, sf, "ship"), 12)
    assert search.combined(ship, CombinedQuery(1000, 1000, 5000000, 6000000), "nvb").count() == 59
    assert search.combined(ship, CombinedQuery(1000, 1031, 5000000, 6000000), "nvb").count() == 133
    life = search.in_memory(temporal.register_open_ends(datasets.relation(spark, sf, "life_open")), 12)
    assert temporal.search(life, 2400, 2431, None, 10000000, 20000000).count() == 1292
    here = search.in_memory(temporal.register_open_ends(datasets.relation(spark, sf, "presence")), 22)
    assert temporal.search(here, 2450000, 2520000, 2500000, 1, 5000).count() == 261


def test_generated_source(spark):
    rows = uniform.rows(spark, "", 500).collect()
    assert len(rows) == 500 and all(1 <= r.lo <= r.hi <= 2**25 - 1 for r in rows) and len({r.value for r in rows}) > 490


def test_rejects_and_empty(spark):
    _, rel = spans(spark)
    assert {r.id: r.reason for r in layouts.rejects(rel).collect()} == {"null": "no lower bound", "nohi": "no upper bound", "bad": "ends before it starts", "noval": "no value"}
    assert search.combined(search.in_memory(rel.limit(0), 8), CombinedQuery(1, 255, 0, 9), "nvb").count() == 0
    assert domain.infer(rel) == domain.SpanDomain(0, 1, 8)


def test_shares_are_ranked_without_a_sort(spark, sf, monkeypatch):
    """Sizes measure all shares by ranks, in blocks of queries, and shuffle no order; measures are those of sorted orders."""
    from spanvalue.operators import ranks

    monkeypatch.setattr(ranks, "MAX_MARKS", 30)
    _, rel = spans(spark)
    kinds, shares = workloads.KINDS, [F.col("lo") % 2 == 0, None]
    queries = [[(i, k, a, a if k[1] == "S" else a + 25, v, v if k[0] == "V" else v + 9) for k in kinds for i, (a, v) in enumerate(((40, 7), (100, 3), (1, 12)), j)] for j in (1, 5)]
    of = ["c_luv", "c_vlu", "intersection", "vnb", "nvb", "n_vb_z", "nv_b_z"]
    columns = ("technique", "q_type", "q_id", "branch", *meter.MEASURES)
    made = ranks.shares_profile(rel, shares, queries, 8, of).collect()
    for j, own in enumerate(shares):
        want = meter.profile(rel if own is None else rel.filter(own), queries[j], 8, of, kinds).collect()
        assert sorted(tuple(r[c] for c in columns) for r in made if r.share == j) == sorted(tuple(r[c] for c in columns) for r in want)
    monkeypatch.setattr(meter, "ranges_in_order", None)
    assert workloads.sizes(spark, sf, "uniform", "RI", ["nvb", "n_vb_z"], 3).count() == 3 * (2 + len(workloads.MIXES) - sum(not {"nvb", "n_vb_z"} & set(m) for m in workloads.MIXES.values()))


def test_measures_write_no_sorted_dataset(spark, sf, monkeypatch):
    """Orders are measured from shuffled ranges: what is written is a few rows a range and query, and ranges do not change a measure."""
    from spanvalue.plans import shared

    rel = datasets.relation(spark, sf, "ship_supp")
    sizes, real = [], shared.stored

    def spy(df):
        out = real(df)
        sizes.append(out.count())
        return out

    monkeypatch.setattr(shared, "stored", spy)
    rows, found = workloads.query_rows(2500, ["RI"], 5, 25, 10, 100), []
    for entries in (1500, 10**6):
        monkeypatch.setattr(layouts, "BIN_ENTRIES", entries, raising=False)
        made = workloads.measured(rel, rows, 12, ["nvb", "intersection", meter.RECTANGLES], ["RI"])
        found.append(sorted(map(tuple, made.collect())))
    assert found[0] == found[1]
    assert max(sizes) < rel.count() // 4


def test_contracts_tables_and_models_come_from_given_tables(spark, sf):
    import duckdb

    con = duckdb.connect()
    for t in ("orders", "lineitem"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    for n in ("contracts_registered", "contracts_prepare", "contracts_intersect", "contracts_combined", "ddl_table", "ddl_view", "model_runs"):
        assert "lineitem" in registry.ORACLES[n], n
        found = registry.QUERIES[n](spark, sf)
        want = con.execute(f"SELECT {', '.join(found.columns)} FROM ({registry.ORACLES[n]}) x").fetchall()
        assert want and sorted(map(tuple, found.collect())) == sorted(want), n
    assert registry._counted(spark, sf) != (10, 20, 30, 40, 5) and registry.QUERIES["model_runs_curve"](spark, sf).count() == 32


def test_spatial_pieces_that_no_query_reads_are_not_written(spark, sf, monkeypatch):
    """Pieces of arrays are the pieces of the relation, and their measures those over the whole sorted list."""
    from spanvalue.plans import shared

    rel = datasets.relation(spark, sf, "uniform")
    rows = sorted((r.node, r.first, r.last, r.id, r.lo, r.hi, r.value) for r in baselines.segment_pieces(rel).collect())
    seg = rel.select("id", "lo", "hi", "value").toPandas()
    of, first, last, node = baselines.pieces_of(*(seg[c].to_numpy() for c in ("lo", "hi", "value")))
    assert sorted(zip(node.tolist(), first.tolist(), last.tolist(), seg["id"].to_numpy()[of].tolist(), strict=True)) == [r[:4] for r in rows]
    sizes, real = [], shared.stored
    monkeypatch.setattr(shared, "stored", lambda df: (out := real(df), sizes.append(out.count()))[0])
    monkeypatch.setattr(layouts, "BIN_ENTRIES", 50, raising=False)
    queries = workloads.query_rows(33554431, ["RI"], 3, 2_000_000, 2_000_000)
    got = {(r.q_id, r.branch): r for r in meter.spatial_profile(rel, queries, 25).collect()}
    for i, _, q_lo, q_hi, v1, v2 in queries:
        sides, runs = baselines.rectangle_probes(CombinedQuery(q_lo, q_hi, v1, v2), 25, 32)
        for branch, order in ((1, lambda r: (r[0], r[2], r[3])), (3, lambda r: (r[0], r[1], r[3]))):
            ok = (lambda n: n in sides) if branch == 1 else (lambda n: any(a <= n <= b for a, b in runs))
            read = [(p, r) for p, r in enumerate(sorted(rows, key=order)) if ok(r[0])]
            hit = [p for p, r in read if r[4] <= q_hi and r[5] >= q_lo and v1 <= r[6] <= v2]
            r = got[i, branch]
            assert (r.candidates, r.pages, r.n_results, r.skip_pages) == (len(read), len({p // 256 for p, _ in read}), len(hit), len({p // 256 for p in hit}))
            assert r.runs == sum(p - 1 not in set(hit) for p in hit)
    assert max(sizes) < len(rows) // 4


def tied(spark, sf, tmp_path):
    """A folder with 40 copies of the shipments, so that every island begins with equal spans, and its islands."""
    items = datasets.table(spark, sf, "lineitem")
    items.crossJoin(spark.range(40).select(F.col("id").alias("copy"))).repartition(7).drop("copy").write.parquet(f"{tmp_path}/lineitem.parquet")
    want, last = [], None
    for value, lo, hi in sorted({(r.value, r.lo, r.hi) for r in datasets.relation(spark, sf, "ship_supp").collect()}):
        if value != last or lo > want[-1][3] + 1:
            want.append([value, 1 if value != last else want[-1][1] + 1, lo, hi])
        want[-1][3], last = max(want[-1][3], hi), value
    return str(tmp_path), sorted(map(tuple, want))


def test_islands_hold_where_each_begins_with_equal_spans(spark, sf, tmp_path):
    folder, want = tied(spark, sf, tmp_path)
    assert sorted(map(tuple, registry.QUERIES["coalesce_spans"](spark, folder).collect())) == want


def test_covered_days_hold_where_islands_begin_with_equal_spans(spark, sf, tmp_path):
    folder, islands = tied(spark, sf, tmp_path)
    want = Counter()
    for value, _, lo, hi in islands:
        want[value] += hi - lo + 1
    assert {r.value: r.days for r in registry.QUERIES["coverage_length"](spark, folder).collect()} == want
