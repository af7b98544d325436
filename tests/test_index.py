import random
from functools import reduce

import pytest
from pyspark.sql import functions as F

from isospark.functions import trees
from isospark.operators import compact_index, measures, spanspace, stab, steps, stripe, two_list_tree
from isospark.plans.workloads import kept

IV = "mc_id long, vmin long, vmax long"
#: Six intervals worked out by hand: nodes, layout and lookup at 5.
HAND = [(1, 1, 7), (2, 3, 6), (3, 2, 4), (4, 5, 7), (5, 6, 7), (6, 1, 2)]


def frame(spark, rows, kind="long"):
    return spark.createDataFrame(rows, IV.replace("vmin long, vmax long", f"vmin {kind}, vmax {kind}"))


def ids(df):
    got = [r.mc_id for r in df.select("mc_id").collect()]
    assert len(got) == len(set(got))
    return set(got)


def brute(rows, lam):
    return {i for i, lo, hi in rows if lo <= lam <= hi}


def test_hand_example(spark):
    ix = compact_index.build_compact_index(frame(spark, HAND))
    placed = {r.mc_id: (r.level, r.node, r.pos) for r in ix.placed.collect()}
    assert placed == {1: (2, 4, 0), 2: (2, 4, 1), 3: (2, 4, 2), 6: (1, 2, 3), 4: (1, 6, 4), 5: (1, 6, 5)}
    assert stab.path_of(ix, 5) == [(2, 4, "right"), (1, 6, "left"), (0, 5, "here")]
    runs = {(r.case_no, r.start_pos, r.n_mc) for r in stab.plan_runs(ix, 5).collect()}
    assert runs == {(1, 0, 2), (2, 4, 2)}
    read = sorted((r.start_pos, r.n_mc) for r in measures.read_runs(ix, 5).collect())
    assert read == [(0, 2), (4, 2)]  # one active in the second brick and the record that ends the read
    assert ids(stab.active_metacells(ix, 5)) == {1, 2, 4}
    assert ix.bricks.count() == 5 and compact_index.index_bytes(5, 1) == 30
    assert two_list_tree.two_list_bytes(6, 1) == 72
    tree = two_list_tree.build_two_list_tree(ix)
    assert tree.left.count() == tree.right.count() == 6


@pytest.mark.parametrize("variant", ["static", "centred", "median", "multiset", "truncated"])
def test_variants_equal_brute_force(spark, variant):
    rnd = random.Random(1)
    rows = [(i, *sorted((rnd.randint(-40, 40), rnd.randint(-40, 40)))) for i in range(300)]
    rows += [(900 + i, 7, 7) for i in range(3)] + [(950, -40, 40)]
    how = {"static": {}, "centred": {"centre": True}, "median": {"variant": "median"}, "multiset": {"variant": "median", "median_of": "multiset"}, "truncated": {"variant": "truncated", "tree_height": 3}}[variant]
    ix = compact_index.build_compact_index(frame(spark, rows), **how)
    placed = ix.placed.cache()
    ix.placed = placed
    assert placed.count() == len(rows) and {r.pos for r in placed.select("pos").collect()} == set(range(len(rows)))
    for lam in (-41, -40, -39.5, -20, 0, 6.5, 7, 33, 40, 41):
        assert ids(stab.active_metacells(ix, lam)) == brute(rows, lam)
        runs = [(r.start_pos, r.n_mc) for r in stab.plan_runs(ix, lam).collect()]
        covered = {p for s, n in runs for p in range(s, s + n)}
        assert sum(n for _, n in runs) == len(covered)
        hit = placed.where((F.col("vmin") <= lam) & (F.col("vmax") >= lam)).select("pos").collect()
        assert {r.pos for r in hit} <= covered
    placed.unpersist()


def test_invariants_of_the_layout(spark, sf):
    for name in ("order_qty", "order_date", "vec_block"):
        ix = compact_index.build_compact_index(kept(spark, sf, name))
        assert ix.placed.where("node < lo or node > hi").isEmpty()
        rows = ix.placed.orderBy("pos").select("level", "node", "vmax", "vmin", "mc_id").collect()
        assert rows == sorted(rows, key=lambda r: (-r.level, r.node, -r.vmax, r.vmin, r.mc_id))
        n = ix.n
        for r in compact_index.size_report(ix).collect():
            assert r.bricks <= compact_index.level_bound(n)
        assert ix.placed.agg(F.max("level")).first()[0] < compact_index.height_bound(n)
        assert 2 * ix.placed.count() >= 2 * ix.bricks.count()
        med = compact_index.build_compact_index(kept(spark, sf, name), variant="median")
        for r in compact_index.size_report(med).collect():
            assert r.bricks <= compact_index.level_bound(n, r.nodes, adaptive=True)


def test_two_lists_equal_brute_force(spark):
    rnd = random.Random(2)
    rows = [(i, *sorted((rnd.randint(0, 30), rnd.randint(0, 30)))) for i in range(120)]
    tree = two_list_tree.build_two_list_tree(compact_index.build_compact_index(frame(spark, rows)))
    for lam in (-1, 0, 11, 11.5, 30, 31):
        assert ids(two_list_tree.stab_two_list(tree, lam)) == brute(rows, lam)


def test_edges(spark):
    empty = compact_index.build_compact_index(frame(spark, []))
    assert stab.active_metacells(empty, 3).count() == 0 and empty.bricks.count() == 0
    assert compact_index.build_compact_index(frame(spark, []), variant="median").placed.count() == 0
    one = compact_index.build_compact_index(frame(spark, [(1, 5, 9)]))
    assert [stab.active_metacells(one, v).count() for v in (4, 5, 7, 9, 10)] == [0, 1, 1, 1, 0]
    assert stab.active_metacells(one, 5, strict=True).count() == 0
    same = compact_index.build_compact_index(frame(spark, [(i, -3, -1) for i in range(20)]))
    assert same.bricks.count() == 1 and stab.active_metacells(same, -2).count() == 20
    floats = compact_index.build_compact_index(frame(spark, [(1, -0.5, 0.25), (2, 0.25, 3.5)], "double"))
    assert ids(stab.active_metacells(floats, 0.25)) == {1, 2}


def test_fetch_reaches_the_scan(spark, sf, tmp_path):
    from isospark.sources import store

    ix = compact_index.build_compact_index(kept(spark, sf, "order_qty"))
    store.write_store(ix.placed, str(tmp_path / "s"))
    store.write_index(ix, str(tmp_path / "i"))
    back = store.read_index(spark, str(tmp_path / "i"), store.read_store(spark, str(tmp_path / "s")))
    hit = stab.active_metacells(back, 2)
    plan = hit._jdf.queryExecution().toString()
    assert "PushedFilters: [" in plan and "GreaterThanOrEqual(pos" in plan and "Exchange" not in plan
    assert ids(hit) == ids(spanspace.active(kept(spark, sf, "order_qty"), 2))
    narrow = hit.select("mc_id")._jdf.queryExecution().executedPlan().toString()
    assert "ReadSchema" in narrow and "lo:" not in narrow


def test_built_index_stores_positions(spark, sf):
    """Ranges of pos reach the scan of an index as it was built, and no window holds a node, a step or a disk."""
    iv = kept(spark, sf, "order_qty")
    ix = compact_index.build_compact_index(iv)
    plan = stab.active_metacells(ix, 2)._jdf.queryExecution().toString()
    assert "GreaterThanOrEqual(pos" in plan.split("PushedFilters: [")[1] and "Exchange" not in plan
    tree = two_list_tree.build_two_list_tree(ix)
    by_step = steps.build_step_indexes(kept(spark, sf, "event_user_day"))
    for df in (tree.left, tree.right, by_step.endpoints, by_step.placed, by_step.bricks):
        assert "Window" not in df._jdf.queryExecution().executedPlan().toString()


def test_no_single_partition_exchange(spark, sf):
    """Neither index nor striping sends all rows to one task."""
    iv = kept(spark, sf, "order_price")
    ix = compact_index.build_compact_index(iv)
    for df in (ix.placed, ix.bricks, ix.endpoints, stripe.stripe(iv, 16)):
        assert "SinglePartition" not in df._jdf.queryExecution().executedPlan().toString()


def test_curve_and_regime(spark):
    rnd = random.Random(3)
    rows = [(i, *sorted((rnd.randint(0, 9), rnd.randint(0, 9)))) for i in range(60)]
    iv = frame(spark, rows)
    assert {r.lam: r.active for r in spanspace.active_curve(iv).collect()} == {v: len(brute(rows, v)) for v in {x for r in rows for x in r[1:]}}
    r = spanspace.regime(iv).first()
    assert (r.n_metacells, r.n_intervals, r.n_endpoints, r.n_vmax) == (60, len({x[1:] for x in rows}), len({v for x in rows for v in x[1:]}), len({x[2] for x in rows}))
    a = spanspace.regime(iv, approximate=True).first()
    assert abs(a.n_intervals - r.n_intervals) <= 0.15 * r.n_intervals + 1


def test_overlapping_pairs(spark):
    rnd = random.Random(4)
    rows = [(i, *sorted((rnd.randint(0, 99), rnd.randint(0, 99)))) for i in range(40)]
    want = {(a, b) for a, x, y in rows for b, u, v in rows if x <= v and u <= y}
    got = [(r.a, r.b) for r in spanspace.overlapping_pairs(frame(spark, rows), frame(spark, rows), 10).collect()]
    assert set(got) == want and len(got) == len(want)


@pytest.mark.parametrize("n, p", [(32, 3), (1, 4), (5, 16), (257, 16), (1000, 7)])
def test_striping_bound_holds_for_every_isovalue(spark, n, p):
    rnd = random.Random(n)
    rows = [(i, *sorted((rnd.randint(0, 60), rnd.randint(0, 60)))) for i in range(n)]
    d = stripe.stripe(frame(spark, rows), p).collect()
    assert sorted(r.pos for r in d) == list(range(n))
    load = [sum(r.disk == k for r in d) for k in range(p)]
    assert max(load) - min(load) <= 1
    bound = stripe.balance_bound_exact(n, p)
    for lam in range(61):
        per = [sum(r.disk == k and r.vmin <= lam <= r.vmax for r in d) for k in range(p)]
        assert max(per) - min(per) <= bound
    if (n, p) == (32, 3):
        assert stripe.set_size(32, 3)[0] == 3


def test_balance_on_all_endpoints(spark, sf):
    for name in ("order_qty", "order_date"):
        iv = kept(spark, sf, name)
        striped = stripe.stripe(iv, 16)
        n = striped.count()
        lams = spanspace.endpoint_values(iv).withColumnRenamed("v", "lam")
        worst = stripe.balance(striped, lams, 16).agg(F.max("max_diff")).first()[0]
        assert worst <= stripe.balance_bound_exact(n, 16)
        worst_id = stripe.balance(stripe.stripe(iv, 16, "id"), lams, 16).agg(F.max("max_diff")).first()[0]
        assert worst < worst_id


def test_bounds_of_the_published_setups():
    bounds = {(5_629_653, 16): 1186, (6_134_838, 16): 1238, (5_799_589, 16): 1204, (24_651_099, 16): 2482}
    for (n, p), b in bounds.items():
        assert int(stripe.balance_bound(n, p)) == b


def test_byte_model_of_the_published_sizes():
    for n, s, kb in ((18_970, 1, 222.3), (756_982, 2, 11.6 * 1024), (817_642, 2, 12.5 * 1024), (24_507_104, 4, 560.9 * 1024), (24_444_597, 4, 559.5 * 1024)):
        assert two_list_tree.two_list_bytes(n, s) / 1024 == pytest.approx(kb, rel=0.006)
    assert compact_index.index_bytes(3238, 2) / 1024 == pytest.approx(25.3, rel=0.005)


def test_global_position_is_a_total_order(spark):
    from isospark.shared import global_position

    d = spark.range(5000).select((F.col("id") * 7919 % 5003).alias("v"))
    rows = global_position(d, [F.desc("v")]).collect()
    assert [r.v for r in sorted(rows, key=lambda r: r.pos)] == sorted((r.v for r in rows), reverse=True)
    assert global_position(d.where("v < 0"), [F.col("v")]).count() == 0


def test_steps_and_local_indexes(spark, sf):
    iv = kept(spark, sf, "event_user_day")
    ix = steps.build_step_indexes(iv)
    for step in (0, 7):
        want = ids(iv.where(F.col("step") == step).where("vmin <= 3481 and vmax >= 3481"))
        assert ids(steps.active_at(ix, step, 3481)) == want
    striped = stripe.stripe(kept(spark, sf, "order_qty"), 4)
    want = ids(spanspace.active(striped, 8))
    for scope in ("local", "global"):
        local = steps.build_local_indexes(striped, scope)
        got = [ids(stab.active_metacells(steps.at_group(local, disk=k), 8)) for k in range(4)] if scope == "local" else [ids(spanspace.active(local.placed, 8))]
        assert reduce(set.union, got) == want and sum(map(len, got)) == len(want)
    sw = {r.step: r.active for r in steps.sweep(iv, [1, 2, 3], 3481).collect()}
    assert sw == {s: len(ids(iv.where(F.col("step") == s).where("vmin <= 3481 and vmax >= 3481"))) for s in (1, 2, 3)}


def test_paths():
    for n in (1, 2, 5, 12, 31):
        for q in range(1, n + 1):
            nodes = [x for x in trees.path(q, trees.height(n)) if x[1] <= n]
            low, high = 0, n + 1
            for _, node, side in nodes:
                assert low < node < high
                low, high = (node, high) if side == "right" else (low, node)
            assert low == q and high == q + 1


def test_costs(spark):
    model = measures.IoModel(100, 30)
    assert model.scan_blocks(10) == 3
    runs = spark.createDataFrame([(0, 2), (3, 1), (9, 1)], "start_pos long, n_mc long")
    assert measures.io_blocks(runs, model).first()[0] == 3  # records 0-1 in block 0, 3 in 0-1, 9 in 2
    r = measures.rates(2.0, 8_000_000, 1000, 734_000, serial_seconds=16.0, p=16)
    assert r == {"mtri_s": 4.0, "mb_s": 0.367, "tri_per_metacell": 8000.0, "speedup": 8.0, "efficiency": 0.5}
    t = measures.PhaseTimer()
    with t.phase("retrieval"):
        t.close(spark.range(3))
    assert t.total() > 0
