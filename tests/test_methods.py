import math

import numpy as np
import pytest
from pyspark.sql import functions as F

from equicenter.functions import bounds as B
from equicenter.functions.metrics import block
from equicenter.operators import ladder, spread
from equicenter.operators import traversal as TR
from equicenter.plans import baselines, result, scratch, two_pass, two_round, weighted
from equicenter.sources import tables as T
from equicenter.streaming import live


def frame(spark, x, groups):
    return spark.createDataFrame([(i, [float(v) for v in row], g, i) for i, (row, g) in enumerate(zip(x, groups))], "id long, vec array<double>, group string, seq long")


def random_points(seed, n, ng=2):
    rng = np.random.default_rng(seed)
    return np.round(rng.random((n, 2)) * 100), [f"g{i}" for i in rng.integers(0, ng, n)]


def plain_traversal(x, k):
    picked, d = [0], block("euclidean", x, x[[0]])[:, 0]
    while len(picked) < k and d.max() > 0:
        picked.append(int(d.argmax()))
        d = np.minimum(d, block("euclidean", x, x[[picked[-1]]])[:, 0])
    return picked, d.max()


def test_traversals_agree(spark):
    x, g = random_points(1, 200)
    want, radius = plain_traversal(x, 12)
    t = TR.farthest_first_block(x, 12)
    assert t.picked.tolist() == want and t.radii[-1] == radius
    assert (t.distance == block("euclidean", x, x[want]).min(1)).all() and (t.nearest == block("euclidean", x, x[want]).argmin(1)).all()
    c = TR.farthest_first(frame(spark, x, g), 12, every=4)
    assert c.ids.tolist() == want and c.radius == radius


def test_anchors(spark, sf):
    c = TR.farthest_first(T.fx_billing(spark, sf), 10)
    assert [(int(i), round(r * r)) for i, r in zip(c.ids, c.radii)] == [
        (0, 613860539946), (102, 294075055861), (1, 265771321192), (104, 149196675033), (20, 92857673625),
        (128, 86964884900), (129, 73931838434), (101, 69889228634), (105, 48455077010), (65, 39302080825)]


def test_few_and_co_located_points(spark):
    t = TR.farthest_first_block(np.zeros((5, 2)), 3)
    assert t.picked.tolist() == [0] and t.radii.tolist() == [0.0]
    points = frame(spark, np.array([[0, 0], [0, 0], [0, 0], [5, 5]]), ["a", "b", "a", "b"])
    r = two_round.fair_two_round(points, 10, machines=3, delta=0.9)
    assert r.assignment.count() == 4 and result.objective(r.assignment) <= math.sqrt(50)
    one = two_round.fair_two_round(points, 1, machines=1)
    assert one.assignment.select("center_ix").distinct().count() == 1


@pytest.mark.parametrize("seed", [0, 1, 2])
def test_factors_on_instances_small_enough_to_solve(spark, seed):
    x, g = random_points(seed, 10)
    g[0], g[1], g[2], g[3] = "g0", "g1", "g0", "g1"
    points = frame(spark, x, g)
    b = B.from_counts(B.share_counts(points), 0.5)
    unfair, fair = baselines.brute_force(x, g, 2, b)
    assert unfair <= fair
    single = baselines.vanilla_single(points, 2)
    assert result.objective(single.assignment) <= 2 * unfair + 1e-9
    assert single.centers.radius / 2 <= unfair + 1e-9
    assert result.objective(baselines.vanilla_two_round(points, 2, machines=3).assignment) <= 4 * unfair + 1e-9
    r = two_round.fair_two_round(points, 2, b, machines=3)
    assert r.report["radius"] <= 7 * fair + 1e-9 and result.objective(r.assignment) <= 9 * fair + 1e-9
    given = two_round.fair_two_round(points, 2, b, machines=3, guess=fair)
    assert result.objective(given.assignment) <= 9 * fair + 1e-9
    tall = two_round.fair_two_round(points, 2, b, machines=4, max_lp_vars=6)
    assert tall.report["levels"] >= 2 and result.objective(tall.assignment) <= (6 * tall.report["levels"] + 3) * fair + 1e-9
    p = two_pass.fair_two_pass(points, 2, b, eps=0.5, search=False)
    assert result.objective(p.assignment) <= 7.5 * fair + 1e-9
    for out in (r, given, tall, p):
        assert out.assignment.count() == 10 and result.measure(out, b)["max_violation"] < 2


def test_a_guess_at_the_fair_optimum_always_passes(spark):
    x, g = random_points(4, 9)
    g[:4] = ["g0", "g1", "g0", "g1"]
    points = frame(spark, x, g)
    b = B.from_counts(B.share_counts(points), 0.5)
    _, fair = baselines.brute_force(x, g, 2, b)
    r = two_pass.fair_two_pass(points, 2, b, guesses=[fair], search=False)
    assert r.report["guess"] == fair and result.objective(r.assignment) <= 7 * fair + 1e-9


def sequential_pass(x, guess, k):
    centers, counts = [], []
    for i, row in enumerate(x):
        near = [j for j, c in enumerate(centers) if np.linalg.norm(x[c] - row) <= 2 * guess]
        if near:
            counts.append(near[0])
        else:
            centers.append(i)
            counts.append(len(centers) - 1)
            if len(centers) > k:
                return centers[:k], None
    return centers, counts


def test_parallel_pass_equals_sequential_pass(spark):
    x, g = random_points(5, 300)
    chunked = ladder.ordered_chunks(frame(spark, x, g), 7)
    guesses = [0.0, 4.0, 8.0, 15.0, 40.0, 200.0]
    states, rounds = ladder.threshold_pass(chunked, np.array(guesses), 25)
    for s in states:
        centers, counts = sequential_pass(x, s.guess, 25)
        assert s.alive == (counts is not None) and s.ids == centers
        if counts:
            got = {r["id"]: r["rep_ix"] for r in ladder.with_earliest(chunked, s).collect()}
            assert [got[i] for i in range(300)] == counts
    assert rounds <= 26


def test_lazy_ladder_equals_plain_passes():
    x, g = random_points(6, 120)
    lazy = ladder.LazyLadder(8, 1.5)
    for at in range(0, 120, 17):
        lazy.update(x[at : at + 17], g[at : at + 17])
    for e, (centers, counts) in lazy.open.items():
        want, reps = sequential_pass(x, lazy.guess(e), 8)
        assert reps is not None and [c.tolist() for c in centers] == [x[i].tolist() for i in want]
        assert sum(counts.values()) == 120
    alive = [e for e in range(-5, 15) if sequential_pass(x, lazy.guess(e), 8)[1] is not None and 2 * lazy.guess(e) < lazy.far]
    assert set(alive) <= set(lazy.open) and lazy.cells() > 0


def test_ladder_steps():
    g = ladder.guess_ladder(1, 100, 0.7)
    assert g[0] == 1 and g[-1] >= 100 and np.allclose(g[1:] / g[:-1], 1.1)
    assert np.allclose(ladder.guess_ladder(1, 2, 0.5, "step")[1], 1.5)
    with pytest.raises(ValueError):
        ladder.guess_ladder(0, 1, 1)
    assert ladder.guess_ladder(0, 0, 1).tolist() == [0.0] and ladder.aspect_ladder(2, 8, 1)[0] == 0


def test_ranks_and_quotas(spark):
    x, g = random_points(7, 500, 3)
    points = ladder.ordered_chunks(frame(spark, x, g), 9)
    plain = spread.local_rank(points, ["group"], "seq").select("id", "rank").collect()
    two = spread.distributed_rank(points, ["group"], "chunk", "seq").select("id", "rank").collect()
    assert sorted(plain) == sorted(two)


def test_sequential_budgets_equal_range_join(spark):
    x, g = random_points(8, 200, 2)
    points = ladder.ordered_chunks(frame(spark, x, g), 5)
    n = {r["group"]: r["count"] for r in points.groupBy("group").count().collect()}
    budget = {(gr, c): a for gr, total in n.items() for c, a in enumerate((total // 3, total // 4, total - total // 3 - total // 4))}
    quota = spark.createDataFrame([(gr, c, a) for (gr, c), a in budget.items()], "group string, center_ix int, amount long")
    got = {r["id"]: r["center_ix"] for r in spread.hand_out(spread.distributed_rank(points, ["group"], "chunk", "seq"), spread.quota_ranges(quota, ["group"]), ["group"]).collect()}
    for i, gr in enumerate(g):
        c = next(c for c in range(3) if budget[gr, c] > 0)
        budget[gr, c] -= 1
        assert got[i] == c


def test_prior_method_equals_single_machine_program(spark):
    x, g = random_points(9, 150)
    points = frame(spark, x, g)
    b = B.from_counts(B.share_counts(points), 0.1)
    one, two = baselines.fair_single(points, 5, b), baselines.fair_signature_lp(points, 5, b)
    assert one.report["radius"] <= two.report["radius"] <= one.report["radius"] * 1.01
    for r in (one, two, baselines.fair_net_coreset(points, 5, b)):
        m = result.measure(r, b)
        assert m["points"] == 150 and m["unassigned"] == 0 and m["max_violation"] < 2
    with pytest.raises(baselines.DidNotFinish):
        baselines.fair_single(points, 5, b, max_vars=100)


def test_single_program_of_more_pairs_than_one_machine_holds(spark):
    x, g = random_points(9, 150)
    points = frame(spark, x, g)
    b = B.from_counts(B.share_counts(points), 0.1)
    one, merged = baselines.fair_single(points, 5, b), baselines.fair_single(points, 5, b, max_vars=400)
    assert merged.report["radius"] == one.report["radius"] and merged.report["quota_total"] == 150
    m = result.measure(merged, b)
    assert m["points"] == 150 and m["max_violation"] < 2 and m["objective"] <= one.report["radius"] and merged.assignment.select("id").distinct().count() == 150


def test_policies_roundings_overlap(spark):
    x, g = random_points(10, 120)
    points = frame(spark, x, g)
    b = B.from_counts(B.share_counts(points), 0.2)
    for options in ({"policy": "nearest"}, {"rounding": "iterative"}, {"machines": 1}, {"machines": 200}, {"machines": None}, {"local_centers": 16}, {"local_centers": 9, "max_lp_vars": 60}):
        m = result.measure(two_round.fair_two_round(points, 4, b, **options), b)
        assert m["points"] == 120 and m["max_violation"] < 7
    both = points.withColumn("group", F.concat_ws("+", "group", F.when(F.col("id") % 3 == 0, "x").otherwise("y")))
    b2 = B.from_counts(B.share_counts(both), 0.3)
    m = result.measure(two_round.fair_two_round(both, 3, b2, machines=3), b2)
    assert m["points"] == 120 and m["max_violation"] <= 11


def test_ranks_of_the_sidecar_equal_windows(spark):
    x, g = random_points(13, 300, 3)
    side = scratch.keep(TR.partition_centers(TR.with_machine(frame(spark, x, g), 4), 5), "side")
    for column, order in (("rank", ["id"]), ("near_rank", ["rep_dist", "id"])):
        window = spread.local_rank(side.select("part", "rep_ix", "group", "id", "rep_dist"), ["part", "rep_ix", "group"], *order)
        assert sorted(side.select("id", column).collect()) == sorted(window.select("id", "rank").collect())
    split = TR.split_centers(frame(spark, x, g).repartition(3), 5)
    plan = split._jdf.queryExecution().executedPlan().toString()
    assert split.count() == 300 and plan.count("Exchange") == 1  # the repartition of the test


def test_bounds_and_errors(spark):
    x, g = random_points(11, 40)
    points = frame(spark, x, g)
    counts = B.share_counts(points)
    with pytest.raises(B.Infeasible):
        two_round.fair_two_round(points, 3, B.Bounds(("g0", "g1"), np.array([0.99, 0.0]), np.array([1.0, 1.0])))
    with pytest.raises(B.Infeasible):
        B.check_global(B.Bounds(("g0",), np.array([0.0]), np.array([1.0])), counts)
    exact = B.from_counts(counts, 0.0)
    m = result.measure(two_round.fair_two_round(points, 3, exact), exact)
    assert m["max_violation"] < 2
    assert B.from_counts(counts, 0.1, "free").upper.tolist() == [1, 1]
    bad = spark.createDataFrame([(1, [1.0, None], "a"), (1, [float("nan"), 2.0], None)], "id long, vec array<double>, group string")
    with pytest.raises(ValueError):
        two_round.validate(bad, 2)
    with pytest.raises(ValueError):
        block("cosine", x, x)
    assert two_round.validate(points, 3) == (len(x), x.shape[1])


def test_unfair_clusters_are_skewed_and_fair_ones_are_not(spark, sf):
    points = T.skewed(T.fx_billing(spark, sf))
    b = B.from_counts(B.share_counts(points), 0.1)
    unfair = result.measure(baselines.vanilla_two_round(points, 5), b)
    fair = result.measure(two_round.fair_two_round(points, 5, b), b, unfair["objective"])
    assert unfair["max_violation"] > 3 > 2 > fair["max_violation"] and 0.5 < fair["normalised"] < 7


def test_graph_metric_with_adversarial_order(spark):
    """Points on a path of co-located pairs of both groups; local picks far from each other. The factor stays within 9."""
    places = [0, 1, 2, 9, 10, 11, 20]
    d = np.abs(np.subtract.outer(places, places)).astype(float)
    rows = [(i, [float(i // 2)] + d[i // 2].tolist(), "ab"[i % 2]) for i in range(2 * len(places))]
    points = spark.createDataFrame(rows, "id long, vec array<double>, group string")
    b = B.Bounds(("a", "b"), np.array([1 / 3, 1 / 3]), np.array([2 / 3, 2 / 3]))
    for machines in (1, 2, 5):
        r = two_round.fair_two_round(points, 3, b, machines=machines, metric="matrix")
        assert result.objective(r.assignment) <= 9 * 1.0 * 2 and result.measure(r, b)["max_violation"] < 2


def test_plans(spark, sf):
    """Vectors are out of the plan once local centers are known; bounds and ranges are broadcast, counts are partial."""
    side = TR.partition_centers(TR.with_machine(T.fx_billing(spark, sf), 4), 5)
    from equicenter.operators.summary import summarize

    plan = summarize(scratch.keep(side, "side"))._jdf.queryExecution().executedPlan().toString()
    assert "partial_count" in plan
    pruned = scratch.keep(side, "side").groupBy("part", "rep_ix", "group").count()._jdf.queryExecution().executedPlan().toString()
    assert "vec" not in pruned


def test_result_is_saved(spark, tmp_path):
    x, g = random_points(12, 40)
    r = two_round.fair_two_round(frame(spark, x, g), 3, delta=0.3)
    r.save(str(tmp_path / "out"))
    assert spark.read.parquet(str(tmp_path / "out/assignment")).count() == 40


def test_synthetic_clouds(spark):
    """Skewed clouds: unfair clusters break the bounds, the two-round method keeps them, on the input's own splits."""
    from equicenter.sources import clouds

    clouds.register(spark)
    points = spark.read.format("skewed_cloud").option("rows", 3000).option("clusters", 6).option("skew", 0.95).load()
    assert sorted(points.select("id").collect()) == sorted(points.select("id").collect()) and points.count() == 3000
    b = B.from_counts(B.share_counts(points), 0.2)
    fair = result.measure(two_round.fair_two_round(points, 6, b, machines=None), b)
    unfair = result.measure(baselines.vanilla_two_round(points, 6), b)
    assert fair["max_violation"] < 2 < 50 < unfair["max_violation"] and fair["points"] == 3000


FACADES = {
    "two_round": lambda p, k, b: two_round.fair_two_round(p, k, b),
    "two_pass": lambda p, k, b: two_pass.fair_two_pass(p.withColumn("seq", F.col("id")), k, b),
    "vanilla_single": lambda p, k, b: baselines.vanilla_single(p, k),
    "vanilla_two_round": lambda p, k, b: baselines.vanilla_two_round(p, k),
    "single": lambda p, k, b: baselines.fair_single(p, k, b),
    "signature": lambda p, k, b: baselines.fair_signature_lp(p, k, b),
    "coreset": lambda p, k, b: baselines.fair_net_coreset(p, k, b),
}


@pytest.mark.parametrize("method", FACADES)
def test_input_contract(spark, method):
    run, schema = FACADES[method], "id long, vec array<double>, group string"
    b = B.Bounds(("a", "b"), np.array([0.2, 0.2]), np.array([0.8, 0.8]))
    empty = run(spark.createDataFrame([], schema), 2, b)
    assert empty.assignment.count() == 0 and empty.assignment.columns == ["id", "group", "center_ix", "distance"] and len(empty.centers.ids) == 0
    good = [(1, [0.0, 1.0], "a"), (2, [1.0, 0.0], "b"), (3, [5.0, 5.0], "a"), (4, [5.0, 6.0], "b")]
    for bad in ((5, [1.0, 2.0], None), (5, [float("nan"), 1.0], "a"), (5, [None, 1.0], "a"), (5, [1.0], "a"), (4, [2.0, 2.0], "a"), (None, [1.0, 1.0], "a"), (5, None, "b")):
        with pytest.raises(ValueError):
            run(spark.createDataFrame([*good, bad], schema), 2, b)
    with pytest.raises(ValueError):
        run(spark.createDataFrame(good, schema), 0, b)
    many = run(spark.createDataFrame(good, schema), 9, b)  # more centers than points
    assert many.assignment.count() == 4 and len(many.centers.ids) <= 9


def test_ladder_of_few_places_and_of_a_prefix_of_one_place(spark):
    rows = [(i, [0.0], "a" if i % 2 else "b", i) for i in range(20)]
    schema = "id long, vec array<double>, group string, seq long"
    b = B.Bounds(("a", "b"), np.array([0.1, 0.1]), np.array([0.9, 0.9]))
    assert two_pass.data_ladder(spark.createDataFrame(rows, schema), 2, 0.5, "euclidean").tolist() == [0.0]
    far = rows + [(20, [1e-9], "a", 20), (21, [1e9], "b", 21)]
    g = two_pass.data_ladder(spark.createDataFrame(far, schema), 2, 0.5, "euclidean", prefix=5)
    assert g[0] <= 0.5e-9 * 1.01 and g[-1] >= 1e9
    r = two_pass.fair_two_pass(spark.createDataFrame(rows, schema), 2, b)
    assert result.objective(r.assignment) == 0


def test_no_shuffle_of_points_in_a_threshold_round(spark):
    x, g = random_points(5, 300)
    chunked = ladder.ordered_chunks(frame(spark, x, g), 7)
    plans = []
    real = type(chunked).collect
    try:
        type(chunked).collect = lambda self: plans.append(self._jdf.queryExecution().executedPlan().toString()) or real(self)
        ladder.threshold_pass(chunked, np.array([8.0, 15.0]), 25)
    finally:
        type(chunked).collect = real
    assert plans and all(p.count("Exchange") == 1 and p.index("Exchange") < p.index("MapInArrow") for p in plans)  # only the found centers are sorted


def test_weighted_assignment_on_frames(spark):
    rng = np.random.default_rng(4)
    points = spark.createDataFrame([(i, [float(v) for v in rng.integers(0, 50, 2)], "ab"[i % 2], int(rng.integers(1, 30))) for i in range(40)], "id long, vec array<double>, group string, weight long")
    centers = spark.createDataFrame([(7, [10.0, 10.0]), (9, [40.0, 40.0])], "center_ix int, center_vec array<double>")
    b = B.Bounds(("a", "b"), np.array([0.3, 0.3]), np.array([0.7, 0.7]))
    totals = {}
    for kind in ("none", "total_distance"):
        quota, found = weighted.weighted_fair_assign(points, centers, b, secondary=kind)
        got = {r["id"]: r["n"] for r in quota.groupBy("id").agg(F.sum("amount").alias("n")).collect()}
        assert got == {r["id"]: r["weight"] for r in points.collect()}
        profile = weighted.assignment_profile(quota).collect()
        assert {r["center_ix"] for r in profile} <= {7, 9} and max(r["used_radius"] for r in profile) <= found.radius
        assert all(max(0.3 * r["total"] - r["amount"], r["amount"] - 0.7 * r["total"]) < 2 for r in profile)
        totals[kind] = quota.agg(F.sum(F.col("amount") * F.col("distance"))).first()[0]
    assert totals["total_distance"] <= totals["none"] * 1.001
    with pytest.raises(weighted.TooLarge):
        weighted.weighted_fair_assign(points, centers, b, max_lp_vars=10)
    assert weighted.weighted_fair_assign(points.limit(0), centers, b)[0].count() == 0


@pytest.mark.parametrize("kind", ["none", "total_distance"])
def test_weighted_assignment_over_classes_equals_the_one_over_points(spark, kind):
    """More pairs than one program may have: the same radius, every weight handed out, bounds held."""
    rng = np.random.default_rng(6)
    points = spark.createDataFrame([(i, [float(v) for v in rng.integers(0, 50, 2)], "ab"[i % 2], int(rng.integers(1, 30))) for i in range(60)], "id long, vec array<double>, group string, weight long").repartition(3)
    centers = spark.createDataFrame([(7, [10.0, 10.0]), (9, [40.0, 40.0]), (8, [25.0, 30.0])], "center_ix int, center_vec array<double>")
    b = B.Bounds(("a", "b"), np.array([0.4, 0.4]), np.array([0.6, 0.6]))
    plain, one = weighted.weighted_fair_assign(points, centers, b, secondary=kind)
    quota, found = weighted.weighted_fair_assign(points, centers, b, secondary=kind, max_lp_vars=150)
    assert found.radius == one.radius
    assert {r["id"]: r["n"] for r in quota.groupBy("id").agg(F.sum("amount").alias("n")).collect()} == {r["id"]: r["weight"] for r in points.collect()}
    assert all(max(0.4 * r["total"] - r["amount"], r["amount"] - 0.6 * r["total"]) < 2 and r["used_radius"] <= found.radius for r in weighted.assignment_profile(quota).collect())
    at, to = {r["id"]: r["vec"] for r in points.collect()}, {r["center_ix"]: r["center_vec"] for r in centers.collect()}
    assert all(r["distance"] == pytest.approx(math.dist(at[r["id"]], to[r["center_ix"]])) for r in quota.collect())
    cost = lambda q: q.agg(F.sum(F.col("amount") * F.col("distance"))).first()[0]
    if kind == "total_distance":
        assert cost(quota) <= cost(plain) + found.radius / 2 * quota.agg(F.sum("amount")).first()[0]


def test_machine_sizing():
    assert two_round.machines_for(10, 2, 5, 2) == 1
    assert two_round.machines_for(15_000, 3, 10, 2) == 27
    big = two_round.machines_for(2 * 10**11, 64, 100, 3)
    assert big * (256 << 20) >= 2 * 10**11 * (4 * 8 * 64 + 128)


def test_live_pass_goes_on_after_a_restart(spark, tmp_path):
    x, g = random_points(8, 90)
    p = frame(spark, x, g)
    guesses, path, source = [8.0, 15.0, 40.0], f"file://{tmp_path}/live", f"{tmp_path}/in"
    stream = lambda: spark.readStream.schema(p.schema).option("maxFilesPerTrigger", 1).parquet(source)
    p.where("seq < 30").coalesce(1).write.mode("append").parquet(source)
    p.where("seq >= 30 AND seq < 60").coalesce(1).write.mode("append").parquet(source)
    live.run_live(stream(), guesses, 12, path=path)
    p.where("seq >= 60").coalesce(1).write.mode("append").parquet(source)
    again = live.run_live(stream(), guesses, 12, path=path)  # a new object over the same folder
    states, counts = again.result()
    assert len(again._batches()) == 4 and again.points().count() == 90
    for i, s in enumerate(states):
        want, reps = sequential_pass(x, s.guess, 12)
        assert s.alive == (reps is not None)
        if s.alive:
            assert s.ids == want and sum(c["weight"] for c in counts[i]) == 90
    again(p.where("seq >= 60"), 2)  # a batch that is run again replaces itself
    assert [s.ids for s in again.result()[0]] == [s.ids for s in states] and again.points().count() == 90
