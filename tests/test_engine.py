"""Hand fixtures, brute force on random networks, and invariants of the methods."""

import heapq
import random

import pytest
from pyspark.sql import functions as F

from catchment.operators import baselines, bounds, delta, greedy, hardness, index, model, nearest, prune
from catchment.operators.model import Network
from catchment.operators.relax import settle
from catchment.plans.scratch import Scratch

#: Roads as (u, v, w); facilities are the ids of 100 and above.
A = [(1, 100, 5), (1, 2, 3), (2, 3, 4), (3, 200, 2), (2, 4, 6), (4, 5, 2), (5, 300, 3), (6, 100, 7), (6, 7, 5), (7, 200, 4), (7, 8, 9), (8, 300, 8)]
B2 = [(1, 100, 6), (1, 2, 6), (2, 200, 5), (2, 3, 1)]
C = [(1, 100, 4), (1, 200, 4), (1, 2, 3), (100, 200, 6)]


def network(spark, roads, facility=lambda v: v >= 100, demand=lambda v: 1):
    scratch = Scratch(spark, "test")
    ids = sorted({x for r in roads for x in r[:2]})
    sites = spark.createDataFrame([(v, facility(v), demand(v)) for v in ids], "vid long, is_facility boolean, demand long")
    rows = [(i + 1, min(u, v), max(u, v), w, 0, True) for i, (u, v, w) in enumerate(roads)]
    return Network(sites, spark.createDataFrame(rows, "eid long, u long, v long, w long, w_to long, modifiable boolean"), scratch).settled()


def sweep(roads, facility=lambda v: v >= 100, zero=()):
    """Labels by a heap, the brute-force version; ``zero``: positions of roads at weight zero."""
    near = {}
    for i, (u, v, w) in enumerate(roads):
        w = 0 if i in zero else w
        near.setdefault(u, []).append((v, w))
        near.setdefault(v, []).append((u, w))
    heap, done = [(0, v, v) for v in near if facility(v)], {}
    heapq.heapify(heap)
    while heap:
        d, owner, v = heapq.heappop(heap)
        if v in done:
            continue
        done[v] = (d, owner)
        for x, w in near[v]:
            if x not in done and not facility(x):
                heapq.heappush(heap, (d + w, owner, x))
    return done


def size(labels, target, facility=lambda v: v >= 100):
    return sum(owner == target and not facility(v) for v, (_, owner) in labels.items())


def as_dict(labels):
    return {r.vid: (r.d, r.owner) for r in labels.collect()}


def test_two_borders(spark):
    g = network(spark, A)
    labels = g.scratch.table(nearest.all_sources(g))
    assert {v: x for v, x in as_dict(labels).items() if v < 100} == {1: (5, 100), 2: (6, 200), 3: (2, 200), 4: (5, 300), 5: (3, 300), 6: (7, 100), 7: (4, 200), 8: (8, 300)}
    assert {r.owner: r["size"] for r in nearest.utilisation(labels, g.sites).collect()} == {100: 2, 200: 3, 300: 3}
    far = nearest.distances_from(g, 100)
    assert {r.vid: r.d for r in far.collect() if r.vid < 100} == {1: 5, 2: 8, 3: 12, 4: 14, 5: 16, 6: 7, 7: 12, 8: 21}
    found = g.scratch.table(bounds.edge_distance(greedy.candidates_of(g), far))
    bound = {r.eid: (r.edist, r.ub) for r in bounds.upper_bounds(g, labels, 100, 2, found.select("eid", "edist")).collect()}
    assert bound == {1: (0, 8), 2: (5, 5), 3: (8, 3), 4: (12, 2), 5: (8, 3), 6: (14, 2), 7: (16, 2), 8: (0, 8), 9: (7, 3), 10: (12, 2), 11: (12, 2), 12: (19, 2)}
    sizes = {r.eid: 2 + r.gain for r in delta.gains(delta.evaluate(g, labels, greedy.candidates_of(g)), 100).collect()}
    assert {e: sizes.get(e, 2) for e in range(1, 13)} == dict(zip(range(1, 13), [3, 3, 2, 2, 2, 2, 2, 2, 1, 1, 2, 2], strict=True))
    assert {r.eid for r in prune.ownership(found, labels, 100).collect()} == {1, 2, 8, 9}
    assert {r.eid for r in prune.donor(found, labels, 100).collect()} == {1, 2, 8}
    assert 2 not in {r.eid for r in prune.dominance(found).collect()}
    assert {r.eid for r in hardness.shrinking_edges(g, labels, 100).collect()} == {9, 10}
    assert [(r.b, r["size"]) for r in baselines.enumerate_best(g, labels, 100, 3).orderBy("b").collect()] == [(1, 3), (2, 4), (3, 5)]
    run = greedy.solve(g, 100, 1, batch=1, growth=1, **greedy.VARIANTS["distance"])
    assert {v: n for _, _, v, n in run.counts} == {"evaluated": 3, "bounded": 9}


@pytest.mark.parametrize("variant", list(greedy.VARIANTS))
def test_variants_choose_alike(spark, variant):
    run = greedy.solve(network(spark, A), 100, 3, on_stall="stop", **greedy.VARIANTS[variant])
    assert (run.eids, [r[-2] for r in run.rows]) == ([1, 5, 2], [3, 4, 5])
    assert as_dict(run.after) == sweep(A, zero={0, 4, 1})


def test_stall_rule(spark):
    g = network(spark, B2)
    assert greedy.solve(g, 100, 2, on_stall="stop", inspect="all", rules=()).eids == []
    run = greedy.solve(g, 100, 2, inspect="all", rules=())
    assert (run.eids, run.rows[-1][-2]) == ([1, 2], 3)
    labels = nearest.all_sources(g)
    assert baselines.enumerate_best(g, labels, 100, 2).where("b = 2").first()["size"] == 3
    pairs = hardness.super_additive_pairs(g, labels, 100, hardness.adjacent(g))
    assert (1, 2) in {(r.a, r.b) for r in pairs.collect()}


def test_ties_and_pinned_facilities(spark):
    g = network(spark, C)
    labels = nearest.all_sources(g)
    assert as_dict(labels) == {1: (4, 100), 2: (7, 100), 100: (0, 100), 200: (0, 200)}
    assert as_dict(nearest.all_sources(g, ties="target_first", target=200))[1] == (4, 200)
    assert as_dict(nearest.all_sources(g, ties="target_last", target=100))[1] == (4, 200)
    gain = {r.eid: r.gain for r in delta.gains(delta.evaluate(g, labels, greedy.candidates_of(g)), 200).collect()}
    assert {e: n for e, n in gain.items() if n} == {2: 2} and 4 not in gain  # a pinned facility takes no label


def test_coverage_gadget(spark):
    sets = spark.createDataFrame([(1, 11), (1, 12), (2, 12), (2, 13)], "s long, e long")
    g = hardness.from_coverage(sets, Scratch(spark, "test")).settled()
    labels = nearest.all_sources(g)
    assert nearest.size_of(labels, g.sites, hardness.TARGET) == 0
    run = greedy.solve(g, hardness.TARGET, 2)
    assert [r[-1] for r in run.rows] == [2, 1] and hardness.coverage_greedy(sets, 3) == [(1, 2), (2, 1)]
    won = {r.vid for r in greedy.solve(g, hardness.TARGET, 1).after.where(F.col("owner") == hardness.TARGET).collect()}
    assert won == {1, 2, 11, 12, hardness.TARGET}


def test_edge_cases(spark):
    roads = [(1, 100, 0), (2, 3, 4), (4, 200, 5)]
    g = network(spark, roads, demand=lambda v: 0 if v == 4 else 1)
    labels = nearest.all_sources(g)
    assert {v for v in as_dict(labels)} == {1, 4, 100, 200}
    assert greedy.solve(g, 100, 0).rows == [] and greedy.solve(g, 300, 2).gain == 0
    assert greedy.solve(model.with_modifiable(g, F.lit(False)), 100, 2).rows == []
    assert len(greedy.solve(g, 200, 9, inspect="all", rules=()).rows) <= 3
    assert {r.owner: r["size"] for r in nearest.utilisation(labels, g.sites).collect()} == {100: 1, 200: 0}
    assert nearest.largest_component(g).sites.count() == 2
    made = model.make_roads(spark.createDataFrame([(2, 1, 5), (1, 2, 3), (7, 7, 1), (4, 9, 2)], "u long, v long, w long"), g.scratch)
    assert [tuple(r)[:4] for r in made.orderBy("eid").collect()] == [(1, 1, 2, 3), (2, 4, 9, 2)]
    with pytest.raises(ValueError):
        baselines.sets_of(g, 2, 1)


@pytest.fixture(scope="module")
def many(spark):
    """Many random networks as one with as many parts; ids of a part lie within one thousand, facilities at 900 and above."""
    rng, roads = random.Random(7), []
    for part in range(40):
        n, k = rng.randint(8, 20), rng.randint(2, 4)
        ids = [1000 * part + (i if i < n else 900 + i) for i in range(n + k)]
        top = 5 if part % 2 else 10**6
        pairs = {(ids[rng.randrange(i)], ids[i]) for i in range(1, len(ids))} | {tuple(sorted(rng.sample(ids, 2))) for _ in range(n // 2)}
        roads += [(u, v, rng.randint(1, top)) for u, v in sorted(pairs)]
    return roads, network(spark, roads, facility=lambda v: v % 1000 >= 900)


def is_facility(v):
    return v % 1000 >= 900


def test_kernels_agree(spark, many):
    roads, g = many
    want = sweep(roads, is_facility)
    labels = g.scratch.table(nearest.all_sources(g))
    assert as_dict(labels) == want
    assert as_dict(nearest.all_sources(g, kernel="waves")) == want
    seeds = g.sites.where("is_facility").select(nearest.zero().alias("k"), "vid", nearest.zero().alias("d"), F.col("vid").alias("t"))
    blocks = settle(nearest.graph_of(g), seeds, kernel="blocks", block_arcs=100)
    assert {r.vid: (r.d, r.t) for r in blocks.collect()} == want
    users = {v: x for v, x in want.items() if not is_facility(v)}
    assert as_dict(nearest.per_user(g)) == users
    assert {v: x for v, x in as_dict(index.nearest(index.build(g))).items() if v in users} == users
    # certificate: no arc offers a user a smaller label
    arcs = g.arcs.join(labels.select(F.col("vid").alias("src"), F.col("d").alias("a")), "src").join(labels.select(F.col("vid").alias("dst"), F.col("d").alias("b")), "dst")
    assert arcs.where("b > a + w").join(g.sites.where(~F.col("is_facility")).select(F.col("vid").alias("dst")), "dst").count() == 0


def test_incremental_equals_recompute(spark, many):
    roads, g = many
    base = sweep(roads, is_facility)
    labels = nearest.all_sources(g)
    got = {}
    for r in delta.evaluate(g, labels, greedy.candidates_of(g)).collect():
        got.setdefault(r.eid, {})[r.vid] = (r.d, r.owner)
    for i in range(len(roads)):
        part = [r for r in roads if r[0] // 1000 == roads[i][0] // 1000]
        want = sweep(part, is_facility, {part.index(roads[i])})
        assert got.get(i + 1, {}) == {v: x for v, x in want.items() if x != base[v] and not is_facility(v)}
    picked = [5, 60, 200]
    assert as_dict(delta.after_decrease(g, labels, picked)) == sweep(roads, is_facility, {e - 1 for e in picked})


def test_bound_and_rules_lose_nothing(spark, many):
    roads, g = many
    target = next(v for v in sorted({x for r in roads for x in r[:2]}) if is_facility(v))
    part = [r for r in roads if r[0] // 1000 == target // 1000]
    labels = g.scratch.table(nearest.all_sources(g))
    now = size(sweep(part, is_facility), target, is_facility)
    sizes = {roads.index(r) + 1: size(sweep(part, is_facility, {i}), target, is_facility) for i, r in enumerate(part)}
    found = g.scratch.table(bounds.edge_distance(greedy.candidates_of(g), nearest.distances_from(g, target)))
    bound = {r.eid: (r.edist, r.ub) for r in bounds.upper_bounds(g, labels, target, now, found.select("eid", "edist")).collect()}
    assert all(bound[e][1] >= s for e, s in sizes.items())
    order = sorted(bound.values())
    assert all(a[1] >= b[1] for a, b in zip(order, order[1:], strict=False))
    gaining = {e for e, s in sizes.items() if s > now}
    assert gaining <= {r.eid for r in prune.ownership(found, labels, target).collect()}
    assert gaining <= {r.eid for r in prune.donor(found, labels, target).collect()}
    picks = {v: greedy.solve(g, target, 2, on_stall="stop", **greedy.VARIANTS[v]).eids for v in ("exhaustive", "distance", "rules12", "cell")}
    assert len({tuple(p) for p in picks.values()}) == 1
    if gaining:
        assert picks["cell"][0] in {e for e, s in sizes.items() if s == max(sizes.values())}


def test_zero_form(spark, many):
    roads, g = many
    part = model.with_fraction(g, 0.4)
    z = model.to_zero_form(part)
    for eids in ([], [3, 44, 90]):
        a, b = as_dict(nearest.all_sources(model.upgrade(part, eids))), as_dict(nearest.all_sources(model.upgrade(z, eids)))
        assert a == {v: x for v, x in b.items() if v in a}
    assert z.roads.where("modifiable and w_to > 0").count() == 0


def test_plans_stay_native(spark):
    from catchment.plans import relational
    from catchment.sources import networks

    pos = networks.corridor_positions(spark, "/root/testdata/sf0.001")
    plan = pos._jdf.queryExecution().executedPlan().toString()
    assert "ReadSchema: struct<c_custkey:bigint,c_nationkey:int,c_acctbal:double>" in plan and "Python" not in plan
    cut = networks.read(spark, "/root/testdata/sf0.001", "lineitem", "l_suppkey", "l_discount").where("l_discount >= 0.095")
    assert "GreaterThanOrEqual(l_discount,0.095)" in cut._jdf.queryExecution().executedPlan().toString()
    assert relational.TEXTS
