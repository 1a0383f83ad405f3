"""Searches inside tasks against brute force, and the kernels' ways at scale."""

import heapq
import random
from dataclasses import replace
from itertools import combinations

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F
from test_engine import A, B2, as_dict, network, size, sweep

from catchment.functions import metrics
from catchment.operators import baselines, delta, greedy, index, model, nearest, relax, search
from catchment.plans import experiments
from catchment.plans.scratch import Scratch
from catchment.sources import networks


def board_of(roads):
    ids = sorted({x for r in roads for x in r[:2]})
    sites = pa.table({"vid": ids, "is_facility": [v >= 100 for v in ids], "demand": [1] * len(ids)})
    ways = [(i + 1, min(u, v), max(u, v), w, 0, True) for i, (u, v, w) in enumerate(roads)]
    return search.Board.of(sites, pa.table(dict(zip(("eid", "u", "v", "w", "w_to", "modifiable"), map(list, zip(*ways, strict=True)), strict=True))))


def distances(roads, source, zero):
    near = {}
    for i, (u, v, w) in enumerate(roads):
        near.setdefault(u, []).append((v, 0 if i in zero else w))
        near.setdefault(v, []).append((u, 0 if i in zero else w))
    done, heap = {}, [(0, source)]
    while heap:
        d, x = heapq.heappop(heap)
        if x not in done:
            done[x] = d
            for y, w in near[x]:
                heapq.heappush(heap, (d + w, y))
    return done


def brute_greedy(roads, target, budget):
    """(road, size) of each round, every road swept from scratch; ends where none gains."""
    zero, out = set(), []
    now = size(sweep(roads), target)
    for _ in range(budget):
        far = distances(roads, target, zero)
        best = min((-size(sweep(roads, zero=zero | {i}), target), min(far[u], far[v]), i) for i, (u, v, w) in enumerate(roads) if i not in zero and w)
        if -best[0] <= now:
            break
        now = -best[0]
        zero.add(best[2])
        out.append((best[2] + 1, now))
    return out


def random_roads(rng):
    n, k = rng.randint(6, 14), rng.randint(2, 4)
    ids = [*range(1, n + 1), *range(100, 100 + k)]
    rng.shuffle(ids)
    top = rng.choice([5, 10**6])
    pairs = {tuple(sorted((ids[rng.randrange(i)], ids[i]))) for i in range(1, len(ids))} | {tuple(sorted(rng.sample(ids, 2))) for _ in range(n // 2)}
    return [(u, v, rng.randint(1, top)) for u, v in sorted(pairs)]


def test_all_variants_choose_as_brute_force():
    rng = random.Random(11)
    for _ in range(40):
        roads = random_roads(rng)
        board, want = board_of(roads), brute_greedy(roads, 100, 3)
        for method in search.SETTINGS:
            rows = list(search.search(board, 0, method, 100, 3, 60.0, "stop"))
            assert [(r[5], r[12]) for r in rows[1:]] == want, method
            assert (board.d, board.owner) == board.sweep()  # the board is as it was
        exact = {r[4]: r[12] for r in search.search(board, 0, "exact", 100, 2, 60.0)}
        for n in (1, 2):
            assert exact[n] == max(size(sweep(roads, zero=set(c)), 100) for c in combinations(range(len(roads)), n))
        shared = [dict((r[4], r[12]) for r in search.search(board, 0, "exact", 100, 2, 60.0, share=s, shares=3)) for s in range(3)]
        assert max(s.get(2, 0) for s in shared) == exact[2]
        for method in search.HEURISTICS:
            rows = list(search.search(board, 0, method, 100, 3, 60.0))
            assert rows[-1][12] == size(sweep(roads, zero={r[5] - 1 for r in rows[1:]}), 100)


def test_fewer_roads_are_evaluated_the_more_is_known():
    rng, total = random.Random(5), {m: 0 for m in search.SETTINGS}
    for _ in range(30):
        board = board_of(random_roads(rng))
        for m in total:
            total[m] += sum(r[14] for r in search.search(board, 0, m, 100, 2, 60.0, "stop"))
    assert total["exhaustive"] > total["distance"] > total["rule1"] > total["rules12"] == total["recompute"] == total["index"] and total["distance"] > total["cell"]


def test_ways_of_the_board_agree(monkeypatch):
    """Vectors or a heap, lazy or whole paths, one road ahead or many, and weights beyond 64 bits: the same roads, sizes and counts."""
    rng = random.Random(7)
    for k in range(12):
        roads = random_roads(rng)
        want = {m: [r[:-2] for r in search.search(board_of(roads), 0, m, 100, 3, 60.0)] for m in search.SETTINGS}
        for wide, lazy, first, together in ((1, 0, 1, 1), (2, 3, 2, 5)):
            for name, value in (("WIDE", wide), ("LAZY", lazy), ("FIRST", first), ("TOGETHER", together)):
                monkeypatch.setattr(search, name, value)
            assert want == {m: [r[:-2] for r in search.search(board_of(roads), 0, m, 100, 3, 60.0)] for m in want}
        monkeypatch.undo()
        large = board_of([(u, v, w << 40) for u, v, w in roads])
        assert [r[5] for r in search.search(large, 0, "rules12", 100, 3, 60.0)] == [r[5] for r in want["rules12"]]


def test_networks_of_a_gigabyte_go_in_tasks(spark):
    g = replace(network(spark, A), n_roads=1_034_519)  # the corridor of tables 60 times those of sf0.1
    assert search.fits(g) and search.runs_on(g, [(0, "rules12", 100, 2)]).count() == 3


def test_stall_limit_and_unknown_target():
    board = board_of(B2)
    assert [r[5] for r in search.search(board, 0, "exhaustive", 100, 2, 60.0)][1:] == [1, 2]
    assert len(list(search.search(board, 0, "exhaustive", 100, 2, 60.0, "stop"))) == 1
    rows = list(search.search(board, 0, "exhaustive", 100, 2, 0.0))
    assert [r[-1] for r in rows] == [True, False] and rows[-1][-2] is None
    assert list(search.search(board, 0, "cell", 999, 2, 60.0)) == []


def test_runs_side_by_side_equal_jobs(spark):
    g = network(spark, A)
    runs = [(i, m, 100, 3) for i, m in enumerate((*search.SETTINGS, "heaviest", "nearby", "random"))]
    rows = search.runs_on(g, runs, exact_shares=2).collect()
    assert {r.run for r in rows} == set(range(len(runs)))
    want = greedy.solve(g, 100, 3).eids
    assert all([r.eid for r in sorted(rows, key=lambda r: r["round"]) if r.method == m and r["round"]] == want for m in search.SETTINGS)
    for method, pick in (("heaviest", baselines.heaviest(g, 3)), ("nearby", baselines.nearby(g, 100, 3)), ("random", baselines.random_edges(g, 3))):
        assert [r.eid for r in sorted(rows, key=lambda r: r["round"]) if r.method == method and r["round"]] == [r.eid for r in pick.collect()]
    best = search.runs_on(g, [(0, "exact", 100, 3)], exact_shares=3).groupBy("round").agg(F.max("size_after").alias("s")).where("round > 0").collect()
    assert {r["round"]: r.s for r in best} == {1: 3, 2: 4, 3: 5}
    slow = g.spark.createDataFrame([row for r in runs[:2] for row in experiments.measured(g, *r, 60.0)], search.ROWS).collect()
    assert [(r.method, r["round"], r.eid, r.gain) for r in slow if r["round"]] == [(r.method, r["round"], r.eid, r.gain) for r in sorted(rows, key=lambda r: (r.run, r["round"])) if r.run < 2 and r["round"]]
    stopped = metrics.by_budget(search.runs_on(g, [(0, "exhaustive", 100, 2)], limit_s=0.0), [1, 2]).collect()
    assert [(r.gain, r.seconds) for r in stopped] == [(0, None)] * 2
    assert greedy.solve(g, 100, 2, limit_s=0.0).stopped
    with pytest.raises(ValueError):
        search.runs_on(model.to_zero_form(g), runs)


def test_lanes_are_tasks(spark):
    for n in (1, 3, 8):
        keys = spark.createDataFrame([(k,) for k in relax.lane_keys(n)], "k long")
        assert keys.count() == n and keys.select(F.pmod(F.hash("k"), F.lit(n)).alias("p")).distinct().count() == n


def test_small_frontier_does_not_move_the_arcs(spark):
    g = network(spark, A)
    arcs = g.scratch.table(g.arcs.select("src", "dst", "w", "saving"))
    front = spark.createDataFrame([(0, 100, 0, 100)], "k long, src long, d long, t long")
    plan = relax.hop(front, arcs, True, F.col("t"))._jdf.queryExecution().executedPlan().toString()
    assert "BroadcastHashJoin" in plan and "hashpartitioning" not in plan and "Python" not in plan


def test_waves_with_deltas_and_large_frontiers(spark, monkeypatch):
    g = network(spark, A)
    for name, value in (("DELTAS", 1), ("FOLDED", 100.0), ("FRONTIER_ROWS", 0)):
        monkeypatch.setattr(relax, name, value)
        assert as_dict(nearest.all_sources(g, kernel="waves")) == sweep(A)
    labels = nearest.all_sources(g)
    one, two = (sorted(map(tuple, delta.evaluate(g, labels, greedy.candidates_of(g), kernel=k).collect())) for k in ("waves", "blocks"))
    assert one == two


def test_given_blocks_are_bounded(spark):
    g = network(spark, A)
    given = spark.createDataFrame([(v, 7) for v in (1, 2, 3, 4, 5, 6, 100, 200)], "vid long, block long")  # 7, 8 and 300 have none
    graph = relax.Graph(g.arcs.select("src", "dst", "w", "saving"), g.sites.where("is_facility").select("vid"), g.scratch, given)
    blocks = relax.bounded_blocks(graph, 6)
    assert blocks.count() == 11 and blocks.select("block").distinct().count() > 2
    seeds = g.sites.where("is_facility").select(nearest.zero().alias("k"), "vid", nearest.zero().alias("d"), F.col("vid").alias("t"))
    assert {r.vid: (r.d, r.t) for r in relax.settle(graph, seeds, kernel="blocks", block_arcs=6).collect()} == sweep(A)


def test_paths_over_roads_of_weight_zero(spark):
    g = network(spark, [(10, 20, 5), (1, 20, 0), (20, 30, 0), (30, 31, 0), (31, 20, 0), (31, 100, 2), (40, 41, 1)])
    assert nearest.shortest_path(g, 10, 20) == [10, 20] and nearest.distance(g, 10, 20) == 5
    path = nearest.shortest_path(g, 1, 100)
    assert path == [1, 20, 31, 100] and nearest.shortest_path(g, 1, 40) == []
    assert [(r.vid, r.d) for r in nearest.path_steps(g, 1, 100).orderBy("step").collect()] == [(1, 0), (20, 0), (31, 0), (100, 2)]


def test_index_with_large_ids(spark):
    big = (1 << 33) + 7
    roads = [(1, big, 4), (1, 2, 3), (2, big + 1, 2), (2, 3, 5)]
    g = network(spark, roads)
    found = greedy.candidates_of(g)
    sizes = [{r.eid: r["size"] for r in f(g, found, big).collect()} for f in (index.sizes, delta.sizes_recomputed)]
    assert sizes[0] == sizes[1] and sum(sizes[0].values()) > 0


def test_facilities_are_drawn_from_all_vertices(spark):
    g = network(spark, A)
    part = model.assign_facilities(g, 3, seed=4)
    rows = {r.vid: r.is_facility for r in part.sites.collect()}
    assert len(rows) == 11 and sum(rows.values()) == 3 and any(v < 100 for s in range(5) for v, f in ((r.vid, r.is_facility) for r in model.assign_facilities(g, 3, seed=s).sites.collect()) if f)
    parts = [p.sites.count() for p in model.nested_parts(g, 3)]
    assert parts == sorted(parts) and parts[-1] == 11


def test_shape_of_the_experiments(spark):
    """On a small corridor: variants alike, greedy at least as good as heuristics, exact at least as good as greedy, equal for one road."""
    small = "/root/testdata/sf0.001"
    rows = experiments.methods_on_networks(spark, small, names=("corridor",), targets=3)
    gain = {(r.method, r.budget): r["mean"] for r in metrics.mean_gain(rows).collect()}
    assert len({gain[m, 4] for m in experiments.GREEDY}) == 1 and all(gain["rules12", 4] >= gain[h, 4] for h in experiments.HEURISTICS)
    assert gain["rules12", 1] <= gain["rules12", 2] <= gain["rules12", 4]
    cost = {(r.method, r.budget): r.evaluated for r in metrics.mean_cost(rows).collect()}
    assert cost["exhaustive", 4] > cost["distance", 4] >= cost["rule1", 4] >= cost["rules12", 4]
    exact = experiments.experiment_exact(spark, small).collect()
    assert all(r.best >= r.gain for r in exact) and next(r.ratio for r in exact if (r.method, r.budget) == ("rules12", 1)) == 1


def test_components_of_a_long_chain(spark):
    """A chain takes as many waves as it has hops; its components are found in one task."""
    roads = [(i, i + 1, 1) for i in range(1, 3000) if i != 2000] + [(5000, 5001, 1)]
    g = network(spark, roads)
    found = {r.vid: r.component for r in nearest.components(replace(g, n_roads=600_000)).collect()}
    assert found == {v: 1 if v <= 2000 else 2001 if v <= 3000 else 5000 for v in {x for r in roads for x in r[:2]}}


def test_effects_that_a_purchase_leaves_are_kept(monkeypatch):
    """The same rows as without, and fewer roads evaluated anew than rounds inspect."""
    asked, own = [], search.Board._effects
    monkeypatch.setattr(search.Board, "_effects", lambda self, roads, target: asked.append(len(roads)) or own(self, roads, target))
    inspected = 0
    for seed in range(40):
        board = board_of(random_roads(random.Random(seed)))
        for method in ("exhaustive", "distance", "rule1", "rules12", "cell"):
            kept = [r[:-2] for r in search.search(board, 0, method, 100, 4, 60)]
            inspected += sum(r[14] for r in kept)
            before = list(asked)
            with monkeypatch.context() as m:
                m.setattr(search, "KEPT", -1)
                assert kept == [r[:-2] for r in search.search(board, 0, method, 100, 4, 60)]
            asked[:] = before
    assert 0 < sum(asked) < 0.9 * inspected


def test_effects_that_spread_far_go_in_parts(monkeypatch):
    for seed in range(20):
        board = board_of(random_roads(random.Random(seed)))
        whole = [r[:-2] for r in search.search(board, 0, "exhaustive", 100, 4, 60)]
        with monkeypatch.context() as m:
            m.setattr(search, "SPREAD", 3)
            parts, own = [], search.Board._in_parts
            m.setattr(search.Board, "_in_parts", lambda self, *x, own=own, parts=parts: parts.append(1) or own(self, *x))
            assert whole == [r[:-2] for r in search.search(board, 0, "exhaustive", 100, 4, 60)] and parts


def test_full_sweeps_write_no_labels(spark):
    """Sizes by sweeps in tasks equal those of the jobs, and leave no table of a label a road and vertex."""
    rng = random.Random(4)
    g = network(spark, random_roads(rng)).settled()
    made = g.scratch.made
    for target in (100, 101, 999):
        found = {r["eid"]: r["size"] for r in search.sizes_swept(g, target).collect()}
        assert g.scratch.made == made or target != 100
        assert found == {r["eid"]: r["size"] for r in delta.sizes_recomputed(g, greedy.candidates_of(g), target).collect()}
    board = board_of(random_roads(rng))
    for k in range(len(board.eid)):
        if board.open[k]:
            target = int(board.facilities[0])
            assert board.swept_sizes(np.array([k]), target)[0] == board.size_under(board._swept(k), target)


def rows_of(df):
    return sorted(tuple(str(r[c]) for c in search.NAMES if c != "seconds") for r in df.collect())


def test_networks_side_by_side_are_sent_packed(spark):
    """Networks of one job give what each gives alone, and lanes are sent packed batches, not a row a road."""
    g = network(spark, A)
    order = model.places(g, 4)
    parts = [model.assign_facilities(g, n, seed=4, order=order) for n in (2, 3, 4)]
    for n, p in zip((2, 3, 4), parts, strict=True):
        assert [r.vid for r in p.sites.where("is_facility").orderBy("vid").collect()] == sorted(r.vid for r in g.sites.orderBy(model.drawn("vid", 4), "vid").limit(n).collect())
    asked = [(p, [(i, m, t, 2) for i, t in enumerate(model.draw_targets(p, 2)) for m in ("distance", "rules12", "nearby")]) for p in parts]
    for (p, runs), rows in zip(asked, experiments.compare_over(asked), strict=True):
        assert rows_of(rows) == rows_of(search.runs_on(p, runs)) != []
    sent = search.packed(g.roads.coalesce(1)).collect()
    assert len(sent) == 1 and pa.ipc.open_stream(sent[0].payload).read_all().num_rows == g.n_roads


def test_parts_in_tasks(spark):
    """Parts, their components and targets drawn in tasks are those of jobs."""
    rng = random.Random(3)
    for seed in (0, 1):
        g = network(spark, [(rng.randint(1, 40), rng.choice([rng.randint(41, 99), rng.randint(100, 106)]), rng.randint(1, 9)) for _ in range(70)])
        rows = search.runs_over([(g, [(i, "rules12", i, 2) for i in range(3)])] * 4, parts=4).collect()
        for k, part in enumerate(model.nested_parts(g, 4)):
            whole = nearest.largest_component(replace(part, block=None)).settled()
            own = [r for r in rows if r.net == k]
            assert {(r.vertices, r.roads) for r in own} <= {(whole.sites.count(), whole.n_roads)}
            want = search.runs_on(whole, [(i, "rules12", t, 2) for i, t in enumerate(model.draw_targets(whole, 3))])
            assert sorted(tuple(str(r[c]) for c in search.NAMES if c != "seconds") for r in own) == rows_of(want)


def test_a_round_looks_no_further_than_its_bound(monkeypatch):
    """Roads are gathered ahead up to where the bound ends the round; further ones are neither met nor swept for."""
    met, own = [], search.Board.settled
    monkeypatch.setattr(search.Board, "settled", lambda self, target: (met.append(x[0]) or x for x in own(self, target)))
    rows = list(search.search(chain(3961, 40), 0, "distance", 2000, 1, 60.0))
    assert len(rows) == 2 and rows[1][14] <= 2 * len(met) and len(met) <= 22


def chain(n, step):
    """A row of ``n`` vertices, every ``step``-th of them a facility."""
    sites = pa.table({"vid": range(n), "is_facility": [v % step == 0 for v in range(n)], "demand": [1] * n})
    return search.Board.of(sites, pa.table({"eid": range(1, n), "u": range(n - 1), "v": range(1, n), "w": [1] * (n - 1), "w_to": [0] * (n - 1), "modifiable": [True] * (n - 1)}))


def test_a_round_ends_where_the_target_owns_no_road(monkeypatch):
    """When every road of the target is bought, a search with the first rule does not go through the rest of the network."""
    n = 2000
    sites = pa.table({"vid": range(n), "is_facility": [v < 2 for v in range(n)], "demand": [1] * n})
    roads = pa.table({"eid": range(1, n), "u": range(n - 1), "v": range(1, n), "w": [1] * (n - 1), "w_to": [0] * (n - 1), "modifiable": [True] * (n - 1)})
    met, own = [], search.Board.settled
    monkeypatch.setattr(search.Board, "settled", lambda self, target: (met.append(x[0]) or x for x in own(self, target)))
    board = search.Board.of(sites, roads)
    assert len(list(search.search(board, 0, "rules12", 0, 1, 60.0))) == 2
    met.clear()
    assert len(list(search.search(board, 0, "rules12", 0, 2, 60.0))) == 2 and met.count(0) == 2 and len(met) - met.index(0, 1) == 1


def test_labels_from_scratch_and_by_a_table_pocket_by_pocket(monkeypatch):
    """Effects equal those of sweeps of the whole network; a lowered road costs its pocket, not every vertex."""
    for seed in range(30):
        board = board_of(random_roads(random.Random(seed)))
        monkeypatch.setattr(search, "SWEPT", [4, 2_000_000][seed % 2])
        roads = np.flatnonzero(board.open)
        assert (board._tabled(search.Round()) == board.key).all()
        for target in board.facilities.tolist():
            want = [board.size_under(board._swept(k), target) - board.size(target) for k in roads.tolist()]
            for tabled in (False, True):
                assert want == board.effects_anew(roads, target, board.key, tabled)[0].tolist()
    monkeypatch.undo()
    board = chain(801, 40)
    anew, index = (list(search.search(board, 0, m, 400, 1, 60.0))[1] for m in ("recompute", "index"))
    assert anew[14] > 1 and anew[17] == 801 + 39 * anew[14] and index[17] == 20 * 2 * 39 + 2 * 39 * index[14]


def test_a_round_asks_its_bound_once_a_best_road(monkeypatch):
    """Where a round ends is found from its best road, not asked at each distance, and is the first distance whose bound says so."""
    met, asked, settled, bound = [], [], search.Board.settled, search.Board.bound
    monkeypatch.setattr(search.Board, "settled", lambda self, target: (met.append(x[0]) or x for x in settled(self, target)))
    monkeypatch.setattr(search.Board, "bound", lambda self, target: (lambda at: lambda d: asked.append(d) or at(d))(bound(self, target)))
    rows = list(search.search(chain(40001, 4000), 0, "distance", 20000, 2, 60.0))
    assert len(rows) == 3 and len(met) > 1000 and len(asked) < 100
    monkeypatch.undo()
    rng = random.Random(9)
    for _ in range(20):
        board = board_of([(u, v, min(w, 40)) for u, v, w in random_roads(rng)])
        target = int(board.facilities[0])
        for k in rng.sample(range(len(board.eid)), 3):
            at = board.bound(target)
            for win in range(-1, 12):
                assert board.end(at, win) == min((d for d in range(1000) if at(d) <= win), default=float("inf"))
            board.lower(k, board.changed(k))


def test_rows_are_numbered_by_the_places_they_were_written_at(spark):
    """Numbers go on over partitions in the given order; rows are neither dealt nor sorted again for them."""
    rows = spark.range(5000).select((F.col("id") * 7919 % 1009).alias("a"), F.col("id").alias("b")).repartition(7)
    spark.conf.set("spark.sql.adaptive.coalescePartitions.enabled", "false")
    try:
        found = model.numbered(rows, ["a", "b"], Scratch(spark))
    finally:
        spark.conf.unset("spark.sql.adaptive.coalescePartitions.enabled")
    assert found.columns == ["a", "b", "eid"]
    assert [r.eid for r in found.orderBy("a", "b").collect()] == list(range(1, 5001))
    assert "row_number" not in found._jdf.queryExecution().executedPlan().toString()


def test_shortcuts_meet_orders_that_do_not_move(spark, monkeypatch):
    """Few lines are sent to the orders, counted; many meet them by a shuffle without a sort: the same network."""
    made, own = [], networks.make_roads
    monkeypatch.setattr(networks, "make_roads", lambda pairs, scratch: made.append(pairs._jdf.queryExecution().executedPlan().toString()) or own(pairs, scratch))
    found = []
    for few in (networks.FEW, 0):
        monkeypatch.setattr(networks, "FEW", few)
        found.append(sorted(map(tuple, networks.corridor(spark, "/root/testdata/sf0.001").roads.collect())))
    assert found[0] == found[1] != []
    assert "SortMergeJoin" not in made[0] + made[1] and "BroadcastHashJoin" in made[0] and "ShuffledHashJoin" in made[1]


def test_changes_go_on_only_where_a_label_falls(monkeypatch):
    """Arcs out of changed vertices around which no label can fall are not looked at; single roads, roads together and one road's heap agree, also after purchases."""
    sets, elements = range(1, 31), range(101, 141)
    vid = [*sets, *elements, *(1000 + e for e in elements), 2000]
    sites = pa.table({"vid": vid, "is_facility": [v > 1000 for v in vid], "demand": [int(v in elements) for v in vid]})
    roads = [(s, e, 1) for s in sets for e in elements] + [(e, 1000 + e, 2) for e in elements] + [(s, 2000, 4) for s in sets]
    u, v, w = map(list, zip(*roads, strict=True))
    board = search.Board.of(sites, pa.table({"eid": range(len(roads)), "u": u, "v": v, "w": w, "w_to": [0] * len(w), "modifiable": [x == 2000 for x in v]}))
    looked, own = [], search.Board._arcs
    monkeypatch.setattr(search.Board, "_arcs", lambda self, x: looked.append(int((self.ptr[x + 1] - self.ptr[x]).sum())) or own(self, x))
    gain, touched = board.effects(np.flatnonzero(board.open), len(vid) - 1)
    assert gain.tolist() == [40] * 30 and touched.tolist() == [70] * 30 and sum(looked) <= 30 * (41 + 40 * 31)
    monkeypatch.undo()
    rng = random.Random(2)
    for seed in range(20):
        board, bought = board_of(random_roads(rng)), []
        for k in (*rng.sample(range(len(board.eid)), 3), None):
            for spread, far in ((2_000_000, 1000), (1, 0)):
                monkeypatch.setattr(search, "SPREAD", spread)
                monkeypatch.setattr(search, "FAR", far)
                roads, target = np.flatnonzero(board.open), int(board.facilities[seed % 2])
                want = [board.changed(i) for i in roads.tolist()]
                gain, touched, who, x = board._effects(roads, target)
                assert gain.tolist() == [board.gain(new, target) for new in want] and touched.tolist() == [len(new) for new in want]
                assert sorted(zip(who.tolist(), x.tolist(), strict=True)) == sorted((i, y) for i, new in enumerate(want) for y in new)
            if k is not None:
                bought.append((k, board.lower(k, board.changed(k))))
                if rng.random() < 0.4:
                    board.undo(*bought.pop())
        while bought:
            board.undo(*bought.pop())


def test_few_far_changes_do_not_move_all_others(monkeypatch):
    """Changes of roads that spread no further are put aside while a far one goes on."""
    n = 4001
    inside = lambda v: 2000 < v < 3000
    sites = pa.table({"vid": range(n), "is_facility": [v % 8 == 0 and not inside(v) for v in range(n)], "demand": [1] * n})
    board = search.Board.of(sites, pa.table({"eid": range(1, n), "u": range(n - 1), "v": range(1, n), "w": [2] * (n - 1), "w_to": [0] * (n - 1), "modifiable": [not inside(v + 1) or v == 2000 for v in range(n - 1)]}))
    moved, own = [], np.insert
    monkeypatch.setattr(search.np, "insert", lambda x, *more: moved.append(len(x)) or own(x, *more))
    touched = board.effects(np.flatnonzero(board.open), 0)[1]
    assert touched.max() > 400 and touched.sum() > 5000 and sum(moved) < 1_000_000


def test_a_wide_front_is_swept_by_vectors(monkeypatch):
    """Where the front around the target grows wide the rest is swept at once; along a chain vertices are settled one by one. The same rows."""
    rng = random.Random(8)
    dense = board_of([(u, 100 + f, rng.randint(1, 20)) for u in range(1, 100) for f in range(10)])
    for board, wide in ((dense, True), (chain(2001, 40), False)):
        target = int(board.vid[board.facilities[0]])
        want = [r[:-2] for r in search.search(board, 0, "rules12", target, 3, 60.0)]
        swept, own = [], search.Board._paths
        with monkeypatch.context() as m:
            m.setattr(search, "LAZY", 200)
            m.setattr(search.Board, "_paths", lambda self, x, own=own, swept=swept: swept.append(x) or own(self, x))
            assert want == [r[:-2] for r in search.search(board, 0, "rules12", target, 3, 60.0)] and bool(swept) == wide


def test_results_do_not_depend_on_the_way_of_the_search(spark, monkeypatch):
    """Runs as jobs, as for networks beyond one block, give the rows and costs of runs in tasks."""
    g = network(spark, A).settled()
    runs = [(0, "rule1", 100, 2), (1, "cell", 100, 1), (2, "exhaustive", 200, 1), (3, "nearby", 100, 1)]
    want = rows_of(experiments.compare_runs(g, runs))
    monkeypatch.setattr(search, "fits", lambda g: False)
    assert want == rows_of(experiments.compare_runs(g, runs)) and len(want) == 9


def test_what_is_forgotten_makes_room(monkeypatch):
    """With room for the effects of one round, later rounds still evaluate changed roads only; with less, those that are known stay."""
    asked, own = [], search.Board._effects
    monkeypatch.setattr(search.Board, "_effects", lambda self, roads, target: asked.append(len(roads)) or own(self, roads, target))
    board = chain(4001, 40)
    rows = [r[:-2] for r in search.search(board, 0, "exhaustive", 2000, 16, 60.0)]
    touched, once = max(r[17] for r in rows), sum(asked)
    for room, most in ((touched, once), (touched // 2, 0.7 * 16 * 4000)):
        with monkeypatch.context() as m:
            m.setattr(search, "KEPT", room)
            m.setattr(search, "TOGETHER", 500)
            asked.clear()
            assert rows == [r[:-2] for r in search.search(board, 0, "exhaustive", 2000, 16, 60.0)] and sum(asked) <= most
