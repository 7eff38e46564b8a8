"""Chains and meetings: worked example, independent simulator, theorems, both solvers."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from fragrank.operators import chain, crawl, graphs, kernel, meetings, metrics, ranking, theory
from fragrank.operators.state import EXT, EXT_LINK, PAGE, WORLD, create_state, part
from fragrank.plans import config
from fragrank.plans.driver import Lab, choose_solver
from tests import simulator

TWO = {1: (2,), 2: (3,), 3: (4,), 4: (5, 2), 5: (1,)}
A, B = (1, 2, 3), (3, 4, 5)
TRUTH = {1: 0.14081858, 2: 0.25007060, 3: 0.24256001, 4: 0.23617601, 5: 0.13037480}


def fragment(pages, graph):
    pages = np.array(sorted(pages), np.int64)
    out = np.array([len(graph.get(int(p), ())) for p in pages], np.int64)
    links = np.array([(p, t) for p in pages.tolist() for t in graph.get(p, ())], np.int64).reshape(-1, 2)
    return kernel.Fragment(pages, out, np.zeros(len(pages)), links[:, 0], links[:, 1])


def start(pages, graph, n, cfg):
    return kernel.initialize(fragment(pages, graph), n, cfg)[0]


def random_graph(n, seed, silent=0.1):
    draw = np.random.default_rng(seed)
    return {p: tuple(sorted({int(t) for t in draw.integers(0, n, draw.integers(1, 6))} - {p})) if draw.random() > silent else () for p in range(n)}


def random_owners(n, owners, seed):
    draw = np.random.default_rng(seed)
    held = [set(draw.choice(n, n // 3, replace=False).tolist()) for _ in range(owners)]
    for p in range(n):
        held[p % owners].add(p)
    return held


def true_scores(graph, n, d=0.85):
    m = np.zeros((n, n))
    for p in range(n):
        m[p] = [0] * n if graph.get(p) else 1 / n
        for t in graph.get(p, ()):
            m[p, t] += 1 / len(graph[p])
    return simulator.stationary(d * m + (1 - d) / n, np.full(n, 1 / n))


def test_worked_example():
    cfg = config.light_max(tol=1e-14, max_iter=2_000)
    a, b = start(A, TWO, 5, cfg), start(B, TWO, 5, cfg)
    assert np.allclose([*a.score, a.world], [0.03, 0.0555, 0.077175, 0.837325], atol=1e-9)
    assert np.allclose([*b.score, b.world], [0.03, 0.0555, 0.0535875, 0.8609125], atol=1e-9)
    a, b = kernel.meet(a, b, 5, cfg)[0], kernel.meet(b, a, 5, cfg)[0]
    assert np.allclose([*a.score, a.world], [0.06821079, 0.10776643, 0.12160146, 0.70242132], atol=1e-7)
    assert np.allclose([*b.score, b.world], [0.07207663, 0.09126513, 0.06878768, 0.76787056], atol=1e-7)
    for _ in range(160):
        a, b = kernel.meet(a, b, 5, cfg)[0], kernel.meet(b, a, 5, cfg)[0]
    assert np.allclose(a.score, [TRUTH[p] for p in A], atol=1e-7) and np.allclose(b.score, [TRUTH[p] for p in B], atol=1e-7)


@pytest.mark.parametrize("merge", ["light", "full"])
@pytest.mark.parametrize("combine", ["max_keep", "mean_rescale"])
def test_kernel_is_the_simulator(merge, combine):
    n, cfg = 40, config.Config(merge=merge, combine=combine, selector="random", tol=1e-14, max_iter=20_000)
    graph = random_graph(n, 3)
    held = random_owners(n, 4, 5)
    mine = [start(h, graph, n, cfg) for h in held]
    slow = [simulator.Owner(h, graph, n) for h in held]
    for o in slow:
        simulator.init(o)
    draw = np.random.default_rng(8)
    for _ in range(25):
        i, j = draw.choice(4, 2, replace=False)
        mine[i], mine[j] = kernel.meet(mine[i], mine[j], n, cfg)[0], kernel.meet(mine[j], mine[i], n, cfg)[0]
        step = simulator.light if merge == "light" else simulator.full
        slow[i], slow[j] = step(slow[i], slow[j], combine), step(slow[j], slow[i], combine)
    for f, o in zip(mine, slow, strict=True):
        assert np.allclose(f.score, [o.score[p] for p in o.pages], atol=1e-9) and abs(f.world - o.world) < 1e-9
        assert f.ext.tolist() == sorted(o.ext_score) and np.allclose(f.ext_score, [o.ext_score[p] for p in sorted(o.ext_score)], atol=1e-9)
        assert set(zip(f.ext_src.tolist(), f.ext_dst.tolist(), strict=True)) == o.ext_links


@pytest.mark.parametrize("seed", range(4))
def test_theorems_hold_in_every_light_meeting(seed):
    n, cfg = 50, config.light_max(tol=1e-14, max_iter=5_000)
    graph = random_graph(n, seed)
    truth = true_scores(graph, n)
    owners = [start(h, graph, n, cfg) for h in random_owners(n, 5, seed + 50)]
    draw = np.random.default_rng(seed)
    for _ in range(150):
        i, j = draw.choice(5, 2, replace=False)
        new, done, _ = kernel.meet(owners[i], owners[j], n, cfg)
        assert new.world <= owners[i].world + 1e-10 and new.score.sum() >= owners[i].score.sum() - 1e-10
        assert abs(new.score.sum() + new.world - 1) < 1e-12 and not done.clamped
        assert (new.score > 0).all() and (new.score <= truth[new.pages] + 1e-10).all()
        assert new.world >= 1 - truth[new.pages].sum() - 1e-10
        owners[i] = new
    for _ in range(60):
        for i in range(5):
            for j in range(5):
                if i != j:
                    owners[i] = kernel.meet(owners[i], owners[j], n, cfg)[0]
    for o in owners:
        assert np.abs(o.score - truth[o.pages]).max() < 1e-6


def test_true_outside_scores_give_the_truth():
    n, cfg = 60, config.light_max(tol=1e-15, max_iter=5_000)
    graph = random_graph(n, 9)
    truth = true_scores(graph, n)
    f = fragment(range(0, 60, 2), graph)
    f.ext = np.arange(1, 60, 2)
    f.ext_out = np.array([len(graph[p]) for p in f.ext.tolist()])
    f.ext_score = truth[f.ext]
    links = np.array([(p, t) for p in f.ext.tolist() for t in graph[p] if t % 2 == 0]).reshape(-1, 2)
    f.ext_src, f.ext_dst = links[:, 0], links[:, 1]
    q = 1 - truth[f.pages].sum()
    done = kernel.solve(f, np.full(30, 1 / 60), 0.5, q, n, cfg)
    assert np.allclose(done.score, truth[f.pages], atol=1e-12) and abs(done.world - q) < 1e-12


def test_first_passage_identity():
    cfg = config.light_max(tol=1e-15, max_iter=5_000)
    f = start(A, TWO, 5, cfg)
    m = theory.dense_chain(f, f.world, 5, 0.85)
    assert np.allclose(theory.stationary(m)[-1], f.world, atol=1e-9)
    left, right = theory.sensitivity(m, 1, 0.05, 0.85)
    assert abs(left - right) < 1e-12 and left > 0


def test_first_passages_of_large_owners(spark):
    graph = random_graph(60, 8)
    cfg = config.light_max(tol=1e-15, max_iter=5_000)
    a, b = (start(held, graph, 60, cfg) for held in random_owners(60, 2, 8))
    a = kernel.meet(a, b, 60, cfg)[0]
    m = theory.dense_chain(a, a.world_prev, 60, 0.85)
    delta = min(1e-3, m[-1, -1] / 2)
    assert np.allclose(theory.sparse_sensitivity(a, a.world_prev, 60, 0, 1e-3, 0.85), theory.sensitivity(m, 0, delta, 0.85), atol=1e-12, rtol=1e-8)
    state = spark.createDataFrame(meetings._table("r", 0, meetings.to_rows(a)))
    gaps = [theory.first_passages(state, 60, most=k).first().gap for k in (0, 400)]
    assert max(gaps) < 1e-9


def test_nothing_new_changes_nothing():
    cfg = config.light_max(tol=1e-15, max_iter=5_000)
    a, b = start(A, TWO, 5, cfg), start(B, TWO, 5, cfg)
    for _ in range(400):
        a = kernel.meet(a, b, 5, cfg)[0]
    again = kernel.meet(a, b, 5, cfg)[0]
    assert np.allclose(again.score, a.score, atol=1e-12) and again.ext.tolist() == a.ext.tolist()


@pytest.mark.parametrize("merge", ["light", "full"])
@pytest.mark.parametrize("combine", ["max_keep", "mean_rescale"])
def test_owners_of_all_pages_keep_the_truth(merge, combine):
    graph = random_graph(30, 5)
    cfg = config.base(merge=merge, combine=combine, tol=1e-14, max_iter=2_000)
    a, b = (start(range(30), graph, 30, cfg) for _ in range(2))
    for _ in range(2):
        a, b = kernel.meet(a, b, 30, cfg)[0], kernel.meet(b, a, 30, cfg)[0]
    assert np.allclose(a.score, true_scores(graph, 30), atol=1e-12) and abs(a.world) < 1e-11


def test_edges():
    cfg = config.light_max()
    empty = start((), TWO, 5, cfg)
    assert empty.world == 1.0
    one = start((1,), TWO, 5, cfg)
    assert abs(one.score.sum() + one.world - 1) < 1e-12
    assert kernel.meet(empty, one, 5, cfg)[0].meetings == 1 and kernel.meet(one, empty, 5, cfg)[0].meetings == 1
    whole = start(range(1, 6), TWO, 5, config.light_max(tol=1e-15))
    assert np.allclose(whole.score, [TRUTH[p] for p in range(1, 6)], atol=1e-8)
    silent = {1: (2,), 2: (3,), 3: ()}
    with pytest.raises(ValueError):
        start((1, 2, 3), silent, 3, config.light_max(dangling="error"))
    loop = start((1, 2, 3), silent, 3, config.light_max(dangling="self_loop", tol=1e-14, max_iter=5_000))
    assert loop.score[2] > loop.score[1] > loop.score[0] and abs(loop.score.sum() - 1) < 1e-9
    with pytest.raises(ValueError):
        config.Config(merge="sideways")


# Spark


def two_peers(spark):
    links = spark.createDataFrame([(s, t) for s, ts in TWO.items() for t in ts], "src long, dst long")
    nodes = graphs.nodes_of(links, spark.createDataFrame([(p, 0) for p in TWO], "page_id long, category int"))
    frag = spark.createDataFrame([(0, p) for p in A] + [(1, p) for p in B], "peer_id int, page_id long")
    return nodes, links, frag


def by_owner(state):
    pages = {(r.peer_id, r.page_id): r.score for r in part(state, PAGE, a="page_id", v="score").collect()}
    return pages | {(r.peer_id, -1): r.v for r in part(state, WORLD, v="v").collect()}


def test_both_solvers_on_the_worked_example(spark):
    nodes, links, frag = two_peers(spark)
    for solver in ("arrow", "sql"):
        lab = Lab.create(nodes, links, frag, {"x": config.light_max(solver=solver, tol=1e-12)})
        lab.step({"x": [(0, 1, "random", 0), (1, 0, "random", 0)]})
        got = by_owner(lab.state)
        assert abs(got[0, 3] - 0.12160146) < 1e-7 and abs(got[1, 3] - 0.07207663) < 1e-7 and abs(got[0, -1] - 0.70242132) < 1e-7
        if solver == "arrow":
            total = {r.page_id: r.score for r in lab.ranking().collect()}
            assert abs(total[3] - 0.09683905) < 1e-7


@pytest.mark.parametrize("merge", ["light", "full"])
@pytest.mark.parametrize("combine", ["max_keep", "mean_rescale"])
def test_solvers_agree_over_rounds(spark, merge, combine):
    n = 30
    graph = random_graph(n, 21)
    links = spark.createDataFrame([(s, t) for s, ts in graph.items() for t in ts], "src long, dst long")
    nodes = graphs.nodes_of(links, spark.createDataFrame([(p, p % 3) for p in range(n)], "page_id long, category int"))
    frag = spark.createDataFrame([(i, p) for i, h in enumerate(random_owners(n, 3, 4)) for p in h], "peer_id int, page_id long")
    states = {}
    for solver in ("arrow", "sql"):
        lab = Lab.create(nodes, links, frag, {"x": config.Config(merge=merge, combine=combine, selector="random", solver=solver, fixed_iters=8)})
        for pair in ((0, 1), (2, 0)):
            lab.step({"x": [(*pair, "random", 0), (*pair[::-1], "random", 0)]})
        states[solver] = lab.state
    one, two = by_owner(states["arrow"]), by_owner(states["sql"])
    assert one.keys() == two.keys() and max(abs(one[k] - two[k]) for k in one) < 1e-9
    for kind in (EXT, EXT_LINK):
        rows = [sorted((r.peer_id, r.a, r.b, round(r.v or 0, 9)) for r in s.where(F.col("kind") == kind).collect()) for s in states.values()]
        assert rows[0] == rows[1]


def test_single_owner_is_the_global_rank(spark):
    nodes, links, _ = two_peers(spark)
    lab = Lab.create(nodes, links, crawl.single(nodes), {"x": config.light_max(tol=1e-13)})
    truth = {r.page_id: r.score for r in lab.truth().collect()}
    assert all(abs(truth[p] - TRUTH[p]) < 1e-7 for p in TRUTH)
    assert all(abs(r.score - truth[r.page_id]) < 1e-8 for r in lab.ranking().collect())


def test_state_rejects_nulls(spark):
    nodes, links, _ = two_peers(spark)
    with pytest.raises(ValueError):
        create_state(spark.createDataFrame([(0, None)], "peer_id int, page_id long"), links, nodes, 5, ["x"])


def test_solver_choice():
    assert choose_solver(config.light_max(), 1_000) == "arrow"
    assert choose_solver(config.light_max(), 1 << 30) == "sql"
    assert choose_solver(config.light_max(solver="sql"), 1) == "sql"


def test_small_owners_take_few_buckets(spark, monkeypatch):
    from fragrank.sources.store import Store

    seen, keep = [], Store.keep_bucketed
    monkeypatch.setattr(Store, "keep_bucketed", lambda self, *a, **k: seen.append(self.spark.conf.get(chain.PARTITIONS)) or keep(self, *a, **k))
    nodes, links = graphs.load_graph(spark, "/root/testdata/sf0.001", "products")
    was = spark.conf.get(chain.PARTITIONS)
    try:
        spark.conf.set(chain.PARTITIONS, "64")
        chain.init_peers_sql(create_state(crawl.single(nodes), links, nodes, nodes.count(), ["x"]), nodes.count(), config.light_max(fixed_iters=1))
        assert set(seen) == {"4"} and spark.conf.get(chain.PARTITIONS) == "64"
    finally:
        spark.conf.set(chain.PARTITIONS, was)
    assert chain.buckets_for(10**9, 200, 8) == 200 and chain.buckets_for(10**6, 200, 8) == 20 and chain.buckets_for(0, 4, 8) == 4


def test_an_iteration_shuffles_flows_alone(spark):
    """The plan of the solver's own step over tables kept as it keeps them."""
    from fragrank.plans.explain import exchanges
    from fragrank.sources.store import Store

    nodes, links, frag = two_peers(spark)
    state = create_state(frag, links, nodes, 5, ["x"])
    was = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        held = Store(spark)
        trans = held.keep_bucketed(chain.build_transitions(state, chain.outside_scores(state), 5), "trans", [*chain.KEYS, "src"])
        now = held.keep_bucketed(chain.start_vector(state).withColumn("n", F.lit(3)), "x-0", [*chain.KEYS, "page_id"])
        step = chain.one_step(trans, now, 5, 0.85, "error")
        assert exchanges(step) == 1
        again = held.keep_bucketed(step, "x-1", [*chain.KEYS, "page_id"], dealt=True).drop("old")
        assert exchanges(chain.one_step(trans, again, 5, 0.85, "error")) == 1
        held.drop("trans", "x-0", "x-1")
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", was)


def test_meeting_ships_once(spark):
    from fragrank.plans.explain import explain_meeting

    nodes, links, frag = two_peers(spark)
    lab = Lab.create(nodes, links, frag, {"x": config.light_max()})
    said = explain_meeting(lab)
    assert "solver arrow" in said and "CartesianProduct" not in said and "BroadcastHashJoin" in said


def test_log_counts_messages(spark):
    nodes, links, frag = two_peers(spark)
    lab = Lab.create(nodes, links, frag, {"x": config.light_max()})
    log = {r.peer_id: r for r in lab.step({"x": [(0, 1, "random", 7), (1, 0, "random", 7)]}).collect()}
    assert log[0].bytes_body == 32 + 20 * 3 + 16 * 4 and log[0].bytes_synopsis == 7 and log[0].partner_id == 1
    assert log[0].bytes_needed < log[0].bytes_body and log[0].world_after < log[0].world_before
    assert metrics.mass_series(lab.log).first().rises == 0
    assert ranking.top_k(lab.ranking().select("page_id", "score"), 2).count() == 2
    assert meetings.LOG.count("long") == 3 and chain.OUTSIDE == -1


@pytest.mark.parametrize("merge", ["light", "full"])
def test_packed_rounds_are_the_long_ones(spark, merge):
    """Resting owners pass by, and a query's runs are those it names."""
    nodes, links = graphs.load_graph(spark, "/root/testdata/sf0.001", "products")
    nodes, links = nodes.persist(), links.persist()
    configs, n = {"x": config.base(merge=merge, fixed_iters=8)}, nodes.count()
    state = create_state(crawl.crawl_fragments(nodes, links, 3), links, nodes, n, ["x"])
    chosen = spark.createDataFrame([("x", 0, 1, "random", 0), ("x", 1, 0, "random", 0)], "run string, peer_id int, partner_id int, reason string, bytes_synopsis long")
    rows = meetings.meeting_round(meetings.init_peers(state, n, configs), chosen, n, configs).persist()
    packed = meetings.packed_round(meetings.packed_init(state, n, configs), chosen, n, configs).persist()
    plain = lambda df, *names: sorted(tuple(round(x, 9) if isinstance(x, float) else x for x in r) for r in df.fillna(-9.0).select(*names).collect())
    columns = ["run", "peer_id", "kind", "a", "b", "v", "w"]
    assert plain(meetings.unpacked(packed), *columns) == plain(meetings.state_of(rows), *columns)
    names = ["peer_id", "partner_id", "bytes_body", "bytes_needed", "iters", "world_before", "world_after", "row_clamped"]
    assert plain(meetings.packed_log(packed, 1, chosen), *names) == plain(meetings.log_of(rows, 1, chosen), *names)
    assert plain(meetings.packed_scores(packed), "peer_id", "page_id", "score") == plain(metrics.scores_of(meetings.state_of(rows)), "peer_id", "page_id", "score")


def test_a_query_runs_what_it_needs(spark):
    from fragrank.plans import workloads

    first = workloads.runs_of(spark, "/root/testdata/sf0.001", "products", ["base"], 1)[0]
    both = workloads.runs_of(spark, "/root/testdata/sf0.001", "products", ["base", "light_max"], 1)
    assert list(first.lab.configs) == ["base"] and both[0] is first and list(both[1].lab.configs) == ["light_max"]
