"""Selection, measures, synopses, sources, store, streams, churn and the oracles."""

import numpy as np
import pandas as pd
import pytest
from pyspark.sql import functions as F

import __spark_entry__ as entry
from fragrank import registry
from fragrank.functions import hashing, synopsis
from fragrank.operators import churn, crawl, graphs, metrics, ranking, search, selection
from fragrank.operators.state import EXT, PAGE, part
from fragrank.plans import config, sqlapi, workloads
from fragrank.plans.driver import Lab, run_meetings
from fragrank.sources import store, tables
from fragrank.streaming import feed
from tests.conftest import SMALL


@pytest.mark.parametrize("name", sorted(registry.oracle_sql()))
def test_oracle(agrees, name):
    agrees(name)


def test_entry(spark):
    rows = entry.entry(spark).collect()
    assert 0 < len(rows) <= 100 and all(r.score <= r.true_score + 1e-9 for r in rows)


def test_registry_is_whole():
    assert set(registry.oracle_sql()) <= set(registry.queries())


# Measures


def ranks(spark, *pages):
    return spark.createDataFrame([(p, 1.0 - k / 100) for k, p in enumerate(pages)], "page_id long, score double")


def test_footrule(spark):
    a, b, c = ranks(spark, 1, 2, 3, 4), ranks(spark, 2, 1, 3, 5), ranks(spark, 7, 8, 9, 10)
    f = lambda x, y, k=4: metrics.footrule_topk(x, y, k).first()[0]
    assert f(a, a) == 0 and f(a, c) == 1 and f(a, b) == f(b, a) == (1 + 1 + 0 + 1 + 1) / 20
    keyed = a.withColumn("run", F.lit("x")).unionByName(c.withColumn("run", F.lit("y")))
    assert {r.run: r.footrule for r in metrics.footrule_topk(keyed, a, 4, ["run"]).collect()} == {"x": 0.0, "y": 1.0}
    assert metrics.linear_score_error(b, a, 2).first()[0] == pytest.approx(0.01)


def test_targets_and_quartiles(spark):
    curve = spark.createDataFrame([("x", 10, 100, 0.3), ("x", 20, 200, 0.15), ("x", 30, 300, 0.18), ("y", 10, 50, 0.5)], "run string, meetings long, bytes long, footrule double")
    assert {r.run: r.meetings for r in metrics.meetings_to_target(curve, 0.2).collect()} == {"x": 20, "y": None}
    assert {r.run: r.bytes for r in metrics.bytes_to_target(curve, 0.2).collect()} == {"x": 200, "y": None}
    log = spark.createDataFrame([("x", 1, p, 1024 * (p + 1), 0) for p in range(4)], "run string, round int, peer_id int, bytes_body long, bytes_synopsis long")
    row = metrics.message_quartiles(log).first()
    assert (row.ordinal, row.q1, row.med, row.q3) == (1, 1.75, 2.5, 3.25)
    assert metrics.report(log.withColumn("merge_ms", F.lit(1.0)), ["run", "peer_id"], "cube").count() == 10


def test_report_of_precision(spark):
    found = spark.createDataFrame([(1, k, k) for k in range(1, 11)] + [(2, 5, 1)], "query_id int, doc_id long, rank int")
    right = spark.createDataFrame([(1, 1), (1, 2), (1, 99), (2, 4)], "query_id int, doc_id long")
    assert {r.query_id: r.precision for r in metrics.precision_at(found, right).collect()} == {1: 0.2, 2: 0.0}


# Synopses


def test_vectors_estimate_within_their_error(spark):
    sets = spark.range(4_000).select(F.explode(F.array(*[F.struct(F.lit(p).alias("peer_id"), F.col("id").alias("page_id")) for p in range(3)])).alias("x")).select("x.*")
    spread = F.pmod(F.xxhash64("page_id"), F.lit(hashing.PRIME).cast("long"))
    sets = sets.where("(peer_id = 0) or (peer_id = 1 and page_id < 2000) or (peer_id = 2 and page_id >= 1000)").withColumn("page_id", spread)
    found = {r.peer_id: r for r in synopsis.build_synopses(sets, 256, keys=("peer_id",)).collect()}
    truth = {0: 4_000, 1: 2_000, 2: 3_000}
    for p, row in found.items():
        assert row.n == truth[p] and abs(selection.estimate_size(np.array(row.mins)) - truth[p]) < 4 * truth[p] / 16
    exact = {(0, 1): 1.0, (1, 0): 0.5, (1, 2): 1 / 3, (2, 1): 0.5}
    report = {(r.peer_id_a, r.peer_id_b): (r.exact, r.estimate) for r in metrics.synopsis_error(sets, 256).collect()}
    for pair, value in exact.items():
        assert report[pair][0] == pytest.approx(value) and abs(report[pair][1] - value) < 0.2
    udaf = sets.groupBy("peer_id").agg(sqlapi.minwise_udaf(16)("page_id").alias("mins"))
    native = {r.peer_id: r.mins for r in synopsis.build_synopses(sets, 16, keys=("peer_id",)).collect()}
    assert {r.peer_id: r.mins for r in udaf.collect()} == native


def test_hash_is_portable(spark):
    a, b = hashing.coefficients(1, 7)[0]
    values = [0, 1, 2**31, 2**40 + 5]
    got = [r[0] for r in spark.createDataFrame([(v,) for v in values], "x long").select(hashing.linear(F.col("x"), a, b)).collect()]
    assert got == [(a * (v % hashing.PRIME) + b) % hashing.PRIME for v in values]


# Selection


def vectors_of(sets, successors, perms=256):
    coefficients = np.array(hashing.coefficients(perms), np.int64)
    mins = lambda s: ((coefficients[:, :1] * np.array(sorted(s), np.int64)[None, :] + coefficients[:, 1:]) % hashing.PRIME).min(1) if s else None
    return selection.Vectors({p: mins(s) for p, s in sets.items()}, {p: mins(s) for p, s in successors.items()}, {p: len(s) for p, s in sets.items()}, {p: len(s) for p, s in successors.items()})


def test_guided_choice_finds_the_giver_through_a_cache():
    """0 has met 2, which links to its pages; 1 overlaps 0 and hears of 2 from it."""
    a = set(range(100))
    v = vectors_of({0: a, 1: set(range(10, 110)), 2: set(range(500, 600)), 3: set(range(900, 950))}, {0: {500}, 1: {501}, 2: set(range(100)), 3: {7_000}})
    s = selection.Selector([0, 1, 2, 3], config.optimized(perms=256, random_every=10**6, revisit_prob=0.0), v)
    assert selection.containment(v, 2, 0) > 0.8 > 0.1 > selection.containment(v, 0, 2)
    s._learn(0, 2)
    s._swap(0, 1)
    assert 2 in s.cache[0] and s.candidates[1][2] > 0.5
    s.turn = 1
    assert s.wish(1, {0, 2, 3}.__contains__, lambda: 0) == (2, "candidate")
    assert s.wish(1, {0, 3}.__contains__, lambda: 3) == (3, "random")
    s._learn(1, 2)
    assert 2 not in s.candidates[1] and 2 in s.cache[1]
    s.forget({2})
    assert 2 not in s.cache[0] and s.peers == [0, 1, 3]


@pytest.mark.parametrize("schedule", ["matching", "snapshot", "sequential"])
def test_schedules_and_fairness(schedule):
    v = vectors_of({p: {p} for p in range(7)}, {p: {p + 1} for p in range(7)}, 16)
    s = selection.Selector(list(range(7)), config.optimized(schedule=schedule, random_every=3, perms=16), v)
    met = set()
    for _ in range(400):
        rows = s.choose()
        givers = [p for p, *_ in rows]
        assert len(set(givers)) == len(givers) == {"matching": 6, "snapshot": 7, "sequential": 2}[schedule]
        assert all(p != q for p, q, *_ in rows)
        met |= {frozenset((p, q)) for p, q, *_ in rows}
    assert len(met) == 21
    assert selection.Selector([4], config.light_max()).choose() == []


# Runs


def test_curves_fall_and_stay_below_the_truth(spark):
    nodes, links = workloads.network(spark, SMALL, "products")
    frag = crawl.crawl_fragments(nodes, links, 8)
    assert frag.select("page_id").distinct().count() == nodes.count()
    lab = Lab.create(nodes, links, frag, {"light_max": config.light_max(), "optimized": config.optimized(), "base": config.base()})
    curve = run_meetings(lab, 6, 50, 3).collect()
    by = {(r.run, r.round): r for r in curve}
    assert set(by) == {(n, r) for n in lab.configs for r in (0, 3, 6)}
    for name in lab.configs:
        assert by[name, 6].footrule < by[name, 0].footrule and by[name, 6].meetings == 24
    assert max(by[n, r].max_over for n in ("light_max", "optimized") for r in (0, 3, 6)) < 1e-9
    assert by["optimized", 6].bytes > by["optimized", 3].bytes > 0
    assert {r.share > 0 for r in metrics.synopsis_share(lab.log.where("run = 'optimized'")).collect()} == {True}
    storage = metrics.storage_report(lab.state).where("run = 'base'")
    assert storage.agg(F.sum("pages")).first()[0] == frag.count()


def test_churn(spark):
    nodes, links = workloads.network(spark, SMALL, "products")
    frag = crawl.crawl_fragments(nodes, links, 6)
    lab = Lab.create(nodes, links, frag, {"x": config.light_max()})
    lab.step()
    left = churn.apply_churn(lab.state, [2, 3])
    assert {r[0] for r in left.select("peer_id").distinct().collect()} == {0, 1, 4, 5}
    new = spark.createDataFrame([(2, p) for p in range(20)] + [(0, p) for p in range(10)], "peer_id int, page_id long")
    back = churn.apply_churn(left, join=new.where("peer_id = 2"), recrawl=new.where("peer_id = 0"), links=links, nodes=nodes, n_total=lab.n_total)
    assert part(back, PAGE, a="p").where("peer_id in (0, 2)").count() == 30 and part(back, EXT, a="p").where("peer_id = 0").count() == 0


def test_fragments_and_counting(spark):
    nodes, links = workloads.network(spark, SMALL, "products")
    hosted = crawl.host_three_of_four(nodes)
    assert hosted.count() == 3 * nodes.count() and hosted.groupBy("page_id").count().select("count").distinct().count() == 1
    assert crawl.identical(nodes, 3).count() == 3 * nodes.count()
    assert crawl.estimate_total_pages(hosted) == nodes.count()
    assert abs(crawl.estimate_total_pages(hosted, "minwise", 256) / nodes.count() - 1) < 0.25
    some = crawl.crawl_fragments(nodes, links, 8, seeds=2, depth=1, coverage="as_is")
    inner, inside = crawl.restrict(nodes, links, some)
    assert inner.count() == some.select("page_id").distinct().count() and inner.agg(F.sum("out_deg")).first()[0] == inside.count()


def test_neighbours_of_many_vectors_are_exact(spark, tmp_path):
    n, k = 20_500, 3
    vectors = np.random.default_rng(3).standard_normal((n, 8)).astype(np.float32)
    rows = pd.DataFrame({"vec_id": np.arange(n), "embedding": list(vectors), "label": np.zeros(n, np.int32)})
    rows.to_parquet(tmp_path / "embeddings.parquet")
    got = graphs.graph_embeddings(spark, str(tmp_path), k).toPandas()
    assert (got.groupby("src").size() == k).all() and got["src"].nunique() == n
    vectors = vectors.astype(float)
    unit = vectors / np.linalg.norm(vectors, axis=1, keepdims=True)
    asked = np.arange(0, n, 97)
    cosine = np.round(unit[asked] @ unit.T, 9)
    cosine[np.arange(len(asked)), asked] = -2
    due = {(s, d) for s, row in zip(asked.tolist(), np.argsort(-cosine, kind="stable")[:, :k].tolist(), strict=True) for d in row}
    assert due == set(got[got["src"] % 97 == 0].itertuples(index=False, name=None))


@pytest.mark.parametrize("size", ["0.01", "0.1"])
def test_neighbours_by_pivots_have_recall(spark, size):
    d = f"/root/testdata/sf{size}"
    exact, near = ({tuple(r) for r in graphs.graph_embeddings(spark, d, how=h).collect()} for h in ("exact", "pivots"))
    assert len(near) == len(exact) and len(exact & near) / len(exact) >= 0.9
    blocks = {tuple(r) for r in graphs.graph_embeddings(spark, d, how="pivots", block=20).collect()}
    assert blocks == near


def test_passages_inside_longer_words(spark):
    docs = spark.createDataFrame([(1, "an international houseboat floats"), (2, "national house"), (3, "a national  house"), (4, None)], "doc_id long, text string")
    items = spark.createDataFrame([(1, "national house"), (2, "ternational houseboat flo"), (3, "boat")], "item_id long, text string")
    got = {(r.query_id, r.doc_id) for r in search.passage_qrels(docs, items).collect()}
    assert got == {(1, 1), (1, 2), (2, 1), (3, 1)}


def test_overlaps_of_too_many_owners(spark, monkeypatch):
    monkeypatch.setattr(synopsis, "MAX_PAIRS", 50)
    with pytest.raises(ValueError):
        synopsis.exact_overlap(spark.range(10).selectExpr("cast(id as int) peer_id", "1L page_id"))


def test_links_of_a_database(spark):
    links = spark.range(100).selectExpr("id src", "id * 7 % 100 dst")
    url, driver = "jdbc:derby:memory:fragrank;create=true", "org.apache.derby.jdbc.EmbeddedDriver"
    links.write.jdbc(url, "edges", "overwrite", {"driver": driver})
    got = tables.read_jdbc(spark, url, "edges", "src", (0, 100), 4, driver=driver)
    assert got.rdd.getNumPartitions() == 4 and sorted(map(tuple, got.collect())) == [(k, k * 7 % 100) for k in range(100)]


def test_blend_sees_all_results_of_an_owner(spark):
    text = spark.createDataFrame([(1, d, float(200 - d)) for d in range(100)], "query_id int, doc_id long, score double")
    authority = spark.createDataFrame([(d, 1.0 if d == 55 else 0.0) for d in range(100)], "page_id long, score double")
    hosted = spark.createDataFrame([(p, d) for p in (0, 1) for d in range(100)], "peer_id int, page_id long")
    routes = spark.createDataFrame([(1, 0), (1, 1)], "query_id int, peer_id int")
    got = search.top_results(search.blended_results(text, authority, routes, hosted))
    due = search.top_results(search.score_blend(text, authority))
    rows = lambda df: sorted((r.doc_id, r.score, r.rank) for r in df.collect())
    assert rows(got) == rows(due) and 55 in {r[0] for r in rows(got)}


def test_components_and_levels(spark):
    keep = store.Store(spark).keep
    links = spark.createDataFrame([(k, k + 1) for k in range(10)] + [(20, 21)], "src long, dst long")
    found = {r.page_id: r.component for r in graphs.connected_components(links, keep).collect()}
    assert {found[k] for k in range(11)} == {0} and found[21] == 20
    levels = {r.page_id: r.level for r in graphs.bfs_levels(links, spark.createDataFrame([(3,)], "page_id long"), 2, keep).collect()}
    assert levels == {3: 0, 4: 1, 5: 2}


def test_as_of_scores(spark):
    history = spark.createDataFrame([(1, 0, 0.1), (1, 3, 0.2), (1, 9, 0.5)], "page_id long, round int, score double")
    at = spark.createDataFrame([(1, 5), (1, 0)], "page_id long, at int")
    assert {r.at: r.score for r in ranking.as_of_scores(history, at).collect()} == {5: 0.2, 0: 0.1}


def test_search_routes_to_hosts(spark):
    docs = spark.createDataFrame([(1, "apple apple pear"), (2, "apple plum"), (3, "plum plum plum")], "doc_id long, text string")
    post = search.postings(docs)
    queries = spark.createDataFrame([(1, "plum")], "query_id int, term string")
    hosted = spark.createDataFrame([(0, 1), (1, 2), (2, 3), (2, 2)], "peer_id int, page_id long")
    assert {(r.query_id, r.peer_id) for r in search.route_query(queries, post, hosted, 0, 1).collect()} == {(1, 0), (1, 2)}
    text = search.score_tfidf(queries, post, search.idf(post, 3))
    assert [r.doc_id for r in search.top_results(text).orderBy("rank").collect()] == [3, 2]
    authority = spark.createDataFrame([(2, 0.9), (3, 0.1)], "page_id long, score double")
    blend = search.top_results(search.score_blend(text, authority, 0.3, 0.7))
    assert [r.doc_id for r in blend.orderBy("rank").collect()] == [2, 3]
    weighted = search.route_query(queries, post, hosted, 0, 1, authority, 1.0)
    assert weighted.count() == 2


# Sources, store, SQL, streams


@pytest.mark.parametrize("fmt", ["parquet", "orc", "json", "csv", "tsv", "text"])
def test_edges_round_trip(spark, tmp_path, fmt):
    links = spark.createDataFrame([(1, 2), (3, 4)], "src long, dst long")
    tables.write_edges(links, f"{tmp_path}/e", fmt)
    assert sorted(map(tuple, tables.read_edges(spark, f"{tmp_path}/e", fmt).collect())) == [(1, 2), (3, 4)]


def test_store_commits_versions(spark, tmp_path):
    nodes, links = workloads.network(spark, SMALL, "products")
    lab = Lab.create(nodes, links, crawl.crawl_fragments(nodes, links, 4), {"x": config.light_max()})
    path = f"{tmp_path}/state"
    store.save_state(lab.state, path, 0)
    lab.step()
    store.save_state(lab.state, path, 1)
    assert store.Store(spark, path).last() == 1
    assert store.load_state(spark, path).count() == lab.state.count() and store.load_state(spark, path, 0).count() > 0
    with pytest.raises(ValueError):
        store.load_state(spark, f"{tmp_path}/nothing")
    sqlapi.register(spark, path)
    assert spark.sql("select count(*) from fragrank_ranking").first()[0] == nodes.count()
    assert spark.sql("select peer, size(fragrank_minwise(page)) n from values (1, 5L), (1, 6L) t(peer, page) group by peer").collect()[0].n == 64
    assert spark.sql("select fragrank_containment(array(1L, 2L), 2, array(1L, 2L), 2)").first()[0] == 1.0
    rows = spark.sql("""select * from fragrank_extract_links('<a href="/x?q">1</a> <a href="http://B.c/y">2</a> <a href="/x?q">3</a>', 'own')""").collect()
    assert sorted(map(tuple, rows)) == [("b.c", "/y"), ("own", "/x")]


def events(spark, rows):
    return spark.createDataFrame([(i, t, u, k, 1.0, f'{{"k": {n}}}') for i, t, u, k, n in rows], "event_id long, at_text string, user_id long, event_type string, value double, props string").selectExpr("event_id", "cast(at_text as timestamp_ntz) ts", "user_id", "event_type", "value", "props")


def test_streams_late_rows_and_joins(spark, tmp_path):
    first = [(1, "2024-01-01 00:00:00", 1, "click", 5), (2, "2024-01-01 00:10:00", 1, "purchase", 6), (2, "2024-01-01 00:10:00", 1, "purchase", 6), (3, "2024-01-05 00:00:00", 2, "click", 7)]
    late = [(4, "2024-01-01 00:00:30", 1, "click", 8), (5, "2024-01-09 00:00:00", 2, "click", 9)]
    path = f"{tmp_path}/in"
    events(spark, first).coalesce(1).write.parquet(path)
    counted = lambda: feed.to_folder(feed.windowed_counts(feed.read_events(spark, path)), f"{tmp_path}/c1", "append")
    assert {(str(r.start), r.n) for r in counted().where("event_type = 'click'").collect()} == {("2024-01-01 00:00:00", 1)}
    events(spark, late).coalesce(1).write.mode("append").parquet(path)
    assert {(str(r.start), r.n) for r in counted().where("event_type = 'click'").collect()} == {("2024-01-01 00:00:00", 1), ("2024-01-05 00:00:00", 1)}
    updated = feed.to_folder(feed.windowed_counts(feed.read_events(spark, path)), f"{tmp_path}/c5", "update", ["start", "event_type"])
    events(spark, [(6, "2024-01-09 01:00:00", 2, "click", 9), (7, "2024-01-01 00:00:40", 1, "click", 8)]).coalesce(1).write.mode("append").parquet(path)
    updated = feed.to_folder(feed.windowed_counts(feed.read_events(spark, path)), f"{tmp_path}/c5", "update", ["start", "event_type"])
    assert {(str(r.start), r.n) for r in updated.where("event_type = 'click' and start > '2024-01-08'").collect()} == {("2024-01-09 00:00:00", 2)}
    once = feed.to_folder(feed.deduplicated(feed.read_events(spark, path)), f"{tmp_path}/c2", "append")
    assert sorted(r.event_id for r in once.collect())[:2] == [1, 2] and once.count() >= 4
    bought = feed.to_folder(feed.clicks_then_purchases(feed.read_events(spark, path)), f"{tmp_path}/c3", "append")
    assert {(r.click_id, r.purchase_id) for r in bought.collect()} >= {(1, 2)}
    items = spark.createDataFrame([(5, "a"), (7, "b")], "item long, category string")
    named = feed.to_folder(feed.clicks_with_static(feed.read_events(spark, path), items).select("event_id", "category"), f"{tmp_path}/c4", "append")
    assert {(r.event_id, r.category) for r in named.collect()} == {(1, "a"), (3, "b")}


def test_late_rows_are_counted(spark, tmp_path):
    path = f"{tmp_path}/in"
    for k, rows in enumerate(([(1, "2024-01-09 00:00:00", 1, "click", 5)], [(2, "2024-01-01 00:00:00", 1, "click", 5), (3, "2024-01-09 00:00:00", 1, "click", 5)])):
        events(spark, rows).coalesce(1).write.mode("append").parquet(path)
        stream = feed.windowed_counts(feed.read_events(spark, path)).writeStream.outputMode("update").option("checkpointLocation", f"{tmp_path}/c").trigger(availableNow=True)
        query = stream.foreachBatch(lambda df, _: df.count()).start()
        query.awaitTermination()
        assert feed.late_rows(query) == k


def test_ranking_is_kept_up_with_a_stream(spark, tmp_path):
    """Two batches of links; after each the owners' scores lie below the truth of all links so far, and a restart repeats nothing."""
    pages = spark.range(60).selectExpr("id page_id", "cast(id % 3 as int) category")
    frag = spark.range(60).selectExpr("cast(id % 3 as int) peer_id", "id page_id").unionByName(spark.range(20).selectExpr("0 peer_id", "id page_id")).distinct()
    path, made = f"{tmp_path}/in", [spark.range(200 * k, 200 * k + 200).selectExpr("id % 60 src", "(id * 7 + id div 9) % 60 dst") for k in range(2)]
    seen = None
    for k, links in enumerate(made):
        links.coalesce(1).write.mode("append").parquet(path)
        stream = spark.readStream.schema("src long, dst long").option("maxFilesPerTrigger", 1).parquet(path)
        for _ in range(2):
            feed.keep_ranking(stream, pages, frag, {"x": config.light_max(tol=1e-13)}, f"{tmp_path}/state", rounds=6).awaitTermination()
            assert store.Store(spark, f"{tmp_path}/state").last() == k
        seen = links if seen is None else seen.unionByName(links)
        now = graphs.normalize_links(seen)
        truth = {r.page_id: r.score for r in ranking.global_rank(graphs.nodes_of(now, pages), now).collect()}
        got = {(r.peer_id, r.page_id): r.score for r in part(store.load_state(spark, f"{tmp_path}/state"), PAGE, a="page_id", v="score").collect()}
        assert len(got) == frag.count() and all(s <= truth[p] + 1e-9 for (_, p), s in got.items())
        alone = Lab.create(graphs.nodes_of(now, pages), now, frag, {"x": config.light_max()})
        apart = sum(truth[r.page_id] - r.score for r in metrics.scores_of(alone.state).collect())
        assert sum(truth[p] - s for (_, p), s in got.items()) < 0.8 * apart


def test_changed_links(spark):
    nodes, links = workloads.network(spark, SMALL, "products")
    lab = Lab.create(nodes, links, crawl.crawl_fragments(nodes, links, 6), {"x": config.light_max()})
    lab.step()
    fewer = links.where("src % 5 > 0 and dst <> 3")
    pages = graphs.nodes_of(fewer, nodes.where("page_id <> 3").select("page_id", "category"))
    again = Lab.resume(pages, fewer, churn.relink(lab.state, fewer, pages, pages.count()), lab.configs, pages.count(), lab.round)
    again.restart()
    again.step()
    own = part(again.state, PAGE, a="page_id", b="out_deg", v="score").join(pages.withColumnRenamed("out_deg", "due"), "page_id")
    assert own.count() == lab.frag_pages.where("page_id <> 3").count() and own.where("out_deg <> due").isEmpty()
    assert metrics.bound_report(metrics.scores_of(again.state), again.truth()).first().max_over < 1e-9


def test_old_rounds_are_dropped(spark):
    import os

    nodes, links = workloads.network(spark, SMALL, "products")
    lab = Lab.create(nodes, links, crawl.crawl_fragments(nodes, links, 4), {"x": config.light_max()})
    run_meetings(lab, 5, 50)
    held = [x for x in os.listdir(lab.store.path) if x.startswith(("round-", "scores-"))]
    assert sum(x.startswith("round-") for x in held) <= 3 and not [x for x in held if x.startswith("scores-")]
    assert lab.log.select("round").distinct().count() == 5 and lab.ranking().count() == nodes.count()


def test_solver_follows_the_state(spark):
    """An owner that outgrows a task's bytes with what it learns goes on by joins."""
    nodes, links = workloads.network(spark, SMALL, "products")
    frag = crawl.crawl_fragments(nodes, links, 4)
    lab = Lab.create(nodes, links, frag, {"x": config.light_max(fixed_iters=3)})
    sizes = lab.state.groupBy("peer_id").agg(F.sum(F.when(F.col("kind") == PAGE, 20).when(F.col("kind") == 2, 16).otherwise(0)).alias("b"))
    lab.configs["x"] = lab.configs["x"].but(arrow_max_bytes=2 * sizes.agg(F.max("b")).first()[0])
    assert lab.solvers() == {"x": "arrow"}
    lab.step()
    assert lab.solvers() == {"x": "sql"}
    lab.step()
    assert lab.ranking().count() == nodes.count()


def test_owners_of_unlike_size(spark):
    nodes, links = workloads.network(spark, "/root/testdata/sf0.01", "products")
    frag = crawl.crawl_fragments(nodes, links, 40, unlike=True)
    sizes = [r["count"] for r in frag.groupBy("peer_id").count().collect()]
    assert len(sizes) == 40 and max(sizes) > 4 * min(sizes) and frag.select("page_id").distinct().count() == nodes.count()


def test_crawl_feed_streams_what_it_reads(spark, tmp_path):
    from fragrank.sources import crawl_feed

    crawl_feed.register(spark)
    options = {"links": 2_500, "pages": 90, "parts": 3, "batch": 1_000}
    due = sorted(map(tuple, spark.read.format("fragrank_crawl").options(**options).load().collect()))
    query = spark.readStream.format("fragrank_crawl").options(**options).load().writeStream.format("parquet").option("checkpointLocation", f"{tmp_path}/c").start(f"{tmp_path}/out")
    query.processAllAvailable()
    query.stop()
    assert sorted(map(tuple, spark.read.parquet(f"{tmp_path}/out").collect())) == due and len(due) == 2_500


def test_crawl_feed_and_schedule_read_tables(spark):
    """The feed's links are those that the source makes of the same numbers, and a smaller table has fewer owners."""
    from fragrank.sources import crawl_feed

    numbers = range(3, 40_003, 4_000)
    got = crawl_feed.links_of(spark.createDataFrame([(i,) for i in numbers], "i long"), 700).collect()
    assert list(map(tuple, got)) == [next(crawl_feed.made(i, i + 1, 700)) for i in numbers]
    for name, table in (("crawl_feed", "lineitem"), ("pair_schedule_random", "part")):
        read = []
        with pytest.MonkeyPatch.context() as patch:
            at = "fragrank.registry.read_table" if name == "crawl_feed" else "fragrank.operators.graphs.read_table"
            patch.setattr(at, lambda s, d, t: read.append(t) or spark.read.parquet(f"{d}/{t}.parquet"))
            registry.queries()[name](spark, SMALL).count()
        assert read == [table]


def test_tables_are_checked(spark, tmp_path):
    spark.range(3).selectExpr("id doc_id", "1 quality", "'x' toxic").write.parquet(f"{tmp_path}/labels.parquet")
    with pytest.raises(ValueError, match="labels.toxic is string"):
        tables.read_table(spark, str(tmp_path), "labels")
    for name in tables.SCHEMAS:
        assert tables.read_table(spark, SMALL, name).columns


def test_bucketed_table_joins_without_a_shuffle(spark):
    from fragrank.plans.explain import exchanges

    tables.save_bucketed(spark.range(100).selectExpr("cast(id % 7 as int) peer_id", "id page_id"), "fragrank_bucketed", 4)
    try:
        own = spark.table("fragrank_bucketed")
        assert exchanges(own.groupBy("peer_id").count()) == 0 and own.count() == 100
    finally:
        spark.sql("drop table fragrank_bucketed")


def test_rest_of_the_package_stands_alone():
    import ast
    import pathlib

    root = pathlib.Path(registry.__file__).parent
    for path in root.rglob("*.py"):
        if "llm" not in path.parts:
            names = [n.module or "" for n in ast.walk(ast.parse(path.read_text())) if isinstance(n, ast.ImportFrom)]
            assert not any("llm" in n for n in names), path
