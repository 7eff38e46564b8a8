"""Names of the engine's queries, with their DuckDB counterparts."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from fragrank.functions import synopsis
from fragrank.operators import chain, churn, crawl, graphs, meetings, metrics, ranking, relational, search, selection
from fragrank.operators.state import EXT, EXT_LINK, LINK, PAGE, WORLD, create_state, part
from fragrank.oracle import sql
from fragrank.plans import config, driver, sqlapi, workloads
from fragrank.sources import crawl_feed, tables
from fragrank.sources.store import Store, load_state, save_state
from fragrank.sources.tables import read_table
from fragrank.streaming import feed

PEERS = sql.PEERS
FIRST = config.light_max(fixed_iters=sql.RANK_STEPS)
FIXED = config.light_max(fixed_iters=sql.STEPS)
JOINED = config.light_max(fixed_iters=sql.JOIN_STEPS)
MAX_PAIRED = 5_000  # owners all of whose pairs are looked at; a selector looks along candidates alone
_kept: dict = {}


def once(spark: SparkSession, key: tuple, make: Callable[[], DataFrame]) -> DataFrame:
    """A table that several queries need, written once a session."""
    at = (spark.sparkContext.applicationId, *key)
    if at not in _kept:
        _kept[at] = Store(spark).keep(make(), "table")
    return _kept[at]


def network(spark: SparkSession, d: str, name: str) -> tuple[DataFrame, DataFrame]:
    links = once(spark, (d, name, "links"), lambda: graphs.GRAPHS[name][0](spark, d))
    return once(spark, (d, name, "nodes"), lambda: graphs.nodes_of(links, graphs.GRAPHS[name][1](spark, d))), links


def hosted_state(spark: SparkSession, d: str) -> tuple[DataFrame, int]:
    nodes, links = network(spark, d, "products")
    n = nodes.count()
    return once(spark, (d, "hosted"), lambda: create_state(crawl.host_three_of_four(nodes), links, nodes, n, ["fixed"])), n


def hosted_init(spark: SparkSession, d: str, by: str = "arrow") -> tuple[DataFrame, int]:
    state, n = hosted_state(spark, d)
    make = (lambda: meetings.init_peers(state, n, {"fixed": FIRST})) if by == "arrow" else (lambda: chain.init_peers_sql(state, n, JOINED))
    return once(spark, (d, "init", by), make), n


def chosen(state: DataFrame, partner: str) -> DataFrame:
    """Everybody meets the owner that the expression ``partner`` names."""
    return part(state, WORLD).select("run", "peer_id", F.expr(partner).cast("int").alias("partner_id"), F.lit("fixed").alias("reason"), F.lit(0).cast("long").alias("bytes_synopsis"))


NEIGHBOUR = "case when peer_id % 2 = 0 then peer_id + 1 else peer_id - 1 end"
CROSSED = "case when peer_id % 4 < 2 then peer_id + 2 else peer_id - 2 end"
ACROSS = "case when floor(peer_id / 4) % 2 = 0 then peer_id + 4 else peer_id - 4 end"


def neighbours(state: DataFrame) -> DataFrame:
    """Everybody meets the neighbour 2i, 2i + 1."""
    return chosen(state, NEIGHBOUR)


def met(spark: SparkSession, d: str, merge: str, combine: str, by: str = "arrow") -> DataFrame:
    state, n = hosted_init(spark, d, "sql" if by == "sql" else "arrow")
    cfg = (JOINED if by == "sql" else FIXED).but(merge=merge, combine=combine)

    def make() -> DataFrame:
        if by == "arrow":
            return meetings.meeting_round(state, neighbours(state), n, {"fixed": cfg})
        if by == "cogroup":
            return meetings.merge_cogrouped(state, neighbours(state), n, cfg)
        return (chain.meet_light_sql if merge == "light" else chain.meet_full_sql)(state, neighbours(state), n, cfg)

    return once(spark, (d, "met", merge, combine, by), make)


def third_state(spark: SparkSession, d: str, merge: str, combine: str) -> DataFrame:
    """The state after everybody met their neighbour, then the owner two apart, then one of the next category."""
    state, n = hosted_init(spark, d)
    cfg = FIXED.but(merge=merge, combine=combine)
    for turn, partner in enumerate((NEIGHBOUR, CROSSED, ACROSS)):
        state = once(spark, (d, "turn", merge, combine, turn), lambda s=state, p=partner: meetings.state_of(meetings.meeting_round(s, chosen(s, p), n, {"fixed": cfg})))
    return state


def third_meeting(spark: SparkSession, d: str, merge: str, combine: str) -> DataFrame:
    """peer_id, kind, a, b, score: all that owners hold after three rounds."""
    state = third_state(spark, d, merge, combine)
    names = {PAGE: "page", WORLD: "world", EXT: "ext", EXT_LINK: "ext_link"}
    kind = F.coalesce(*[F.when(F.col("kind") == k, F.lit(v)) for k, v in names.items()])
    outside, listed = F.col("kind") == WORLD, F.col("kind").isin(EXT, EXT_LINK)
    return state.where(F.col("kind") != LINK).select("peer_id", kind.alias("kind"), F.when(outside, F.lit(-1)).otherwise(F.col("a")).alias("a"), F.when(listed, F.col("b")).alias("b"), F.round("v", 9).alias("score"))


def guided(spark: SparkSession, d: str, *partners) -> selection.Selector:
    """The hosting owners' selector after rounds in which everybody met the partner that a function names."""
    state, _ = hosted_state(spark, d)
    cfg = config.optimized()
    s = selection.Selector(sorted(r.peer_id for r in part(state, WORLD).collect()), cfg, selection.Vectors.of(state, "fixed", cfg))
    for partner in partners:
        s.after([(p, partner(p)) for p in s.peers if p < partner(p)])
    return s


def neighbour(p: int) -> int:
    return p ^ 1


def two_apart(p: int) -> int:
    return p ^ 2


def cache_after_meeting(spark: SparkSession, d: str) -> DataFrame:
    rows = [(p, q, round(c, 8)) for p, own in guided(spark, d, neighbour).cache.items() for q, c in own.items()]
    return spark.createDataFrame(rows, "peer_id int, cached_id int, containment double")


def candidate_ranking(spark: SparkSession, d: str) -> DataFrame:
    """peer_id, candidate_id, containment, rank of the pre-meetings after two rounds."""
    rows = []
    for p, own in guided(spark, d, neighbour, two_apart).candidates.items():
        rows += [(p, q, round(-c, 8), k) for k, (c, q) in enumerate(sorted((-c, q) for q, c in own.items() if c > 0), 1)]
    return spark.createDataFrame(rows, "peer_id int, candidate_id int, containment double, rank int")


def guided_choice(spark: SparkSession, d: str) -> DataFrame:
    """peer_id, partner_id, reason of the third round (M11c to M11e)."""
    return spark.createDataFrame(guided(spark, d, neighbour, two_apart).pairs(), "peer_id int, partner_id int, reason string")


def pair_schedule_random(spark: SparkSession, d: str) -> DataFrame:
    """turn, peer_id, partner_id of six random rounds of the owners that crawl the products."""
    owners = crawl.crawl_seeds(graphs.products_pages(spark, d), PEERS).select("peer_id").distinct().collect()  # ids alone
    s = selection.Selector(sorted(r.peer_id for r in owners), config.light_max())
    rows = [(t, p, q) for t in range(6) for p, q, *_ in s.choose()]
    return spark.createDataFrame(rows, "turn int, peer_id int, partner_id int")


def synopsis_error(spark: SparkSession, d: str) -> DataFrame:
    state, _ = hosted_state(spark, d)
    return rounded(metrics.synopsis_error(part(state, PAGE, a="page_id").select("peer_id", "page_id")), 8, "exact", "estimate")


def crawl_feed_links(spark: SparkSession, d: str) -> DataFrame:
    """src, dst of a link for each order line, numbered by its keys: the feed's law over a table's numbers."""
    number = F.col("l_orderkey") * 8 + F.col("l_linenumber")
    return crawl_feed.links_of(read_table(spark, d, "lineitem").select(number.alias("i")), 700)


def churn_state(spark: SparkSession, d: str) -> DataFrame:
    """peer_id, kind, a, b, score after every eighth owner left and the ones after them crawled disjoint blocks."""
    nodes, links = network(spark, d, "products")
    state, n = hosted_init(spark, d)
    blocks = crawl.disjoint(nodes, 40).where("peer_id % 8 = 1")
    after = churn.apply_churn(state, list(range(0, 40, 8)), recrawl=blocks, links=links, nodes=nodes, n_total=n)
    kind = F.when(F.col("kind") == PAGE, "page").when(F.col("kind") == WORLD, "world").otherwise("link")
    return after.where(F.col("kind").isin(PAGE, WORLD, LINK)).select("peer_id", kind.alias("kind"), "a", F.when(F.col("kind") == LINK, F.col("b")).alias("b"), F.round("v", 9).alias("score"))


def as_of(spark: SparkSession, d: str) -> DataFrame:
    """page_id, at, score: of owner 0's pages after rounds 0, 1 and 3 the newest score known at rounds 0, 2 and 5."""
    state, _ = hosted_init(spark, d)
    states = {0: state, 1: met(spark, d, "light", "max_keep"), 3: third_state(spark, d, "light", "max_keep")}
    own = metrics.union_all([part(s, PAGE, a="page_id", v="score").where("peer_id = 0").select("page_id", F.lit(k).alias("round"), "score") for k, s in states.items()])
    at = own.select("page_id").distinct().select("page_id", F.explode(F.array(*[F.lit(k) for k in (0, 2, 5)])).alias("at"))
    return rounded(ranking.as_of_scores(own, at), 9, "score")


def edges_round_trip(spark: SparkSession, d: str) -> DataFrame:
    """format, src, dst of the products' links written and read in every format."""
    links, path = network(spark, d, "products")[1], Store(spark).path
    out = []
    for fmt in ("parquet", "orc", "json", "csv", "tsv", "text"):
        tables.write_edges(links, f"{path}/{fmt}", fmt)
        out.append(tables.read_edges(spark, f"{path}/{fmt}", fmt).select(F.lit(fmt).alias("format"), "src", "dst"))
    return metrics.union_all(out)


def saved_state(spark: SparkSession, d: str) -> str:
    """A folder with two versions of the hosting owners' state, the second after their first solve."""
    path = Store(spark).path
    save_state(hosted_state(spark, d)[0], path, 0)
    save_state(hosted_init(spark, d)[0], path, 1)
    return path


def sql_names(spark: SparkSession, d: str) -> DataFrame:
    sqlapi.register(spark, saved_state(spark, d))
    return spark.sql("select page_id, round(score, 9) score from fragrank_ranking")


def minwise_in_sql(spark: SparkSession, d: str) -> DataFrame:
    sqlapi.register(spark)
    part(hosted_state(spark, d)[0], PAGE, a="page_id").createOrReplaceTempView("fragrank_held")
    return spark.sql("select peer_id, posexplode(mins) as (perm, least) from (select peer_id, fragrank_minwise(page_id) mins from fragrank_held group by peer_id)")


def components_products(spark: SparkSession, d: str) -> DataFrame:
    """page_id, component of the products over the first-choice links."""
    _, links = network(spark, d, "products")
    few = links.groupBy("src").agg(F.min("dst").alias("dst")).where("src % 3 = 0")
    return once(spark, (d, "components"), lambda: graphs.connected_components(few, Store(spark).keep))


def levels_products(spark: SparkSession, d: str) -> DataFrame:
    """page_id, level within three links of product 0."""
    nodes, links = network(spark, d, "products")
    return graphs.bfs_levels(links, nodes.where("page_id = 0"), 3, Store(spark).keep)


def scores(state: DataFrame, world: bool = True) -> DataFrame:
    """peer_id, page_id, score; the outside is page -1."""
    pages = part(state, PAGE, a="page_id", v="score")
    if world:
        pages = pages.unionByName(part(state, WORLD, v="score").withColumn("page_id", F.lit(-1).cast("long")))
    return pages.select("peer_id", "page_id", F.round("score", 9).alias("score"))


def crawled(spark: SparkSession, d: str) -> DataFrame:
    nodes, links = network(spark, d, "products")
    return once(spark, (d, "crawled"), lambda: crawl.crawl_fragments(nodes, links, PEERS))


def rank_of(spark: SparkSession, d: str, name: str, dangling: str = "uniform", solver: str = "arrow") -> DataFrame:
    return once(spark, (d, name, "rank", dangling, solver), lambda: ranking.global_rank(*network(spark, d, name), fixed_iters=30 if solver == "sql" else sql.RANK_STEPS, dangling=dangling, solver=solver))


def rounded(df: DataFrame, digits: int, *names: str) -> DataFrame:
    return df.withColumns({n: F.round(n, digits) for n in names})


def settled(df: DataFrame) -> DataFrame:
    """Scores without the last digits, which the order of sums decides, so equal pages tie everywhere."""
    return rounded(df, 12, "score")


def vectors(spark: SparkSession, d: str) -> DataFrame:
    state, _ = hosted_state(spark, d)
    sets = part(state, PAGE, a="page_id").select(F.lit("local").alias("kind"), "peer_id", "page_id")
    sets = sets.unionByName(part(state, LINK, b="page_id").select(F.lit("successors").alias("kind"), "peer_id", "page_id").distinct())
    return once(spark, (d, "vectors"), lambda: synopsis.build_synopses(sets))


def vector_pairs(spark: SparkSession, d: str, kind_a: str, kind_b: str) -> DataFrame:
    """All pairs of owners, as long as they are few."""
    v = vectors(spark, d)
    if v.count() > 2 * MAX_PAIRED:
        raise ValueError(f"more than {MAX_PAIRED} owners are not paired")
    side = lambda s, kind: v.where(F.col("kind") == kind).select(*[F.col(c).alias(f"{c}_{s}") for c in ("peer_id", "n", "mins")])
    return side("a", kind_a).join(F.broadcast(side("b", kind_b)), F.col("peer_id_a") != F.col("peer_id_b"))


def contained() -> Column:
    return F.round(synopsis.est_containment(F.col("mins_a"), F.col("n_a"), F.col("mins_b"), F.col("n_b")), 8)


def local_ranking(spark: SparkSession, d: str) -> DataFrame:
    return ranking.total_ranking(metrics.scores_of(hosted_init(spark, d)[0]), keys=())


def texts(spark: SparkSession, d: str) -> DataFrame:
    return once(spark, (d, "postings"), lambda: search.postings(read_table(spark, d, "documents")))


def asked(spark: SparkSession, d: str) -> tuple[DataFrame, DataFrame, int]:
    n = read_table(spark, d, "documents").count()
    weights = search.idf(texts(spark, d), n)
    return once(spark, (d, "asked"), lambda: search.common_queries(weights, n)), weights, n


def results(spark: SparkSession, d: str, blend: bool) -> DataFrame:
    queries, weights, _ = asked(spark, d)
    found = search.score_tfidf(queries, texts(spark, d), weights)
    return search.top_results(search.score_blend(found, rank_of(spark, d, "documents")) if blend else found)


def good(spark: SparkSession, d: str) -> DataFrame:
    return read_table(spark, d, "labels").where("quality = 1").select("doc_id").distinct()


def precision(spark: SparkSession, d: str, blend: bool) -> DataFrame:
    found = results(spark, d, blend)
    right = found.select("query_id", "doc_id").join(good(spark, d), "doc_id").select("query_id", "doc_id")
    return rounded(metrics.precision_at(found, right), 6, "precision")


def stream(spark: SparkSession, d: str) -> DataFrame:
    return feed.with_time(spark.readStream.schema(feed.EVENTS).option("pathGlobFilter", "events.parquet").parquet(d))


def streamed(make: Callable[[DataFrame], DataFrame], mode: str, keys: list[str] | None = None) -> Callable[[SparkSession, str], DataFrame]:
    return lambda spark, d: feed.to_folder(make(stream(spark, d)), Store(spark).path, mode, keys)


def ranking_of_stream(spark: SparkSession, d: str) -> DataFrame:
    """page_id, score of the items by all clicks of the stream, kept up by one owner of everything (M12 over a stream)."""
    path = Store(spark).path
    items = graphs.clicked_items(spark, d)
    feed.keep_ranking(feed.transitions(stream(spark, d)), items, crawl.single(items), {"fixed": FIRST}, path, rounds=0).awaitTermination()
    return rounded(part(load_state(spark, path), PAGE, a="page_id", v="score").drop("run", "peer_id"), 8, "score")


def ntz(df: DataFrame, *names: str) -> DataFrame:
    return df.withColumns({n: F.col(n).cast("timestamp_ntz") for n in names})


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Top pages of the total ranking after three rounds of light meetings, beside the true scores."""
    nodes, links = network(spark, sf_dir, "products")
    lab = driver.Lab.create(nodes, links, crawl.crawl_fragments(nodes, links, 10), {"light_max": config.light_max()})
    for _ in range(3):
        lab.step()
    best = ranking.top_k(lab.ranking().select("page_id", "score"), 100)
    return best.join(lab.truth().select("page_id", F.col("score").alias("true_score")), "page_id").orderBy(F.desc("score"), "page_id")


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    own: dict[str, Callable[[SparkSession, str], DataFrame]] = {
        "graph_products": lambda s, d: network(s, d, "products")[1],
        "graph_products_hub": graphs.graph_products_hub,
        "graph_documents": lambda s, d: network(s, d, "documents")[1],
        "graph_embeddings": lambda s, d: network(s, d, "embeddings")[1],
        "graph_hosts": graphs.graph_hosts,
        "graph_pages": graphs.graph_pages,
        "graph_clicks": graphs.graph_clicks,
        "clicks_by_day": graphs.clicks_by_day,
        "graph_replies": graphs.graph_replies,
        "graph_trade": graphs.graph_trade,
        "degrees_products": lambda s, d: graphs.degrees(network(s, d, "products")[1]),
        "dangling_documents": lambda s, d: graphs.dangling(network(s, d, "documents")[0]),
        "indegree_histogram": lambda s, d: metrics.indegree_histogram(workloads.in_degrees(*network(s, d, "products"))),
        "global_rank_products": lambda s, d: rounded(rank_of(s, d, "products"), 8, "score"),
        "global_rank_documents": lambda s, d: rounded(rank_of(s, d, "documents"), 8, "score"),
        "global_rank_embeddings": lambda s, d: rounded(rank_of(s, d, "embeddings"), 8, "score"),
        "global_rank_self_loop": lambda s, d: rounded(rank_of(s, d, "documents", "self_loop"), 8, "score"),
        "global_rank_top100": lambda s, d: rounded(ranking.positions(settled(rank_of(s, d, "products")), 100).join(rank_of(s, d, "products"), "page_id"), 8, "score"),
        "global_rank_in_a_task": lambda s, d: rounded(rank_of(s, d, "documents", solver="arrow"), 8, "score"),
        "global_rank_by_joins": lambda s, d: rounded(rank_of(s, d, "documents", solver="sql"), 8, "score"),
        "hubs_authorities": lambda s, d: rounded(ranking.hits(*network(s, d, "products")), 6, "hub", "authority"),
        "crawl_level0": lambda s, d: crawl.crawl_seeds(network(s, d, "products")[0], PEERS),
        "crawl_fragments": crawled,
        "crawl_unlike_owners": lambda s, d: crawl.crawl_fragments(*network(s, d, "products"), PEERS, unlike=True),
        "coverage_repair": lambda s, d: crawl.leftovers(network(s, d, "products")[0], crawl.crawl_fragments(*network(s, d, "products"), PEERS, coverage="as_is"), PEERS),
        "three_of_four": lambda s, d: crawl.host_three_of_four(network(s, d, "products")[0]),
        "disjoint_fragments": lambda s, d: crawl.disjoint(network(s, d, "products")[0], PEERS),
        "overlap_report": lambda s, d: metrics.overlap_report(crawled(s, d)),
        "exact_containment_pairs": lambda s, d: workloads.exact_containment(crawled(s, d)),
        "local_transitions": lambda s, d: rounded(chain.own_rows(*hosted_state(s, d)).drop("run"), 8, "p"),
        "init_scores": lambda s, d: scores(hosted_init(s, d)[0]),
        "light_meeting_links": lambda s, d: chain.incoming(hosted_init(s, d)[0], neighbours(hosted_init(s, d)[0]))[0].drop("run"),
        "light_meeting_max": lambda s, d: scores(met(s, d, "light", "max_keep")),
        "light_meeting_mean": lambda s, d: scores(met(s, d, "light", "mean_rescale")),
        "light_outside_mean": lambda s, d: rounded(part(met(s, d, "light", "mean_rescale"), EXT, a="page_id", v="score").drop("run"), 9, "score"),
        "full_meeting_pages": lambda s, d: workloads.union_pages(hosted_init(s, d)[0], neighbours(hosted_init(s, d)[0])),
        "full_meeting_max": lambda s, d: scores(met(s, d, "full", "max_keep"), False),
        "full_meeting_mean": lambda s, d: scores(met(s, d, "full", "mean_rescale"), False),
        "full_cut_back_links": lambda s, d: part(met(s, d, "full", "max_keep"), EXT_LINK, a="src", b="dst").drop("run"),
        "init_scores_by_joins": lambda s, d: scores(hosted_init(s, d, "sql")[0]),
        "light_meeting_max_by_joins": lambda s, d: scores(met(s, d, "light", "max_keep", "sql")),
        "light_meeting_mean_by_joins": lambda s, d: scores(met(s, d, "light", "mean_rescale", "sql")),
        "full_meeting_max_by_joins": lambda s, d: scores(met(s, d, "full", "max_keep", "sql"), False),
        "full_meeting_mean_by_joins": lambda s, d: scores(met(s, d, "full", "mean_rescale", "sql"), False),
        "full_meeting_mean_cogrouped": lambda s, d: scores(met(s, d, "full", "mean_rescale", "cogroup"), False),
        "pair_schedule_random": pair_schedule_random,
        "candidate_ranking": candidate_ranking,
        "guided_choice": guided_choice,
        "synopsis_error": synopsis_error,
        "crawl_feed": crawl_feed_links,
        "churn_state": churn_state,
        "as_of_scores": as_of,
        "edges_round_trip": edges_round_trip,
        "state_store": lambda s, d: scores(load_state(s, saved_state(s, d))),
        "sql_names": sql_names,
        "minwise_in_sql": minwise_in_sql,
        "components_products": components_products,
        "levels_products": levels_products,
        "message_bytes": lambda s, d: met(s, d, "light", "max_keep").where(F.col("kind") == meetings.LOG_COST).select("peer_id", F.col("a").alias("bytes_body")),
        "minwise_vectors": lambda s, d: vectors(s, d).select("peer_id", "kind", "n", F.posexplode("mins").alias("perm", "least")),
        "cardinality_estimates": lambda s, d: vectors(s, d).select("peer_id", "kind", "n", F.round(synopsis.est_cardinality(F.col("mins")), 4).alias("estimate")),
        "containment_estimates": lambda s, d: vector_pairs(s, d, "successors", "local").select(F.col("peer_id_a").alias("giver"), F.col("peer_id_b").alias("taker"), contained().alias("containment")),
        "resemblance_pairs": lambda s, d: vector_pairs(s, d, "local", "local").where("peer_id_a < peer_id_b").select("peer_id_a", "peer_id_b", F.round(synopsis.est_resemblance(F.col("mins_a"), F.col("mins_b")), 8).alias("resemblance")),
        "cache_after_meeting": cache_after_meeting,
        "total_ranking": lambda s, d: rounded(local_ranking(s, d), 9, "score"),
        "footrule_local_vs_global": lambda s, d: rounded(metrics.footrule_topk(settled(local_ranking(s, d)), settled(rank_of(s, d, "products")), 100), 8, "footrule"),
        "footrule_identical": lambda s, d: metrics.footrule_topk(rank_of(s, d, "products"), rank_of(s, d, "products"), 100),
        "linear_error_local_vs_global": lambda s, d: rounded(metrics.linear_score_error(local_ranking(s, d), settled(rank_of(s, d, "products")), 100), 10, "linear_error"),
        "postings": texts,
        "idf": lambda s, d: rounded(asked(s, d)[1], 8, "idf"),
        "search_queries": lambda s, d: asked(s, d)[0],
        "tfidf_top10": lambda s, d: results(s, d, False).drop("score"),
        "blend_top10": lambda s, d: results(s, d, True).drop("score"),
        "precision_tfidf": lambda s, d: precision(s, d, False),
        "precision_blend": lambda s, d: precision(s, d, True),
        "passage_qrels": lambda s, d: search.passage_qrels(read_table(s, d, "documents"), read_table(s, d, "benchmark")).distinct(),
        "joins_semi_anti": relational.semi_anti,
        "joins_as_of": relational.as_of_join,
        "joins_interval": relational.interval_join,
        "joins_range": relational.range_join,
        "joins_lateral_top": relational.lateral_top,
        "window_functions": relational.windows,
        "grouping_rollup": lambda s, d: relational.groupings(s, d, "rollup"),
        "grouping_cube": lambda s, d: relational.groupings(s, d, "cube"),
        "grouping_pivot": relational.pivoted,
        "json_properties": relational.json_paths,
        "array_functions": relational.array_functions,
        "order_quantiles": relational.quantiles,
        "stream_windowed_counts": lambda s, d: ntz(streamed(feed.windowed_counts, "complete")(s, d), "start"),
        "stream_windows_updated": lambda s, d: ntz(streamed(feed.windowed_counts, "update", ["start", "event_type"])(s, d), "start"),
        "stream_deduplicated": lambda s, d: streamed(feed.deduplicated, "append")(s, d).select("event_id", "user_id"),
        "stream_transitions": streamed(feed.transitions, "append"),
        "stream_sessions": lambda s, d: ntz(streamed(feed.sessions, "complete")(s, d), "start", "finish"),
        "stream_static_join": lambda s, d: streamed(lambda e: feed.clicks_with_static(e, graphs.clicked_items(s, d).withColumnRenamed("page_id", "item")).select("event_id", "category"), "append")(s, d),
        "stream_click_purchase": streamed(feed.clicks_then_purchases, "append"),
        "stream_kept_ranking": ranking_of_stream,
    }
    for merge in ("light", "full"):
        for combine in ("max_keep", "mean_rescale"):
            own[f"{merge}_third_meeting_{combine[:combine.index('_')]}"] = lambda s, d, m=merge, c=combine: third_meeting(s, d, m, c)
    for how in ("union", "union_all", "intersect", "intersect_all", "except", "except_all"):
        own[f"setops_{how}"] = lambda s, d, how=how: relational.set_operation(s, d, how)
    return own | workloads.queries()


def oracle_sql() -> dict[str, str]:
    return sql.union_oracle()
