"""Search over hosted documents: term weights, blended authority, routed execution."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .graphs import tokens
from .ranking import top_k_per_group


def postings(docs: DataFrame) -> DataFrame:
    """doc_id, term, tf."""
    return tokens(docs).groupBy("doc_id", "term").agg(F.count("*").alias("tf"))


def idf(post: DataFrame, n_docs: int) -> DataFrame:
    """term, df, idf = ln(N / df)."""
    found = post.groupBy("term").agg(F.count("*").alias("df"))
    return found.withColumn("idf", F.log(F.lit(float(n_docs)) / F.col("df")))


def common_queries(df: DataFrame, n_docs: int, n: int = 15, min_len: int = 5, low: float = 0.02, high: float = 0.10) -> DataFrame:
    """query_id, term: the most frequent longer terms of middling document frequency."""
    fit = df.where((F.char_length("term") >= min_len) & (F.col("df") >= low * n_docs) & (F.col("df") <= high * n_docs))
    best = fit.orderBy(F.desc("df"), "term").limit(n)
    return best.select((F.row_number().over(Window.orderBy(F.desc("df"), "term"))).alias("query_id"), "term")  # n rows


def score_tfidf(queries: DataFrame, post: DataFrame, weights: DataFrame) -> DataFrame:
    """query_id, doc_id, score: sum of tf times idf over a query's terms; postings are pruned to query terms first."""
    asked = F.broadcast(queries.select("query_id", "term"))  # a few words
    return post.join(asked, "term").join(F.broadcast(weights.join(queries.select("term").distinct(), "term").select("term", "idf")), "term").groupBy("query_id", "doc_id").agg(F.sum(F.col("tf") * F.col("idf")).alias("score"))


def score_blend(text: DataFrame, authority: DataFrame, w_text: float = 0.6, w_auth: float = 0.4, normalize: str = "minmax") -> DataFrame:
    """query_id, doc_id, score: weighted sum of the text score and the page's authority(page_id, score), each scaled within the query's results."""
    both = text.join(authority.select(F.col("page_id").alias("doc_id"), F.col("score").alias("auth")), "doc_id", "left").withColumn("auth", F.coalesce("auth", F.lit(0.0)))
    if normalize == "none":
        return both.select("query_id", "doc_id", (w_text * F.col("score") + w_auth * F.col("auth")).alias("score"))
    ends = both.groupBy("query_id").agg(F.min("score").alias("t0"), F.max("score").alias("t1"), F.min("auth").alias("a0"), F.max("auth").alias("a1"))
    scaled = lambda x, low, high: F.when(F.col(high) > F.col(low), (F.col(x) - F.col(low)) / (F.col(high) - F.col(low))).otherwise(0.0)
    return both.join(F.broadcast(ends), "query_id").select("query_id", "doc_id", (w_text * scaled("score", "t0", "t1") + w_auth * scaled("auth", "a0", "a1")).alias("score"))


def top_results(scores: DataFrame, k: int = 10) -> DataFrame:
    """query_id, doc_id, score, rank; scores are rounded to 9 places first, so ties fall alike everywhere."""
    return top_k_per_group(scores.withColumn("score", F.round("score", 9)), ["query_id"], k, tie="doc_id").select("query_id", "doc_id", "score", "rank")


def peer_relevance(queries: DataFrame, post: DataFrame, hosted: DataFrame) -> DataFrame:
    """query_id, peer_id, weight: summed document frequency of the query's terms at each owner of hosted(peer_id, page_id)."""
    asked = post.join(F.broadcast(queries), "term").select("query_id", "doc_id", "term")
    return asked.join(hosted.select("peer_id", F.col("page_id").alias("doc_id")), "doc_id").groupBy("query_id", "peer_id").agg(F.count("*").alias("weight"))


def route_query(queries: DataFrame, post: DataFrame, hosted: DataFrame, asking_peer: int, k_peers: int = 3, authority: DataFrame | None = None, weight_authority: float = 0.0) -> DataFrame:
    """query_id, peer_id: the asking owner and the ``k_peers`` others with most to offer (M17), which may count authority too."""
    weight = peer_relevance(queries, post, hosted)
    if authority is not None and weight_authority:
        mass = hosted.join(authority.select("page_id", F.col("score").alias("auth")), "page_id").groupBy("peer_id").agg(F.sum("auth").alias("mass"))
        weight = weight.join(mass, "peer_id").withColumn("weight", F.col("weight") * (1 - weight_authority) + weight_authority * F.col("mass") * 1000)
    others = top_k_per_group(weight.where(F.col("peer_id") != asking_peer), ["query_id"], k_peers, by="weight", tie="peer_id").select("query_id", "peer_id")
    return queries.select("query_id", F.lit(asking_peer).alias("peer_id")).distinct().unionByName(others)


def local_results(scores: DataFrame, routes: DataFrame, hosted: DataFrame, k: int = 10) -> DataFrame:
    """Results of the routed owners, each with its best ``k``, united without repeats."""
    at = routes.join(hosted.select("peer_id", F.col("page_id").alias("doc_id")), "peer_id")
    own = at.join(scores, ["query_id", "doc_id"])
    best = top_k_per_group(own, ["query_id", "peer_id"], k, tie="doc_id")
    return best.select("query_id", "doc_id", "score").dropDuplicates(["query_id", "doc_id"])


def routed_results(scores: DataFrame, routes: DataFrame, hosted: DataFrame) -> DataFrame:
    """query_id, doc_id, score of all results that the routed owners hold, without repeats."""
    at = routes.join(hosted.select("peer_id", F.col("page_id").alias("doc_id")), "peer_id").select("query_id", "doc_id").distinct()
    return at.join(scores, ["query_id", "doc_id"]).select("query_id", "doc_id", "score")


def blended_results(text: DataFrame, authority: DataFrame, routes: DataFrame, hosted: DataFrame, k: int = 10) -> DataFrame:
    """Results of the routed owners, each with its best ``k`` by the blend over all that the routed owners hold."""
    blend = score_blend(routed_results(text, routes, hosted), authority)
    return local_results(blend.withColumn("score", F.round("score", 9)), routes, hosted, k)


MAX_PLAIN = 10_000  # passages without a word inside that are broadcast


def passage_qrels(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """query_id (item), doc_id of documents that hold a benchmark passage whole.

    A passage and the documents that may hold it meet on the passage's rarest word
    of four letters or more inside it; its first and last word may be parts of
    longer ones in a document. The few passages without such a word are held
    against all documents.
    """
    words = lambda df, key, text: df.select(key, F.explode(F.array_distinct(F.regexp_extract_all(text, F.lit(r"[\p{L}]{4,}"), F.lit(0)))).alias("term"))
    in_docs = words(docs, "doc_id", F.col("text"))
    df = in_docs.groupBy("term").agg(F.count("*").alias("df"))
    inside = F.regexp_replace("text", r"^[\p{L}]+|[\p{L}]+$", "")
    rare = words(benchmark, "item_id", inside).join(df, "term", "left").groupBy("item_id").agg(F.min_by("term", F.struct(F.coalesce("df", F.lit(0)), "term")).alias("term"))
    met = rare.join(in_docs, "term").join(docs.select("doc_id", "text"), "doc_id").join(benchmark.select("item_id", F.col("text").alias("passage")), "item_id")
    plain = benchmark.select("item_id", F.col("text").alias("passage")).join(rare, "item_id", "left_anti")
    plain = F.broadcast(plain) if plain.count() <= MAX_PLAIN else plain
    rest = docs.select("doc_id", "text").join(plain, F.expr("contains(text, passage)")).select(F.col("item_id").alias("query_id"), "doc_id")
    return met.where(F.expr("contains(text, passage)")).select(F.col("item_id").alias("query_id"), "doc_id").unionByName(rest)
