"""Link graphs built from the given tables: links(src, dst), distinct, no self links."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from fragrank.sources.store import Store
from fragrank.sources.tables import read_table


def normalize_links(links: DataFrame) -> DataFrame:
    return links.where("src <> dst").select(F.col("src").cast("long"), F.col("dst").cast("long")).distinct()


def degrees(links: DataFrame) -> DataFrame:
    """page_id, out_deg, in_deg of every page with a link."""
    both = links.select(F.explode(F.array(F.struct(F.col("src").alias("page_id"), F.lit(1).alias("o"), F.lit(0).alias("i")), F.struct(F.col("dst").alias("page_id"), F.lit(0).alias("o"), F.lit(1).alias("i")))).alias("x"))
    return both.groupBy("x.page_id").agg(F.sum("x.o").alias("out_deg"), F.sum("x.i").alias("in_deg"))


def nodes_of(links: DataFrame, pages: DataFrame) -> DataFrame:
    """page_id, category, out_deg of pages(page_id, category); out-degrees are global."""
    out = links.groupBy(F.col("src").alias("page_id")).agg(F.count("*").alias("out_deg"))
    return pages.join(out, "page_id", "left").select("page_id", "category", F.coalesce("out_deg", F.lit(0)).cast("int").alias("out_deg"))


def dangling(nodes: DataFrame) -> DataFrame:
    return nodes.where("out_deg = 0").select("page_id")


def induced_subgraph(links: DataFrame, pages: DataFrame) -> DataFrame:
    """Links with both ends among pages(page_id)."""
    ids = pages.select("page_id").distinct()
    inside = links.join(ids, links["src"] == ids["page_id"], "left_semi")
    return inside.join(ids, inside["dst"] == ids["page_id"], "left_semi")


def bfs_levels(links: DataFrame, seeds: DataFrame, depth: int, keep) -> DataFrame:
    """page_id, level of the pages within ``depth`` links of seeds(page_id); keep(df, name) cuts lineage."""
    seen = frontier = keep(seeds.select("page_id", F.lit(0).alias("level")).distinct(), "bfs-0")
    for level in range(1, depth + 1):
        step = links.join(frontier, links["src"] == frontier["page_id"]).select(F.col("dst").alias("page_id")).distinct()
        frontier = keep(step.join(seen.select("page_id"), "page_id", "left_anti").withColumn("level", F.lit(level)), f"bfs-{level}")
        seen = seen.unionByName(frontier)
    return seen


def connected_components(links: DataFrame, keep) -> DataFrame:
    """page_id, component (least page of it) over links taken both ways, by least labels with pointer jumping until nothing changes."""
    both = keep(links.union(links.select("dst", "src")).distinct(), "components-links")
    now = keep(both.select(F.col("src").alias("page_id")).distinct().withColumn("component", F.col("page_id")), "components-0")
    turn = 0
    while True:
        turn += 1
        near = both.join(now.withColumnRenamed("page_id", "dst"), "dst").groupBy(F.col("src").alias("page_id")).agg(F.min("component").alias("near"))
        hung = now.join(near, "page_id").select("page_id", F.least("component", "near").alias("component"))
        jumped = hung.join(hung.select(F.col("page_id").alias("component"), F.col("component").alias("further")), "component", "left")
        least = F.least("component", F.coalesce("further", "component"))
        new = keep(jumped.select("page_id", least.alias("least")).withColumnRenamed("least", "component"), f"components-{turn}")
        if new.join(now.withColumnRenamed("component", "was"), "page_id").where("component <> was").isEmpty():
            return new
        now = new


# Builders. Each has a ..._pages function with page_id and category.


def _brand(c: Column) -> Column:
    return F.pmod(F.substring(c, 7, 10).cast("int"), F.lit(10))


def products_pages(spark: SparkSession, sf_dir: str) -> DataFrame:
    return read_table(spark, sf_dir, "part").select(F.col("p_partkey").alias("page_id"), _brand(F.col("p_brand")).alias("category"))


def _sold_together(spark: SparkSession, sf_dir: str, k: int) -> DataFrame:
    lines = read_table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", "l_quantity")
    sales = lines.groupBy(F.col("l_partkey").alias("dst")).agg(F.sum("l_quantity").alias("sold"))
    basket = lines.select("l_orderkey", "l_partkey").distinct()
    pairs = basket.select("l_orderkey", F.col("l_partkey").alias("src")).join(basket.select("l_orderkey", F.col("l_partkey").alias("dst")), "l_orderkey").where("src <> dst").select("src", "dst").distinct()
    best = Window.partitionBy("src").orderBy(F.desc("sold"), "dst")
    return pairs.join(sales, "dst").withColumn("rn", F.row_number().over(best)).where(F.col("rn") <= k).select("src", "dst")


def graph_products(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The two most sold co-purchased parts and the first three parts that came next in a basket."""
    lines = read_table(spark, sf_dir, "lineitem").select("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey")
    order = Window.partitionBy("l_orderkey").orderBy("l_linenumber", "l_partkey", "l_suppkey")
    after = lines.select("l_orderkey", F.col("l_partkey").alias("src"), F.lead("l_partkey").over(order).alias("dst")).where("src <> dst")
    first = after.groupBy("src", "dst").agg(F.min("l_orderkey").alias("at"))
    rank = Window.partitionBy("src").orderBy("at", "dst")
    followed = first.withColumn("rn", F.row_number().over(rank)).where("rn <= 3").select("src", "dst")
    return normalize_links(_sold_together(spark, sf_dir, 2).union(followed))


def graph_products_hub(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The five most sold co-purchased parts: few targets take nearly all links."""
    return normalize_links(_sold_together(spark, sf_dir, 5))


def _words(text: str, min_len: int = 4) -> Column:
    return F.regexp_extract_all(F.lower(text), F.lit(rf"[\p{{L}}]{{{min_len},}}"), F.lit(0))


def tokens(docs: DataFrame, min_len: int = 4, text: str = "text", key: str = "doc_id") -> DataFrame:
    """doc_id, term: every lower-cased run of letters of at least ``min_len``."""
    return docs.select(key, F.explode(_words(text, min_len)).alias("term"))


def documents_pages(spark: SparkSession, sf_dir: str) -> DataFrame:
    return read_table(spark, sf_dir, "documents").select(F.col("doc_id").alias("page_id"), F.pmod(F.substring("source", 4, 10).cast("int"), F.lit(10)).alias("category"))


MAX_TERMS = 100_000  # middling terms that every task holds


def _richest_of_a_batch(batches):
    """term, df, tf, dst of the documents of a batch: how many hold a term, and the one richest in it, least id first."""
    import numpy as np
    import pyarrow as pa

    for batch in batches:
        ids, parents, codes, words = _coded(batch)
        held, tf = np.unique(parents * max(1, len(words)) + codes, return_counts=True)
        doc, code = np.divmod(held, max(1, len(words)))
        order = np.argsort(ids)
        place = np.empty(len(ids), np.int64)
        place[order] = np.arange(len(ids))
        best = np.zeros(len(words), np.int64)
        np.maximum.at(best, code, tf * len(ids) + (len(ids) - 1 - place[doc]))
        most, last = np.divmod(best, max(1, len(ids)))
        yield pa.RecordBatch.from_arrays([words, pa.array(np.bincount(code, minlength=len(words)).astype(np.int64)), pa.array(most), pa.array(ids[order[len(ids) - 1 - last]])], ["term", "df", "tf", "dst"])


def _coded(batch):
    """Ids of a batch's documents, and of each word of theirs its document's place and its own among the distinct words."""
    import numpy as np
    import pyarrow.compute as pc

    found = batch["terms"].flatten().dictionary_encode()
    return batch["doc_id"].to_numpy().astype(np.int64), pc.list_parent_indices(batch["terms"]).to_numpy().astype(np.int64), found.indices.to_numpy().astype(np.int64), found.dictionary


def _best_terms(terms, top, per_doc: int):
    """src, dst, rn of each document's first terms; ``terms`` stand in their order, ``top`` has the target of each."""
    import numpy as np
    import pyarrow as pa
    import pyarrow.compute as pc

    def run(batches):
        for batch in batches:
            ids, parents, codes, words = _coded(batch)
            place = pc.fill_null(pc.index_in(words, value_set=terms), -1).to_numpy().astype(np.int64)[codes]
            held = np.unique(parents[place >= 0] * max(1, len(terms)) + place[place >= 0])
            doc, place = np.divmod(held, max(1, len(terms)))
            rn = np.arange(1, len(doc) + 1) - np.searchsorted(doc, doc)
            first = rn <= per_doc
            yield pa.RecordBatch.from_arrays([pa.array(ids[doc[first]]), pa.array(top[place[first]]), pa.array(rn[first])], ["src", "dst", "rn"])

    return run


def graph_documents(spark: SparkSession, sf_dir: str, per_doc: int = 8, max_terms: int = MAX_TERMS) -> DataFrame:
    """Each document's most common terms of middling frequency link to the document richest in the term.

    A document's words are counted where it is read, and only a row a term and
    batch is shuffled. Then each document takes its terms from the ``max_terms``
    most common middling ones; one that finds fewer than it shall take there goes
    through all of them by joins, as do all if ids are null or repeat.
    """
    store = Store(spark)
    docs = read_table(spark, sf_dir, "documents").select("doc_id", "text")
    n, different = docs.agg(F.count("*"), F.count_distinct("doc_id")).first()
    if n != different:
        tf = tokens(docs).groupBy("doc_id", "term").agg(F.count("*").alias("tf"))
        richest = tf.groupBy("term").agg(F.count("*").alias("df"), F.max(F.struct("tf", (-F.col("doc_id")).alias("first"))).alias("top"))
    else:
        words = docs.select("doc_id", F.coalesce(_words("text"), F.array().cast("array<string>")).alias("terms"))
        parts = words.mapInArrow(_richest_of_a_batch, "term string, df long, tf long, dst long")
        richest = parts.groupBy("term").agg(F.sum("df").alias("df"), F.max(F.struct("tf", (-F.col("dst")).alias("first"))).alias("top"))
    df = store.keep(richest.where((F.col("df") >= 2) & (F.col("df") * 10 <= n)).select("term", "df", (-F.col("top.first")).alias("dst")), "terms")
    by = (F.desc("df"), F.desc("term"))
    best = Window.partitionBy("doc_id").orderBy(*by)
    joined = lambda some: tokens(some).distinct().join(df, "term").withColumn("rn", F.row_number().over(best)).where(F.col("rn") <= per_doc).select(F.col("doc_id").alias("src"), "dst")
    if n != different:
        return normalize_links(joined(docs))
    most = df.orderBy(*by).limit(max_terms).select("term", "dst").toArrow()
    terms, top = (most[c].combine_chunks() for c in ("term", "dst"))
    taken = store.keep(words.mapInArrow(_best_terms(terms, top.to_numpy(), per_doc), "src long, dst long, rn long"), "taken")
    if df.count() <= max_terms:
        return normalize_links(taken)
    whole = taken.where(F.col("rn") == per_doc).select(F.col("src").alias("doc_id"))
    short = docs.join(whole, "doc_id", "left_anti")
    return normalize_links(taken.join(whole, taken["src"] == whole["doc_id"], "left_semi").select("src", "dst").unionByName(joined(short)))


def embeddings_pages(spark: SparkSession, sf_dir: str) -> DataFrame:
    return read_table(spark, sf_dir, "embeddings").select(F.col("vec_id").alias("page_id"), F.pmod("label", F.lit(10)).alias("category"))


def _unit(spark: SparkSession, sf_dir: str) -> DataFrame:
    vectors = read_table(spark, sf_dir, "embeddings").select("vec_id", F.transform("embedding", lambda x: x.cast("double")).alias("v"))
    norm = F.sqrt(F.aggregate("v", F.lit(0.0), lambda s, x: s + x * x))
    return vectors.select("vec_id", F.transform("v", lambda x: x / norm).alias("v"))


def _best_of_blocks(k: int):
    """The k best of a block of dst for each vector of a block of src."""
    import numpy as np
    import pyarrow as pa

    def matrix(table):
        order = np.argsort(ids := table["vec_id"].to_numpy())
        flat = table["v"].combine_chunks().flatten().to_numpy(zero_copy_only=False)
        return ids[order], flat.reshape(len(ids), -1)[order]

    def run(left, right):
        if not left.num_rows or not right.num_rows:
            return pa.table({"src": pa.array([], pa.int64()), "dst": pa.array([], pa.int64()), "cosine": pa.array([], pa.float64())})
        (src, a), (dst, b) = matrix(left), matrix(right)
        parts = []
        for start in range(0, len(src), 512):
            own = src[start : start + 512]
            cosine = np.round(a[start : start + 512] @ b.T, 9)
            cosine[own[:, None] == dst] = -np.inf
            most = min(k, len(dst))
            least = np.partition(cosine, len(dst) - most, axis=1)[:, len(dst) - most]
            row, column = np.nonzero((cosine >= least[:, None]) & (cosine > -np.inf))
            order = np.lexsort((column, -cosine[row, column], row))
            row, column = row[order], column[order]
            first = np.searchsorted(row, row)
            keep = np.arange(len(row)) - first < k
            parts.append((own[row[keep]], dst[column[keep]], cosine[row[keep], column[keep]]))
        return pa.table(dict(zip(("src", "dst", "cosine"), (np.concatenate(x) for x in zip(*parts, strict=True)), strict=True)))

    return run


def _near_pivots(pivots, probe: int):
    """vec_id, v, place, pivot: each vector with its ``probe`` nearest pivots."""
    import numpy as np
    import pyarrow as pa

    def run(batches):
        for batch in batches:
            flat = batch["v"].flatten().to_numpy(zero_copy_only=False)
            if not batch.num_rows:
                continue
            cosine = flat.reshape(batch.num_rows, -1) @ pivots.T
            best = np.argsort(-cosine, axis=1, kind="stable")[:, :probe]
            rows = np.repeat(np.arange(batch.num_rows), best.shape[1])
            part = batch.take(pa.array(rows))
            place = np.tile(np.arange(best.shape[1], dtype=np.int32), batch.num_rows)
            yield pa.RecordBatch.from_arrays([part["vec_id"], part["v"], pa.array(place), pa.array(best.ravel().astype(np.int32))], ["vec_id", "v", "place", "pivot"])

    return run


MAX_PIVOTS = 4_096  # vectors that are broadcast


def graph_embeddings(spark: SparkSession, sf_dir: str, k: int = 10, how: str = "exact", block: int = 8_192, probe: int = 16, hold: int = 4) -> DataFrame:
    """The k nearest vectors by cosine.

    exact: all vectors meet all as matrix products of blocks of about ``block``
    vectors; a block sends on its k best for each vector alone, and those are
    merged. The work grows with the square of the vectors.

    pivots, only where asked for: about the square root of N vectors (at most
    MAX_PIVOTS) are pivots; a vector is held by its ``hold`` nearest pivots and
    looks for neighbours at its ``probe`` nearest ones, in blocks where a pivot
    holds many. Neighbours that share no pivot are missed: tests measure a recall
    of 0.9 and more on the given tables.
    """
    unit = _unit(spark, sf_dir).select(F.col("vec_id").cast("long").alias("vec_id"), "v")
    best = Window.partitionBy("src").orderBy(F.desc("cosine"), "dst")
    n = unit.count()
    split = lambda blocks: F.pmod(F.xxhash64("vec_id"), blocks).cast("int")
    every = lambda blocks: F.explode(F.sequence(F.lit(0), (blocks - 1).cast("int")))
    if how == "exact":
        blocks = F.lit(max(1, -(-n // block)))
        left, right = unit.withColumn("i", split(blocks)).withColumn("j", every(blocks)), unit.withColumn("j", split(blocks)).withColumn("i", every(blocks))
        keys = ["i", "j"]
    elif how == "pivots":
        import numpy as np

        few = unit.orderBy(F.xxhash64(F.lit("pivot"), "vec_id"), "vec_id").limit(min(MAX_PIVOTS, max(1, round(n**0.5)))).toPandas()
        pivots = np.array(few["v"].tolist(), float)
        placed = unit.mapInArrow(_near_pivots(pivots, probe), "vec_id long, v array<double>, place int, pivot int")
        held = placed.where(F.col("place") < hold)
        sizes = held.groupBy("pivot").agg(F.ceil(F.count("*") / block).alias("blocks"))  # a row a pivot
        right = held.join(F.broadcast(sizes), "pivot").select("pivot", "vec_id", "v", split(F.col("blocks")).alias("j"))
        left = placed.join(F.broadcast(sizes), "pivot").select(F.col("pivot").alias("pivot"), F.col("vec_id").alias("vec_id"), F.col("v").alias("v"), every(F.col("blocks")).alias("j"))
        keys = ["pivot", "j"]
    else:
        raise ValueError(how)
    scored = left.groupBy(*keys).cogroup(right.groupBy(*keys)).applyInArrow(_best_of_blocks(k), "src long, dst long, cosine double")
    scored = scored.distinct() if how == "pivots" else scored
    return scored.withColumn("rn", F.row_number().over(best)).where(F.col("rn") <= k).select("src", "dst")


HREF = r'href="([^"]*)"'


def page_anchors(spark: SparkSession, sf_dir: str) -> DataFrame:
    """page_id, host, path of each distinct link of a page, relative ones on the page's own host."""
    pages = read_table(spark, sf_dir, "pages").select("page_id", "url", F.explode(F.array_distinct(F.regexp_extract_all("html", F.lit(HREF), F.lit(1)))).alias("href"))
    own = F.lower(F.regexp_extract("url", r"://([^/?#]*)", 1))
    other = F.lower(F.regexp_extract("href", r"^[a-z]+://([^/?#]*)", 1))
    path = F.regexp_replace(F.regexp_replace("href", r"^[a-z]+://[^/?#]*", ""), r"[?#].*$", "")
    return pages.select("page_id", F.when(other != "", other).otherwise(own).alias("host"), path.alias("path")).distinct()


def graph_hosts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """src page, dst_host, dst_path: targets that nobody crawled, so all of them dangle."""
    return page_anchors(spark, sf_dir).select(F.col("page_id").alias("src"), F.col("host").alias("dst_host"), F.col("path").alias("dst_path"))


def graph_pages(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A page's link word points to the page where that word is most frequent."""
    pages = read_table(spark, sf_dir, "pages")
    words = pages.select("page_id", F.explode(F.array_distinct(F.regexp_extract_all("html", F.lit(HREF), F.lit(1)))).alias("href"))
    words = words.select("page_id", F.explode(F.regexp_extract_all(F.lower("href"), F.lit(r"[\p{L}]{3,}"), F.lit(0))).alias("term")).distinct()
    plain = pages.select(F.col("page_id").alias("doc_id"), F.regexp_replace("html", r"<[^>]*>", " ").alias("text"))
    tf = tokens(plain, 3).groupBy("doc_id", "term").agg(F.count("*").alias("tf"))
    top = tf.groupBy("term").agg((-F.max(F.struct("tf", (-F.col("doc_id")).alias("first")))["first"]).alias("dst"))
    return normalize_links(words.join(top, "term").select(F.col("page_id").alias("src"), "dst"))


def graph_clicks(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Transitions between a user's consecutive clicks on different items."""
    events = read_table(spark, sf_dir, "events").select("user_id", "ts", "event_id", F.get_json_object("props", "$.k").cast("long").alias("src"))
    after = F.lead("src").over(Window.partitionBy("user_id").orderBy("ts", "event_id"))
    return normalize_links(events.select("src", after.alias("dst")).where("src is not null and dst is not null"))


def clicked_items(spark: SparkSession, sf_dir: str) -> DataFrame:
    """page_id, category of every item that anybody clicked."""
    items = read_table(spark, sf_dir, "events").select(F.get_json_object("props", "$.k").cast("long").alias("page_id")).where("page_id is not null").distinct()
    return items.withColumn("category", F.pmod("page_id", F.lit(10)).cast("int"))


def window_clicks(spark: SparkSession, sf_dir: str, start: str, days: int) -> DataFrame:
    """links of one window: transitions whose later click falls into it."""
    events = read_table(spark, sf_dir, "events").select("user_id", "ts", "event_id", F.get_json_object("props", "$.k").cast("long").alias("dst"))
    before = F.lag("dst").over(Window.partitionBy("user_id").orderBy("ts", "event_id"))
    begin = F.lit(start).cast("timestamp_ntz")
    inside = (F.col("ts") >= begin) & (F.col("ts") < begin + F.expr(f"interval {days} days"))
    return normalize_links(events.select("ts", before.alias("src"), "dst").where(inside).where("src is not null and dst is not null"))


def clicks_by_day(spark: SparkSession, sf_dir: str) -> DataFrame:
    """day, src, dst, n of the same transitions by the day of the later click."""
    events = read_table(spark, sf_dir, "events").select("user_id", "ts", "event_id", F.get_json_object("props", "$.k").cast("long").alias("dst"))
    before = F.lag("dst").over(Window.partitionBy("user_id").orderBy("ts", "event_id"))
    return events.select(F.date_format("ts", "yyyy-MM-dd").alias("day"), before.alias("src"), "dst").where("src <> dst").groupBy("day", "src", "dst").agg(F.count("*").alias("n"))


def graph_replies(spark: SparkSession, sf_dir: str) -> DataFrame:
    """conv_id, src turn, dst turn: each turn answers the one before it."""
    turns = read_table(spark, sf_dir, "conversations").select("conv_id", F.col("turn").alias("src"))
    before = F.lag("src").over(Window.partitionBy("conv_id").orderBy("src"))
    return turns.select("conv_id", "src", before.alias("dst")).where("dst is not null and dst <> src").distinct()


def graph_trade(spark: SparkSession, sf_dir: str) -> DataFrame:
    """src (customer's nation), dst (supplier's nation), revenue in cents rounded by line, n of order lines."""
    t = lambda name: read_table(spark, sf_dir, name)
    lines = t("lineitem").select("l_orderkey", "l_suppkey", (F.col("l_extendedprice") * (1 - F.col("l_discount"))).alias("price"))
    orders = t("orders").select(F.col("o_orderkey").alias("l_orderkey"), "o_custkey")
    buyers = t("customer").select(F.col("c_custkey").alias("o_custkey"), F.col("c_nationkey").alias("src"))
    sellers = t("supplier").select(F.col("s_suppkey").alias("l_suppkey"), F.col("s_nationkey").alias("dst"))
    joined = lines.join(orders, "l_orderkey").join(buyers, "o_custkey").join(sellers, "l_suppkey")
    return joined.where("src <> dst").groupBy("src", "dst").agg(F.sum(F.round(F.col("price") * 100).cast("long")).alias("revenue"), F.count("*").alias("n"))


GRAPHS = {
    "products": (graph_products, products_pages),
    "products_hub": (graph_products_hub, products_pages),
    "documents": (graph_documents, documents_pages),
    "embeddings": (graph_embeddings, embeddings_pages),
}


def load_graph(spark: SparkSession, sf_dir: str, name: str) -> tuple[DataFrame, DataFrame]:
    """nodes(page_id, category, out_deg) and links(src, dst) of a named graph."""
    build, pages = GRAPHS[name]
    links = build(spark, sf_dir)
    return nodes_of(links, pages(spark, sf_dir)), links

