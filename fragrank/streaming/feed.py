"""Streams of clicks as changing links, and ranks kept up with them."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from fragrank.operators.churn import relink
from fragrank.operators.graphs import nodes_of, normalize_links
from fragrank.operators.state import create_state
from fragrank.plans.driver import Lab
from fragrank.sources.store import Store, load_state, save_state

EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def read_events(spark: SparkSession, path: str, per_trigger: int | None = None) -> DataFrame:
    """A file stream of events with ``at`` as a timestamp that can carry a watermark."""
    reader = spark.readStream.schema(EVENTS)
    if per_trigger:
        reader = reader.option("maxFilesPerTrigger", per_trigger)
    return with_time(reader.parquet(path))


def with_time(events: DataFrame) -> DataFrame:
    return events.withColumn("at", F.col("ts").cast("timestamp")).withColumn("item", F.get_json_object("props", "$.k").cast("long"))


def deduplicated(events: DataFrame, delay: str = "1 day") -> DataFrame:
    """Each event once, as long as its copies come within the delay."""
    return events.withWatermark("at", delay).dropDuplicatesWithinWatermark(["event_id"])


def windowed_counts(events: DataFrame, width: str = "1 day", slide: str | None = None, delay: str = "1 day") -> DataFrame:
    """start, event_type, n, value by tumbling or sliding windows."""
    span = F.window("at", width, slide) if slide else F.window("at", width)
    grouped = events.withWatermark("at", delay).groupBy(span.alias("w"), "event_type").agg(F.count("*").alias("n"), F.round(F.sum("value"), 4).alias("value"))
    return grouped.select(F.col("w.start").alias("start"), "event_type", "n", "value")


def sessions(events: DataFrame, gap: str = "1 hour", delay: str = "1 day") -> DataFrame:
    """user_id, start, finish, n of each burst of a user's events."""
    grouped = events.withWatermark("at", delay).groupBy("user_id", F.session_window("at", gap).alias("w")).agg(F.count("*").alias("n"))
    return grouped.select("user_id", F.col("w.start").alias("start"), F.col("w.end").alias("finish"), "n")


def transitions(events: DataFrame) -> DataFrame:
    """user_id, src, dst: links between a user's consecutive clicks, in the order they come; state is one item a user."""

    def run(key: tuple, parts: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        last = state.get[0] if state.exists else None
        rows = pd.concat(list(parts)).sort_values(["at", "event_id"])
        out = []
        for item in rows["item"]:
            if last is not None and item != last:
                out.append((key[0], last, int(item)))
            last = int(item)
        state.update((last,))
        yield pd.DataFrame(out, columns=["user_id", "src", "dst"])

    chosen = events.where("item is not null").select("user_id", "at", "event_id", "item")
    return chosen.groupBy("user_id").applyInPandasWithState(run, "user_id long, src long, dst long", "item long", "append", "NoTimeout")


def clicks_with_static(events: DataFrame, items: DataFrame) -> DataFrame:
    """Clicks with their item's category(item, category): a stream joined with a table."""
    return events.where("event_type = 'click'").join(items, "item")


def clicks_then_purchases(events: DataFrame, within: str = "interval 1 hour", delay: str = "1 day") -> DataFrame:
    """click_id, purchase_id of a user within a span: two streams joined, their state bounded by watermarks."""
    clicks = events.where("event_type = 'click'").select(F.col("user_id").alias("c_user"), F.col("event_id").alias("click_id"), F.col("at").alias("c_at")).withWatermark("c_at", delay)
    bought = events.where("event_type = 'purchase'").select(F.col("user_id").alias("p_user"), F.col("event_id").alias("purchase_id"), F.col("at").alias("p_at")).withWatermark("p_at", delay)
    return clicks.join(bought, F.expr(f"c_user = p_user and p_at >= c_at and p_at < c_at + {within}")).select("click_id", "purchase_id")


def to_folder(stream: DataFrame, path: str, mode: str, keys: list[str] | None = None) -> DataFrame:
    """Run a stream over what is there, to Parquet under ``path``, and return its result.

    append: all rows. complete: those of the last batch. update: the newest row of
    each of ``keys``. A batch that is written twice replaces itself, so a restart
    from the checkpoint repeats nothing.
    """
    rows = f"{path}/rows"

    def write(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{rows}/batch={number}")

    query = stream.writeStream.outputMode(mode).foreachBatch(write).option("checkpointLocation", f"{path}/checkpoint").trigger(availableNow=True).start()
    query.awaitTermination()
    names = stream.columns
    found = stream.sparkSession.read.schema(f"{stream.schema.toDDL()}, `batch` int").parquet(rows)
    if mode == "complete":
        return found.join(F.broadcast(found.agg(F.max("batch").alias("batch"))), "batch").select(*names)
    if mode == "update":
        newest = F.max_by(F.struct(*[F.col(f"`{n}`") for n in names]), "batch").alias("row")
        return found.groupBy(*keys).agg(newest).select("row.*")
    return found.select(*names)


def late_rows(query) -> int:
    """Rows behind the watermark that a stream's state has dropped so far."""
    return sum(op["numRowsDroppedByWatermark"] for p in query.recentProgress for op in p["stateOperators"])


def keep_ranking(links: DataFrame, nodes: DataFrame, frag_pages: DataFrame, configs: dict, path: str, rounds: int = 3):
    """A query that keeps scores up with a stream of links(src, dst).

    Each batch adds its links to those seen before, every owner crawls its pages
    again and solves, and ``rounds`` rounds of meetings follow from the stored
    state. Batch n is version n of the state under ``path``; a batch whose version
    is whole is not run again.
    """
    spark = links.sparkSession
    store = Store(spark, path)

    def update(batch: DataFrame, number: int) -> None:
        last = store.last()
        if last is not None and last >= number:
            return
        seen = batch.select("src", "dst")
        if last is not None:
            seen = seen.unionByName(spark.read.parquet(f"{path}/links-{last}"))
        now = store.keep(normalize_links(seen), f"links-{number}")
        pages = store.keep(nodes_of(now, nodes.select("page_id", "category")), f"nodes-{number}")
        n = pages.count()
        if last is None:
            state = create_state(frag_pages, now, pages, n, list(configs))
        else:
            state = relink(load_state(spark, path, last), now, pages, n)
        lab = Lab.resume(pages, now, store.keep(state, f"relinked-{number}"), configs, n, rounds * number)
        lab.restart()
        for _ in range(rounds):
            lab.step()
        save_state(lab.state, path, number)
        store.drop(f"relinked-{number}", *([f"links-{last}", f"nodes-{last}"] if last is not None else []))

    return links.writeStream.foreachBatch(update).option("checkpointLocation", f"{path}/checkpoint").trigger(availableNow=True).start()
