"""A data source of made-up crawls, for load tests and demonstrations: batch and stream (Python data source).

Link number i leads from page i mod ``pages`` to a page that a linear hash of i
names, so any engine can make the same links.
"""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, DataSourceStreamReader, InputPartition

from fragrank.functions.hashing import PRIME, linear, seeded

SCHEMA = "src bigint, dst bigint"
SEED = 606


class Span(InputPartition):
    def __init__(self, first: int, end: int):
        self.first, self.end = first, end


def made(first: int, end: int, pages: int) -> Iterator[tuple[int, int]]:
    a, b = seeded(SEED)
    for i in range(first, end):
        yield i % pages, (a * (i % PRIME) + b) % PRIME % pages


def links_of(numbers: DataFrame, pages: int) -> DataFrame:
    """The links of numbers(i), by expressions alone."""
    return numbers.select((F.col("i") % pages).cast("long").alias("src"), (linear(F.col("i"), *seeded(SEED)) % pages).alias("dst"))


def spans(first: int, end: int, parts: int) -> list[Span]:
    size = max(1, -(-(end - first) // parts))
    return [Span(k, min(k + size, end)) for k in range(first, end, size)]


class CrawlFeed(DataSource):
    """Options: links (10000), pages (1000), parts (4) and, of a stream, links a batch (1000)."""

    @classmethod
    def name(cls) -> str:
        return "fragrank_crawl"

    def schema(self) -> str:
        return SCHEMA

    def _number(self, name: str, default: int) -> int:
        return int(self.options.get(name, default))

    def reader(self, schema) -> CrawlReader:
        return CrawlReader(self._number("links", 10_000), self._number("pages", 1_000), self._number("parts", 4))

    def streamReader(self, schema) -> CrawlStream:
        return CrawlStream(self._number("links", 10_000), self._number("pages", 1_000), self._number("parts", 4), self._number("batch", 1_000))


class CrawlReader(DataSourceReader):
    def __init__(self, links: int, pages: int, parts: int):
        self.links, self.pages, self.parts = links, pages, parts

    def partitions(self) -> list[Span]:
        return spans(0, self.links, self.parts)

    def read(self, partition: Span) -> Iterator[tuple[int, int]]:
        return made(partition.first, partition.end, self.pages)


class CrawlStream(DataSourceStreamReader):
    """Offsets are numbers of links; each look at the newest one moves it on by a batch."""

    def __init__(self, links: int, pages: int, parts: int, batch: int):
        self.links, self.pages, self.parts, self.batch, self.seen = links, pages, parts, batch, 0

    def initialOffset(self) -> dict:
        return {"link": 0}

    def latestOffset(self) -> dict:
        self.seen = min(self.links, self.seen + self.batch)
        return {"link": self.seen}

    def partitions(self, start: dict, end: dict) -> list[Span]:
        self.seen = max(self.seen, end["link"])
        return spans(start["link"], end["link"], self.parts)

    def read(self, partition: Span) -> Iterator[tuple[int, int]]:
        return made(partition.first, partition.end, self.pages)


def register(spark) -> None:
    spark.dataSource.register(CrawlFeed)
