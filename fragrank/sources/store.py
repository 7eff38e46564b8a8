"""Tables written once per step, so that plans don't grow with rounds (the state store).

A store is a folder with one subfolder a version; a version counts once its
pointer file is there, so a run that dies while writing leaves the last whole one.
"""

from __future__ import annotations

import gc
import re
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

WIDE_BYTES = 4 << 20
#: A reader takes up to 4,096 rows of a row group at once, and a writer looks at its size after 100 rows, unless told so.
WIDE = {"parquet.block.size": str(WIDE_BYTES), "parquet.page.size.row.check.min": "1", "parquet.page.size.row.check.max": "1", "parquet.enable.dictionary": "false"}


class Store:
    """A folder of tables in ``spark.checkpoint.dir``; where that is unset, a session of one machine takes a folder of its own."""

    def __init__(self, spark: SparkSession, path: str | None = None):
        root = spark.conf.get("spark.checkpoint.dir", None)
        if not path and not root:
            if not spark.sparkContext.master.startswith("local"):
                raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
            root = tempfile.mkdtemp(prefix="fragrank-")
        self.spark, self.path = spark, path or f"{root.rstrip('/')}/fragrank-{uuid.uuid4().hex}"

    def keep(self, df: DataFrame, name: str, *by: str) -> DataFrame:
        """Write a table and read it back; ``by`` names columns to deal rows by first."""
        at = f"{self.path}/{name}"
        (df.repartition(*by) if by else df).write.mode("overwrite").parquet(at)
        return self.spark.read.schema(df.schema).parquet(at)

    def keep_wide(self, df: DataFrame, name: str) -> DataFrame:
        """``keep`` for rows of up to many MB each: writers and readers hold about WIDE_BYTES or one row at a time, however many rows a task has."""
        at = f"{self.path}/{name}"
        df.write.mode("overwrite").options(**WIDE).parquet(at)
        return self.spark.read.schema(df.schema).parquet(at)

    def keep_bucketed(self, df: DataFrame, name: str, by: list[str], dealt: bool = False) -> DataFrame:
        """The same in buckets, as many as the session's shuffle partitions, so that joins and sums by these columns need no shuffle.

        ``dealt`` says that a join or sum by these columns has dealt the rows already.
        """
        buckets = int(self.spark.conf.get("spark.sql.shuffle.partitions"))
        table = f"fragrank_{self.path.rsplit('-', 1)[-1]}_{re.sub('[^a-z0-9]', '_', name)}"
        rows = df if dealt else df.repartition(buckets, *by)
        rows.write.mode("overwrite").option("path", f"{self.path}/{name}").bucketBy(buckets, *by).saveAsTable(table)
        self.tables[name] = table
        return self.spark.table(table)

    @property
    def tables(self) -> dict[str, str]:
        return self.__dict__.setdefault("_tables", {})

    def _fs(self, path: str):
        at = self.spark._jvm.org.apache.hadoop.fs.Path(path)
        return at.getFileSystem(self.spark._jsc.hadoopConfiguration()), at

    def drop(self, *names: str) -> None:
        for name in names:
            if name in self.tables:
                self.spark.sql(f"drop table if exists {self.tables.pop(name)}")
            fs, at = self._fs(f"{self.path}/{name}")
            fs.delete(at, True)
        gc.collect()

    def commit(self, number: int) -> None:
        fs, at = self._fs(f"{self.path}/whole-{number}")
        fs.create(at, True).close()

    def last(self) -> int | None:
        """The newest whole version."""
        fs, at = self._fs(self.path)
        if not fs.exists(at):
            return None
        names = [x.getPath().getName() for x in fs.listStatus(at)]
        return max((int(n[6:]) for n in names if n.startswith("whole-")), default=None)


def save_state(state: DataFrame, path: str, number: int) -> None:
    """Version ``number`` of a state, in buckets of owners, committed when written."""
    store = Store(state.sparkSession, path)
    state.repartition("run", "peer_id").sortWithinPartitions("run", "peer_id", "kind").write.mode("overwrite").parquet(f"{path}/round={number}")
    store.commit(number)


def load_state(spark: SparkSession, path: str, number: int | None = None) -> DataFrame:
    """A version of a state, the newest whole one unless a number is given."""
    number = Store(spark, path).last() if number is None else number
    if number is None:
        raise ValueError(f"no whole version in {path}")
    return spark.read.parquet(f"{path}/round={number}")
