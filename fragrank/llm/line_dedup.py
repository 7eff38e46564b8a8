"""Operator 10: removal of lines that many sites share.

A line is known by a 128-bit hash of its trimmed text; a site is a source. Each
line hash gets a HyperLogLog sketch of its sites, filled in the tasks that read
the texts and merged by aggregation, so what crosses the shuffle is a sketch a
line and task, however often the line stands. Lines whose estimate lies clearly
above the threshold are boilerplate; for those within the sketch's error of it a
second scan counts the distinct sites exactly. Boilerplate lines leave every
document, wherever they stand.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from . import common as C

SITES = 5  # a line of so many sites is boilerplate
LG_K = 8  # log2 of a sketch's registers
SIGMAS = 4.0  # width of the band that is counted exactly
MAX_BROADCAST = 4_000_000  # 16 bytes each; more lines are removed by a shuffle
TRIM = " \t\n\x0b\x0c\r"


def _lines(text: Column) -> Column:
    return F.split(F.coalesce(text, F.lit("")), "\n")


def _hashes(text: Column, salt: int) -> Column:
    return F.transform(_lines(text), lambda x: F.xxhash64(F.lit(salt), F.btrim(x, F.lit(TRIM))))


def line_sites(docs: DataFrame) -> DataFrame:
    """h1, h2, site of each line that isn't blank, as often as it stands; a null source is a site of its own."""
    site = F.xxhash64(F.coalesce(F.col("source").cast("string"), F.lit("\x00null")))
    lines = docs.select(site.alias("site"), F.explode(_lines(F.col("text"))).alias("line")).select("site", F.btrim("line", F.lit(TRIM)).alias("line")).where("line <> ''")
    return lines.select(F.xxhash64(F.lit(1), "line").alias("h1"), F.xxhash64(F.lit(2), "line").alias("h2"), "site")


def boilerplate(lines: DataFrame, sites: int = SITES, lg_k: int = LG_K, scratch: C.Scratch | None = None, max_broadcast: int = MAX_BROADCAST) -> DataFrame:
    """h1, h2 of the lines(h1, h2, site) that ``sites`` sites or more hold."""
    scratch = scratch or C.Scratch(lines.sparkSession)
    error = SIGMAS * 1.04 / math.sqrt(1 << lg_k)
    low, high = math.floor(sites * (1 - error)), math.ceil(sites * (1 + error))
    guessed = lines.groupBy("h1", "h2").agg(F.hll_sketch_estimate(F.hll_sketch_agg("site", F.lit(lg_k))).alias("guess"))
    guessed = scratch.keep(guessed.where(F.col("guess") >= low), "guessed")
    near = guessed.where(F.col("guess") <= high).select("h1", "h2")
    near = F.broadcast(near) if near.count() <= max_broadcast else near
    counted = lines.join(near, ["h1", "h2"], "left_semi").distinct().groupBy("h1", "h2").count().where(F.col("count") >= sites)
    return guessed.where(F.col("guess") > high).select("h1", "h2").unionByName(counted.select("h1", "h2"))


def _numbered(docs: DataFrame) -> tuple[DataFrame, str, str]:
    """The documents under names c0, c1, ... that clash with nothing, the name of text, and a schema of theirs."""
    kinds = [f.dataType.simpleString() for f in docs.schema.fields]
    return docs.toDF(*[f"c{k}" for k in range(len(kinds))]), f"c{docs.columns.index('text')}", ", ".join(f"c{k} {kind}" for k, kind in enumerate(kinds))


def _stripped(text: str, hit: np.ndarray) -> str:
    return "\n".join(x for x, gone in zip(text.split("\n"), hit, strict=True) if not gone)


def _strip_broadcast(docs: DataFrame, found: DataFrame) -> DataFrame:
    """c0, c1, ... of the documents and n_lines, n_removed."""
    pairs = found.toPandas()  # MAX_BROADCAST rows of 16 bytes at most
    keys = np.stack([pairs["h1"].to_numpy(np.int64), pairs["h2"].to_numpy(np.int64)], 1)
    keys = keys[np.argsort(keys[:, 0], kind="stable")]
    shared = docs.sparkSession.sparkContext.broadcast(keys)
    given, name, schema = _numbered(docs)
    names = given.columns

    def flagged(h1: np.ndarray, h2: np.ndarray) -> np.ndarray:
        known = shared.value
        out = np.zeros(len(h1), bool)
        if not len(known):
            return out
        at, end = np.searchsorted(known[:, 0], h1), np.searchsorted(known[:, 0], h1, side="right")
        while (open_ := at < end).any():
            rows = np.flatnonzero(open_)
            out[rows] |= known[at[rows], 1] == h2[rows]
            at = at + 1
        return out

    def strip(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            h1, h2 = batch["h1"], batch["h2"]
            sizes = np.diff(h1.offsets.to_numpy())
            hit = flagged(h1.flatten().to_numpy(), h2.flatten().to_numpy())
            ends = np.cumsum(sizes)
            removed = np.add.reduceat(np.append(hit, False).astype(np.int64), ends - sizes) if len(sizes) else np.zeros(0, np.int64)
            texts = batch[name]
            if removed.any():
                out = texts.to_pylist()
                for row in np.flatnonzero(removed):
                    out[row] = _stripped(out[row], hit[ends[row] - sizes[row] : ends[row]])
                texts = pa.array(out, texts.type)
            own = [(texts if n == name else batch[n]) for n in names]
            yield pa.RecordBatch.from_arrays([*own, pa.array(sizes.astype(np.int64)), pa.array(removed)], [*names, "n_lines", "n_removed"])
        C.let_go()

    hashed = given.select("*", _hashes(F.col(name), 1).alias("h1"), _hashes(F.col(name), 2).alias("h2"))
    return hashed.mapInArrow(strip, f"{schema}, n_lines long, n_removed long")


def _strip_shuffle(docs: DataFrame, found: DataFrame) -> DataFrame:
    """The same where the lines are joined; what is removed from a text depends on the text, which keys the join."""
    given, name, schema = _numbered(docs)
    text, names = F.col(name), given.columns
    keyed = given.select("*", F.xxhash64(F.lit(3), text).alias("t1"), F.xxhash64(F.lit(4), text).alias("t2"))
    pairs = F.arrays_zip(_hashes(text, 1).alias("h1"), _hashes(text, 2).alias("h2"))
    lines = keyed.select("t1", "t2", F.posexplode(pairs).alias("at", "line")).select("t1", "t2", "at", F.col("line.h1").alias("h1"), F.col("line.h2").alias("h2"))
    gone = lines.join(found, ["h1", "h2"], "left_semi").distinct().groupBy("t1", "t2").agg(F.collect_set("at").alias("gone"))
    joined = keyed.join(gone, ["t1", "t2"], "left").select(*names, F.coalesce("gone", F.array().cast("array<int>")).alias("gone"))

    def strip(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts, gone = batch[name].to_pylist(), batch["gone"].to_pylist()
            sizes = [1 if x is None else x.count("\n") + 1 for x in texts]
            for row, places in enumerate(gone):
                if places:
                    hit = np.zeros(sizes[row], bool)
                    hit[places] = True
                    texts[row] = _stripped(texts[row], hit)
            own = [(pa.array(texts, batch[n].type) if n == name else batch[n]) for n in names]
            yield pa.RecordBatch.from_arrays([*own, pa.array(sizes, pa.int64()), pa.array([len(x) for x in gone], pa.int64())], [*names, "n_lines", "n_removed"])
        C.let_go()

    return joined.mapInArrow(strip, f"{schema}, n_lines long, n_removed long")


def _stripped_documents(docs: DataFrame, sites: int, max_broadcast: int) -> DataFrame:
    scratch = C.Scratch(docs.sparkSession)
    found = scratch.keep(boilerplate(line_sites(docs), sites, scratch=scratch, max_broadcast=max_broadcast), "boilerplate")
    return _strip_broadcast(docs, found) if found.count() <= max_broadcast else _strip_shuffle(docs, found)


def remove_boilerplate(docs: DataFrame, sites: int = SITES, max_broadcast: int = MAX_BROADCAST) -> DataFrame:
    """The documents with ``_n_lines`` and ``_n_removed`` added and shared lines taken from text.

    Lines end at line feeds and are compared without white space at their ends;
    blank lines are never boilerplate. A null text stays null (one line, none
    removed); a document of nothing but boilerplate stays with an empty text.
    Texts are read whole, whatever their length; repeated rows are treated alike
    and do not make a site count twice. An empty table gives an empty result. All
    other columns pass through, but those named _n_lines or _n_removed, which
    give way.
    """
    out, names = _stripped_documents(docs, sites, max_broadcast), docs.columns
    kept = [F.col(f"c{k}").alias(n) for k, n in enumerate(names) if n not in ("_n_lines", "_n_removed")]
    return out.select(*kept, F.col("n_lines").alias("_n_lines"), F.col("n_removed").alias("_n_removed"))


def stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pipeline stage: the documents without shared lines, n_chars brought up to date.

    Rows and columns are those of the documents, whatever their names; nulls,
    repeats and empty tables as in remove_boilerplate.
    """
    out, names = _stripped_documents(docs, SITES, MAX_BROADCAST), docs.columns
    size = F.when(F.col("n_removed") > 0, F.char_length(f"c{names.index('text')}").cast("long"))
    return out.select(*[(F.coalesce(size, F.col(f"c{k}")).cast(t) if n == "n_chars" else F.col(f"c{k}")).alias(n) for k, (n, t) in enumerate(docs.dtypes)])


def op10_line_spread(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = C.table(spark, sf_dir, "documents").select("doc_id", "source", "text")
    return remove_boilerplate(docs).select("doc_id", F.col("_n_lines").alias("n_lines"), F.col("_n_removed").alias("n_removed"), "text")


ORACLE = f"""
with d as (select row_number() over () i, doc_id, coalesce(source, chr(1) || 'null') site, text, string_split(coalesce(text, ''), chr(10)) ls from documents),
l as (select i, site, unnest(ls) line, unnest(range(len(ls))) k from d),
t as (select i, site, line, k, trim(line, ' ' || chr(9) || chr(10) || chr(11) || chr(12) || chr(13)) v from l),
b as (select v from t where v <> '' group by v having count(distinct site) >= {SITES}),
m as (select i, line, k, v in (select v from b) gone from t),
r as (select i, count(*) n_lines, count(*) filter (gone) n_removed, string_agg(line, chr(10) order by k) filter (not gone) body from m group by i)
select doc_id, n_lines, n_removed, case when text is null then null else coalesce(body, '') end as "text" from d join r using (i)
"""
