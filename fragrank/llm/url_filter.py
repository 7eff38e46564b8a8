"""Operator 2: allow and block rules on host suffixes and path prefixes.

A url is expanded into every host suffix joined with every path prefix of a
length that some rule has. An expression's SHA-256 is cut to a short prefix for
the equi-join with the rules; the full digest confirms a hit, and the longest
rule wins. Distinct (host, path) pairs are judged once, then joined back.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from . import common as C

PREFIX_DIGITS = 8
MAX_PATH_LENGTHS = 256


@dataclass(frozen=True)
class Rule:
    verdict: str
    host: str
    path: str


def parse_rule(verdict: str, text: str) -> Rule:
    host, slash, path = text.partition("/")
    return Rule(verdict, host.lower(), slash + path)


#: Fixed values of the production rule set.
RULES = [
    parse_rule("block", "com/en/"),
    parse_rule("allow", "example.com/en/7"),
    parse_rule("allow", "net/de/"),
    parse_rule("block", "example.net/de/8"),
    parse_rule("block", "org/es/"),
]


def host_of(url: Column) -> Column:
    return C.ascii_lower(F.coalesce(F.regexp_extract(url, r"(?s)\A.*?://([^/?#]*)", 1), F.lit("")))


def path_of(url: Column) -> Column:
    return F.coalesce(F.regexp_extract(url, r"(?s)\A.*?://[^/?#]*([^?#]*)", 1), F.lit(""))


def rule_table(spark: SparkSession, rules: list[Rule]) -> DataFrame:
    """short, digest, rule, verdict, rank; of equal rules a block goes before an allow."""
    schema = "verdict string, host string, path string"
    rows = spark.createDataFrame([(x.verdict, x.host, x.path) for x in rules], schema)
    name = F.concat("host", "path")
    digest = F.sha2(F.concat("host", F.lit("\n"), "path"), 256)
    return rows.select(
        F.substring(digest, 1, PREFIX_DIGITS).alias("short"),
        digest.alias("digest"),
        F.struct(F.char_length(name).alias("size"), F.char_length("host").alias("host_size"), (F.col("verdict") == "block").alias("blocks"), name.alias("rule"), "verdict").alias("hit"),
    )


def expressions(host: Column, path: Column, lengths: list[int]) -> Column:
    """Array of 'host suffix, line feed, path prefix' for the given prefix lengths."""
    labels = F.split(host, r"\.")
    suffixes = F.transform(F.sequence(F.lit(1), F.size(labels)), lambda n: F.array_join(F.slice(labels, n, F.size(labels)), "."))
    fitting = F.filter(F.array(*[F.lit(n) for n in lengths]), lambda n: n <= F.char_length(path))
    return F.flatten(F.transform(suffixes, lambda s: F.transform(fitting, lambda n: F.concat(s, F.lit("\n"), F.substring(path, F.lit(1), n)))))


def judge(pages: DataFrame, rules: list[Rule], default: str = "allow", broadcast_rules: int = 100_000) -> DataFrame:
    """page_id, host, path, rule, verdict of every row.

    A null url or one without '://' has an empty host and path and meets no
    rule. A long url is judged whole: a path beyond the longest rule's adds no
    expression. Repeated urls get equal verdicts, a null page_id is kept, an empty
    table gives an empty result, and other columns are ignored. Rules beyond ``broadcast_rules`` are joined by a shuffle.
    """
    lengths = sorted({len(x.path) for x in rules})
    if len(lengths) > MAX_PATH_LENGTHS:
        raise ValueError(f"rules have more than {MAX_PATH_LENGTHS} different path lengths")
    named = pages.select("page_id", host_of(F.col("url")).alias("host"), path_of(F.col("url")).alias("path"))
    if not rules:
        return named.select("page_id", "host", "path", F.lit(None).cast("string").alias("rule"), F.lit(default).alias("verdict"))
    table = rule_table(pages.sparkSession, rules)
    if len(rules) <= broadcast_rules:
        table = F.broadcast(table)
    asked = named.where("host <> ''").select("host", "path").distinct()
    asked = asked.select("host", "path", F.explode(expressions(F.col("host"), F.col("path"), lengths)).alias("expression"))
    asked = asked.withColumn("full", F.sha2("expression", 256))
    hits = asked.join(table, F.substring(asked["full"], 1, PREFIX_DIGITS) == table["short"]).where("full = digest")
    best = hits.groupBy("host", "path").agg(F.max("hit").alias("hit"))
    judged = named.join(best, ["host", "path"], "left")
    return judged.select("page_id", "host", "path", F.col("hit.rule").alias("rule"), F.coalesce("hit.verdict", F.lit(default)).alias("verdict"))


def op2_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    return judge(C.table(spark, sf_dir, "pages"), RULES)


def oracle() -> str:
    values = ", ".join(f"('{x.verdict}', '{x.host}', '{x.path}')" for x in RULES)
    return f"""
with rules(verdict, host, path) as (values {values}),
u as (select page_id, row_number() over () i, case when instr(url, '://') > 0 then substr(url, instr(url, '://') + 3) else '' end rest from pages),
p as (select page_id, i, translate(regexp_extract(rest, '^[^/?#]*'), '{C.UPPER}', '{C.LOWER}') host, regexp_extract(rest, '^[^/?#]*([^?#]*)', 1) path from u),
h as (select i, arg_max(r.host || r.path, length(r.host || r.path)) rule, arg_max(r.verdict, length(r.host || r.path)) verdict
  from p join rules r on (p.host = r.host or suffix(p.host, '.' || r.host)) and starts_with(p.path, r.path) group by i)
select page_id, host, path, rule, coalesce(verdict, 'allow') verdict from p left join h using (i)
"""
