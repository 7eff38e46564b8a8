"""Runs the headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS] and prints one JSON line.

Besides seconds a query it reports what the measures say against the published
ones: distances by meeting count, meetings and bytes to targets, merge times of
the largest and smallest owners, message quartiles and precision. Both graphs run
alike: 1,000 meetings of full and light merges with averaged scores, and 2,500 of
random and guided partners with the larger score.
"""

from __future__ import annotations

import json
import os
import sys
import time

from pyspark.sql import SparkSession
from pyspark.sql import functions as F

SF_DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "4")
ROUNDS = int(os.environ.get("BENCH_ROUNDS", "20"))  # of 50 meetings at 100 owners; of partner choices 2.5 times as many


def session() -> SparkSession:
    spark = (
        SparkSession.builder.master(f"local[{CPUS}]")
        .config("spark.sql.shuffle.partitions", CPUS)
        .config("spark.driver.memory", "8g")
        .config("spark.ui.enabled", "false")
        .config("spark.sql.session.timeZone", "UTC")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    return spark


def main() -> None:
    sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))
    from fragrank import registry
    from fragrank.operators import metrics, ranking
    from fragrank.plans import config, workloads
    from fragrank.plans.driver import Lab, run_meetings

    spark = session()
    took: dict[str, float] = {}
    measures: dict[str, object] = {}

    def timed(name, make):
        began = time.perf_counter()
        out = make()
        took[name] = round(time.perf_counter() - began, 3)
        return out

    def noop(df):
        df.write.format("noop").mode("overwrite").save()

    def shown(rows, k):
        out: dict[str, list] = {}
        for r in rows:
            if r.k == k:
                out.setdefault(r.run, []).append([r.meetings, round(r.footrule, 4), float(f"{r.linear_error:.3g}"), r.bytes])
        return out

    for graph in ("products", "documents"):
        nodes, links = timed(f"graph_{graph}", lambda g=graph: workloads.network(spark, SF_DIR, g))
        frag = timed(f"crawl_{graph}", lambda g=graph: workloads.fragments(spark, SF_DIR, g))
        n_total = nodes.count()
        k, long_k = workloads.top_for(n_total), (workloads.long_top if graph == "products" else workloads.top_for)(n_total)
        presets = {n: f() for n, f in config.PRESETS.items()}
        merges, partners = ({n: presets[n] for n in names} for names in (("base", "light_mean"), ("light_max", "optimized")))
        lab = timed(f"start_{graph}", lambda n=nodes, e=links, f=frag, c=merges: Lab.create(n, e, f, c))
        truth = timed(f"global_rank_{graph}", lab.truth)
        rows = timed(f"rounds_{graph}", lambda b=lab, t=truth, k=k: run_meetings(b, ROUNDS, k, max(1, ROUNDS // 10), t)).orderBy("run", "round").collect()
        other = Lab.create(nodes, links, frag, partners)
        curve = timed(f"partners_{graph}", lambda b=other, t=truth, k=k, n=long_k: run_meetings(b, ROUNDS * 5 // 2, tuple({k: 0, n: 0}), max(1, ROUNDS // 20), t))
        guided = curve.orderBy("run", "round").collect()
        own = frag.groupBy("peer_id").count().agg({"count": "max"}).first()[0], frag.groupBy("peer_id").count().agg({"count": "min"}).first()[0]
        measures[graph] = {
            "pages": n_total,
            "links": links.count(),
            "owners": frag.select("peer_id").distinct().count(),
            "largest_smallest_owner": list(own),
            "k": k,
            "curve": shown(rows, k) | {"light_max": [x for x in shown(guided, k)["light_max"] if x[0] <= 1_000][:: max(1, ROUNDS // 10)]},
            "max_over": float(f"{max(r.max_over for r in [*rows, *guided] if r.run in ('light_max', 'optimized')):.3g}"),
            "partners_k": long_k,
            "partners_curve": {n: x[:: max(1, len(x) // 10)] for n, x in shown(guided, long_k).items()},
            "meetings_to": {str(t): {r.run: r.meetings for r in metrics.meetings_to_target(curve.where(F.col("k") == long_k), t).collect()} for t in (0.3, 0.2, 0.1, 0.05)},
            "bytes_to": {str(t): {r.run: r.bytes for r in metrics.bytes_to_target(curve.where(F.col("k") == long_k), t).collect()} for t in (0.2, 0.1, 0.05)},
        }
        sizes = lab.state.where((F.col("kind") == 0) & (F.col("run") == "base")).select("peer_id", F.col("a").alias("n_local"))
        times = metrics.merge_time_report(lab.log.where(F.col("run").isin("base", "light_mean")), sizes).collect()
        by = {(r.run, r.place): (r.n_local, r.ms) for r in times}
        measures[graph]["merge_pages_ms_full_light"] = {p: [by["base", p][0], round(by["base", p][1], 2), round(by["light_mean", p][1], 2)] for p in sorted({r.place for r in times})}
        last = metrics.message_quartiles(other.log.where("run = 'optimized'")).orderBy(F.desc("ordinal")).first()
        measures[graph]["last_message_kb"] = [round(last.q1, 1), round(last.med, 1), round(last.q3, 1)]
        measures[graph]["synopsis_share"] = {r.run: round(r.share, 4) for r in metrics.synopsis_share(other.log).collect()}
        measures[graph]["updates_per_second"] = round(lab.log.count() / took[f"rounds_{graph}"], 1)

    found = timed("search", lambda: workloads.w14_search(spark, SF_DIR).collect())
    columns = ("p10_text", "p10_blend", "p10_text_judged", "p10_blend_judged")
    measures["precision_at_10"] = {kind: {c: round(sum(r[c] or 0 for r in found if r.relevance == kind) / max(1, sum(r.relevance == kind for r in found)), 4) for c in columns} for kind in ("label", "passage")}
    timed("hits", lambda: noop(ranking.hits(*workloads.network(spark, SF_DIR, "products"), iters=5)))
    own = registry.queries()
    for name in ("minwise_vectors", "exact_containment_pairs", "tfidf_top10", "graph_clicks", "stream_transitions", "stream_windowed_counts"):
        timed(name, lambda n=name: noop(own[n](spark, SF_DIR)))
    print(json.dumps({"metric": "total_seconds", "value": round(sum(took.values()), 3), "unit": "sec", "queries": took, "sf": SF_DIR.rsplit("sf", 1)[-1], "measures": measures}))
    spark.stop()


if __name__ == "__main__":
    main()
