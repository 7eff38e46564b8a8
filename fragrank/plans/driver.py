"""Rounds of meetings of several configurations at once (M12), and their curves."""

from __future__ import annotations

import uuid
from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from fragrank.operators import chain, meetings, metrics, ranking
from fragrank.operators.selection import Selector, Vectors
from fragrank.operators.state import EXT, EXT_LINK, LINK, LINK_BYTES, PAGE, PAGE_BYTES, WORLD, create_state, part
from fragrank.sources.store import Store

CHOSEN = "run string, peer_id int, partner_id int, reason string, bytes_synopsis long"


@dataclass
class Lab:
    """A network, its configurations and the state of all their owners.

    The store keeps the last two rounds of the state and the log of all rounds.
    While all runs take the arrow solver, the state is packed, a few rows an owner, and
    ``state`` lays it out only where somebody asks for it.
    """

    nodes: DataFrame
    links: DataFrame
    frag_pages: DataFrame
    configs: dict
    n_total: int
    state: DataFrame
    store: Store
    selectors: dict
    round: int = 0
    log: DataFrame | None = None

    @classmethod
    def create(cls, nodes: DataFrame, links: DataFrame, frag_pages: DataFrame, configs: dict, n_total: int | None = None) -> Lab:
        spark = nodes.sparkSession
        store = Store(spark)
        n_total = nodes.count() if n_total is None else n_total
        first = store.keep(create_state(frag_pages, links, nodes, n_total, list(configs)), "start", "peer_id", "a")
        lab = cls(nodes, links, frag_pages, dict(configs), n_total, first, store, {})
        lab.restart()
        peers = [r[0] for r in frag_pages.select("peer_id").distinct().orderBy("peer_id").collect()]
        same: dict = {}  # all runs begin with the same pages, so their vectors differ by these two alone
        for name, cfg in configs.items():
            at = (cfg.perms, cfg.seed)
            if cfg.selector == "guided" and at not in same:
                same[at] = Vectors.of(first, name, cfg)
            lab.selectors[name] = Selector(list(peers), cfg, same[at] if cfg.selector == "guided" else None)
        store.drop("start")
        return lab

    @classmethod
    def resume(cls, nodes: DataFrame, links: DataFrame, state: DataFrame, configs: dict, n_total: int, round_: int = 0) -> Lab:
        """A lab that goes on from a state, such as a saved one; caches of guided owners begin anew."""
        lab = cls(nodes, links, part(state, PAGE, a="page_id").select("peer_id", "page_id").distinct(), dict(configs), n_total, state, Store(state.sparkSession), {}, round_)
        peers = [r[0] for r in lab.frag_pages.select("peer_id").distinct().orderBy("peer_id").collect()]
        for name, cfg in configs.items():
            lab.selectors[name] = Selector(list(peers), cfg, Vectors.of(state, name, cfg) if cfg.selector == "guided" else None, turn=round_)
        return lab

    def restart(self) -> None:
        """Everybody's first solve from the state as it is (M3)."""
        n, name = self.n_total, f"round-{self.round}-{uuid.uuid4().hex[:8]}"
        if set(self.solvers(1).values()) == {"arrow"}:
            self._pack(self.store.keep_wide(meetings.packed_init(self.state, n, self.configs), name))
            return
        done = self._by_solver(lambda s, c: meetings.init_peers(s, n, c), lambda s, cfg: chain.init_peers_sql(s, n, cfg), 1)
        self.state = self.store.keep(done, name)

    def _pack(self, packed: DataFrame) -> None:
        self.state = meetings.unpacked(packed)
        self.packed = packed

    def _get_state(self) -> DataFrame:
        return self._state

    def _set_state(self, state: DataFrame) -> None:
        self._state, self.packed = state, None

    def solvers(self, owners: int = 2) -> dict[str, str]:
        """Each run's solver for the state as it is now; ``owners`` of the largest size meet in a task."""
        if all(c.solver != "auto" for c in self.configs.values()):
            return {n: c.solver for n, c in self.configs.items()}
        if self.packed is not None:
            largest = {r.run: r.bytes for r in self.packed.groupBy("run").agg(F.max("bytes").alias("bytes")).collect()}
            return {n: choose_solver(c, largest.get(n) or 0, owners) for n, c in self.configs.items()}
        pages, links = F.col("kind").isin(PAGE, EXT), F.col("kind").isin(LINK, EXT_LINK)
        sizes = self.state.groupBy("run", "peer_id").agg(F.sum(F.when(pages, PAGE_BYTES).when(links, LINK_BYTES).otherwise(0)).alias("bytes"))
        largest = {r.run: r.bytes for r in sizes.groupBy("run").agg(F.max("bytes").alias("bytes")).collect()}
        return {n: choose_solver(c, largest.get(n) or 0, owners) for n, c in self.configs.items()}

    def _by_solver(self, arrow, sql, owners: int = 2, chosen: dict[str, str] | None = None) -> DataFrame:
        """The state after the arrow way over all runs that take it and the sql way over each other one."""
        chosen = chosen or self.solvers(owners)
        quick = {n: c for n, c in self.configs.items() if chosen[n] == "arrow"}
        parts = [arrow(self.state.where(F.col("run").isin(*quick)), quick)] if quick else []
        parts += [sql(self.state.where(F.col("run") == n), c) for n, c in self.configs.items() if chosen[n] == "sql"]
        return metrics.union_all(parts)

    def step(self, chosen_by_run: dict | None = None) -> DataFrame:
        """One round; returns its log."""
        spark = self.state.sparkSession
        rows = [(name, *row) for name, s in self.selectors.items() for row in ((chosen_by_run or {}).get(name) or s.choose())]
        chosen = spark.createDataFrame(rows, CHOSEN)
        self.round += 1

        def sql(state: DataFrame, cfg) -> DataFrame:
            return (chain.meet_light_sql if cfg.merge == "light" else chain.meet_full_sql)(state, chosen, self.n_total, cfg)

        solvers = self.solvers()
        if set(solvers.values()) == {"arrow"}:
            before = self.packed if self.packed is not None else self.store.keep_wide(meetings.packed_of(self.state), f"packed-{self.round}")
            done = self.store.keep_wide(meetings.packed_round(before, chosen, self.n_total, self.configs), f"round-{self.round}")
            own = self.store.keep(meetings.packed_log(done, self.round, chosen).drop("round"), f"log/round={self.round}")
            self._pack(done)
        else:
            done = self._by_solver(lambda s, c: meetings.meeting_round(s, chosen, self.n_total, c), sql, chosen=solvers)
            done = self.store.keep(done, f"round-{self.round}")
            own = self.store.keep(meetings.log_of(done, self.round, chosen).drop("round"), f"log/round={self.round}")
            self.state = meetings.state_of(done)
        self.store.drop(f"round-{self.round - 2}")
        self.log = spark.read.schema(meetings.LOG).parquet(f"{self.store.path}/log")
        return own.withColumn("round", F.lit(self.round))

    def scores(self) -> DataFrame:
        return metrics.scores_of(self.state) if self.packed is None else meetings.packed_scores(self.packed)

    def sizes(self) -> DataFrame:
        """run, peer_id, n_local of every owner."""
        return part(self.state, WORLD, a="n_local") if self.packed is None else self.packed.where("piece = 0").select("run", "peer_id", "n_local")

    def ranking(self) -> DataFrame:
        how = next(iter(self.configs.values())).holder_agg
        return ranking.total_ranking(self.scores(), how)

    def truth(self) -> DataFrame:
        cfg = next(iter(self.configs.values()))
        return self.store.keep(ranking.global_rank(self.nodes, self.links, cfg.damping, dangling=cfg.dangling), "truth")


Lab.state = property(Lab._get_state, Lab._set_state)


def choose_solver(cfg, largest_bytes: int, owners: int = 2) -> str:
    """arrow while the rows of ``owners`` owners fit a task, sql beyond (M2)."""
    return cfg.solver if cfg.solver != "auto" else "arrow" if owners * largest_bytes <= cfg.arrow_max_bytes else "sql"


def run_meetings(lab: Lab, rounds: int, k: int | tuple[int, ...], evaluate_every: int = 1, truth: DataFrame | None = None) -> DataFrame:
    """run, round, k, meetings, bytes, footrule, linear_error, max_over, max_abs after each evaluated round, the start included.

    Of several k each has rows of its own. Scores are settled (12 digits) before
    they are ranked, so pages of equal score stand in the order of their ids. Rounds are counted on from the lab's. The scores of evaluated rounds are kept
    until their measures are taken in one job at the end.
    """
    return measured_meetings(lab, noted_meetings(lab, rounds, evaluate_every), k, truth if truth is not None else lab.truth())


def noted_meetings(lab: Lab, rounds: int, evaluate_every: int = 1) -> tuple[int, str]:
    """The meetings alone: the round they began with and the table of the scores of all evaluated rounds."""
    first, at = lab.round, f"scores-{uuid.uuid4().hex[:8]}"

    def note() -> None:
        lab.store.keep(lab.scores(), f"{at}/round={lab.round}")

    note()
    for n in range(1, rounds + 1):
        lab.step()
        if n % evaluate_every == 0 or n == rounds:
            note()
    return first, at


def measured_meetings(lab: Lab, noted: tuple[int, str], k: int | tuple[int, ...], truth: DataFrame) -> DataFrame:
    """run_meetings' measures of noted scores, which are dropped."""
    first, at = noted
    pages = lab.state.sparkSession.read.schema("run string, peer_id int, page_id long, score double, round int").parquet(f"{lab.store.path}/{at}")
    how = next(iter(lab.configs.values())).holder_agg
    keys, settled = ["run", "round"], F.round("score", 12)
    total = lab.store.keep(ranking.total_ranking(pages, how, ("run", "round")).withColumn("score", settled), f"{at}-ranking")
    best = truth.withColumn("score", settled)
    each = [metrics.footrule_topk(total, best, n, keys).join(metrics.linear_score_error(total, best, n, keys), keys).withColumn("k", F.lit(n)) for n in ((k,) if isinstance(k, int) else k)]
    curve = metrics.union_all(each).join(metrics.bound_report(pages, truth, keys), keys)
    so_far = metrics.cumulative(lab.log) if lab.log is not None else curve.select("run", "round", F.lit(0).cast("long").alias("updates"), F.lit(0).cast("long").alias("bytes"))
    both = [n for n, c in lab.configs.items() if c.schedule != "snapshot" and not c.initiator_only]
    per = F.when(F.col("run").isin(*both), 2).otherwise(1) if both else F.lit(1)
    out = curve.join(so_far, keys, "left").withColumn("meetings", (F.coalesce("updates", F.lit(0)) / per).cast("long"))
    out = out.select("run", "round", "k", "meetings", F.coalesce("bytes", F.lit(0)).cast("long").alias("bytes"), "footrule", "linear_error", "max_over", "max_abs")
    out = lab.store.keep(out, f"curve-{first}-{lab.round}")
    lab.store.drop(at, f"{at}-ranking")
    return out


def convergence_curve(lab: Lab, rounds: int, k: int | tuple[int, ...], **settings) -> DataFrame:
    return run_meetings(lab, rounds, k, **settings).orderBy("run", "round")
