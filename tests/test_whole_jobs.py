"""Whole jobs at less work: graphs without joins, measures on demand, packed owners and their sets."""

import re

import numpy as np
import pytest

from fragrank.operators import crawl, graphs, kernel, meetings, metrics, selection
from fragrank.plans import config, driver, workloads


@pytest.mark.parametrize("kind", ["plain", "repeated"])
def test_documents_take_their_terms_from_any_list(spark, tmp_path, kind):
    """However short the list of common terms that tasks hold, documents link as by the definition; repeated ids count as one document."""
    words = ["alpha", "beta", "gamma", "delta", "epsilon", "zeta", "Größe", "omega"]
    texts = [" ".join(words[j % 8] + "abcdefghijk"[(i + j) % 11] for j in range(i % 7, i % 7 + i % 11)) + " the of" for i in range(60)] + [None, "", "one"]
    rows = [(i, t, "en", f"src{i % 5}", 0) for i, t in enumerate(texts)] + ([(3, "omega zeta omega", "en", "src1", 0)] if kind == "repeated" else [])
    spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long").write.parquet(f"{tmp_path}/documents.parquet")
    held: dict = {}
    for i, text, *_ in rows:
        own = held.setdefault(i, {})
        for w in re.findall(r"[^\W\d_]{4,}", (text or "").lower()):
            own[w] = own.get(w, 0) + 1
    terms: dict = {}
    for i, own in held.items():
        for w, n in own.items():
            terms.setdefault(w, []).append((-n, i))
    good = {w: (len(x), min(x)[1]) for w, x in terms.items() if len(x) >= 2 and len(x) * 10 <= len(rows)}
    first = {i: sorted((w for w in own if w in good), key=lambda w: (good[w][0], w.encode()), reverse=True)[:3] for i, own in held.items()}
    wanted = {(i, good[w][1]) for i, ws in first.items() for w in ws if good[w][1] != i}
    assert wanted
    for most in (1, 4, 1000):
        assert {tuple(r) for r in graphs.graph_documents(spark, str(tmp_path), per_doc=3, max_terms=most).collect()} == wanted


def test_runs_are_measured_where_asked_for(spark, monkeypatch):
    """A report of the log alone asks for no truth and no ranking."""
    monkeypatch.setattr(workloads, "_kept", {})
    rank, asked = workloads.ranking.global_rank, []
    monkeypatch.setattr(workloads.ranking, "global_rank", lambda *a, **b: asked.append(1) or rank(*a, **b))
    run = workloads.runs_of(spark, "/root/testdata/sf0.001", "documents", ["light_mean"], 1)[0]
    assert run.log.count() and not asked
    assert run.curve.count() and run.curve.count() and asked == [1]


def test_links_and_places_of_any_ids():
    """Close ids are looked up in a table and sorted as one number, far ones searched and sorted as two."""
    draw = np.random.default_rng(7)
    for far in (40, 10**6, 2**62):
        keys, values = np.unique(draw.integers(-far, far, 60)), draw.integers(-far, far, 200)
        values[:30] = draw.choice(keys, 30)
        at, there = kernel.find(keys, values)
        assert there.tolist() == np.isin(values, keys).tolist() and (keys[at[there]] == values[there]).all() and ((at >= 0) & (at < len(keys))).all()
        src, dst = kernel.pairs((values, values[::-1]), (values[:50], values[::-1][:50]))
        assert list(zip(src.tolist(), dst.tolist(), strict=True)) == sorted(set(zip(values.tolist(), values[::-1].tolist(), strict=True)))


def test_packed_owners_with_narrow_and_wide_ids():
    """Whole numbers are kept in 4 bytes where all of an owner's fit, else in 8."""
    for page, narrow in ((2**31 - 1, True), (2**31, False), (-(2**31) - 1, False)):
        pages = np.sort(np.array([3, page]))
        f = kernel.Fragment(pages, np.array([1, 2]), np.array([0.25, 0.5]), pages[:1], pages[1:])
        table = meetings._packed("a", 1, f)
        back = meetings._owner(table, 0)
        assert table["narrow"][0].as_py() is narrow and len(table["pages"][0].as_py()) == (8 if narrow else 16)
        assert back.pages.tolist() == pages.tolist() and back.dst.tolist() == f.dst.tolist() and back.score.tolist() == f.score.tolist() and back.pages.dtype == np.int64


def test_runs_of_a_lab_share_their_vectors(spark, monkeypatch):
    """Vectors are made once for each number of permutations, and are those that each run would make."""
    nodes, links = (x.persist() for x in graphs.load_graph(spark, "/root/testdata/sf0.001", "products"))
    frag = crawl.crawl_fragments(nodes, links, 6, seeds=2, depth=1)
    make, asked = selection.Vectors.of, []
    monkeypatch.setattr(driver.Vectors, "of", lambda state, run, cfg: asked.append(run) or make(state, run, cfg))
    configs = {"a": config.optimized(perms=8), "b": config.optimized(perms=8, cache_threshold=0.5), "c": config.optimized(perms=16), "d": config.light_max()}
    lab = driver.Lab.create(nodes, links, frag, configs)
    assert asked == ["a", "c"] and lab.selectors["d"].vectors is None
    for run in "bc":
        own, kept = make(lab.state, run, configs[run]), lab.selectors[run].vectors
        assert (own.n_local, own.n_successors) == (kept.n_local, kept.n_successors)
        for x, y in ((own.local, kept.local), (own.successors, kept.successors)):
            assert x.keys() == y.keys() and all((x[p] == y[p]).all() for p in x)


def test_packed_owners_of_many_links_have_many_rows(spark, tmp_path):
    """No row of a packed owner is large, whatever the order of its rows it is put together whole, and no row group holds many such rows."""
    import pyarrow.parquet as pq

    from fragrank.sources.store import Store

    draw = np.random.default_rng(5)
    many = 3 * meetings.PIECE + 7
    pages = np.arange(9)
    f = kernel.Fragment(pages, np.ones(9, np.int64), np.full(9, 0.01), pages[:-1], pages[1:], np.arange(10, 10 + many), np.ones(many, np.int64), draw.random(many), np.arange(10, 10 + many), draw.integers(0, 9, many), 0.5, 0.6, 4)
    table = meetings._packed("a", 1, f, dict.fromkeys(meetings.COSTS, 1))
    assert table.num_rows == 4 and max(len(x) for x in table["ext_score"].to_pylist()) == 8 * meetings.PIECE
    assert table["partner_id"].to_pylist() == [1, None, None, None]
    back = meetings._owner(table.take([2, 0, 3, 1]))
    assert all(getattr(back, n).tolist() == getattr(f, n).tolist() for n in meetings.ARRAYS) and (back.world, back.world_prev, back.meetings) == (0.5, 0.6, 4)
    owners = spark.range(12).repartition(1).mapInArrow(lambda batches: (r for b in batches for i in b["id"].to_pylist() for r in meetings._pieces("a", i, f)), meetings.PACKED)
    store = Store(spark, str(tmp_path))
    kept = store.keep_wide(owners, "owners")
    assert kept.count() == 48 and meetings.packed_scores(kept).count() == 12 * 9
    groups = [pq.ParquetFile(x).metadata for x in tmp_path.glob("owners/*.parquet")]
    assert max(g.row_group(k).num_rows for g in groups for k in range(g.num_row_groups)) < 24


def test_a_meeting_holds_few_bytes_a_link():
    """A meeting of owners that know many links needs little beside these, which stay as wide as they are kept."""
    import tracemalloc

    draw = np.random.default_rng(9)
    many = 400_000

    def owner(first: int) -> kernel.Fragment:
        pages, ext = np.arange(first, first + 50), np.arange(1_000, 41_000)
        src, dst = np.repeat(ext, many // len(ext)), draw.integers(first, first + 50, many)
        f = kernel.Fragment(pages, np.ones(50, np.int64), np.full(50, 0.001), pages[:-1], pages[1:], ext, np.full(len(ext), 10), np.full(len(ext), 1e-6), *kernel.pairs((src, dst)), 0.9, 0.9)
        return meetings._owner(meetings._packed("a", 1, f), 0)

    a, b = owner(0), owner(40)
    known = len(a.ext_src) + len(b.ext_src)
    for cfg in (config.base(fixed_iters=3), config.light_max(fixed_iters=3)):
        tracemalloc.start()
        new = kernel.meet(a, b, 50_000, cfg)[0]
        peak = tracemalloc.get_traced_memory()[1]
        tracemalloc.stop()
        assert new.ext_src.dtype == np.int32 and len(new.ext_src) > 0 and peak < 35 * known, peak / known


def round_logs(spark, cfg):
    """The logs of two rounds of few owners whose solver the size of the state chooses: within a task, then beyond it."""
    nodes, links = (x.persist() for x in graphs.load_graph(spark, "/root/testdata/sf0.001", "products"))
    frag = crawl.crawl_fragments(nodes, links, 4, seeds=2, depth=1)
    logs = []
    for most in (1 << 28, 0):
        lab = driver.Lab.create(nodes, links, frag, {"x": cfg.but(arrow_max_bytes=most)})
        assert lab.solvers() == {"x": "sql" if most == 0 else "arrow"}
        for _ in range(2):
            lab.step()
        logs.append(lab.log)
    return logs


def assert_same_logs(logs):
    names = ["round", "peer_id", "partner_id", "reason", "bytes_body", "bytes_synopsis", "bytes_needed", "iters", "row_clamped"]
    few, joined = ([r for r in log.orderBy("round", "peer_id").collect()] for log in logs)
    assert len(few) == 8 and [[r[n] for n in names] for r in few] == [[r[n] for n in names] for r in joined]
    assert all(abs(a[n] - b[n]) < 1e-12 for a, b in zip(few, joined, strict=True) for n in ("world_before", "world_after"))
    assert all(r.merge_ms > 0 for r in joined)


@pytest.mark.parametrize("preset", ["light_max", "optimized"])
def test_share_of_vectors_whatever_the_solver(spark, preset):
    """w12: owners too large for a task log their messages too."""
    logs = round_logs(spark, config.PRESETS[preset](fixed_iters=3))
    assert_same_logs(logs)
    shares = [[tuple(r) for r in metrics.synopsis_share(log).collect()] for log in logs]
    assert shares[0] == shares[1] and len(shares[1]) == 1 and (shares[1][0][1] > 0) == (preset == "optimized")


@pytest.mark.parametrize("preset", ["base", "light_mean"])
def test_mass_series_whatever_the_solver(spark, preset):
    """mass_series: rises of the outside's score and scaled rows are counted of owners too large for a task too."""
    logs = round_logs(spark, config.PRESETS[preset](fixed_iters=3))
    assert_same_logs(logs)
    series = [[(r.run, r.rises, r.clamped) for r in metrics.mass_series(log).collect()] for log in logs]
    assert series[0] == series[1] and len(series[1]) == 1
