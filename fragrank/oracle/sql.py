"""DuckDB texts of the registered queries, put together from common table expressions.

Written independently of the DataFrame code: same rules, another engine. Iterative
methods run a fixed number of rounds, one expression each.
"""

from __future__ import annotations

from fragrank.functions.hashing import PRIME, coefficients, coin_sql, linear_sql, seeded
from fragrank.operators.crawl import BLOCK, CLASSES, COIN, FOURTH, LEFT, SEED, SIZE, SPREAD
from fragrank.sources.crawl_feed import SEED as FEED

from . import rounds
from .rounds import RANK_STEPS, STEPS, ranked

JOIN_STEPS = 20  # of solves by joins, each a job
PEERS = 20
CURVE_ROUNDS = 12

PRODUCTS = """
sales as materialized (select l_partkey dst, sum(l_quantity) sold from lineitem group by 1),
basket as materialized (select distinct l_orderkey, l_partkey from lineitem),
met as materialized (select distinct a.l_partkey src, b.l_partkey dst from basket a join basket b using (l_orderkey) where a.l_partkey <> b.l_partkey),
liked as materialized (select src, dst, row_number() over (partition by src order by sold desc, dst) rn from met join sales using (dst)),
after as (select l_orderkey, l_partkey src, lead(l_partkey) over (partition by l_orderkey order by l_linenumber, l_partkey, l_suppkey) dst from lineitem),
followed as (select src, dst, row_number() over (partition by src order by first_order, dst) rn from (select src, dst, min(l_orderkey) first_order from after where src <> dst group by 1, 2)),
links as materialized (select distinct src, dst from (select src, dst from liked where rn <= 2 union all select src, dst from followed where rn <= 3))
"""
HUB = PRODUCTS.rsplit("links as", 1)[0] + "links as materialized (select distinct src, dst from liked where rn <= 5)\n"
PARTS = """
nodes as materialized (select p_partkey page_id, cast(substr(p_brand, 7) as int) % 10 category, coalesce(o, 0)::int out_deg from part left join (select src, count(*) o from links group by 1) on p_partkey = src)
"""
TOKENS = r"""
words as (select doc_id, unnest(regexp_extract_all(lower(text), '[\p{L}]{4,}')) term from documents),
post as materialized (select doc_id, term, count(*) tf from words group by 1, 2),
df as materialized (select term, count(*) df from post group by 1),
total as materialized (select count(*) n from documents)
"""
DOCUMENTS = (
    TOKENS
    + """,
top as (select term, count(*) df, arg_min(doc_id, (-tf, doc_id)) dst from post group by 1),
fit as (select term, df, dst from top, total where df >= 2 and df * 10 <= n),
chosen as (select doc_id src, dst, row_number() over (partition by doc_id order by df desc, term desc) rn from post join fit using (term)),
links as materialized (select distinct src, dst from chosen where rn <= 8 and src <> dst)
"""
)
DOCS = """
nodes as materialized (select doc_id page_id, cast(substr(source, 4) as int) % 10 category, coalesce(o, 0)::int out_deg from documents left join (select src, count(*) o from links group by 1) on doc_id = src)
"""
EMBEDDINGS = """
vec as (select vec_id, list_transform(embedding, lambda x : x::double) v from embeddings),
unit as materialized (select vec_id, list_transform(v, lambda x : x / sqrt(list_sum(list_transform(v, lambda y : y * y)))) v from vec),
near as (select a.vec_id src, b.vec_id dst, round(list_dot_product(a.v, b.v), 9) c from unit a join unit b on a.vec_id <> b.vec_id),
links as materialized (select src, dst from (select src, dst, row_number() over (partition by src order by c desc, dst) rn from near) where rn <= 10)
"""
VECTORS = """
nodes as materialized (select vec_id page_id, label % 10 category, coalesce(o, 0)::int out_deg from embeddings left join (select src, count(*) o from links group by 1) on vec_id = src)
"""


def peer_key(peer: str, page: str) -> str:
    return f"(({page}) * {SPREAD} + ({peer}))"


def peers_table(peers: int | str = PEERS, unlike: bool = False, seeds: int = 10, depth: int = 2) -> str:
    """peers(peer_id, category, seeds, depth, low, high, whole): leftovers go to the owner whose span holds their hash."""
    c = f"({coin_sql('range', SIZE, CLASSES)} + 1)" if unlike else "1"
    own = f"greatest(1, {seeds} * {c} * {c} // {CLASSES})" if unlike else f"{seeds}"
    deep = f"case when {c} = 1 then {max(0, depth - 1)} else {depth} end" if unlike else f"{depth}"
    return f"""peers as materialized (select peer_id, category, seeds, depth, sum(weight) over (partition by category order by peer_id) - weight low, sum(weight) over (partition by category order by peer_id) high, sum(weight) over (partition by category) whole
  from (select range::int peer_id, (range % 10)::int category, {own} seeds, {deep} depth, {c} * {c} weight from (select unnest(range({peers})) range)))"""


def seeds0() -> str:
    return f"""level0 as materialized (select peer_id, category, page_id from (select peer_id, n.category, page_id, seeds, row_number() over (partition by peer_id order by {linear_sql(peer_key("peer_id", "page_id"), *seeded(SEED))}, page_id) rn
  from nodes n join peers using (category)) where rn <= seeds)"""


def crawled(peers: int | str = PEERS, unlike: bool = False, depth: int = 2, seeds: int = 10) -> str:
    parts = [peers_table(peers, unlike, seeds, depth), seeds0(), "seen0 as materialized (select peer_id, page_id from level0)", "front0 as (select * from seen0)"]
    for k in range(1, depth + 1):
        parts.append(
            f"front{k} as materialized (select distinct f.peer_id, l.dst page_id from front{k - 1} f join nodes n using (page_id) join peers p using (peer_id) join links l on l.src = f.page_id "
            f"where p.depth >= {k} and (n.category = p.category or {coin_sql(peer_key('f.peer_id', 'f.page_id'), COIN)} = 0) and not exists (select 1 from seen{k - 1} s where s.peer_id = f.peer_id and s.page_id = l.dst))"
        )
        parts.append(f"seen{k} as materialized (select * from seen{k - 1} union all select * from front{k})")
    parts.append(
        f"left_over as materialized (select p.peer_id, n.page_id from nodes n join peers p on p.category = n.category and {linear_sql('n.page_id', *seeded(LEFT))} % p.whole >= p.low and {linear_sql('n.page_id', *seeded(LEFT))} % p.whole < p.high where n.page_id not in (select page_id from seen{depth}))"
    )
    parts.append(f"frag as materialized (select * from seen{depth} union all select * from left_over)")
    return ",\n".join(parts)


HOSTED = f"""
hosts as (select page_id, category, (({linear_sql("page_id", *seeded(FOURTH))}) % 4)::int fourth from nodes),
frag as materialized (select (category * 4 + j)::int peer_id, page_id from hosts, (select unnest([0, 1, 2, 3]) j) where j <> fourth)
"""
BLOCKS = f"frag as materialized (select (({linear_sql('page_id', *seeded(BLOCK))}) % {PEERS})::int peer_id, page_id from nodes)"

OWN_ROWS = rounds.OWN
INIT = f"{rounds.OWN}, {rounds.first()}"


MINS = ", ".join(f"min({linear_sql('page_id', a, b)})" for a, b in coefficients(64))
SETS = f"""
sets as (select 'local' kind, peer_id, page_id from own union all select distinct 'successors', peer_id, dst from own_links),
vectors as materialized (select kind, peer_id, count(*) n, [{MINS}] mins from sets group by 1, 2)
"""
SAME = "(list_sum(list_transform(list_zip(a.mins, b.mins), lambda z : case when z[1] = z[2] then 1 else 0 end)) / 64.0)"
CONTAINED = f"least(1.0, {SAME} * (a.n + b.n) / (1 + {SAME}) / b.n)"

QUERIES15 = """
asked as materialized (select row_number() over (order by df desc, term) query_id, term from (select term, df from df, total where length(term) >= 5 and df >= 0.02 * n and df <= 0.10 * n order by df desc, term limit 15)),
text_scores as materialized (select query_id, doc_id, sum(tf * ln(n::double / df)) score from post join asked using (term) join df using (term), total group by 1, 2)
"""
BLENDED = """
auth as (select query_id, doc_id, t.score, coalesce(r.score, 0) auth from text_scores t left join truth r on r.page_id = doc_id),
ends as (select query_id, min(score) t0, max(score) t1, min(auth) a0, max(auth) a1 from auth group by 1),
blended as (select query_id, doc_id, 0.6 * case when t1 > t0 then (score - t0) / (t1 - t0) else 0 end + 0.4 * case when a1 > a0 then (auth - a0) / (a1 - a0) else 0 end score from auth join ends using (query_id))
"""


def best10(table: str) -> str:
    return f"(select query_id, doc_id, score, rank from (select query_id, doc_id, round(score, 9) score, row_number() over (partition by query_id order by round(score, 9) desc, doc_id) rank from {table}) where rank <= 10)"


def footrule(a: str, b: str, k: int | str) -> str:
    """Normalized distance of two tables(page_id, score)."""
    place = lambda t, r: f"(select page_id, {r} from (select page_id, row_number() over (order by round(score, 12) desc, page_id) {r} from {t}) where {r} <= {k})"
    return f"select sum(abs(coalesce(ra, {k} + 1) - coalesce(rb, {k} + 1))) / ({k} * ({k} + 1.0)) footrule from {place(a, 'ra')} one full join {place(b, 'rb')} two using (page_id)"


Q = '"precision"'


def short_top(n: str = "nodes") -> str:
    return f"(select greatest(10, least(1000, count(*) // 4)) from {n})"


def long_top(n: str = "nodes") -> str:
    return f"(select greatest(10, least(10000, count(*) // 2)) from {n})"


#: Owners of the experiments by the number of pages.
OWNERS = "(select case when count(*) < 500 then 10 when count(*) < 5000 then 20 else 100 end from nodes)"
MODES = {"base": ("full", "mean_rescale"), "light_mean": ("light", "mean_rescale"), "full_max": ("full", "max_keep"), "light_max": ("light", "max_keep")}
GUIDED = {"optimized": 0.05, "guided_strict": 0.2}


def _state(p: str, r: int) -> str:
    """All that owners hold after a round, as rows."""
    return f"""select peer_id, case when page_id = -1 then 'world' else 'page' end kind, page_id a, null::bigint b, round(x, 9) score from {p}_s{r} union all
  select peer_id, 'ext', page_id, out_deg, round(score, 9) from {p}_ext{r} union all select peer_id, 'ext_link', src, dst, null from {p}_extl{r}"""


def experiment(graph: str, names: list[str], owners: str = OWNERS, fragments: str | None = None, many: int = CURVE_ROUNDS) -> str:
    """All rounds of some runs on the crawl of unlike owners of a graph (a ``with recursive`` text)."""
    parts = [graph, fragments or crawled(owners, True), rounds.OWN, rounds.first(STEPS), ranked()]
    if any(n in GUIDED for n in names):
        parts.append(rounds.likeness(SETS.strip(), CONTAINED, SAME))
    parts += [rounds.guided_run(n, "max_keep", many, GUIDED[n]) if n in GUIDED else rounds.random_run(n, *MODES[n], many) for n in names]
    return ",\n".join(parts)


def curves(graph: str, names: list[str], k: str, **settings) -> tuple[str, str]:
    """The same with the curves' expressions, and the curves' rows."""
    each = [rounds.curve(n, settings.get("many", CURVE_ROUNDS), k) for n in names]
    return ",\n".join([experiment(graph, names, **settings), *[x for x, _ in each]]), "\nunion all ".join(x for _, x in each)


def experiments(prod: str, docs: str) -> dict[str, str]:
    """W2 to W12, B8, C10 and C13."""
    head, sql = {"products": prod, "documents": docs}, {}

    def rows(graph: str, names: list[str], k: str, **settings) -> str:
        """Each run in an expression of its own, as one of several would be too deep."""
        return " union all ".join(f"select * from ({before} select * from ({found}))" for before, found in (curves(head[graph], [n], k, **settings) for n in names))

    sql["w03_base_products"] = rows("products", ["base"], short_top())
    sql["w04_base_documents"] = rows("documents", ["base"], short_top())
    targets, shares = [], []
    for graph in head:
        k = long_top() if graph == "products" else short_top()
        sql[f"w02_peers_{graph}"] = f"""{head[graph]}, {crawled(OWNERS, True)}, h as (select page_id, count(*) holders from frag group by 1)
            select peer_id, count(*) pages, sum(out_deg)::bigint links, sum((holders > 1)::int)::bigint shared from frag join h using (page_id) join nodes using (page_id) group by 1"""
        sql[f"w05_full_light_{graph}"] = rows(graph, list(MODES), short_top())
        sql[f"w06_merge_owners_{graph}"] = f"""{head[graph]}, {crawled(OWNERS, True)}, z as (select peer_id, count(*) n_local, row_number() over (order by count(*) desc, peer_id)::int place, count(*) over () many from frag group by 1)
            select run, place, peer_id, n_local, {STEPS}.0::double iters from z, (values ('base'), ('light_mean')) r(run) where place <= 3 or place > many - 3"""
        sql[f"w07_mean_max_{graph}"] = rows(graph, ["light_mean", "light_max"], short_top())
        sql[f"w08_guided_{graph}"] = rows(graph, ["light_max", *GUIDED], k)
        both = " union all ".join(f"select '{n}' run, * from ({experiment(head[graph], [n])} select * from {n}_sent)" for n in ("light_max", "optimized"))
        sql[f"w11_message_quartiles_{graph}"] = f"""with o as (select run, (body + vectors) / 1024.0 kb, row_number() over (partition by run, peer_id order by round)::int ordinal from ({both}))
            select run, ordinal, round(quantile_cont(kb, 0.25), 6) q1, round(quantile_cont(kb, 0.5), 6) med, round(quantile_cont(kb, 0.75), 6) q3 from o group by 1, 2"""
        shares.append(f"select '{graph}' graph, run, round(sum(vectors) / sum(body + vectors), 8) share from ({both}) group by 2")
        targets.append(
            f"select '{graph}' graph, run, target, min(case when footrule < target then meetings end) meetings, min(case when footrule < target then bytes end) bytes from ({rows(graph, ['light_max', 'optimized'], k)}), (values (0.2::double), (0.1)) t(target) group by run, target"
        )
    sql["w12_synopsis_share"] = " union all ".join(shares)
    sql["w10_meetings_to_target"] = " union all ".join(targets)
    before, found = curves(prod, ["light_max"], short_top(), owners="20", many=4)
    blocks, found2 = curves(prod, ["light_max"], short_top(), fragments=BLOCKS, many=4)
    sql["b8_disjoint"] = f"select 'overlapping' fragments, * exclude (run) from ({before} select * from ({found})) union all select 'disjoint', * exclude (run) from ({blocks} select * from ({found2}))"
    many = CURVE_ROUNDS
    rises = lambda n: " union all ".join(
        f"select (select count(*) from {n}_m{r} m join {n}_s{r - 1} a on a.peer_id = m.me and a.page_id = -1 join {n}_s{r} b on b.peer_id = m.me and b.page_id = -1 where b.x - a.x > 1e-10) rises, (select count(*) from (select sum(p) s from {n}_given{r} group by peer_id) where s > 1 + 1e-12) clamped"
        for r in range(1, many + 1)
    )
    sql["mass_series"] = " union all ".join(f"select * from ({experiment(docs, [n])} select '{n}' run, sum(rises)::bigint rises, sum(clamped)::bigint clamped from ({rises(n)}))" for n in ("base", "light_mean", "light_max"))
    held = " union all ".join(
        f"select * from ({experiment(docs, [n])} select '{n}' run, peer_id, coalesce(p.n, 0) pages, coalesce(l.n, 0) links, coalesce(e.n, 0) ext_pages, coalesce(x.n, 0) ext_links from held left join (select peer_id, count(*) n from own group by 1) p using (peer_id) left join (select peer_id, count(*) n from own_links group by 1) l using (peer_id) "
        f"left join (select peer_id, count(*) n from {n}_ext{many} group by 1) e using (peer_id) left join (select peer_id, count(*) n from {n}_extl{many} group by 1) x using (peer_id))"
        for n in ("light_max", "base")
    )
    sql["storage_report"] = f"select *, (32 + 20 * (pages + ext_pages) + 16 * (links + ext_links))::bigint bytes from ({held})"
    log = lambda *names: " union all ".join(f"select '{n}' run, * from ({experiment(docs, [n])} select * from {n}_sent)" for n in names)
    sql["report_cube"] = f"select run, peer_id, grouping(run, peer_id)::bigint \"level\", count(*) updates, sum(body + vectors)::bigint bytes from ({log('light_max', 'base')}) group by cube (run, peer_id)"
    sql["cumulative_bytes"] = f"select run, round, sum(n) over w updates, (sum(b) over w)::bigint bytes from (select run, round, count(*) n, sum(body + vectors) b from ({log('light_max', 'optimized')}) group by 1, 2) window w as (partition by run order by round)"
    return sql


def searches(docs: str) -> dict[str, str]:
    """15 terms judged by labels and passages judged by the documents that hold them, over routed owners."""
    start = f"""{docs}, {HOSTED}, {rounds.OWN}, {rounds.first(STEPS)}, {rounds.random_run('a', 'light', 'max_keep', 4)},
auth as materialized (select page_id, avg(x) score from a_s4 where page_id <> -1 group by 1),
holds as materialized (select distinct item_id query_id, doc_id from benchmark b join documents d on contains(d.text, b.text)),
quality as materialized (select doc_id, max(quality) q from labels group by 1)"""
    asked = {
        "label": f"{QUERIES15.strip()}, label_terms as materialized (select query_id, term from asked)",
        "passage": r"""passage_terms as materialized (select query_id, term from (select query_id, term, row_number() over (partition by query_id order by df, term) rn
  from (select distinct item_id query_id, unnest(regexp_extract_all(lower(text), '[\p{L}]{4,}')) term from benchmark where item_id in (select query_id from holds)) join df using (term) where df >= 2) where rn <= 4)""",
    }
    rows = []
    for kind, terms in asked.items():
        hits = "case when q = 1 then 1 else 0 end" if kind == "label" else "case when h.doc_id is not null then 1 else 0 end"
        judged = "sum(hit) / greatest(count(q), 1)" if kind == "label" else "sum(hit) / least(max(wanted), 10)"
        parts = [
            start,
            terms,
            f"scored as materialized (select query_id, doc_id, round(sum(tf * ln(n::double / df)), 9) score from post join {kind}_terms using (term) join df using (term), total group by 1, 2)",
            f"offers as (select query_id, peer_id, count(*) weight from post join {kind}_terms using (term) join frag on page_id = doc_id group by 1, 2)",
            f"routes as materialized (select query_id, 0 peer_id from {kind}_terms group by 1 union all select query_id, peer_id from (select *, row_number() over (partition by query_id order by weight desc, peer_id) rn from offers where peer_id <> 0) where rn <= 8)",
            "reached as materialized (select distinct query_id, page_id doc_id from routes join frag using (peer_id))",
            "text_found as materialized (select s.* from scored s join reached using (query_id, doc_id))",
            "with_auth as (select t.*, coalesce(r.score, 0) auth from text_found t left join auth r on page_id = doc_id)",
            "ends as (select query_id, min(score) t0, max(score) t1, min(auth) a0, max(auth) a1 from with_auth group by 1)",
            "blend_found as materialized (select query_id, doc_id, round(0.6 * case when t1 > t0 then (score - t0) / (t1 - t0) else 0 end + 0.4 * case when a1 > a0 then (auth - a0) / (a1 - a0) else 0 end, 9) score from with_auth join ends using (query_id))",
        ]
        for name in ("text", "blend"):
            parts += [
                f"{name}_local as (select distinct query_id, doc_id, score from (select r.query_id, doc_id, score, row_number() over (partition by r.query_id, r.peer_id order by score desc, doc_id) rn from routes r join frag f using (peer_id) join {name}_found b on b.query_id = r.query_id and b.doc_id = f.page_id) where rn <= 10)",
                f"{name}_top as materialized (select query_id, doc_id from (select *, row_number() over (partition by query_id order by score desc, doc_id) rn from {name}_local) where rn <= 10)",
                f"{name}_judged as materialized (select query_id, sum(hit) / 10.0 p, {judged} j from (select t.query_id, q, wanted, {hits} hit from {name}_top t left join quality l using (doc_id) left join holds h on h.query_id = t.query_id and h.doc_id = t.doc_id left join (select query_id, count(*) wanted from holds group by 1) w on w.query_id = t.query_id) group by 1)",
            ]
        rows.append(f"select * from ({', '.join(parts)} select '{kind}' relevance, query_id, t.p p10_text, b.p p10_blend, t.j p10_text_judged, b.j p10_blend_judged from (select distinct query_id from {kind}_terms) left join text_judged t using (query_id) left join blend_judged b using (query_id))")
    return {"w14_search": " union all ".join(rows)}


def theory(emb: str) -> dict[str, str]:
    """Thm. 5.1 to 5.3 over five rounds of 20 owners of the embedding graph."""
    crawl = crawled(20, False, 1, 4)
    text = f"{emb}, {crawl}, {rounds.OWN}, {rounds.first()}, {ranked()}, {rounds.random_run('z', 'light', 'max_keep', 5, RANK_STEPS)}"
    rises = " union all ".join(f"select b.x - a.x rise from z_m{r} m join z_s{r - 1} a on a.peer_id = m.me and a.page_id = -1 join z_s{r} b on b.peer_id = m.me and b.page_id = -1" for r in range(1, 6))
    return {
        "theory_bounds": f"""{text}, h as (select peer_id, sum(s.x) mass, sum(t.score) due, max(s.x - t.score) over_, min(s.x) least from z_s5 s join truth t using (page_id) group by 1),
        e as (select h.*, s.x world from h join z_s5 s on s.peer_id = h.peer_id and s.page_id = -1),
        c as (select 'mass_is_one' "check", max(abs(mass + world - 1)) v from e union all select 'pages_stay_below', max(over_) from e union all select 'outside_stays_above', max(1 - due - world) from e union all
          select 'scores_are_positive', max(-least) from e union all select 'outside_never_rises', max(rise) from ({rises}))
        select "check", round(v, 9) + 0.0 as "value", v <= 1e-9 ok from c"""
    }


def changing(items: str, window) -> dict[str, str]:
    """W17 on the clicks of four weeks; ``items`` is the nodes' pages, window(k) the links of a week."""
    texts, rows = [], []
    weeks = ("2024-01-01", "2024-01-08", "2024-01-15", "2024-01-22")
    graph = lambda k: f"links as materialized ({window(weeks[k])}), nodes as materialized (select page_id, category, coalesce(o, 0) out_deg from ({items}) left join (select src page_id, count(*) o from links group by 1) using (page_id))"
    crawl = crawled(10, False, 1, 4)
    k = short_top()
    for w, week in enumerate(weeks):
        frag = f"frag as materialized (select * from (with recursive {graph(0)}, {crawl} select * from frag))"
        meets = [rounds.random_pairs(f"z_m{r}", 3 * w + r - 1) for r in (1, 2, 3)]
        own = f"with recursive {graph(w)}, {frag}, {rounds.OWN}, {rounds.first()}, {ranked()}, {rounds.run('z', 'light', 'max_keep', meets, RANK_STEPS)}"
        many = "(select count(*) from links)"
        fresh = f"(select count(*) from links where (src, dst) not in ({window(weeks[w - 1])}))" if w else many
        moments = {"solved": "z_s0", "met": "z_s3"}
        if w:
            own += f", before as materialized (select * from ({texts[-1]} select * from z_s3))"
            moments["stale"] = "before"
        for when, table in moments.items():
            mean = f"(select page_id, round(avg(x), 12) score from {table} where page_id <> -1 group by 1)"
            rows.append(f"""select * from ({own}, mean as materialized {mean}, best as materialized (select page_id, round(score, 12) score from truth order by 2 desc, 1 limit {k}), f as ({footrule('mean', 'truth', k)})
                select '{week}' "window", {many} links, round({fresh} / {many}, 6) changed, '{when}' "when", round(f.footrule, 8) + 0.0 footrule, (select round(avg(abs(coalesce(m.score, 0) - b.score)), 9) + 0.0 from best b left join mean m using (page_id)) linear_error,
                (select round(max(s.x - t.score), 8) + 0.0 from {table} s join truth t using (page_id)) max_over from f)""")
        texts.append(own)
    return {"w17_changing_links": " union all ".join(rows)}


def selections(hosted: str) -> dict[str, str]:
    """Partner choices (M10, M11) of the hosting owners; neighbours meet, then owners two apart, then all choose."""
    start = f"{hosted}, {rounds.OWN}, {rounds.likeness(SETS.strip(), CONTAINED, SAME)}, {rounds.knows_nobody('g')}"
    one = f"{start}, {rounds.neighbour_pairs('g_m1')}, {rounds.learned('g', 1, 0.05)}"
    two = f"{one}, {rounds.crossed_pairs('g_m2')}, {rounds.learned('g', 2, 0.05)}"
    turns = [rounds.random_pairs(f"t{t}", t) for t in range(6)]
    return {
        "cache_after_meeting": f"{one} select k.peer_id, k.other cached_id, round(c, 8) containment from g_cache1 k join cont on giver = k.other and taker = k.peer_id",
        "candidate_ranking": f"{two} select peer_id, other candidate_id, round(c, 8) containment, row_number() over (partition by peer_id order by c desc, other)::int rank from g_cand2 where c > 0",
        "guided_choice": f"{two}, {rounds.guided_pairs('g', 3)} select me peer_id, partner partner_id, reason from g_choice3",
        "pair_schedule_random": f"with recursive frag as (select range::int peer_id from range({PEERS})), {', '.join(turns)} select * from ({' union all '.join(f'select {t} turn, me peer_id, partner partner_id from t{t}' for t in range(6))})",
    }


def second_meetings(hosted: str) -> dict[str, str]:
    """The whole state after three rounds: neighbours, owners two apart, owners of the next category."""
    meets = lambda p: [rounds.neighbour_pairs(f"{p}_m1"), rounds.crossed_pairs(f"{p}_m2"), rounds.across_pairs(f"{p}_m3")]
    out = {}
    for merge in ("light", "full"):
        for combine in ("max_keep", "mean_rescale"):
            text = rounds.run("z", merge, combine, meets("z"))
            out[f"{merge}_third_meeting_{combine[:combine.index('_')]}"] = f"{hosted}, {rounds.OWN}, {rounds.first()}, {text} {_state('z', 3)}"
    return out


def union_oracle() -> dict[str, str]:
    w = lambda *parts: "with recursive " + ",".join(parts)
    prod, docs, emb = w(PRODUCTS, PARTS), w(DOCUMENTS, DOCS), w(EMBEDDINGS, VECTORS)
    hosted = f"{prod}, {HOSTED}"

    def met(merge: str, combine: str, first_steps: int = RANK_STEPS, steps: int = STEPS) -> str:
        return f"{hosted}, {rounds.OWN}, {rounds.first(first_steps)}, {rounds.run('z', merge, combine, [rounds.neighbour_pairs('z_m1')], steps)}"

    sql = {
        "graph_products": f"{prod} select src, dst from links",
        "graph_products_hub": f"{w(HUB)} select src, dst from links",
        "graph_documents": f"{w(DOCUMENTS)} select src, dst from links",
        "graph_embeddings": f"{w(EMBEDDINGS)} select src, dst from links",
        "graph_hosts": """select distinct page_id src, case when regexp_extract(href, '^[a-z]+://([^/?#]*)', 1) <> '' then lower(regexp_extract(href, '^[a-z]+://([^/?#]*)', 1)) else lower(regexp_extract(url, '://([^/?#]*)', 1)) end dst_host,
            regexp_replace(regexp_replace(href, '^[a-z]+://[^/?#]*', ''), '[?#].*$', '') dst_path from (select page_id, url, unnest(regexp_extract_all(html, 'href="([^"]*)"', 1)) href from pages)""",
        "graph_pages": r"""with h as (select distinct page_id, unnest(regexp_extract_all(lower(href), '[\p{L}]{3,}')) term from (select page_id, unnest(regexp_extract_all(html, 'href="([^"]*)"', 1)) href from pages)),
            t as (select page_id, term, count(*) tf from (select page_id, unnest(regexp_extract_all(lower(regexp_replace(html, '<[^>]*>', ' ', 'g')), '[\p{L}]{3,}')) term from pages) group by 1, 2),
            top as (select term, arg_min(page_id, (-tf, page_id)) dst from t group by 1) select distinct page_id src, dst from h join top using (term) where page_id <> dst""",
        "graph_clicks": """with e as (select user_id, ts, event_id, json_extract_string(props, '$.k')::bigint k from events), n as (select k src, lead(k) over (partition by user_id order by ts, event_id) dst from e)
            select distinct src, dst from n where src <> dst""",
        "clicks_by_day": """with e as (select user_id, ts, event_id, json_extract_string(props, '$.k')::bigint k from events), n as (select strftime(ts, '%Y-%m-%d') "day", lag(k) over (partition by user_id order by ts, event_id) src, k dst from e)
            select "day", src, dst, count(*) n from n where src <> dst group by all""",
        "graph_replies": "select distinct conv_id, turn src, before dst from (select conv_id, turn, lag(turn) over (partition by conv_id order by turn) before from conversations) where before <> turn",
        "graph_trade": """select c_nationkey src, s_nationkey dst, sum(round(l_extendedprice * (1 - l_discount) * 100)::bigint)::bigint revenue, count(*) n from lineitem join orders on l_orderkey = o_orderkey join customer on o_custkey = c_custkey
            join supplier on l_suppkey = s_suppkey where c_nationkey <> s_nationkey group by 1, 2""",
        "degrees_products": f"{prod}, d as (select src page_id, 1 o, 0 i from links union all select dst, 0, 1 from links) select page_id, sum(o)::bigint out_deg, sum(i)::bigint in_deg from d group by 1",
        "dangling_documents": f"{docs} select page_id from nodes where out_deg = 0",
        "indegree_histogram": f"""{prod}, g as (select page_id, count(src) in_deg from nodes left join links on dst = page_id group by 1)
            select case when in_deg = 0 then -1 else floor(log2(in_deg) + 1e-9) end::int bin, min(in_deg)::bigint low, count(*) pages from g group by 1""",
        "global_rank_products": f"{prod}, {ranked()} select page_id, round(score, 8) score from truth",
        "global_rank_documents": f"{docs}, {ranked()} select page_id, round(score, 8) score from truth",
        "global_rank_embeddings": f"{emb}, {ranked()} select page_id, round(score, 8) score from truth",
        "global_rank_self_loop": f"{docs}, {ranked(dangling='self_loop')} select page_id, round(score, 8) score from truth",
        "global_rank_top100": f"{prod}, {ranked()} select page_id, round(score, 8) score, row_number() over (order by round(score, 12) desc, page_id) rank from truth qualify rank <= 100",
        "crawl_level0": f"{prod}, {peers_table()}, {seeds0()} select peer_id, category, page_id from level0",
        "crawl_fragments": f"{prod}, {crawled()} select peer_id, page_id from frag",
        "coverage_repair": f"{prod}, {crawled()} select peer_id, page_id from left_over",
        "three_of_four": f"{hosted} select peer_id, page_id from frag",
        "disjoint_fragments": f"{prod}, {BLOCKS} select peer_id, page_id from frag",
        "overlap_report": f"{prod}, {crawled()} select holders, count(*) pages from (select page_id, count(*) holders from frag group by 1) group by 1",
        "exact_containment_pairs": f"""{prod}, {crawled()}, z as (select peer_id, count(*) n from frag group by 1) select a.peer_id peer_id_a, b.peer_id peer_id_b, round(count(*) / any_value(z.n), 8) containment
            from frag a join frag b on a.page_id = b.page_id and a.peer_id <> b.peer_id join z on z.peer_id = b.peer_id group by 1, 2""",
        "local_transitions": f"{hosted}, {OWN_ROWS} select peer_id, src, dst, round(p, 8) p from own_rows",
        "init_scores": f"{hosted}, {INIT} select peer_id, page_id, round(x, 9) score from init",
        "light_meeting_links": f"{met('light', 'max_keep')} select peer_id, src, dst from z_extl1",
        "light_meeting_max": f"{met('light', 'max_keep')} select peer_id, page_id, round(x, 9) score from z_s1",
        "light_meeting_mean": f"{met('light', 'mean_rescale')} select peer_id, page_id, round(x, 9) score from z_s1",
        "light_outside_mean": f"{met('light', 'mean_rescale')} select peer_id, page_id, round(score, 9) score from z_ext1",
        "full_meeting_pages": f"{met('full', 'max_keep')} select peer_id, page_id, out_deg from z_inner1",
        "full_meeting_max": f"{met('full', 'max_keep')} select peer_id, page_id, round(x, 9) score from z_s1 where page_id <> -1",
        "full_meeting_mean": f"{met('full', 'mean_rescale')} select peer_id, page_id, round(x, 9) score from z_s1 where page_id <> -1",
        "full_cut_back_links": f"{met('full', 'max_keep')} select peer_id, src, dst from z_extl1",
        "message_bytes": f"""{hosted}, {OWN_ROWS}, e as (select peer_id, count(*) e from own_links group by 1) select case when peer_id % 2 = 0 then peer_id + 1 else peer_id - 1 end::int peer_id, (32 + 20 * n + 16 * coalesce(e, 0))::bigint bytes_body from held left join e using (peer_id)""",
        "minwise_vectors": f"{hosted}, {OWN_ROWS}, {SETS} select peer_id, kind, n, unnest(range(64))::int perm, unnest(mins) least from vectors",
        "cardinality_estimates": f"{hosted}, {OWN_ROWS}, {SETS} select peer_id, kind, n, round(64 * {PRIME}.0 / list_sum(mins) - 1, 4) estimate from vectors",
        "containment_estimates": f"{hosted}, {OWN_ROWS}, {SETS} select a.peer_id giver, b.peer_id taker, round({CONTAINED}, 8) containment from vectors a, vectors b where a.kind = 'successors' and b.kind = 'local' and a.peer_id <> b.peer_id",
        "resemblance_pairs": f"{hosted}, {OWN_ROWS}, {SETS} select a.peer_id peer_id_a, b.peer_id peer_id_b, round({SAME}, 8) resemblance from vectors a, vectors b where a.kind = 'local' and b.kind = 'local' and a.peer_id < b.peer_id",
        "total_ranking": f"{hosted}, {INIT} select page_id, round(avg(x), 9) score from init where page_id <> -1 group by 1",
        "footrule_local_vs_global": f"{hosted}, {INIT}, {ranked()}, local as (select page_id, avg(x) score from init where page_id <> -1 group by 1), f as ({footrule('local', 'truth', 100)}) select round(footrule, 8) footrule from f",
        "footrule_identical": f"{prod}, {ranked()}, f as ({footrule('truth', 'truth', 100)}) select round(footrule, 8) footrule from f",
        "linear_error_local_vs_global": f"""{hosted}, {INIT}, {ranked()}, local as (select page_id, avg(x) score from init where page_id <> -1 group by 1)
            select round(avg(abs(coalesce(l.score, 0) - t.score)), 10) linear_error from (select * from truth order by round(score, 12) desc, page_id limit 100) t left join local l using (page_id)""",
        "postings": f"{w(TOKENS)} select doc_id, term, tf from post",
        "idf": f"{w(TOKENS)} select term, df, round(ln(n::double / df), 8) idf from df, total",
        "search_queries": f"{w(TOKENS, QUERIES15)} select query_id, term from asked",
        "tfidf_top10": f"{w(TOKENS, QUERIES15)} select query_id, doc_id, rank from {best10('text_scores')}",
        "blend_top10": f"{docs}, {ranked()}, {QUERIES15}, {BLENDED} select query_id, doc_id, rank from {best10('blended')}",
        "precision_tfidf": f"{w(TOKENS, QUERIES15)}, b as {best10('text_scores')} select query_id, round(count(l.doc_id) / 10.0, 6) as {Q} from b left join (select distinct doc_id from labels where quality = 1) l using (doc_id) group by 1",
        "precision_blend": f"{docs}, {ranked()}, {QUERIES15}, {BLENDED}, b as {best10('blended')} select query_id, round(count(l.doc_id) / 10.0, 6) as {Q} from b left join (select distinct doc_id from labels where quality = 1) l using (doc_id) group by 1",
        "passage_qrels": "select distinct item_id query_id, doc_id from benchmark b join documents d on contains(d.text, b.text)",
        "joins_semi_anti": "select p_brand, count(*) filter (s) sold, count(*) filter (not s) unsold from (select p_brand, p_partkey in (select l_partkey from lineitem) s from part) group by 1",
        "joins_as_of": """select event_id, last_purchase from (select event_id, event_type, last_value(b ignore nulls) over (partition by user_id order by ts, event_id rows between unbounded preceding and 1 preceding) last_purchase
            from (select *, case when event_type = 'purchase' then event_id end b from events)) where event_type = 'click'""",
        "joins_interval": """select c.event_id click_id, count(*) purchases from events c join events p on c.user_id = p.user_id and c.event_type = 'click' and p.event_type = 'purchase'
            and date_trunc('second', p.ts) >= date_trunc('second', c.ts) and date_trunc('second', p.ts) < date_trunc('second', c.ts) + interval 1 hour group by 1""",
        "joins_range": "select low, high, count(*) parts from part join (values (0.0::double, 925.0::double), (925.0, 950.0), (950.0, 990.0), (990.0, 1e9)) b(low, high) on p_retailprice >= low and p_retailprice < high group by 1, 2",
        "joins_lateral_top": "select o_custkey, o_orderkey, o_totalprice, row_number() over (partition by o_custkey order by o_totalprice desc, o_orderkey)::int rank from orders qualify rank <= 2",
        "window_functions": """with d as (select s_nationkey nation, strftime(l_shipdate, '%Y-%m-%d') "day", sum(l_quantity) sold from lineitem join supplier on s_suppkey = l_suppkey group by 1, 2)
            select nation, "day", sold, rank() over (partition by nation order by sold desc) rank, ntile(4) over (partition by nation order by sold desc, "day") "quarter",
            sold - lag(sold) over (partition by nation order by "day") change, sum(sold) over (partition by nation order by "day" rows between unbounded preceding and current row) so_far from d""",
        "grouping_rollup": "select l_returnflag, l_linestatus, grouping(l_returnflag, l_linestatus)::bigint \"level\", count(*) n, sum(l_quantity) quantity from lineitem group by rollup (l_returnflag, l_linestatus)",
        "grouping_cube": "select l_returnflag, l_linestatus, grouping(l_returnflag, l_linestatus)::bigint \"level\", count(*) n, sum(l_quantity) quantity from lineitem group by cube (l_returnflag, l_linestatus)",
        "grouping_pivot": "select s_nationkey, count(*) filter (l_returnflag = 'A') \"n_A\", count(*) filter (l_returnflag = 'N') \"n_N\", count(*) filter (l_returnflag = 'R') \"n_R\" from lineitem join supplier on s_suppkey = l_suppkey group by 1",
        "json_properties": "select json_extract_string(props, '$.k')::bigint k, count(*) n, round(sum(value), 4) total from events group by 1",
        "array_functions": """select vec_id, round(sqrt(list_sum(list_transform(embedding, lambda x : x::double * x::double))), 6) norm, round(list_max(embedding)::double, 6) largest, list_position(embedding, list_max(embedding))::bigint "at",
            len(list_filter(embedding, lambda x : x > 0))::bigint positive from embeddings""",
        "order_quantiles": "select o_orderpriority, round(quantile_cont(o_totalprice, 0.25), 4) q1, round(quantile_cont(o_totalprice, 0.5), 4) med, round(quantile_cont(o_totalprice, 0.75), 4) q3, count(*) n from orders group by 1",
        "stream_windowed_counts": "select date_trunc('day', ts) start, event_type, count(*) n, round(sum(value), 4) value from events group by 1, 2",
        "stream_deduplicated": "select event_id, user_id from events",
        "stream_transitions": """with e as (select user_id, ts, event_id, json_extract_string(props, '$.k')::bigint k from events), n as (select user_id, k src, lead(k) over (partition by user_id order by ts, event_id) dst from e)
            select user_id, src, dst from n where src <> dst""",
        "stream_sessions": """with g as (select *, case when ts - lag(ts) over w < interval 1 hour then 0 else 1 end b from events window w as (partition by user_id order by ts, event_id)),
            s as (select *, sum(b) over (partition by user_id order by ts, event_id) s from g) select user_id, min(ts) start, max(ts) + interval 1 hour finish, count(*) n from s group by user_id, s""",
    }
    a = "select l_partkey partkey from lineitem where l_quantity >= 30"
    b = "select l_partkey partkey from lineitem where l_shipdate >= timestamp '1997-01-01'"
    for how in ("union", "union_all", "intersect", "intersect_all", "except", "except_all"):
        sql[f"setops_{how}"] = f"select partkey, count(*) n from ({a} {how.replace('_', ' ')} {b}) group by 1"
    sql["global_rank_in_a_task"] = sql["global_rank_documents"]
    sql["global_rank_by_joins"] = f"{docs}, {ranked(30)} select page_id, round(score, 8) score from truth"
    sql["full_meeting_mean_cogrouped"] = sql["full_meeting_mean"]
    sql["init_scores_by_joins"] = f"{hosted}, {rounds.OWN}, {rounds.first(JOIN_STEPS)} select peer_id, page_id, round(x, 9) score from init"
    for merge in ("light", "full"):
        for combine in ("max_keep", "mean_rescale"):
            few = met(merge, combine, JOIN_STEPS, JOIN_STEPS)
            sql[f"{merge}_meeting_{combine[:combine.index('_')]}_by_joins"] = f"{few} select peer_id, page_id, round(x, 9) score from z_s1{' where page_id <> -1' if merge == 'full' else ''}"
    sql["hubs_authorities"] = f"{prod}, {rounds.hits()} select page_id, round(hub, 6) hub, round(authority, 6) authority from mutual"
    sql["b9_hits_vs_rank"] = f"{prod}, {rounds.hits()}, {ranked()}, liked_pages as (select page_id, authority score from mutual), f as ({footrule('liked_pages', 'truth', short_top())}) select round(footrule, 8) footrule from f"
    sql["w13_search_hosts"] = f"{docs}, {HOSTED} select peer_id, category topic, count(*) docs, sum(out_deg)::bigint links from frag join nodes using (page_id) group by 1, 2"
    bins = "select '{g}' graph, case when in_deg = 0 then -1 else floor(log2(in_deg) + 1e-9) end::int bin, min(in_deg)::bigint low, count(*) pages from (select page_id, count(src) in_deg from nodes left join links on dst = page_id group by 1) group by all"
    sql["w01_indegrees"] = " union all ".join(f"select * from ({text} {bins.format(g=g)})" for g, text in (("products", prod), ("products_hub", w(HUB, PARTS)), ("documents", docs), ("embeddings", emb)))
    sql["m18_counting_exact"] = f"{prod}, {crawled(OWNERS, True)} select 'exact' how, count(distinct page_id)::double pages from frag"
    sql["crawl_unlike_owners"] = f"{prod}, {crawled(PEERS, True)} select peer_id, page_id from frag"
    sql["synopsis_error"] = f"""{hosted}, {OWN_ROWS}, {SETS}, x as (select a.peer_id a, b.peer_id b, count(*) n from own a join own b using (page_id) where a.peer_id <> b.peer_id group by 1, 2)
        select a.peer_id peer_id_a, b.peer_id peer_id_b, round(x.n / b.n, 8) exact, round({CONTAINED}, 8) estimate from x join vectors a on a.peer_id = x.a and a.kind = 'local' join vectors b on b.peer_id = x.b and b.kind = 'local'"""
    sql["crawl_feed"] = f"select (i % 700)::bigint src, {linear_sql('i', *seeded(FEED))} % 700 dst from (select l_orderkey * 8 + l_linenumber i from lineitem)"
    sql["components_products"] = f"""{prod}, few as (select src, min(dst) dst from links where src % 3 = 0 group by 1), both_ways as materialized (select src, dst from few union select dst, src from few),
        reach(page_id, here) as (select src, src from both_ways union select r.page_id, b.dst from reach r join both_ways b on b.src = r.here) select page_id, min(here) component from reach group by 1"""
    sql["levels_products"] = f"""{prod}, lv(page_id, "level") as (select 0::bigint, 0 union select dst, "level" + 1 from lv join links on src = page_id where "level" < 3) select page_id, min("level") "level" from lv group by 1"""
    gone, again = "peer_id % 8 = 0", "peer_id % 8 = 1"
    sql["churn_state"] = f"""{hosted}, {INIT}, blocks as materialized (select (({linear_sql('page_id', *seeded(BLOCK))}) % 40)::int peer_id, page_id from nodes), mine as materialized (select * from blocks where {again})
        select peer_id, case when page_id = -1 then 'world' else 'page' end kind, case when page_id = -1 then h.n::bigint else page_id end a, null::bigint b, round(x, 9) score from init join held h using (peer_id) where peer_id % 8 > 1 union all
        select peer_id, 'link', src, dst, null from own_links where peer_id % 8 > 1 union all
        select m.peer_id, 'page', m.page_id, null, round(coalesce(i.x, 1 / g.n), 9) from mine m left join init i using (peer_id, page_id), graph_size g union all
        select peer_id, 'link', src, dst, null from mine join links on src = page_id union all
        select peer_id, 'world', count(*), null, round((any_value(g.n) - count(*)) / any_value(g.n), 9) from mine, graph_size g group by 1"""
    third = rounds.run("z", "light", "max_keep", [rounds.neighbour_pairs("z_m1"), rounds.crossed_pairs("z_m2"), rounds.across_pairs("z_m3")])
    known = " union all ".join(f"select page_id, {at} at_, round(x, 9) score from z_s{k} where peer_id = 0 and page_id <> -1" for at, k in ((0, 0), (2, 1), (5, 3)))
    sql["as_of_scores"] = f"""{hosted}, {INIT}, {third} select page_id, at_ "at", score from ({known})"""
    sql["edges_round_trip"] = f"{prod} select format, src, dst from links, (values ('parquet'), ('orc'), ('json'), ('csv'), ('tsv'), ('text')) f(format)"
    sql["state_store"], sql["sql_names"] = sql["init_scores"], sql["total_ranking"]
    sql["minwise_in_sql"] = f"{hosted}, {OWN_ROWS}, {SETS} select peer_id, unnest(range(64))::int perm, unnest(mins) least from vectors where kind = 'local'"
    sql["stream_windows_updated"] = sql["stream_windowed_counts"]
    clicks = "e as (select user_id, ts, event_id, event_type, json_extract_string(props, '$.k')::bigint k from events)"
    sql["stream_static_join"] = f"with {clicks} select event_id, (k % 10)::int category from e where event_type = 'click' and k is not null"
    sql["stream_click_purchase"] = "select c.event_id click_id, p.event_id purchase_id from events c join events p on c.user_id = p.user_id and c.event_type = 'click' and p.event_type = 'purchase' and p.ts >= c.ts and p.ts < c.ts + interval 1 hour"
    sql["stream_kept_ranking"] = f"""with recursive {clicks}, n as (select k src, lead(k) over (partition by user_id order by ts, event_id) dst from e where k is not null), links as materialized (select distinct src, dst from n where src <> dst),
        nodes as materialized (select k page_id, 0 category, coalesce(o, 0) out_deg from (select distinct k from e where k is not null) left join (select src k, count(*) o from links group by 1) using (k)), {ranked()} select page_id, round(score, 8) score from truth"""
    items = "select distinct json_extract_string(props, '$.k')::bigint page_id, (json_extract_string(props, '$.k')::bigint % 10)::int category from events where json_extract_string(props, '$.k') is not null"
    window = lambda day: f"select distinct src, dst from (select ts, lag(k) over (partition by user_id order by ts, event_id) src, k dst from (select ts, user_id, event_id, json_extract_string(props, '$.k')::bigint k from events)) where ts >= timestamp '{day}' and ts < timestamp '{day}' + interval 7 days and src <> dst"
    return sql | experiments(prod, docs) | selections(hosted) | second_meetings(hosted) | searches(docs) | theory(emb) | changing(items, window)
