"""DuckDB texts of rounds of meetings: schedules, merges, solves and curves, as common table expressions.

Written independently of the DataFrame code and of the NumPy kernel. All texts
stand behind ``with recursive``; a solve or a centralized ranking is one recursive
expression of a fixed number of steps.
"""

from __future__ import annotations

DAMPING = 0.85
RANK_STEPS = 130  # of the centralized ranking and of first solves
STEPS = 60  # of a solve after a meeting
SEED = 42


def ranked(steps: int = RANK_STEPS, dangling: str = "uniform", name: str = "truth") -> str:
    """name(page_id, score) of the random surfer over nodes and links."""
    silent = f"coalesce((select sum(score) from {name}_at where out_deg = 0), 0) / n" if dangling == "uniform" else "case when x.out_deg = 0 then x.score else 0 end"
    return f"""size as materialized (select count(*)::double n from nodes),
{name}_at(k, page_id, out_deg, score) as (select 0, page_id, out_deg, 1 / n from nodes, size union all
  select x.k + 1, x.page_id, x.out_deg, {1 - DAMPING!r} / n + {DAMPING} * (coalesce(f.flow, 0) + {silent})
  from {name}_at x left join (select dst page_id, sum(score / out_deg) flow from {name}_at join links on page_id = src group by 1) f using (page_id), size where x.k < {steps}),
{name} as materialized (select page_id, score from {name}_at where k = {steps})"""


def hits(steps: int = 20) -> str:
    """mutual(page_id, hub, authority), both of length 1."""
    parts = ["h0 as (select page_id, 1.0::double v from nodes)"]
    for k in range(1, steps + 1):
        for name, last, give, take in ((f"a{k}", f"h{k - 1}", "src", "dst"), (f"h{k}", f"a{k}", "dst", "src")):
            parts.append(f"{name} as materialized (select page_id, x / sqrt(sum(x * x) over ()) v from (select {take} page_id, sum(v) x from {last} join links on page_id = {give} group by 1))")
    return ",\n".join([*parts, f"mutual as materialized (select page_id, coalesce(h.v, 0) hub, coalesce(a.v, 0) authority from nodes left join h{steps} h using (page_id) left join a{steps} a using (page_id))"])


#: The rows of an owner's own pages; -1 is the outside.
OWN = """own as materialized (select f.peer_id, f.page_id, n.out_deg from frag f join nodes n using (page_id)),
held as materialized (select peer_id, count(*)::double n from own group by 1),
graph_size as materialized (select count(*)::double n from nodes),
own_links as materialized (select o.peer_id, l.src, l.dst, o.out_deg from own o join links l on l.src = o.page_id),
own_rows as materialized (select l.peer_id, l.src, case when o.page_id is null then -1 else l.dst end dst, sum(1.0::double / l.out_deg) p
  from own_links l left join own o on o.peer_id = l.peer_id and o.page_id = l.dst group by 1, 2, 3)"""


def solve(name: str, start: str, trans: str, steps: int, count: str = "held") -> str:
    """name(peer_id, page_id, out_deg, x) after damped steps from start(peer_id, page_id, out_deg, x) over trans(peer_id, src, dst, p)."""
    stands = "(case when v.page_id = -1 then graph_size.n - h.n else 1 end / graph_size.n)"
    return f"""{name}_at(k, peer_id, page_id, out_deg, x) as (
  select 0, s.peer_id, s.page_id, s.out_deg, s.x / w.whole from {start} s join (select peer_id, sum(x) whole from {start} group by 1) w using (peer_id) union all
  select v.k + 1, v.peer_id, v.page_id, v.out_deg, {DAMPING} * (coalesce(f.flow, 0) + coalesce(d.lost, 0) * {stands}) + {1 - DAMPING!r} * {stands}
  from {name}_at v join {count} h using (peer_id)
  left join (select t.peer_id, t.dst page_id, sum(t.p * s.x) flow from {name}_at s join {trans} t on t.peer_id = s.peer_id and t.src = s.page_id group by 1, 2) f on f.peer_id = v.peer_id and f.page_id = v.page_id
  left join (select peer_id, sum(x) lost from {name}_at where out_deg = 0 and page_id <> -1 group by 1) d on d.peer_id = v.peer_id, graph_size where v.k < {steps}),
{name} as materialized (select peer_id, page_id, out_deg, x from {name}_at where k = {steps})"""


def first(steps: int = RANK_STEPS) -> str:
    """init(peer_id, page_id, out_deg, x): everybody's first solve."""
    return f"""begin0 as materialized (select peer_id, page_id, out_deg, 1 / graph_size.n x from own, graph_size union all select peer_id, -1, -1, (graph_size.n - held.n) / graph_size.n from held, graph_size),
trans0 as materialized (select * from own_rows union all select peer_id, -1, -1, 1.0 from held),
{solve("init", "begin0", "trans0", steps)}"""


def zero(p: str) -> str:
    """The state of run ``p`` before any meeting."""
    return f"""{p}_s0 as (select peer_id, page_id, out_deg, x from init),
{p}_ext0 as (select peer_id, page_id, out_deg, x score from init where false),
{p}_extl0 as (select peer_id, src, dst from own_links where false)"""


def draw_sql(what: str, peer: str, turn: int, seed: int = SEED) -> str:
    return f"(('0x' || substr(md5('{seed}/{turn}/{what}/' || {peer}), 1, 13))::bigint::double / {2**52}.0)"


def random_pairs(name: str, turn: int, seed: int = SEED) -> str:
    """name(me, partner) of a random matching: neighbours in the turn's order; the last of an odd number rests."""
    return f"""{name}_order as (select peer_id, row_number() over (order by {draw_sql("order", "peer_id", turn, seed)}, peer_id) - 1 r from (select distinct peer_id from frag)),
{name} as materialized (select a.peer_id me, b.peer_id partner from {name}_order a join {name}_order b on b.r = case when a.r % 2 = 0 then a.r + 1 else a.r - 1 end)"""


def neighbour_pairs(name: str) -> str:
    """Everybody meets the neighbour 2i, 2i + 1."""
    return f"{name} as materialized (select peer_id me, case when peer_id % 2 = 0 then peer_id + 1 else peer_id - 1 end partner from held)"


def crossed_pairs(name: str) -> str:
    """In each group of four, 0 meets 2 and 1 meets 3."""
    return f"{name} as materialized (select peer_id me, case when peer_id % 4 < 2 then peer_id + 2 else peer_id - 2 end partner from held)"


def across_pairs(name: str) -> str:
    """Owners of an even category meet those in the same place of the next."""
    return f"{name} as materialized (select peer_id me, case when (peer_id // 4) % 2 = 0 then peer_id + 4 else peer_id - 4 end partner from held)"


def lists(p: str, r: int) -> str:
    """What everybody knows after round r, and the size of the message that tells it."""
    return f"""{p}_known{r} as materialized (select peer_id, page_id, out_deg, x score from {p}_s{r} where page_id <> -1 union all select peer_id, page_id, out_deg, score from {p}_ext{r}),
{p}_told{r} as materialized (select peer_id, src, dst from own_links union all select peer_id, src, dst from {p}_extl{r}),
{p}_size{r} as materialized (select h.peer_id, (32 + 20 * coalesce(k.n, 0) + 16 * coalesce(l.n, 0))::bigint bytes from held h left join (select peer_id, count(*) n from {p}_known{r} group by 1) k using (peer_id) left join (select peer_id, count(*) n from {p}_told{r} group by 1) l using (peer_id))"""


def _both(a: str, b: str, combine: str) -> str:
    return f"case when {a} is null then {b} when {b} is null then {a} else {'greatest(%s, %s)' % (a, b) if combine == 'max_keep' else '(%s + %s) / 2' % (a, b)} end"


def light(p: str, r: int, pairs: str, combine: str, steps: int = STEPS) -> str:
    """The state after round r of light meetings from that after round r - 1."""
    o = r - 1
    mean = combine == "mean_rescale"
    q = f"select peer_id, greatest(1 - sum(score), 1e-12) q from {p}_own{r} group by 1" if mean else f"select s.peer_id, s.x q from {p}_s{o} s join {pairs} on me = s.peer_id where s.page_id = -1"
    return f"""{lists(p, o)},
{p}_extl{r} as materialized (select peer_id, src, dst from {p}_extl{o} union select m.me, t.src, t.dst from {pairs} m join {p}_told{o} t on t.peer_id = m.partner
  where exists (select 1 from own i where i.peer_id = m.me and i.page_id = t.dst) and not exists (select 1 from own i where i.peer_id = m.me and i.page_id = t.src)),
{p}_want{r} as (select peer_id, page_id from {p}_ext{o} union select peer_id, src from {p}_extl{r} union
  select m.me, k.page_id from {pairs} m join {p}_known{o} k on k.peer_id = m.partner and k.out_deg = 0 where not exists (select 1 from own i where i.peer_id = m.me and i.page_id = k.page_id)),
{p}_heard{r} as materialized (select m.me peer_id, k.page_id, k.out_deg, k.score from {pairs} m join {p}_known{o} k on k.peer_id = m.partner),
{p}_out{r} as materialized (select w.peer_id, w.page_id, coalesce(a.out_deg, b.out_deg) out_deg, {_both("a.score", "b.score", combine)} score from {p}_want{r} w left join {p}_known{o} a using (peer_id, page_id) left join {p}_heard{r} b using (peer_id, page_id)),
{p}_own{r} as materialized (select i.peer_id, i.page_id, i.out_deg, {_both("a.score", "b.score", combine)} score from own i join {pairs} on me = i.peer_id left join {p}_known{o} a using (peer_id, page_id) left join {p}_heard{r} b using (peer_id, page_id)),
{p}_q{r} as materialized ({q}),
{p}_begin{r} as materialized (select peer_id, page_id, out_deg, score x from {p}_own{r} union all select peer_id, -1, -1, q from {p}_q{r}),
{p}_given{r} as materialized (select peer_id, dst, sum(g) / any_value(q) p from (select l.peer_id, l.dst, e.score / e.out_deg g from {p}_extl{r} l join {p}_out{r} e on e.peer_id = l.peer_id and e.page_id = l.src union all
  select i.peer_id, i.page_id, s.g from own i join (select peer_id, sum(score) / (select n from graph_size) g from {p}_out{r} where out_deg = 0 group by 1) s using (peer_id)) join {p}_q{r} using (peer_id) group by 1, 2),
{p}_row{r} as materialized (select peer_id, dst, p / greatest(1, sum(p) over (partition by peer_id)) p from {p}_given{r}),
{p}_trans{r} as materialized (select o.* from own_rows o join {p}_q{r} using (peer_id) union all select peer_id, -1, dst, p from {p}_row{r} union all
  select q.peer_id, -1, -1, greatest(0, 1 - coalesce(s.p, 0)) from {p}_q{r} q left join (select peer_id, sum(p) p from {p}_row{r} group by 1) s using (peer_id)),
{solve(f"{p}_new{r}", f"{p}_begin{r}", f"{p}_trans{r}", steps)},
{p}_s{r} as materialized (select * from {p}_new{r} union all select s.* from {p}_s{o} s where s.peer_id not in (select me from {pairs})),
{p}_ext{r} as materialized (select e.peer_id, e.page_id, e.out_deg, e.score{f" * coalesce(x / q, 1)" if mean else ""} score from {p}_out{r} e left join {p}_q{r} using (peer_id) left join (select peer_id, x from {p}_new{r} where page_id = -1) using (peer_id))"""


def full(p: str, r: int, pairs: str, combine: str, steps: int = STEPS) -> str:
    """The state after round r of full-union meetings."""
    o = r - 1
    mean = combine == "mean_rescale"
    pick = "max" if not mean else "avg"
    return f"""{lists(p, o)},
{p}_side{r} as (select me peer_id, me holder from {pairs} union all select me, partner from {pairs}),
{p}_inner{r} as materialized (select distinct s.peer_id, i.page_id, i.out_deg from {p}_side{r} s join own i on i.peer_id = s.holder),
{p}_all{r} as materialized (select s.peer_id, k.page_id, max(k.out_deg) out_deg, {pick}(k.score) score from {p}_side{r} s join {p}_known{o} k on k.peer_id = s.holder group by 1, 2),
{p}_in{r} as materialized (select a.* from {p}_all{r} a join {p}_inner{r} using (peer_id, page_id)),
{p}_out{r} as materialized (select a.* from {p}_all{r} a where not exists (select 1 from {p}_inner{r} i where i.peer_id = a.peer_id and i.page_id = a.page_id)),
{p}_links{r} as materialized (select distinct s.peer_id, l.src, l.dst, l.out_deg from {p}_side{r} s join own_links l on l.peer_id = s.holder),
{p}_ul{r} as materialized (select distinct s.peer_id, l.src, l.dst from {p}_side{r} s join {p}_extl{o} l on l.peer_id = s.holder where not exists (select 1 from {p}_inner{r} i where i.peer_id = s.peer_id and i.page_id = l.src)),
{p}_n{r} as materialized (select peer_id, count(*)::double n from {p}_inner{r} group by 1),
{p}_q{r} as materialized (select peer_id, greatest(1 - sum(score), 1e-12) q from {p}_in{r} group by 1),
{p}_begin{r} as materialized (select peer_id, page_id, out_deg, score x from {p}_in{r} union all select peer_id, -1, -1, q from {p}_q{r}),
{p}_given{r} as materialized (select peer_id, dst, sum(g) / any_value(q) p from (select l.peer_id, l.dst, e.score / e.out_deg g from {p}_ul{r} l join {p}_out{r} e on e.peer_id = l.peer_id and e.page_id = l.src union all
  select i.peer_id, i.page_id, s.g from {p}_inner{r} i join (select peer_id, sum(score) / (select n from graph_size) g from {p}_out{r} where out_deg = 0 group by 1) s using (peer_id)) join {p}_q{r} using (peer_id) group by 1, 2),
{p}_row{r} as materialized (select peer_id, dst, p / greatest(1, sum(p) over (partition by peer_id)) p from {p}_given{r}),
{p}_trans{r} as materialized (select l.peer_id, l.src, case when i.page_id is null then -1 else l.dst end dst, sum(1.0::double / l.out_deg) p from {p}_links{r} l left join {p}_inner{r} i on i.peer_id = l.peer_id and i.page_id = l.dst group by 1, 2, 3 union all
  select peer_id, -1, dst, p from {p}_row{r} union all select q.peer_id, -1, -1, greatest(0, 1 - coalesce(s.p, 0)) from {p}_q{r} q left join (select peer_id, sum(p) p from {p}_row{r} group by 1) s using (peer_id)),
{solve(f"{p}_new{r}", f"{p}_begin{r}", f"{p}_trans{r}", steps, f"{p}_n{r}")},
{p}_mine{r} as materialized (select n.peer_id, n.page_id, n.out_deg, n.x from {p}_new{r} n join own i using (peer_id, page_id)),
{p}_s{r} as materialized (select * from {p}_mine{r} union all select peer_id, -1, -1, greatest(1 - sum(x), 0) from {p}_mine{r} group by 1 union all select s.* from {p}_s{o} s where s.peer_id not in (select me from {pairs})),
{p}_listed{r} as materialized (select peer_id, page_id, out_deg, x score from {p}_new{r} where page_id <> -1 union all select e.peer_id, e.page_id, e.out_deg, e.score{" * w.x / q.q" if mean else ""} from {p}_out{r} e join {p}_q{r} q using (peer_id) join {p}_new{r} w on w.peer_id = e.peer_id and w.page_id = -1),
{p}_extl{r} as materialized (select distinct l.peer_id, l.src, l.dst from (select peer_id, src, dst from {p}_ul{r} union all select peer_id, src, dst from {p}_links{r}) l
  where exists (select 1 from own i where i.peer_id = l.peer_id and i.page_id = l.dst) and not exists (select 1 from own i where i.peer_id = l.peer_id and i.page_id = l.src) union all
  select * from {p}_extl{o} where peer_id not in (select me from {pairs})),
{p}_ext{r} as materialized (select k.* from {p}_listed{r} k where not exists (select 1 from own i where i.peer_id = k.peer_id and i.page_id = k.page_id) and (k.out_deg = 0 or exists (select 1 from {p}_extl{r} l where l.peer_id = k.peer_id and l.src = k.page_id)) union all
  select * from {p}_ext{o} where peer_id not in (select me from {pairs}))"""


def curve(p: str, rounds: int, k: str, graph: str | None = None) -> tuple[str, str]:
    """Expressions, and rows run, meetings, bytes, footrule, linear_error, max_over, max_abs after each round; k is a number or an expression without commas."""
    parts = [f"{p}_best as materialized (select page_id, score, r from (select page_id, round(score, 12) score, row_number() over (order by round(score, 12) desc, page_id) r from truth) where r <= {k})"]
    rows = []
    for r in range(rounds + 1):
        parts.append(f"{p}_mean{r} as materialized (select page_id, round(avg(x), 12) score from {p}_s{r} where page_id <> -1 group by 1)")
        parts.append(f"{p}_top{r} as materialized (select page_id, r from (select page_id, row_number() over (order by score desc, page_id) r from {p}_mean{r}) where r <= {k})")
        rows.append(f"""select '{p}' run, (select count(*) // 2 from {p}_sent where round <= {r})::bigint meetings, (select coalesce(sum(body + vectors), 0) from {p}_sent where round <= {r})::bigint bytes,
  (select round(sum(abs(coalesce(a.r, {k} + 1) - coalesce(b.r, {k} + 1))) / ({k} * ({k} + 1.0)), 8) from {p}_top{r} a full join {p}_best b using (page_id)) footrule,
  (select round(avg(abs(coalesce(m.score, 0) - b.score)), 10) from {p}_best b left join {p}_mean{r} m using (page_id)) linear_error,
  (select round(max(s.x - t.score), 9) + 0.0 from {p}_s{r} s join truth t using (page_id)) max_over, (select round(max(abs(s.x - t.score)), 9) + 0.0 from {p}_s{r} s join truth t using (page_id)) max_abs""")
    return ",\n".join(parts), "\nunion all ".join(rows)


def sent(p: str, rounds: int, guided: bool = False) -> str:
    """{p}_sent(round, peer_id, body, vectors): the bytes of every receiver's messages."""
    each = [
        f"select {r} round, m.me peer_id, z.bytes body, {f'coalesce(v.b, 0)' if guided else '0'}::bigint vectors from {p}_m{r} m join {p}_size{r - 1} z on z.peer_id = m.partner" + (f" left join {p}_vec{r} v on v.peer_id = m.me" if guided else "")
        for r in range(1, rounds + 1)
    ]
    return f"{p}_sent as materialized ({' union all '.join(each)})"


# Guided partners


def likeness(sets: str, contained: str, same: str) -> str:
    """vectors of the owners' pages and successors, the containment of each pair and the overlap relative to the smaller."""
    return f"""{sets},
cont as materialized (select a.peer_id giver, b.peer_id taker, {contained} c from vectors a, vectors b where a.kind = 'successors' and b.kind = 'local' and a.peer_id <> b.peer_id),
alike as materialized (select a.peer_id one, b.peer_id two, least(1.0, {same} * (a.n + b.n) / (1 + {same}) / least(a.n, b.n)) o from vectors a, vectors b where a.kind = 'local' and b.kind = 'local' and a.peer_id <> b.peer_id)"""


def knows_nobody(p: str) -> str:
    return f"{p}_cache0 as (select peer_id, peer_id other from held where false), {p}_cand0 as (select peer_id, peer_id other, 0.0::double c from held where false)"


def learned(p: str, r: int, threshold: float, overlap: float = 0.2, perms: int = 64) -> str:
    """Caches, candidates and the bytes of vectors to be paid next, after the meetings {p}_m<r>(me, partner)."""
    o = r - 1
    return f"""{p}_cache{r} as materialized (select * from {p}_cache{o} union select me, partner from {p}_m{r} join cont on giver = partner and taker = me where c > {threshold}),
{p}_swap{r} as materialized (select m.me peer_id, k.other from {p}_m{r} m join alike on one = m.me and two = m.partner join {p}_cache{r} k on k.peer_id = m.partner
  where o > {overlap} and k.other <> m.me and not exists (select 1 from {p}_cache{r} i where i.peer_id = m.me and i.other = k.other)),
{p}_cand{r} as materialized (select d.* from {p}_cand{o} d where not exists (select 1 from {p}_m{r} m where m.me = d.peer_id and m.partner = d.other) union select w.peer_id, w.other, c from {p}_swap{r} w join cont on giver = w.other and taker = w.peer_id),
{p}_vec{r + 1} as materialized (select m.me peer_id, {2 * perms * 8} + {perms * 8 + 4} * coalesce(n, 0) b from {p}_m{r} m left join (select peer_id, count(*) n from {p}_swap{r} group by 1) w on w.peer_id = m.me)"""


def guided_pairs(p: str, r: int, every: int = 10, revisit: float = 0.1, seed: int = SEED) -> str:
    """{p}_choice<r>(me, partner, reason) of callers and {p}_m<r> both ways: each owner in the turn's order asks, those asked are taken."""
    t, o = r - 1, r - 1
    free = lambda x: f"list_filter({x}, lambda x : not list_contains(taken, x) and x <> a.peer_id)"
    pick = f"""case when a.rnd then struct_pack(q := nobody[1], why := 'random') when a.again and len(known) > 0 then struct_pack(q := known[1 + floor(a.which * len(known))::int], why := 'revisit')
    when len(wanted) > 0 then struct_pack(q := wanted[1], why := 'candidate') else struct_pack(q := nobody[1], why := 'random') end"""
    return f"""{p}_asks{r} as materialized (select h.peer_id, row_number() over (order by {draw_sql("order", "h.peer_id", t, seed)}, h.peer_id) pos, ({t} + h.peer_id) % {every} = 0 rnd, {draw_sql("revisit", "h.peer_id", t, seed)} < {revisit} again, {draw_sql("which", "h.peer_id", t, seed)} which,
  coalesce(k.l, []) cached, coalesce(d.l, []) cands from held h left join (select peer_id, list(other order by other) l from {p}_cache{o} group by 1) k using (peer_id) left join (select peer_id, list(other order by c desc, other) l from {p}_cand{o} where c > 0 group by 1) d using (peer_id)),
{p}_queue{r} as materialized (select list(peer_id order by pos) everyone from {p}_asks{r}),
{p}_turn{r}(k, taken, met) as (select 0, []::int[], []::struct(me int, partner int, reason varchar)[] union all
  select k + 1, case when skip then taken else list_concat(taken, [peer_id, pick.q]) end, case when skip then met else list_append(met, struct_pack(me := peer_id, partner := pick.q, reason := pick.why)) end
  from (select k, taken, met, a.peer_id, list_contains(taken, a.peer_id) or len(nobody) = 0 skip, {pick} pick
    from (select k, taken, met, a, {free("everyone")} nobody, {free("a.cached")} known, {free("a.cands")} wanted from {p}_turn{r} join {p}_asks{r} a on a.pos = k + 1, {p}_queue{r}))),
{p}_choice{r} as materialized (select u.me, u.partner, u.reason from (select unnest(met) u from (select met from {p}_turn{r} order by k desc limit 1))),
{p}_m{r} as materialized (select me, partner from {p}_choice{r} union all select partner, me from {p}_choice{r})"""


def run(p: str, merge: str, combine: str, pairs: list[str], steps: int = STEPS) -> str:
    """All rounds of a run; ``pairs`` has a text for each round that defines its table under the name {p}_m<round>."""
    step = light if merge == "light" else full
    parts = [zero(p)]
    for r, text in enumerate(pairs, 1):
        parts += [text, step(p, r, f"{p}_m{r}", combine, steps)]
    return ",\n".join([*parts, lists(p, len(pairs)), sent(p, len(pairs))])


def guided_run(p: str, combine: str, rounds: int, threshold: float, steps: int = STEPS) -> str:
    parts = [zero(p), knows_nobody(p)]
    for r in range(1, rounds + 1):
        parts += [guided_pairs(p, r), learned(p, r, threshold), light(p, r, f"{p}_m{r}", combine, steps)]
    parts.insert(2, f"{p}_vec1 as (select peer_id, 0 b from held where false)")
    return ",\n".join([*parts, lists(p, rounds), sent(p, rounds, True)])


def random_run(p: str, merge: str, combine: str, rounds: int, steps: int = STEPS) -> str:
    return run(p, merge, combine, [random_pairs(f"{p}_m{r}", r - 1) for r in range(1, rounds + 1)], steps)
