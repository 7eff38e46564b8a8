"""An independent, dense and sequential model of owners and meetings, for comparison only.

Owners keep dictionaries; a chain is a full matrix that is multiplied out.
"""

from __future__ import annotations

import numpy as np


class Owner:
    def __init__(self, pages, graph, n_total, damping=0.85):
        self.pages = sorted(pages)
        self.graph, self.n_total, self.d = graph, n_total, damping
        self.out = {p: len(graph.get(p, ())) for p in self.pages}
        self.score = {p: 1 / n_total for p in self.pages}
        self.links = {(s, t) for s in self.pages for t in graph.get(s, ())}
        self.ext_score, self.ext_out, self.ext_links = {}, {}, set()
        self.world = (n_total - len(self.pages)) / n_total

    def copy(self):
        new = Owner.__new__(Owner)
        new.__dict__ = {k: (v.copy() if isinstance(v, (dict, set, list)) else v) for k, v in self.__dict__.items()}
        return new


def matrix(pages, out, links, ext_score, ext_out, ext_links, q, n_total, d):
    n = len(pages)
    at = {p: k for k, p in enumerate(pages)}
    m = np.zeros((n + 1, n + 1))
    for s, t in links:
        m[at[s], at.get(t, n)] += 1 / out[s]
    for p in pages:
        if out[p] == 0:
            m[at[p], :n], m[at[p], n] = 1 / n_total, (n_total - n) / n_total
    for s, t in ext_links:
        m[n, at[t]] += ext_score[s] / ext_out[s] / q
    m[n, :n] += sum(v for p, v in ext_score.items() if ext_out[p] == 0) / (n_total * q)
    m[n, n] = 1 - m[n, :n].sum()
    jump = np.append(np.full(n, 1 / n_total), (n_total - n) / n_total)
    return d * m + (1 - d) * jump


def stationary(m, start, tol=1e-13):
    x = np.array(start) / sum(start)
    for _ in range(20_000):
        y = x @ m
        y /= y.sum()
        if np.abs(y - x).sum() < tol:
            return y
        x = y
    return x


def init(o):
    m = matrix(o.pages, o.out, o.links, {}, {}, set(), max(o.world, 1e-300), o.n_total, o.d)
    x = stationary(m, [*(o.score[p] for p in o.pages), o.world])
    o.score, o.world = dict(zip(o.pages, x[:-1], strict=True)), x[-1]


def listed(o):
    return {**o.ext_score, **o.score}, {**o.ext_out, **o.out}


def both(mine, theirs, page, combine):
    if page in mine and page in theirs:
        return max(mine[page], theirs[page]) if combine == "max_keep" else (mine[page] + theirs[page]) / 2
    return mine.get(page, theirs.get(page))


def light(a, b, combine):
    """a after it met b; b is as it was before."""
    a = a.copy()
    mine, theirs = listed(a)[0], listed(b)[0]
    outs = {**listed(b)[1], **listed(a)[1]}
    own = set(a.pages)
    a.ext_links = a.ext_links | {(s, t) for s, t in b.links | b.ext_links if t in own and s not in own}
    silent = {p for p in theirs if listed(b)[1][p] == 0 and p not in own}
    ext = set(a.ext_score) | {s for s, _ in a.ext_links} | silent
    a.ext_score = {p: both(mine, theirs, p, combine) for p in ext}
    a.ext_out = {p: outs[p] for p in ext}
    start = {p: both(mine, theirs, p, combine) for p in a.pages}
    q = a.world if combine == "max_keep" else 1 - sum(start.values())
    x = stationary(matrix(a.pages, a.out, a.links, a.ext_score, a.ext_out, a.ext_links, q, a.n_total, a.d), [*(start[p] for p in a.pages), q])
    a.score, a.world = dict(zip(a.pages, x[:-1], strict=True)), x[-1]
    if combine == "mean_rescale":
        a.ext_score = {p: v * a.world / q for p, v in a.ext_score.items()}
    return a


def full(a, b, combine):
    mine, theirs = listed(a)[0], listed(b)[0]
    outs = {**listed(b)[1], **listed(a)[1]}
    inner = sorted(set(a.pages) | set(b.pages))
    inside = set(inner)
    links = a.links | b.links
    ext_links = {(s, t) for s, t in a.ext_links | b.ext_links if s not in inside}
    ext = (set(a.ext_score) | set(b.ext_score)) - inside
    ext_score = {p: both(mine, theirs, p, combine) for p in ext}
    start = {p: both(mine, theirs, p, combine) for p in inner}
    q = max(1 - sum(start.values()), 1e-12)
    x = stationary(matrix(inner, outs, links, ext_score, outs, ext_links, q, a.n_total, a.d), [*(start[p] for p in inner), q])
    new, w = dict(zip(inner, x[:-1], strict=True)), x[-1]
    if combine == "mean_rescale":
        ext_score = {p: v * w / q for p, v in ext_score.items()}
    everything = {**ext_score, **new}
    a = a.copy()
    own = set(a.pages)
    a.score = {p: new[p] for p in a.pages}
    a.ext_links = {(s, t) for s, t in ext_links | links if t in own and s not in own}
    kept = {s for s, _ in a.ext_links} | {p for p in everything if outs[p] == 0 and p not in own}
    a.ext_score, a.ext_out = {p: everything[p] for p in kept}, {p: outs[p] for p in kept}
    a.world = 1 - sum(a.score.values())
    return a
