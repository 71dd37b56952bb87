"""Rounds inside one task, for regions of bounded size.

A region of at most LOCAL_EDGES free edges needs tens to thousands of rounds that each touch few rows; as jobs they would
cost more in scheduling than in work. Such a region goes to one task together with what it needs of the saved state, and
the same rules run there on arrays. Larger regions take the distributed rounds. The rules and orders are the same, so
both give the same partition, to which tests and registered queries hold them: as with a broadcast join, size decides
how, never what.

Vertices are numbered by their places among the sorted names, so an edge takes two 32-bit numbers and its part. Proposals
are decided, and adjacency is built, a slice of the edges at a time.
"""

from __future__ import annotations

import math
from array import array

import numpy as np

from partflow.functions.hashing import mix_int
from partflow.plans.state import turns

#: Free edges (or arcs of unassigned vertices, halved) that one task may hold, by estimate at some 20 to 30 bytes each.
LOCAL_EDGES = 40_000_000
#: Slices of the hash order in which claims are admitted.
SLICES = 1024
#: Regions of at most so many edges keep their adjacency, another 32-bit number an edge, so that a round of few vertices reads only their edges.
NEAR_EDGES = 20_000_000
#: Edges of which temporary arrays are made at a time.
CHUNK = 1 << 20
#: Requests that are kept at hand for a part that takes few of them in a round.
AT_HAND = 128


def _places(names, x):
    """Where each of ``x`` stands among sorted ``names``, and whether it is there."""
    if not len(names):
        return np.zeros(len(x), np.int64), np.zeros(len(x), bool)
    at = np.searchsorted(names, x).clip(max=len(names) - 1)
    return at, names[at] == x


def _limit(n: int, k_select: int, frac: float) -> int:
    return max(k_select, math.ceil(n * frac)) if frac else k_select


def _spans(n: int):
    return (slice(i, i + CHUNK) for i in range(0, n, CHUNK))


def narrow(x):
    """A copy in 32 bits, if all numbers fit."""
    return x.astype(np.uint32) if len(x) and x.min() >= 0 and x.max() < 1 << 32 else x.astype(np.int64)


def joined(pieces: list, kind=np.int64):
    return np.concatenate(pieces) if pieces else np.zeros(0, kind)


def names_of(pieces: list):
    """The distinct numbers of some arrays, sorted."""
    out, more, n = np.zeros(0, np.int64), [], 0
    for x in pieces:
        more.append(np.unique(x).astype(np.int64))
        n += len(more[-1])
        if n > 4 * CHUNK:
            out, more, n = np.unique(np.concatenate([out, *more])), [], 0
    return np.unique(np.concatenate([out, *more]))


def numbered(names, pieces: list):
    """The places of all numbers of some arrays among ``names``; the arrays go as they are read."""
    out, at = np.zeros(sum(map(len, pieces)), np.int32), 0
    pieces.reverse()
    while pieces:
        x = pieces.pop()
        out[at : at + len(x)] = np.searchsorted(names, x.astype(np.int64))
        at += len(x)
    return out


def _counts(x, n: int):
    out = np.zeros(n, np.int64)
    for s in _spans(len(x)):
        out += np.bincount(x[s], minlength=n)
    return out


def _first(q: int, score, turn, names):
    """Places of the ``q`` first by score, then ``turn``, then name, in no order; ``names`` gives those of some places."""
    if q >= len(score):
        return np.arange(len(score))
    if q <= 0:
        return np.zeros(0, np.int64)
    last = np.partition(score, q - 1)[q - 1]
    sure, tied = np.flatnonzero(score < last), np.flatnonzero(score == last)
    key, q = turn(tied), q - len(sure)
    last = np.partition(key, q - 1)[q - 1]
    more, tied = tied[key < last], tied[key == last]
    return np.concatenate([sure, more, tied[np.lexsort(names(tied)[::-1])[: q - len(more)]]])


def _turn(h):
    """The order of admission by hash, as one number."""
    return (h % SLICES << 31) | h


def expansion_rounds(u, v, cov_v, cov_p, k: int, cap: int, held: dict, start: list | None, k_select: int, frac: float, seed: int, two_hop: bool, one_part: bool, max_rounds: int | None = None):
    """Parts of the free edges (u, v), and (rows, assigned, restarts, one_hop, two_hop, fresh) of each round."""
    names = names_of([u, v])
    a, b = numbered(names, [u]), numbered(names, [v])
    order = np.lexsort((b, a))
    x, y, got, log = expand(names, a, b, cov_v, cov_p, k, cap, held, start, k_select, frac, seed, two_hop, one_part, max_rounds)
    part = np.zeros(len(order), np.int32)
    part[order] = got[np.lexsort((y, x))]
    return part, list(map(tuple, log.tolist()))


def expand(names, a, b, cov_v, cov_p, k: int, cap: int, held: dict, start: list | None, k_select: int, frac: float, seed: int, two_hop: bool, one_part: bool, max_rounds: int | None = None):
    """(a, b, part, log) for edges between places of ``names``, in another order: the arrays are sorted, or turned over as edges are assigned."""
    if one_part and k_select == 1 and not frac and start is None:
        return expand_singly(names, a, b, cov_v, cov_p, k, cap, held, seed, two_hop, max_rounds)
    n, live = len(names), len(a)
    cov = np.zeros((k + 1, n), bool)
    at, ok = _places(names, cov_v)
    cov[cov_p[ok], at[ok]] = True
    part, size, log = np.zeros(live, np.int16), np.zeros(k + 1, np.int64), []
    for p, s in held.items():
        size[p] = s
    h_v = mix_int(names, seed)
    turn_v = _turn(h_v)
    deg = _counts(a, n) + _counts(b, n)
    none = np.iinfo(np.int64).max
    dead, near = 0, live <= NEAR_EDGES
    if near:
        low, high, a, b, at = by_ends(a, b, n)
    score_at, mark, fresh = np.full(n, none), np.zeros(n, bool), np.zeros((k + 1, n), bool)
    rims = [np.flatnonzero(cov[p] & (deg > 0)) for p in range(k + 1)]

    def hashed(edge, more=0):
        return np.concatenate([mix_int(h_v[a[edge[s]]] + names[b[edge[s]]] + (more if np.isscalar(more) else more[s]), seed) for s in _spans(len(edge))] or [np.zeros(0, np.int64)])

    def edges_at(marked):
        """The free edges at some vertices: from their adjacency if they have few, else by a look at all edges."""
        if near and (low[marked + 1] - low[marked] + high[marked + 1] - high[marked]).sum() <= min(CHUNK, live // 8):
            edge = np.concatenate([_ranges(low, marked), at[_ranges(high, marked)]])
            yield np.unique(edge[part[edge] == 0])
            return
        mark[marked] = True
        for s in _spans(live):
            yield np.flatnonzero((mark[a[s]] | mark[b[s]]) & (part[s] == 0)) + s.start
        mark[marked] = False

    def decide(marked, offers):
        """The edge, part and score of the best offer for each free edge at one of ``marked`` vertices. ``offers`` of ends: (part, score or none)."""
        found = [[], [], []]
        for edge in edges_at(marked):
            if not len(edge):
                continue
            ends = a[edge], b[edge]
            best, by = np.full(len(edge), none), np.zeros(len(edge), np.int16)
            for p, score in offers(*ends):
                wins = score < best
                ties = np.flatnonzero((score == best) & (score < none))
                if len(ties):
                    x = by[ties]
                    even = size[x] == size[p]
                    wins[ties[size[x] > size[p]]] = True
                    ties, x = ties[even], x[even]
                    wins[ties[hashed(edge[ties], p) < hashed(edge[ties], x.astype(np.int64))]] = True
                best[wins], by[wins] = score[wins], p
            hit = by > 0
            for out, x in zip(found, (edge[hit].astype(np.int32), by[hit], best[hit].astype(np.int32)), strict=True):
                out.append(x)
        return [joined(x, kind) for x, kind in zip(found, (np.int32, np.int16, np.int32), strict=True)]

    def take(edge, by, score):
        """Admission of the decided offers; the ends that are new to each part, which then covers them."""
        nonlocal size, dead
        new = {}
        room, count = cap - size, 0
        for p in np.unique(by):
            own = np.flatnonzero(by == p)
            own = own[_first(int(room[p]), score[own], lambda x, own=own: _turn(hashed(edge[own[x]])), lambda x, own=own: (names[a[edge[own[x]]]], names[b[edge[own[x]]]]))]
            for s in _spans(len(own)):
                x = edge[own[s]]
                part[x] = p
                for end in (a[x], b[x]):
                    np.subtract.at(deg, end, 1)
                    first = np.unique(end[~cov[p, end]])
                    cov[p, first] = True
                    new.setdefault(int(p), []).append(first)
            size[p] += len(own)
            count += len(own)
        dead += count
        return count, {p: joined(x) for p, x in new.items()}

    def compact():
        """Assigned edges go behind the free ones."""
        nonlocal live, dead
        keep = part[:live] == 0
        for x in (a, b, part):
            free, gone = x[:live][keep], x[:live][~keep]
            x[: len(free)], x[len(free) : live] = free, gone
        live, dead = int(keep.sum()), 0

    for number in turns(max_rounds):
        rows = live - dead
        if not rows:
            break
        parts = [p for p in range(1, k + 1) if size[p] < cap]
        if one_part:
            parts = parts[:1]
        chosen, idle = {}, []
        if number == 1 and start is not None:
            for p, x in start:
                i = np.searchsorted(names, x)
                if i < n and names[i] == x and deg[i]:
                    chosen.setdefault(p, []).append(i)
            chosen = {p: np.array(x) for p, x in chosen.items()}
        else:
            for p in parts:
                rim = rims[p] = rims[p][deg[rims[p]] > 0]
                if len(rim):
                    chosen[p] = rim[_first(_limit(len(rim), k_select, frac), deg[rim], lambda x, rim=rim: turn_v[rim[x]], lambda x, rim=rim: (names[rim[x]],))]
            idle = [p for p in parts if p not in chosen]
            if idle:
                for p, i in zip(idle, _drawn(np.flatnonzero(deg > 0), names, seed + number, len(idle)), strict=False):
                    chosen[p] = np.array([i])

        def one(s, d):
            for p, x in sorted(chosen.items()):
                score_at[x] = deg[x]
                yield p, np.minimum(score_at[s], score_at[d])
                score_at[x] = none

        ones, new = take(*decide(np.unique(joined(list(chosen.values()))), one))
        twos, n_new = 0, sum(map(len, new.values()))
        for p, x in new.items():
            rims[p] = np.concatenate([rims[p], x])
        still = [q for q in parts if size[q] < cap and len(new.get(q, ()))]
        if two_hop and still:
            def two(s, d):
                for q in still:
                    yield q, np.where((fresh[q][s] & cov[q][d]) | (fresh[q][d] & cov[q][s]), 0, none)

            for q in still:
                fresh[q, new[q]] = True
            twos = take(*decide(np.unique(joined([new[q] for q in still])), two))[0]
            for q in still:
                fresh[q, new[q]] = False
        if not near and dead * 5 > live:
            compact()
        log.append((rows, ones + twos, len(idle), ones, twos, n_new))
        if ones + twos == 0 and not idle:
            raise RuntimeError("a round without progress")
    return a, b, part, np.array(log, np.int64).reshape(-1, 6)


class Least:
    """The smallest of some numbers that change a few at a time: minima of LEAF of them, and of TWIG of those."""

    LEAF, TWIG = 64, 128
    NONE = np.iinfo(np.int64).max

    def __init__(self, n: int) -> None:
        twigs = max(1, -(-n // (self.LEAF * self.TWIG)))
        self.key = np.full((twigs * self.TWIG, self.LEAF), self.NONE)
        self.leaf = np.full((twigs, self.TWIG), self.NONE)
        self.twig = np.full(twigs, self.NONE)

    def put(self, at, keys) -> None:
        """New numbers at the places ``at``; equal places get equal numbers."""
        self.key.ravel()[at] = keys
        for s in _spans(len(at)):
            up = at[s] // self.LEAF
            if len(up) > 16:
                up = np.unique(up)
            for i in range(0, len(up), 4096):
                some = up[i : i + 4096]
                self.leaf.ravel()[some] = self.key[some].min(axis=1)
            up = np.unique(up // self.TWIG)
            self.twig[up] = self.leaf[up].min(axis=1)

    def first(self) -> int:
        """The smallest number."""
        return int(self.twig.min())


def expand_singly(names, a, b, cov_v, cov_p, k: int, cap: int, held: dict, seed: int, two_hop: bool, max_rounds: int | None = None):
    """``expand`` for one part after another and one vertex a round, from the adjacency: a round reads the edges of the vertices that it reaches.

    Edges are sorted by ``a``, so those of a vertex are a range of them and what ``at`` lists for it.
    """
    n = len(names)
    low, high, a, b, at = by_ends(a, b, n)
    part, size, log = np.zeros(len(a), np.int16), np.zeros(k + 1, np.int64), array("q")
    for p, s in held.items():
        size[p] = s
    near, ok = _places(names, cov_v)
    near, near_p = near[ok], cov_p[ok]
    h_v = mix_int(names, seed)
    # Degree, then hash, then name, as one number; ``by_rank`` leads back from it.
    by_rank = np.lexsort((names, _turn(h_v)))
    rank = np.empty(n, np.int64)
    rank[by_rank] = np.arange(n)
    deg = np.diff(low) + np.diff(high)
    left, limit = len(a), turns(max_rounds)

    def keys(x):
        return np.where(deg[x] > 0, deg[x] << 32 | rank[x], Least.NONE)

    def take(edge, p):
        """The first of some edges by hash, up to the room of the part; their ends have fewer free edges then."""
        room = int(cap - size[p])
        if len(edge) > room:
            def turn(x):
                return _turn(mix_int(h_v[a[edge[x]]] + names[b[edge[x]]], seed))

            edge = edge[_first(room, np.zeros(len(edge), np.int64), turn, lambda x: (names[a[edge[x]]], names[b[edge[x]]]))]
        part[edge] = p
        size[p] += len(edge)
        np.subtract.at(deg, a[edge], 1)
        np.subtract.at(deg, b[edge], 1)
        return edge

    def inside(some, cov):
        """Free edges from the vertices ``some`` into covered ones, as many vertices at a time as have some CHUNK edges."""
        found, ends = [], np.cumsum(low[some + 1] - low[some] + high[some + 1] - high[some])
        i = 0
        while i < len(some):
            j = max(i + 1, int(np.searchsorted(ends, (ends[i - 1] if i else 0) + CHUNK, "right")))
            for edge, to in ((_ranges(low, some[i:j]), b), (at[_ranges(high, some[i:j])], a)):
                edge = edge[part[edge] == 0]
                found.append(edge[cov[to[edge]]])
            i = j
        return np.unique(joined(found))

    for p in range(1, k + 1):
        if not left or size[p] >= cap:
            continue
        cov, least = np.zeros(n, bool), Least(n)
        cov[near[near_p == p]] = True
        rim = np.flatnonzero(cov & (deg > 0))
        least.put(rim, keys(rim))
        while left and size[p] < cap:
            number = next(limit)
            best, rows = least.first(), left
            idle = best == Least.NONE
            v = int(_drawn(np.flatnonzero(deg > 0), names, seed + number, 1)[0] if idle else by_rank[best & 0xFFFFFFFF])
            edge = np.concatenate([np.arange(low[v], low[v + 1]), at[high[v] : high[v + 1]]])
            one = take(edge[part[edge] == 0], p)
            ends = np.append(a[one] + b[one] - v, v)
            fresh = np.unique(ends[~cov[ends]])
            cov[fresh] = True
            two = one[:0]
            if two_hop and size[p] < cap and len(fresh):
                two = inside(fresh, cov)
                if len(two):
                    two = take(two, p)
                    ends = np.concatenate([ends, a[two], b[two]])
            least.put(ends, keys(ends))
            left -= len(one) + len(two)
            log.extend((rows, len(one) + len(two), int(idle), len(one), len(two), len(fresh)))
    if left:
        raise RuntimeError("a round without progress")
    return a, b, part, np.array(log, np.int64).reshape(-1, 6)


def _drawn(some, names, seed: int, q: int):
    """The first ``q`` of ``some`` by hash of their names, in that order."""
    h = mix_int(names[some], seed)
    if q < len(h):
        few = np.flatnonzero(h <= np.partition(h, q - 1)[q - 1])
        some, h = some[few], h[few]
    return some[np.lexsort((names[some], h))[:q]]


def _ranges(begin, x):
    """All numbers of the ranges that begin with ``begin[x]`` and end before ``begin[x + 1]``."""
    span = begin[x + 1] - begin[x]
    return np.repeat(begin[x] - (np.cumsum(span) - span), span) + np.arange(span.sum())


def by_ends(a, b, n: int):
    """(low, high, a, b, at): edges sorted by ``a``, with ``low`` where those of each place begin, and the edges ``at`` by ``b``, with ``high``.

    The arrays given are written over, so that three numbers an edge are held.
    """
    low, high = (np.concatenate([[0], np.cumsum(_counts(x, n))]) for x in (a, b))

    def fill(out, x, what, begin):
        spot = begin[:-1].copy()
        for s in _spans(len(x)):
            order = np.argsort(x[s], kind="stable")
            own = x[s][order]
            out[spot[own] + np.arange(len(own)) - np.searchsorted(own, own, "left")] = what(s)[order]
            spot += np.bincount(own, minlength=n)
        return out

    to = fill(np.empty(len(b), np.int32), a, lambda s: b[s], low)
    for i in range(0, n, CHUNK):
        j = min(n, i + CHUNK)
        a[low[i] : low[j]] = np.repeat(np.arange(i, j, dtype=np.int32), np.diff(low[i : j + 1]))
    return low, high, a, to, fill(b, to, lambda s: np.arange(s.start, min(s.stop, len(to)), dtype=np.int32), high)


def neighbours(a, b, n: int, w=None):
    """(begin, to): the other ends of the edges (a, b) of each place; with ``w`` also the weights of those edges."""
    begin = np.concatenate([[0], np.cumsum(_counts(a, n) + _counts(b, n))])
    to, at = np.zeros(int(begin[-1]), np.int32), begin[:-1].copy()
    heavy = None if w is None else np.zeros(len(to), np.int64)
    for x, y in ((a, b), (b, a)):
        for s in _spans(len(x)):
            order = np.argsort(x[s], kind="stable")
            own = x[s][order]
            spot = at[own] + np.arange(len(own)) - np.searchsorted(own, own, "left")
            to[spot] = y[s][order]
            if heavy is not None:
                heavy[spot] = w[s][order]
            at += np.bincount(own, minlength=n)
    return (begin, to) if heavy is None else (begin, to, heavy)


def growth_rounds(todo, near, src, dst, k: int, cap: int, held: dict, start: list | None, k_select: int, frac: float, seed: int, heavy=None, parts_open: list | None = None, stop_when_full: bool = False, max_rounds: int | None = None):
    """Parts and start marks of the vertices ``todo`` (sorted), and (rows, assigned, restarts) of each round.

    ``near``: (vertex, part, weight) of their assigned neighbours; ``src``, ``dst``: arcs among them, each both ways; ``heavy``: their weights.
    """
    once = src < dst
    links = neighbours(numbered(todo, [src[once]]), numbered(todo, [dst[once]]), len(todo))
    return grow(todo, near, *links, k, cap, held, start, k_select, frac, seed, heavy, parts_open, stop_when_full, max_rounds)


def grow(todo, near, begin, to, k: int, cap: int, held: dict, start: list | None, k_select: int, frac: float, seed: int, heavy=None, parts_open: list | None = None, stop_when_full: bool = False, max_rounds: int | None = None):
    """The same for the adjacency ``begin``, ``to`` of the places in ``todo``.

    Where parts take a few requests a round (``frac`` is 0), those of largest score are kept at hand with the score below which the
    others lie. A vertex's score for a set of open parts never falls, so only neighbours of new members can join them.
    """
    n = len(todo)
    heavy = np.ones(n, np.int64) if heavy is None else heavy
    score = np.zeros((n, k + 1), np.int64)
    at, ok = _places(todo, near[0])
    np.add.at(score, (at[ok], near[1][ok]), near[2][ok])
    unalloc = np.diff(begin)
    part, starts, size, log = np.zeros(n, np.int32), np.zeros(n, bool), np.zeros(k + 1, np.int64), []
    for p, x in held.items():
        size[p] = x
    turn = _turn(mix_int(todo, seed))
    allowed = list(range(1, k + 1)) if parts_open is None else parts_open
    left, lowest = n, np.iinfo(np.int64).min
    rest = np.arange(n)
    # Only vertices that have heard of an assigned neighbour can ask for a part.
    heard_of = score.any(axis=1)
    front = np.flatnonzero(heard_of)
    hand, in_hand, least, hand_parts, full = None, np.zeros(n, bool), None, None, 0

    def rated(x, parts):
        """Of vertices next to open parts: they, their neighbours in each, the best part, and the score of the request."""
        table = score[x][:, parts]
        top = table.max(axis=1)
        some = top > 0
        x, table, top = x[some], table[some], top[some]
        # Best part: largest score, then smaller size, then lower number.
        rank = np.lexsort((np.array(parts), size[parts]))
        best = np.array(parts)[rank][table[:, rank].argmax(axis=1)] if len(x) else np.zeros(0, np.int64)
        return x, table == top[:, None], best, top - unalloc[x]

    def at_hand(tied, top, parts):
        """Whether a request is kept: it reaches the bar of a part that it may go to, whichever of equal ones is smaller by then."""
        return top >= np.where(tied, least[parts], np.iinfo(np.int64).max).min(axis=1) if len(top) else np.zeros(0, bool)

    def requests(parts):
        """(vertices, part of each, score) of all requests, or of those at hand if they are enough."""
        nonlocal hand, least, hand_parts, full, front
        need = {p: min(k_select, cap - size[p]) for p in parts}
        if hand is not None and hand_parts == parts and len(hand) <= 4 * full + 4096:
            x, _, best, top = rated(hand, parts)
            good = top >= least[best]
            x, best, top = x[good], best[good], top[good]
            have = np.bincount(best, minlength=k + 1)
            if all(have[p] >= need[p] or least[p] == lowest for p in parts):
                return x, best, top
        front = front[part[front] == 0]
        x, tied, best, top = rated(front, parts)
        if frac:
            return x, best, top
        least, hand_parts = np.full(k + 1, lowest), parts
        for p in parts:
            own = top[best == p]
            most = max(AT_HAND, k_select)
            if len(own) > most:
                least[p] = np.partition(own, len(own) - most)[len(own) - most]
        in_hand[:] = False
        hand = x[at_hand(tied, top, parts)]
        in_hand[hand] = True
        full = len(hand)
        good = top >= least[best]
        return x[good], best[good], top[good]

    for number in turns(max_rounds):
        if not left:
            break
        parts = [p for p in allowed if size[p] < cap]
        if stop_when_full and not parts:
            break
        idle, got = [], []
        if number == 1 and start is not None:
            for p, x in start:
                i = np.searchsorted(todo, x)
                if i < n and todo[i] == x:
                    got.append((np.array([i]), p))
                    starts[i] = True
        else:
            rim, best, top = requests(parts) if parts else (np.zeros(0, np.int64),) * 3
            for p in parts:
                own = np.flatnonzero(best == p)
                if not len(own):
                    idle.append(p)
                    continue
                x = rim[own]
                got.append((x[_first(min(_limit(len(own), k_select, frac), cap - size[p]), -top[own], lambda i, x=x: turn[x[i]], lambda i, x=x: (todo[x[i]],))], p))
            if idle:
                busy = np.zeros(n, bool)
                for x, _ in got:
                    busy[x] = True
                rest = rest[part[rest] == 0]
                drawn = _drawn(rest[~busy[rest]], todo, seed + number, len(idle))
                idle = idle[: len(drawn)]
                for p, i in zip(idle, drawn, strict=False):
                    got.append((np.array([i]), p))
                    starts[i] = True
        count, heard, newly = 0, [], [front]
        for x, p in got:
            part[x] = p
            size[p] += len(x)
            count += len(x)
            for s in _spans(len(x)):
                span = begin[x[s] + 1] - begin[x[s]]
                told = to[np.repeat(begin[x[s]] - (np.cumsum(span) - span), span) + np.arange(span.sum())]
                np.add.at(score, (told, p), np.repeat(heavy[x[s]], span))
                np.subtract.at(unalloc, told, 1)
                newly.append(np.unique(told[~heard_of[told]]))
                heard_of[newly[-1]] = True
                if hand is not None:
                    heard.append(told)
        front = np.concatenate(newly)
        if hand is not None and count:
            hand = hand[part[hand] == 0]
            x = np.unique(joined(heard, np.int32)).astype(np.int64)
            x, tied, _, top = rated(x[(part[x] == 0) & ~in_hand[x]], hand_parts)
            more = x[at_hand(tied, top, hand_parts)]
            in_hand[more] = True
            hand = np.concatenate([hand, more])
        log.append((left, count, len(idle)))
        left -= count
        if not count:
            raise RuntimeError("a round without progress")
    return part, starts, log


def refine(names, part, weight, home, a, b, w, k: int, cap: int, floor: int, tau: int, seed: int, iterations: int, quota_ppm: int, quota_least: int):
    """Parts of the vertices ``names`` (sorted) after half-steps of gaining moves and balancing, by the rules of ``repartition.Refiner``.

    ``a``, ``b``: ends of each edge as places in ``names``; ``w``: their weights, None if all are 1; ``home``: 0 for none.
    """
    n = len(names)
    part, turn = part.copy(), _turn(mix_int(names, seed))
    near = np.zeros((n, k + 1), np.int64)
    for s in _spans(len(a)):
        more = 1 if w is None else w[s]
        np.add.at(near, (a[s], part[b[s]]), more)
        np.add.at(near, (b[s], part[a[s]]), more)
    begin, to, *heavy = neighbours(a, b, n, w)
    size = np.zeros(k + 1, np.int64)
    np.add.at(size, part, weight)
    none = np.iinfo(np.int64).min

    def offers(some, up, full):
        """(places, parts, gains): the best move of each of ``some``, in one direction (any, if None)."""
        open_parts = sorted((p for p in range(1, k + 1) if size[p] < cap), key=lambda p: (size[p], p))
        found = [[], [], []]
        for s in _spans(len(some)):
            x = some[s]
            own = part[x]
            best, by, inside, leaves = np.full(len(x), none), np.zeros(len(x), np.int64), near[x, own], full[own]
            for p in open_parts:
                there = near[x, p]
                gain = there - inside + tau * ((home[x] == p).astype(np.int64) - (home[x] == own))
                may = (there > 0) | leaves if p == open_parts[0] else there > 0
                may &= own != p if up is None else own < p if up else own > p
                wins = may & ((gain > 0) | leaves) & (gain > best)
                best[wins], by[wins] = gain[wins], p
            hit = by > 0
            for out, y in zip(found, (x[hit], by[hit], best[hit]), strict=True):
                out.append(y)
        return [joined(y) for y in found]

    def admitted(moves, by, room):
        """The moves of largest gain, up to a weight ``room`` for each value of ``by``."""
        x, _, gain = moves
        order = np.lexsort((names[x], turn[x], -gain, by))
        by, run = by[order], np.cumsum(weight[x[order]])
        first = np.searchsorted(by, by, "left")
        upto = run - np.where(first > 0, run[first - 1], 0)
        order = order[upto <= room[by]]
        return [y[order] for y in moves]

    def take(moves):
        x, into, _ = moves
        own = part[x]
        np.subtract.at(size, own, weight[x])
        np.add.at(size, into, weight[x])
        part[x] = into
        # As many vertices at a time as have some CHUNK arcs.
        ends = np.cumsum(begin[x + 1] - begin[x])
        cuts = np.searchsorted(ends, np.arange(CHUNK, int(ends[-1]) + CHUNK, CHUNK), "left") + 1 if len(x) else []
        at = 0
        for cut in cuts:
            y, old, new = x[at:cut], own[at:cut], into[at:cut]
            at = int(cut)
            span = begin[y + 1] - begin[y]
            arc = np.repeat(begin[y] - (np.cumsum(span) - span), span) + np.arange(span.sum())
            more = heavy[0][arc] if heavy else 1
            np.subtract.at(near, (to[arc], np.repeat(old, span)), more)
            np.add.at(near, (to[arc], np.repeat(new, span)), more)
        return len(x)

    def half_step(up):
        moves = offers(np.arange(n), up, size > cap)
        quota = np.maximum(np.maximum(quota_least, size * quota_ppm // 1_000_000), -(-(size - cap) // max(1, k - 1)))
        moves = admitted(moves, part[moves[0]].astype(np.int64) * (k + 1) + moves[1], np.repeat(quota, k + 1))
        moves = admitted(moves, moves[1], cap - size)
        return take(admitted(moves, part[moves[0]], size - floor))

    for _ in range(iterations):
        if not half_step(True) + half_step(False):
            break
    while (size > cap).any():
        full = size > cap
        moves = offers(np.flatnonzero(full[part]), None, full)
        most = int(weight[moves[0]].max()) if len(moves[0]) else 1
        moves = admitted(moves, part[moves[0]], np.where(full, size - cap + most - 1, 0))
        if not take(admitted(moves, moves[1], cap - size)):
            break
    return part
