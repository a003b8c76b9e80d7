"""In-memory solvers for one bounded instance: distances, multiplicities, parameters.

A kernel runs in one task on at most ``MAX_POINTS`` weighted points; larger
inputs reach it as grid cells (``anonclust.plans.scale``).  Distances are a full
matrix, ties are broken by position, and positions follow ascending ids.
Radii and thresholds use the full guess ``T`` (twice the published guess).
"""

from __future__ import annotations

import math
from collections import defaultdict, deque
from decimal import ROUND_CEILING, Decimal

import numpy as np

MAX_POINTS = 2000
EPS = 1e-9


class Infeasible(ValueError):
    """No clustering meets the size, count or cap asked for."""


class NotAMetric(ValueError):
    """The distances break an axiom of a metric."""


class TooLargeForExact(ValueError):
    """An exhaustive solver was given too many points."""


def need(n: int, eps) -> int:
    """Points to keep when at most a share eps is deleted; exact decimals."""
    return int(((1 - Decimal(str(eps))) * n).to_integral_value(ROUND_CEILING))


def rth_distance(dist: np.ndarray, wt: np.ndarray, r: int) -> np.ndarray:
    """Distance to the r-th nearest record of every point, itself included."""
    order = np.argsort(dist, axis=1, kind="stable")
    reach = np.cumsum(wt[order], axis=1) >= r
    at = reach.argmax(axis=1)
    rows = np.arange(len(dist))
    return np.where(reach.any(axis=1), dist[rows, order[rows, at]], np.inf)


def ranking(dist: np.ndarray, wt: np.ndarray, T: float, order: str) -> np.ndarray:
    """Positions in the order in which centres are tried."""
    n = len(dist)
    if order == "id":
        return np.arange(n)
    if order == "dense":
        return np.lexsort((np.arange(n), -((dist <= T + EPS) @ wt)))
    if order == "hash":
        return np.argsort((np.arange(n, dtype=np.uint64) + np.uint64(1)) * np.uint64(0x9E3779B97F4A7C15), kind="stable")
    raise ValueError(order)


def open_centres(dist: np.ndarray, T: float, rank: np.ndarray) -> tuple[list[int], np.ndarray]:
    """Greedy centres, pairwise more than T apart, and for each point the one that covered it."""
    by = np.full(len(dist), -1)
    centres = []
    for v in rank:
        if by[v] < 0:
            centres.append(int(v))
            by[(by < 0) & (dist[v] <= T + EPS)] = v
    return centres, by


def supply(reach: list[list[int]], n: int, units: list[int], r: int) -> list[tuple[int, int, int]] | None:
    """(group, centre, units) giving each of n centres r units, or None; reach: the centres that a group reaches."""
    of_centre: list[list[int]] = [[] for _ in range(n)]
    for s, cs in enumerate(reach):
        for c in cs:
            of_centre[c].append(s)
    spare = list(units)
    if any(sum(spare[s] for s in of_centre[c]) < r for c in range(n)):
        return None
    flow: dict[tuple[int, int], int] = defaultdict(int)
    for c in sorted(range(n), key=lambda c: len(of_centre[c])):
        missing = r
        for s in sorted(of_centre[c], key=lambda s: len(reach[s])):
            got = min(missing, spare[s])
            if got:
                flow[c, s] += got
                spare[s] -= got
                missing -= got
        while missing:
            # shortest augmenting path: centre -> group -> centre that gives some up -> ...
            parent: dict = {("c", c): None}
            queue, end = deque([("c", c)]), None
            while queue and end is None:
                kind, x = queue.popleft()
                for y in of_centre[x] if kind == "c" else reach[x]:
                    node = ("s", y) if kind == "c" else ("c", y)
                    if node in parent or (kind == "s" and flow[y, x] <= 0):
                        continue
                    parent[node] = (kind, x)
                    if kind == "c" and spare[y]:
                        end = node
                        break
                    queue.append(node)
            if end is None:
                return None
            path = [end]
            while parent[path[-1]]:
                path.append(parent[path[-1]])
            path.reverse()
            size = min([missing, spare[end[1]], *(flow[b[1], a[1]] for a, b in zip(path, path[1:]) if a[0] == "s")])
            for a, b in zip(path, path[1:]):
                if a[0] == "c":
                    flow[a[1], b[1]] += size
                else:
                    flow[b[1], a[1]] -= size
            spare[end[1]] -= size
            missing -= size
    return [(s, c, u) for (c, s), u in sorted(flow.items()) if u]


def demand(near: np.ndarray, wt: np.ndarray, r: int) -> list[tuple[int, int, int]] | None:
    """(point, centre row, units) giving every centre row r units, or None.

    near: [centre, point] reachability.  Points with one set of reachable
    centres are one node, so the network is as large as the overlap pattern.
    """
    if r * len(near) > wt.sum() or ((near @ wt) < r).any():
        return None
    groups: dict[bytes, list[int]] = defaultdict(list)
    for p in np.flatnonzero(near.any(axis=0)):
        groups[near[:, p].tobytes()].append(int(p))
    members = list(groups.values())
    given = supply([np.flatnonzero(near[:, m[0]]).tolist() for m in members], len(near), [int(wt[m].sum()) for m in members], r)
    if given is None:
        return None
    out = []
    left = {s: [[p, int(wt[p])] for p in m] for s, m in enumerate(members)}
    for s, c, units in given:
        while units:
            p, have = left[s][-1]
            got = min(units, have)
            out.append((p, c, got))
            units -= got
            left[s][-1][1] -= got
            if not left[s][-1][1]:
                left[s].pop()
    return out


def gather_at(dist, wt, T: float, r: int, order: str = "id", rest: str = "nearest"):
    """Assignment rows (point, centre, units, how) at a guess, or None if the guess fails."""
    if not ((dist <= T + EPS) @ wt >= r).all():
        return None
    centres, by = open_centres(dist, T, ranking(dist, wt, T, order))
    near = dist[centres] <= T + EPS
    given = demand(near, wt, r)
    if given is None:
        return None
    rows = [(p, centres[c], u, "flow") for p, c, u in given]
    left = wt.astype(np.int64).copy()
    for p, _, u, _ in rows:
        left[p] -= u
    for p in np.flatnonzero(left):
        c = int(by[p]) if rest == "first" else centres[int(np.lexsort((centres, dist[centres, p]))[0])]
        rows.append((int(p), c, int(left[p]), "rest"))
    return rows


def _guesses(dist: np.ndarray, lo: float, hi: float) -> np.ndarray:
    values = np.unique(np.round(dist, 9))
    return values[(values >= lo - EPS) & (values <= hi + EPS)]


def _search(values: np.ndarray, test, how: str = "bisect", delta: float = 0.1):
    """Smallest passing guess by the asked search; returns (T, result, guesses tried)."""
    if not len(values):
        raise Infeasible("no candidate distance")
    if how == "ladder":
        lo = max(values[0], EPS)
        steps = [values[0]]
        while steps[-1] < values[-1]:
            steps.append(min(values[-1], max(lo, steps[-1]) * (1 + delta)))
        values = np.array(steps)
    tried = 0
    if how == "scan" or len(values) < 3:
        for v in values:
            tried += 1
            got = test(v)
            if got is not None:
                return float(v), got, tried
        raise Infeasible("no guess passes")
    lo, hi, best = 0, len(values) - 1, None
    while lo <= hi:
        mid = (lo + hi) // 2
        tried += 1
        got = test(values[mid])
        if got is not None:
            best, hi = (float(values[mid]), got), mid - 1
        else:
            lo = mid + 1
    if best is None:
        raise Infeasible("no guess passes")
    return (*best, tried)


def gather(dist, wt, r: int, order="id", rest="nearest", search="bisect"):
    """Factor-2 gather: (T, rows, guesses tried, T_lo)."""
    if wt.sum() < r:
        raise Infeasible("fewer records than r")
    t_lo = float(rth_distance(dist, wt, r).max())
    values = _guesses(dist, t_lo, dist.max())
    T, rows, tried = _search(values, lambda T: gather_at(dist, wt, T, r, order, rest), search)
    return T, rows, tried, t_lo


def gather_disjoint(dist, wt, r: int, order="id"):
    """Flow-free gather, factor 4: maximal disjoint balls of radius T_lo keep their members."""
    if wt.sum() < r:
        raise Infeasible("fewer records than r")
    t_lo = float(rth_distance(dist, wt, r).max())
    ball = dist <= t_lo + EPS
    taken = np.full(len(dist), -1)
    centres = []
    for v in ranking(dist, wt, t_lo, order):
        if (taken[ball[v]] < 0).all():
            taken[ball[v]] = v
            centres.append(int(v))
    for p in np.flatnonzero(taken < 0):
        taken[p] = centres[int(np.argmin(dist[p, centres]))]
    return t_lo, [(int(p), int(taken[p]), int(wt[p]), "ball") for p in range(len(dist))]


def core(dist, wt, T: float, r: int) -> np.ndarray:
    """Largest subset in which everyone has r records of it within T."""
    near = dist <= T + EPS
    keep = np.ones(len(dist), bool)
    while True:
        poor = keep & (near @ np.where(keep, wt, 0) < r)
        if not poor.any():
            return keep
        keep &= ~poor


def outliers(dist, wt, r: int, eps, order="id", readmit: bool = False):
    """(r, eps)-gather, factor 4: (T, rows, kept mask).

    readmit: a point outside the kept subset joins the nearest centre whose cluster already
    reaches as far, so no radius grows; it is then kept.
    """
    keep_at_least = need(int(wt.sum()), eps)
    if keep_at_least < 1 or wt.sum() < r:
        raise Infeasible("nothing would remain")
    reach = np.sort(np.repeat(rth_distance(dist, wt, r), wt))
    q = reach[keep_at_least - 1]
    if not np.isfinite(q):
        raise Infeasible("fewer records than r")

    def test(T):
        kept = core(dist, wt, T, r)
        return kept if wt[kept].sum() >= keep_at_least else None

    T, kept, _ = _search(_guesses(dist, q, 2 * q), test)
    near = dist <= T + EPS
    owner = np.full(len(dist), -1)
    for v in ranking(dist, wt, T, order):
        free = near[v] & kept & (owner < 0)
        if kept[v] and owner[v] < 0 and wt[free].sum() >= r:
            owner[free] = v
    first = owner >= 0
    rows = [(int(p), int(owner[p]), int(wt[p]), "ball") for p in np.flatnonzero(first)]
    for p in np.flatnonzero(kept & ~first):
        near_first = np.flatnonzero(first & near[p])
        q_ = near_first[int(np.argmin(dist[p, near_first]))]
        rows.append((int(p), int(owner[q_]), int(wt[p]), "attached"))
    lost = np.flatnonzero(~kept)
    if readmit and len(lost):
        reach: dict[int, float] = {}
        for p, c, _, _ in rows:
            reach[c] = max(reach.get(c, 0.0), float(dist[p, c]))
        centres = np.array(sorted(reach))
        for p in lost:
            inside = [(float(dist[p, c]), c) for c in centres if dist[p, c] <= reach[c] + EPS]
            if inside:
                rows.append((int(p), int(min(inside)[1]), int(wt[p]), "readmitted"))
                kept[p] = True
    rows += [(int(p), -1, int(wt[p]), "deleted") for p in np.flatnonzero(~kept)]
    return T, rows, kept


def member_centres(dist, wt, r: int, eps):
    """(r, eps)-gather with input centres, factor 3: (rho, rows)."""
    keep_at_least = need(int(wt.sum()), eps)
    if keep_at_least < 1 or wt.sum() < r:
        raise Infeasible("nothing would remain")

    def covered(rho):
        ball = dist <= rho + EPS
        good = ball @ wt >= r
        cover = ball[good].any(axis=0) if good.any() else np.zeros(len(dist), bool)
        return (ball, good, cover) if wt[cover].sum() >= keep_at_least else None

    rho, (ball, good, cover), _ = _search(_guesses(dist, 0, dist.max()), covered)
    owner = np.full(len(dist), -1)
    centres = []
    for v in np.flatnonzero(good):
        if (owner[ball[v]] < 0).all():
            owner[ball[v]] = v
            centres.append(int(v))
    rows = [(int(p), int(owner[p]), int(wt[p]), "ball") for p in np.flatnonzero(owner >= 0)]
    for p in np.flatnonzero(cover & (owner < 0)):
        rows.append((int(p), centres[int(np.argmin(dist[p, centres]))], int(wt[p]), "near"))
    rows += [(int(p), -1, int(wt[p]), "deleted") for p in np.flatnonzero(~cover)]
    return rho, rows


def bounded_centres(dist, wt, k: int, r: int, order="id"):
    """(k, r)-centre, factor 2: (T, rows)."""
    if wt.sum() < r or k < 1:
        raise Infeasible("fewer records than r")

    def test(T):
        rows = gather_at(dist, wt, T, r, order)
        return rows if rows is not None and len({c for _, c, _, _ in rows}) <= k else None

    t_lo = float(rth_distance(dist, wt, r).max())
    T, rows, _ = _search(_guesses(dist, t_lo, dist.max()), test)
    return T, rows


def bounded_centres_outliers(dist, wt, k: int, r: int, eps):
    """(k, r, eps)-centre, factor 4: up to k heaviest uncovered balls, expanded once."""
    keep_at_least = need(int(wt.sum()), eps)

    def test(T):
        ball = dist <= T + EPS
        usable = ball @ wt >= r
        owner = np.full(len(dist), -1)
        picks = []
        for _ in range(k):
            gain = np.where(usable & (owner < 0), ball @ np.where(owner < 0, wt, 0), -1)
            v = int(np.argmax(gain))
            if gain[v] <= 0:
                break
            owner[(owner < 0) & (dist[v] <= 2 * T + EPS)] = v
            owner[ball[v]] = v
            picks.append(v)
        kept = owner >= 0
        return owner if wt[kept].sum() >= keep_at_least else None

    if wt.sum() < r or keep_at_least < 1:
        raise Infeasible("fewer records than r")
    T, owner, _ = _search(_guesses(dist, 0, dist.max()), test)
    return T, [(int(p), int(owner[p]), int(wt[p]), "cover" if owner[p] >= 0 else "deleted") for p in range(len(dist))]


def farthest_first(dist, k: int) -> tuple[float, np.ndarray]:
    """Plain k-centre baseline: (radius, owner)."""
    centres = [0]
    while len(centres) < min(k, len(dist)):
        centres.append(int(np.argmax(dist[:, centres].min(axis=1))))
    owner = np.array(centres)[np.argmin(dist[:, centres], axis=1)]
    return float(dist[np.arange(len(dist)), owner].max()), owner


# ---------------------------------------------------------------- cellular


def clock(dist, open_cost, r: int | None = None, cap: float = math.inf):
    """Primal-dual growth: (assignment, alpha, opened cells, trace).

    Cells are (centre, radius) with radius a distance from the centre.  With r,
    the setup of a cell gains r times its radius and cells of fewer than r
    members are left out.  Assignment holds an index into the opened cells.
    """
    n = len(dist)
    cen, rad = np.nonzero(np.ones((n, n), bool))
    rad = dist[cen, rad]
    keep = rad <= cap + EPS
    pairs = np.unique(np.stack([cen[keep].astype(float), np.round(rad[keep], 9)]), axis=1)
    cen, rad = pairs[0].astype(int), pairs[1]
    member = dist[cen] <= rad[:, None] + EPS
    setup = open_cost[cen].astype(float)
    if r is not None:
        ok = member.sum(axis=1) >= r
        cen, rad, member, setup = cen[ok], rad[ok], member[ok], setup[ok]
        setup = setup + r * rad
    free = np.ones(n, bool)
    idle = np.zeros(n, bool)
    alpha = np.zeros(n)
    fixed = np.zeros(len(cen))
    state = np.zeros(len(cen), np.int8)  # 0 waiting, 1 open, 2 shut
    assigned = np.full(n, -1)
    opened: list[tuple[int, float]] = []
    trace = []
    now = 0.0

    def freeze(points, value):
        alpha[points] = value
        free[points] = False
        for p in points:
            fixed[:] += np.where(member[:, p], np.maximum(0.0, value - rad), 0.0)

    while free.any():
        count = (member & free).sum(axis=1)
        live = (state == 0) & (count > 0)
        if not live.any():
            raise Infeasible("some record has no cell")
        when = np.where(live, np.maximum(np.maximum(rad, now), rad + np.maximum(0.0, setup - fixed) / np.maximum(count, 1)), np.inf)
        at = when.min()
        ties = np.flatnonzero(when <= at + EPS)
        c = int(ties[np.lexsort((cen[ties], rad[ties]))[0]])
        now = float(at)
        state[c] = 1
        number = len(opened)
        opened.append((int(cen[c]), float(rad[c])))
        taken = np.flatnonzero(free & member[c])
        assigned[taken] = number
        freeze(taken, now)
        woken = np.flatnonzero(idle & member[c] & (alpha >= rad[c] - EPS))
        idle[woken] = False
        dead = np.concatenate([taken, woken])
        touch = (state == 0) & (rad <= now + EPS) & (member[:, dead] & (alpha[dead] >= rad[:, None] - EPS)).any(axis=1)
        state[touch] = 2
        pulled = np.flatnonzero(free & member[touch].any(axis=0)) if touch.any() else np.zeros(0, int)
        assigned[pulled] = number
        freeze(pulled, now)
        idle[pulled] = True
        trace.append((now, int(cen[c]), float(rad[c]), taken.tolist(), pulled.tolist()))
    return assigned, alpha, opened, trace


def clock_capped(dist, open_cost, r: int | None = None, start: float | None = None):
    """As ``clock``, from cells of a small radius only: the cap doubles until no variable grew past it.

    A cell can't be tight before the clock reaches its radius, so a run that ends by the cap is
    the run without one.  Returns the run and the cap it needed.
    """
    cap = start or float(np.sort(dist, axis=1)[:, min(len(dist), r or 2) - 1].max()) or EPS
    while True:
        try:
            run = clock(dist, open_cost, r, cap)
            if run[1].max(initial=0.0) <= cap + EPS:
                return run, cap
        except Infeasible:
            pass
        if cap > dist.max(initial=0.0):
            return clock(dist, open_cost, r), float("inf")
        cap *= 2


def lemma_audit(dist, open_cost, r: int | None = None) -> tuple[int, int, int]:
    """Records whose radius is over three times their variable, opened cells that the variables don't pay, infeasible cells.

    The radius is that of the opened cell's members, the payment the one of all opened cells.
    """
    assigned, alpha, opened, _ = clock(dist, open_cost, r)
    far = np.array([dist[c, assigned == k].max(initial=0.0) for k, (c, _) in enumerate(opened)])
    setup = sum(float(open_cost[c]) + (r * d if r is not None else 0.0) for c, d in opened)
    return int((far[assigned] > 3 * alpha + 1e-6).sum()), int(setup > alpha.sum() + 1e-6), dual_feasible(dist, open_cost, alpha, r)


def dual_feasible(dist, open_cost, alpha, r: int | None = None) -> int:
    """Number of cells whose members would pay more than the setup."""
    broken = 0
    for v in range(len(dist)):
        for d in np.unique(dist[v]):
            inside = dist[v] <= d + EPS
            if r is not None and inside.sum() < r:
                continue
            setup = open_cost[v] + (r * d if r is not None else 0)
            broken += bool(np.maximum(0, alpha[inside] - d).sum() > setup + 1e-6)
    return broken


def cellular_cost(dist, owner, open_cost) -> tuple[float, float]:
    """(service, opening) by actual radii; owner -1 is deleted."""
    service = opening = 0.0
    for c in np.unique(owner[owner >= 0]):
        mine = np.flatnonzero(owner == c)
        service += len(mine) * float(dist[c, mine].max())
        opening += float(open_cost[c])
    return service, opening


def cellular(dist, open_cost):
    """Factor-4 cellular clustering: (owner, dual value, trace)."""
    if not np.any(open_cost):
        return np.arange(len(dist)), 0.0, []
    assigned, alpha, opened, trace = clock(dist, open_cost)
    return np.array([opened[a][0] for a in assigned]), float(alpha.sum()), trace


def regroup(tree: dict, r: int, dist) -> list[tuple[int, list[int]]]:
    """Groups (centre, members) of one kept cell and the leftovers hung below it."""
    first = list(tree["members"])
    hung = sorted((x for x in tree["leftovers"] if x["members"]), key=lambda x: (-x["radius"], x["centre"]))
    out, pack = [], []

    def close(parts, extra=()):
        widest = max(parts, key=lambda x: (x["radius"], -x["centre"]))
        out.append((widest["centre"], [p for x in parts for p in x["members"]] + list(extra)))

    for x in hung:
        pack.append(x)
        if sum(len(y["members"]) for y in pack) >= r:
            close(pack)
            pack = []
    weight = sum(len(x["members"]) for x in pack)
    if not weight:
        out.append((tree["centre"], first))
    elif weight + len(first) >= 2 * r:
        centre = max(pack, key=lambda x: (x["radius"], -x["centre"]))["centre"]
        first.sort(key=lambda p: (dist[centre, p], p))
        close(pack, first[: r - weight])
        out.append((tree["centre"], first[r - weight :]))
    else:
        close(pack, first)
    return out


def share(dist, opened, assigned, r: int) -> list[dict]:
    """Every opened cell with its own records and the r nearest of its centre."""
    cells = []
    for k, (centre, _) in enumerate(opened):
        mine = set(np.flatnonzero(assigned == k).tolist())
        both = mine | set(np.argsort(dist[centre], kind="stable")[:r].tolist())
        cells.append({"centre": centre, "members": both, "radius": max((float(dist[centre, p]) for p in both), default=0.0)})
    return cells


def unshare(cells: list[dict], r: int, dist) -> list[tuple[int, list[int]]]:
    """Disjoint groups of at least r from cells that share records."""
    taken: set[int] = set()
    kept, left = [], []
    for cell in sorted(cells, key=lambda c: (c["radius"], c["centre"])):
        mine = cell["members"] - taken
        if len(mine) >= r:
            kept.append(cell | {"members": sorted(mine), "all": cell["members"], "leftovers": []})
            taken |= mine
        else:
            left.append(cell)
    waiting: dict[int, list[int]] = defaultdict(list)
    for p in sorted(set().union(*(c["members"] for c in left)) - taken if left else ()):
        k = min((k for k, c in enumerate(left) if p in c["members"]), key=lambda k: (left[k]["radius"], left[k]["centre"]))
        waiting[k].append(p)
    for k, cell in enumerate(left):
        link = min((t for t in kept if set(t["members"]) & cell["members"]), key=lambda t: (t["radius"], t["centre"]), default=None)
        if waiting[k]:
            if link is None:
                raise Infeasible("a leftover cell meets no kept cell")
            link["leftovers"].append({"centre": cell["centre"], "radius": cell["radius"], "members": waiting[k]})
    return [g for tree in kept for g in regroup(tree, r, dist)]


def rcellular(dist, open_cost, r: int, cap: float = math.inf):
    """Minimum-size cellular clustering: (owner, dual value, shared cells)."""
    if len(dist) < r:
        raise Infeasible("fewer records than r")
    assigned, alpha, opened, _ = clock(dist, open_cost, r, cap)
    cells = share(dist, opened, assigned, r)
    owner = np.full(len(dist), -1)
    for centre, members in unshare(cells, r, dist):
        owner[members] = centre
    return owner, float(alpha.sum()), cells


def rcellular_outliers(dist, open_cost, r: int, eps):
    """Deletes the eps share that freezes last, then solves the rest: (owner, dual value)."""
    n = len(dist)
    keep = need(n, eps)
    if keep < r:
        raise Infeasible("nothing would remain")
    _, alpha, _, _ = clock(dist, open_cost, r)
    kept = np.sort(np.lexsort((np.arange(n), alpha))[:keep])
    owner, dual, _ = rcellular(dist[np.ix_(kept, kept)], open_cost[kept], r)
    out = np.full(n, -1)
    out[kept] = kept[owner]
    return out, dual


# ---------------------------------------------------------------- exact, small n


def _partitions(n: int, r: int):
    """All partitions of range(n) into blocks of at least r."""

    def grow(rest):
        if not rest:
            yield []
            return
        head, tail = rest[0], rest[1:]
        for mask in range(1 << len(tail)):
            block = [head] + [tail[i] for i in range(len(tail)) if mask >> i & 1]
            if len(block) < r:
                continue
            others = [p for p in tail if p not in block]
            if others and len(others) < r:
                continue
            for more in grow(others):
                yield [block, *more]

    yield from grow(list(range(n)))


def exact(dist, r: int, objective: str = "gather", open_cost=None, k: int | None = None, eps="0", limit: int = 10) -> float:
    """Optimum over input centres by enumeration, for at most ``limit`` points."""
    n = len(dist)
    if n > limit:
        raise TooLargeForExact(n)
    open_cost = np.zeros(n) if open_cost is None else open_cost
    best = math.inf
    drop = n - need(n, eps)
    for mask in range(1 << n):
        gone = [p for p in range(n) if mask >> p & 1]
        if len(gone) > drop:
            continue
        rest = [p for p in range(n) if p not in gone]
        if len(rest) < r:
            continue
        sub = np.array(rest)
        for blocks in _partitions(len(rest), r):
            if k is not None and len(blocks) > k:
                continue
            value = 0.0
            for b in blocks:
                at = sub[b]
                radii = dist[:, at].max(axis=1)[sub] if objective == "gather" else dist[np.ix_(sub, at)].max(axis=1)
                if objective == "gather":
                    value = max(value, float(radii.min()))
                else:
                    value += float((len(b) * radii + open_cost[sub]).min())
                if value >= best:
                    break
            best = min(best, value)
    if best == math.inf:
        raise Infeasible("no clustering")
    return best


def audit_metric(dist) -> None:
    """Raises NotAMetric for a wrong diagonal, asymmetry or a broken triangle."""
    if (np.abs(np.diag(dist)) > EPS).any() or (np.abs(dist - dist.T) > 1e-7).any() or (dist < 0).any():
        raise NotAMetric("diagonal, sign or symmetry")
    for k in range(len(dist)):
        if (dist > dist[:, k, None] + dist[None, k] + 1e-7).any():
            raise NotAMetric("triangle inequality")
