"""Route searches inside one task, in numpy: the points near one request are already here.

Nothing in this file knows Spark. Every choice is closed by ids, so row order never matters. Lengths
are sums from the first hop to the last, distances ``sqrt(dx*dx + dy*dy)``, as in the SQL forms.

``Near`` holds the candidate points of one request. Heuristics run on a corridor around the chord and
say how wide it must have been for each answer to be certain (``need``); the caller widens it
otherwise. ``searches`` lists the index searches made and how far each reached; a best-first search opens
the nodes whose lower bound is not beyond that, so pages are counted from them on the directory.
"""

from __future__ import annotations

import heapq
from dataclasses import dataclass, field
from itertools import permutations

import numpy as np

INF = float("inf")


def distance(ax, ay, bx, by):
    dx, dy = ax - bx, ay - by
    return np.sqrt(dx * dx + dy * dy)


def segment_distance(px, py, ax, ay, bx, by):
    """Distance of points to a closed segment; a segment without length is a point."""
    vx, vy = bx - ax, by - ay
    square = vx * vx + vy * vy
    if square == 0:
        return distance(px, py, ax, ay)
    t = np.minimum(1.0, np.maximum(0.0, ((px - ax) * vx + (py - ay) * vy) / square))
    return distance(px, py, ax + t * vx, ay + t * vy)


def length_of(path: list[tuple[float, float]]) -> float:
    total = 0.0
    for (ax, ay), (bx, by) in zip(path, path[1:], strict=False):
        total += float(distance(ax, ay, bx, by))
    return total


def ascending(key: np.ndarray, ids: np.ndarray, some: int = 128):
    """Positions by key, ties by id; only as many are sorted as are asked for."""
    left = np.arange(len(key))
    while len(left) > some:
        most = np.partition(key[left], some)[some]
        first = left[key[left] <= most]
        yield from first[np.lexsort((ids[first], key[first]))].tolist()
        left, some = left[key[left] > most], some * 4
    yield from left[np.lexsort((ids[left], key[left]))].tolist()


@dataclass
class Near:
    ids: np.ndarray
    x: np.ndarray
    y: np.ndarray

    def __post_init__(self):
        order = np.lexsort((self.y, self.x, self.ids))
        self.ids, self.x, self.y = self.ids[order], self.x[order], self.y[order]

    def without(self, *ids) -> Near:
        keep = ~np.isin(self.ids, [i for i in ids if i is not None])
        return Near(self.ids[keep], self.x[keep], self.y[keep])


class Bands:
    """Points in bands of equal counts beside a chord, each band in order along it: a search of a leg looks only at what lies near the leg."""

    def __init__(self, near: Near, sx: float, sy: float, dx: float, dy: float):
        self.near, n = near, len(near.ids)
        whole = float(distance(sx, sy, dx, dy))
        self.sx, self.sy, self.ux, self.uy = sx, sy, *(((dx - sx) / whole, (dy - sy) / whole) if whole > 0 else (1.0, 0.0))
        t, o = self._turned(near.x, near.y)
        per = max(1, int(np.ceil(max(1, n) ** 0.5)) * 8)
        order = np.argsort(o, kind="stable")
        self.order = order[np.lexsort((t[order], np.arange(n) // per))]
        self.t, self.starts = t[self.order], np.arange(0, n, per)
        self.low, self.high = o[order[self.starts]], o[order[np.minimum(self.starts + per, n) - 1]]
        self.stops = np.minimum(self.starts + per, n)
        wide, high = (float(np.ptp(v)) if n else 0.0 for v in (t, o))
        # What turning may be off by, which is far less.
        self.slack = 1e-9 * (1 + max((float(np.abs(v).max()) for v in (near.x, near.y, t, o) if n), default=0.0) + abs(sx) + abs(sy))
        self.first = max((wide * high / max(1, n)) ** 0.5, (wide + high) / max(1, n), self.slack)
        self.extent = wide + high

    def _turned(self, x, y):
        return (x - self.sx) * self.ux + (y - self.sy) * self.uy, (y - self.sy) * self.ux - (x - self.sx) * self.uy

    def around(self, ax: float, ay: float, bx: float, by: float, r: float) -> np.ndarray:
        """Positions that may lie within ``r`` of the leg."""
        (ta, oa), (tb, ob) = self._turned(ax, ay), self._turned(bx, by)
        more = r + self.slack
        first, last = np.searchsorted(self.high, min(oa, ob) - more), np.searchsorted(self.low, max(oa, ob) + more, "right")
        parts = [np.zeros(0, int)]
        for i, j in zip(self.starts[first:last].tolist(), self.stops[first:last].tolist(), strict=True):
            lo, hi = np.searchsorted(self.t[i:j], (min(ta, tb) - more, max(ta, tb) + more), "left")
            parts.append(self.order[i + lo : i + hi])
        return np.concatenate(parts)

    def ascending(self, ax: float, ay: float, bx: float, by: float):
        """``(distance to the leg, position)`` of all points, by distance and id; only as far as is asked for."""
        near, before, r = self.near, -1.0, self.first
        while before < INF:
            # Beyond this the box around the leg would hold all points, or be asked for without end.
            whole = r > 2 * self.extent
            some = np.arange(len(near.ids)) if whole else self.around(ax, ay, bx, by, r)
            key = segment_distance(near.x[some], near.y[some], ax, ay, bx, by)
            use = (key > before) & (whole | (key <= r))
            some, key = some[use], key[use]
            yield from ((float(key[j]), int(some[j])) for j in ascending(key, near.ids[some]))
            before, r = (INF if whole else r), 2 * r


#: A search's reach when it went through everything.
EVERYTHING = 1e300


@dataclass
class Search:
    """An incremental nearest-neighbour search of legs (a point is a leg without length), within a circle if it has one."""

    kind: str  # distance or focal_sum
    legs: list[tuple[float, float, float, float]]
    reach: float = 0.0
    circle: tuple[float, float, float] | None = None


@dataclass
class Answer:
    status: str
    stops: list[int] = field(default_factory=list)  # positions in Near, in order of travel
    nn_calls: int = 0
    searches: list[Search] = field(default_factory=list)
    need: float = 0.0  # the corridor half-width that makes every answer certain


def greedy_reach(near: Near, sx, sy, dx, dy, a: float) -> Answer:
    """Depth-first walk to the destination: from each point aim ``a`` ahead and try reachable points, nearest to the aim first.

    Visited points stay visited, so it fails only where no route exists.
    """
    out = Answer("found")
    seen = np.zeros(len(near.ids), bool)
    stack: list[tuple] = []

    def open_at(px, py):
        whole = float(distance(px, py, dx, dy))
        ox, oy = px + (dx - px) * a / whole, py + (dy - py) * a / whole
        reach = distance(near.x, near.y, px, py)
        can = np.flatnonzero((reach <= a) & ~seen)
        to_aim = distance(near.x[can], near.y[can], ox, oy)
        order = (int(can[i]) for i in ascending(to_aim, near.ids[can]))
        out.searches.append(Search("distance", [(ox, oy, ox, oy)], 0.0, (px, py, a)))
        return order, (ox, oy), out.searches[-1]

    def off_chord(ox, oy):
        return float(segment_distance(ox, oy, sx, sy, dx, dy))

    px, py = sx, sy
    order, aim, search = open_at(px, py)
    stack.append((order, aim, search, (px, py), -1))
    while stack:
        order, (ox, oy), search, (px, py), _ = stack[-1]
        if distance(px, py, dx, dy) <= a:
            out.stops = [f[4] for f in stack if f[4] >= 0]
            return out
        p = next((i for i in order if not seen[i]), None)
        if p is None:
            # Nothing left within reach of this point: certain once the whole circle is in the corridor.
            search.reach = a + a
            out.need = max(out.need, a + off_chord(px, py))
            stack.pop()
            continue
        out.nn_calls += 1
        found = float(distance(near.x[p], near.y[p], ox, oy))
        search.reach = found
        out.need = max(out.need, found + off_chord(ox, oy))
        seen[p] = True
        px, py = float(near.x[p]), float(near.y[p])
        if distance(px, py, dx, dy) <= a:
            stack.append((iter(()), (px, py), None, (px, py), p))
        else:
            nxt, aim, search = open_at(px, py)
            stack.append((nxt, aim, search, (px, py), p))
    out.status = "infeasible"
    return out


def split_segments(near: Near, sx, sy, dx, dy, a: float, budget: int = 2000) -> Answer:
    """Divide and conquer: a leg longer than ``a`` is split at the nearest point to it, the next nearest if that leads nowhere.

    A point in use (on the route so far, or splitting a leg above this one) is not taken again; what a
    failed attempt had taken is given back. Ends with ``budget`` nearest-neighbour calls.
    """
    out = Answer("found")
    taken = np.zeros(len(near.ids), bool)
    where = lambda i: (float(near.x[i]), float(near.y[i]))

    class Spent(Exception):
        pass

    bands = Bands(near, sx, sy, dx, dy)

    def candidates(p, q):
        search = Search("distance", [(*p, *q)])
        out.searches.append(search)
        ends = max(float(segment_distance(*p, sx, sy, dx, dy)), float(segment_distance(*q, sx, sy, dx, dy)))
        for key, i in bands.ascending(*p, *q):
            if taken[i]:
                continue
            if out.nn_calls >= budget:
                raise Spent
            out.nn_calls += 1
            search.reach = key
            out.need = max(out.need, key + ends)
            yield i
        search.reach = EVERYTHING
        out.need = INF

    # Each task solves one leg; its result is the list of interior points, or None.
    def solve(p, q):
        if distance(*p, *q) <= a:
            return []
        for i in candidates(p, q):
            taken[i] = True
            left = yield (p, where(i))
            if left is not None:
                right = yield (where(i), q)
                if right is not None:
                    return [*left, i, *right]
                taken[left] = False
            taken[i] = False
        return None

    tasks, value = [solve((sx, sy), (dx, dy))], None
    try:
        while tasks:
            try:
                leg = tasks[-1].send(value)
                tasks.append(solve(*leg))
                value = None
            except StopIteration as done:
                tasks.pop()
                value = done.value
    except Spent:
        out.status = "budget_exhausted"
        return out
    if value is None:
        out.status = "infeasible"
    else:
        out.stops = value
    return out


def first_at_each_place(near: Near) -> np.ndarray:
    """The position with the least id at each place, ascending."""
    order = np.lexsort((near.ids, near.y, near.x))
    new = np.ones(len(order), bool)
    new[1:] = (np.diff(near.x[order]) != 0) | (np.diff(near.y[order]) != 0)
    return np.sort(order[new])


def exact_autonomy(near: Near, sx, sy, dx, dy, a: float, bound: float = INF, use_remainder: bool = True, boost: np.ndarray | None = None) -> tuple[list[int] | None, float, int]:
    """Shortest route with hops of at most ``a`` and length below ``bound``: positions or None, length, points expanded.

    Best first by length so far plus straight distance to go; neighbours come from a grid whose side is the
    longest hop. ``boost`` lengthens the hops that start at a point (a place to refuel); the source has none.
    Without it a second point at one place makes no route shorter, so the one with the least id stands for all.
    """
    if boost is None:
        places = first_at_each_place(near)
        if len(places) < len(near.ids):
            found, length, expanded = exact_autonomy(Near(near.ids[places], near.x[places], near.y[places]), sx, sy, dx, dy, a, bound, use_remainder)
            return None if found is None else places[found].tolist(), length, expanded
    most = a + (float(boost.max()) if boost is not None and len(boost) else 0.0)
    if distance(sx, sy, dx, dy) <= a:
        return [], float(distance(sx, sy, dx, dy)), 0
    cells: dict[tuple[int, int], list[int]] = {}
    cx, cy = np.floor(near.x / most).astype(int), np.floor(near.y / most).astype(int)
    for i, c in enumerate(zip(cx.tolist(), cy.tolist(), strict=True)):
        cells.setdefault(c, []).append(i)
    grid = {c: np.array(v) for c, v in cells.items()}
    rest = distance(near.x, near.y, dx, dy) if use_remainder else np.zeros(len(near.x))
    best = np.full(len(near.x), INF)
    parent = np.full(len(near.x), -1)
    closed = np.zeros(len(near.x), bool)
    goal, goal_from, expanded = bound, None, 0
    heap: list[tuple[float, int, int]] = [(0.0, -1, -1)]
    while heap:
        key, _, e = heapq.heappop(heap)
        if key >= goal:
            break
        if e >= 0:
            if closed[e]:
                continue
            closed[e] = True
        ex, ey, g = (sx, sy, 0.0) if e < 0 else (float(near.x[e]), float(near.y[e]), float(best[e]))
        expanded += 1
        last, own = float(distance(ex, ey, dx, dy)), a if e < 0 or boost is None else a + float(boost[e])
        if last <= own and g + last < goal:
            goal, goal_from = g + last, e
        gx, gy = int(np.floor(ex / most)), int(np.floor(ey / most))
        around = [grid[c] for i in (-1, 0, 1) for j in (-1, 0, 1) if (c := (gx + i, gy + j)) in grid]
        if not around:
            continue
        p = np.concatenate(around)
        p = p[~closed[p]]
        hop = distance(near.x[p], near.y[p], ex, ey)
        reached = g + hop
        use = (hop <= own) & (reached < best[p]) & (reached + rest[p] < goal)
        p, reached = p[use], reached[use]
        best[p], parent[p] = reached, e
        for i, r in zip(p.tolist(), reached.tolist(), strict=True):
            heapq.heappush(heap, (r + float(rest[i]), int(near.ids[i]), i))
    if goal_from is None:
        return None, bound, expanded
    path, at = [], goal_from
    while at >= 0:
        path.append(int(at))
        at = int(parent[at])
    return path[::-1], float(goal), expanded


def chord_nearest(near: Near, sx, sy, dx, dy, k: int, order: str = "projection") -> Answer:
    """The ``k`` points nearest to the chord, visited by rank or along the chord."""
    if len(near.ids) < k:
        return Answer("infeasible", need=INF)
    key = segment_distance(near.x, near.y, sx, sy, dx, dy)
    pick = np.lexsort((near.ids, key))[:k]
    reach = float(key[pick[-1]]) if k else 0.0
    out = Answer("found", need=reach, nn_calls=1, searches=[Search("distance", [(sx, sy, dx, dy)], reach)])
    if order == "projection":
        vx, vy = dx - sx, dy - sy
        t = (near.x[pick] - sx) * vx + (near.y[pick] - sy) * vy
        pick = pick[np.lexsort((near.ids[pick], t))]
    out.stops = pick.tolist()
    return out


def nearest_to_leg(near: Near, ax, ay, bx, by, kind: str, free: np.ndarray | None = None) -> tuple[float, float, int]:
    """The least key of a leg (``distance``, ``focal_sum`` or ``detour``), its detour and position; ties by detour and id."""
    sums = distance(near.x, near.y, ax, ay) + distance(near.x, near.y, bx, by)
    extra = sums - distance(ax, ay, bx, by)
    value = segment_distance(near.x, near.y, ax, ay, bx, by) if kind == "distance" else sums if kind == "focal_sum" else extra
    value = value if free is None else np.where(free, value, INF)
    ties = np.flatnonzero(value == value.min())
    i = int(ties[np.lexsort((near.ids[ties], extra[ties]))[0]])
    return float(value[i]), float(extra[i]), i


def least_hops(near: Near, fx, fy, g, before, a: float = INF, block: int = 1 << 22) -> tuple[np.ndarray, np.ndarray]:
    """For each point the least length of a route to it by one more hop, of at most ``a``, from the labels ``(fx, fy, g)`` of the points ``before``, and which label; ties by the least ``before``."""
    order = np.lexsort((g, before))
    fx, fy, g, before = fx[order], fy[order], g[order], before[order]
    best, of = np.full(len(near.ids), INF), np.full(len(near.ids), -1)
    step = max(1, block // max(1, len(near.ids)))
    for lo in range(0, len(g), step):
        part = slice(lo, lo + step)
        hop = distance(near.x[None, :], near.y[None, :], fx[part, None], fy[part, None])
        whole = np.where((hop <= a) & (near.ids[None, :] != before[part, None]), g[part, None] + hop, INF)
        pick = whole.argmin(0)
        value = whole[pick, np.arange(len(near.ids))]
        less = value < best
        best[less], of[less] = value[less], order[pick[less] + lo]
    return best, of


def insert_stops(near: Near, sx, sy, dx, dy, k: int, key: str, per_edge: bool = False) -> Answer:
    """Insert ``k`` stops one by one, each the point with the least key over all legs, into that leg.

    ``key``: ``diversion`` (distance to the leg), ``focal_sum`` (distances to its ends) or ``detour``
    (the same less the leg: cheapest insertion). Ties go by key, detour, place of the leg, id.
    ``per_edge`` counts one index walk per leg instead of one in all.
    """
    if len(near.ids) < k:
        return Answer("infeasible", need=INF)
    out = Answer("found")
    path = [(sx, sy), (dx, dy)]
    free = np.ones(len(near.ids), bool)
    for _ in range(k):
        best, walks = None, []
        for pos, ((ax, ay), (bx, by)) in enumerate(zip(path, path[1:], strict=False)):
            value, extra, i = nearest_to_leg(near, ax, ay, bx, by, "distance" if key == "diversion" else key, free)
            mine = (value, extra, pos, int(near.ids[i]), i)
            walks.append(Search("distance" if key == "diversion" else "focal_sum", [(ax, ay, bx, by)], mine[0]))
            best = mine if best is None or mine[:4] < best[:4] else best
        value, _, pos, _, i = best
        if per_edge:
            out.searches += walks
        else:
            # A detour search must reach as far as the largest focal sum that its detour allows.
            reach = value + max(float(distance(*p, *q)) for p, q in zip(path, path[1:], strict=False)) if key == "detour" else value
            out.searches.append(Search(walks[0].kind, [w.legs[0] for w in walks], reach))
        out.nn_calls += len(walks) if per_edge else 1
        off = max(float(segment_distance(*p, sx, sy, dx, dy)) for p in path)
        if key == "diversion":
            out.need = max(out.need, value + off)
        else:
            # Every point of an ellipse lies within its half minor axis of the segment between its foci.
            legs = [float(distance(*p, *q)) for p, q in zip(path, path[1:], strict=False)]
            sums = [value if key == "focal_sum" else value + leg for leg in legs]
            out.need = max(out.need, off + max(np.sqrt(max(0.0, t * t - leg * leg)) / 2 for t, leg in zip(sums, legs, strict=True)))
        free[i] = False
        path.insert(pos + 1, (float(near.x[i]), float(near.y[i])))
        out.stops.insert(pos, i)
    return out


def _hop_tables(near: Near, ex, ey, k: int, tx, ty, bound: float, block: int = 512) -> tuple[np.ndarray, np.ndarray]:
    """``cost[i, p]``: least length of a walk from (ex, ey) to p with i + 1 hops over other points, and the point before p.

    Walks that cannot end at (tx, ty) within ``bound`` are cut. The N x N step is done block by block.
    """
    n = len(near.ids)
    rest = distance(near.x, near.y, tx, ty)
    cost, before = np.full((k, n), INF), np.full((k, n), -1)
    cost[0] = distance(near.x, near.y, ex, ey)
    cost[0][cost[0] + rest > bound] = INF
    for i in range(1, k):
        live = np.flatnonzero(np.isfinite(cost[i - 1]))
        for lo in range(0, n, block):
            to = np.arange(lo, min(n, lo + block))
            if not len(live):
                continue
            step = distance(near.x[live, None], near.y[live, None], near.x[None, to], near.y[None, to]) + cost[i - 1][live, None]
            step[live[:, None] == to[None, :]] = INF
            pick = step.argmin(0)
            cost[i, to], before[i, to] = step[pick, np.arange(len(to))], live[pick]
        cut = cost[i] + rest > bound
        cost[i][cut] = INF
    return cost, before


def exact_stops(near: Near, sx, sy, dx, dy, k: int, bound: float = INF, repeats: str = "forbid", some: int = 256) -> tuple[list[int] | None, float]:
    """Shortest route with exactly ``k`` stops and length at most ``bound``: positions or None, length.

    The hop tables grow with the square of the points. So the ``some`` points of least focal sum are solved
    first; their route is a bound that leaves fewer points, until all that it leaves are solved.
    """
    sums = distance(near.x, near.y, sx, sy) + distance(near.x, near.y, dx, dy)
    while True:
        inside = np.flatnonzero(sums <= bound * (1 + 1e-12))
        few = len(inside) <= some
        part = inside if few else np.sort(inside[np.argsort(sums[inside], kind="stable")[:some]])
        found, length = _exact_stops(Near(near.ids[part], near.x[part], near.y[part]), sx, sy, dx, dy, k, bound, repeats)
        if few:
            return (None if found is None else [int(part[i]) for i in found]), length
        if found is None or length >= bound:
            some *= 4
        else:
            bound = length


def _exact_stops(near: Near, sx, sy, dx, dy, k: int, bound: float, repeats: str) -> tuple[list[int] | None, float]:
    """``exact_stops`` of all points at once.

    ``repeats="allow"`` is the plain recurrence over hops, in which a stop may return later (never at
    once). ``"forbid"`` takes its answer where that is simple; else a depth-first search over simple
    prefixes, cut by the backward tables' least lengths, finds the best.
    """
    if k == 0:
        return [], float(distance(sx, sy, dx, dy))
    if not len(near.ids):
        return None, bound
    slack = bound * (1 + 1e-12)
    cost, before = _hop_tables(near, sx, sy, k, dx, dy, slack)
    total = cost[k - 1] + distance(near.x, near.y, dx, dy)
    at = int(np.lexsort((near.ids, total))[0])
    if not total[at] <= slack:
        return None, bound
    path, best = [at], float(total[at])
    for i in range(k - 1, 0, -1):
        path.append(int(before[i, path[-1]]))
    path = path[::-1]
    if repeats == "allow" or len(set(path)) == k:
        return path, best
    back, _ = _hop_tables(near, dx, dy, k, sx, sy, slack)
    goal: list = [None, slack if np.isfinite(slack) else INF]

    def extend(prefix: list[int], x, y, g: float) -> None:
        left = k - len(prefix)
        if left == 0:
            whole = g + float(distance(x, y, dx, dy))
            if whole < goal[1] or goal[0] is None and whole <= goal[1]:
                goal[0], goal[1] = list(prefix), whole
            return
        hop = distance(near.x, near.y, x, y)
        least = g + hop + back[left - 1]
        for p in np.lexsort((near.ids, least)):
            if least[p] > goal[1] or goal[0] is not None and least[p] >= goal[1] or not np.isfinite(least[p]):
                break
            if p not in prefix:
                extend([*prefix, int(p)], float(near.x[p]), float(near.y[p]), g + float(hop[p]))

    extend([], sx, sy, 0.0)
    return (goal[0], float(goal[1])) if goal[0] is not None else (None, bound)


def exhaustive_autonomy(near: Near, sx, sy, dx, dy, a: float) -> tuple[list[int] | None, float]:
    """Ground truth for a dozen points: every simple route whose hops are at most ``a``."""
    best: list = [None, INF]

    def extend(path, x, y, g):
        last = float(distance(x, y, dx, dy))
        if last <= a and g + last < best[1]:
            best[0], best[1] = list(path), g + last
        for p in range(len(near.ids)):
            hop = float(distance(near.x[p], near.y[p], x, y))
            if p not in path and hop <= a and g + hop < best[1]:
                extend([*path, p], float(near.x[p]), float(near.y[p]), g + hop)

    extend([], sx, sy, 0.0)
    return best[0], best[1]


def exhaustive_stops(near: Near, sx, sy, dx, dy, k: int) -> tuple[list[int] | None, float]:
    best, length = None, INF
    for order in permutations(range(len(near.ids)), k):
        whole = length_of([(sx, sy), *((near.x[i], near.y[i]) for i in order), (dx, dy)])
        if whole < length:
            best, length = list(order), whole
    return best, length
