"""Best-first search of several trips at once over a packed graph, in waves of whole arrays.

Every wave opens, for each trip, the labels whose cost and estimate lie within one step's width of the trip's least, and follows their
arcs together; a label whose cost falls later is opened again. A trip is over when no open label can be part of a way below the cost at
its target. With consistent estimates costs and settled nodes are those of a search that opens one node at a time; landmarks are not
consistent at nodes that do not reach one, from which the target is not reached either: costs are the same, such nodes may be counted.
"""

from __future__ import annotations

import time

#: Labels held at once by a task: trips of a group times nodes.
LABELS = 8 << 20
#: Nodes looked at around a goal before a search is begun.
POCKET = 256
NONE = 1 << 62


class Waves:
    """The arrays of one group of trips: least known cost and last arc of (trip, node), at trip * nodes + node.

    criterion: distance, time, or one of the graph's extra columns; labels: those held at once."""

    def __init__(self, graph, criterion: str, trips: int = 256, labels: int | None = None):
        import numpy as np

        self.graph, self.n = graph, len(graph.ids)
        self.weight = graph.len if criterion == "distance" else graph.time if criterion == "time" else graph.extra[criterion]
        self.size = int(max(1, min(256, trips, (LABELS if labels is None else labels) // max(1, self.n))))
        self.g = np.full(self.size * self.n, NONE, np.int64)
        self.arc = np.full(self.size * self.n, -1, np.int32)
        paid = self.weight[self.weight > 0]
        self.width = 2 * int(np.mean(paid)) if len(paid) else 1

    def run(self, s, t=None, h=None, ranks=(), trip=None, cost=None, limit=None) -> None:
        """Labels from nodes s (indexes), up to targets t if given. h(node, trip): estimates, None for none. ranks: searches of costs that
        come first, run from the same s; only arcs on cheapest ways by all of them are followed. trip, cost: several starts of a trip, each
        with its trip's number and own cost; their arcs are -1 unless a cheaper way comes. limit: by trip, labels whose cost and estimate
        reach it are not followed."""
        import numpy as np

        graph, n, g, last, weight = self.graph, self.n, self.g, self.arc, self.weight
        trip = np.arange(len(s)) if trip is None else trip
        key = trip * n + s
        goal = None if t is None else trip * n + t
        cost = np.zeros(len(s), np.int64) if cost is None else cost
        g[key], last[key] = cost, -1
        f = cost if h is None else cost + h(s, trip)
        if limit is not None:
            key, trip, cost, f = (v[f < limit[trip]] for v in (key, trip, cost, f))
        while len(key):
            least = np.full(self.size, NONE, np.int64)
            np.minimum.at(least, trip, f)
            now = f <= (least + self.width)[trip]
            later = np.flatnonzero(~now)
            now = np.flatnonzero(now)
            come, own_trip, paid = key[now], trip[now], cost[now]
            base = own_trip * n
            v = come - base
            first = graph.start[v]
            many = graph.start[v + 1] - first
            end = np.cumsum(many)
            owner = np.repeat(np.arange(len(now)), many)
            arcs = np.arange(len(owner)) + (first - end + many)[owner]
            new, to = paid[owner] + weight[arcs], base[owner] + graph.dst[arcs]
            better = new < g[to]
            if graph.gone is not None:
                better &= ~graph.gone[arcs]
            for rank in ranks:
                better &= rank.g[come[owner]] + rank.weight[arcs] == rank.g[to]
            better = np.flatnonzero(better)
            to, new = to[better], new[better]
            np.minimum.at(g, to, new)
            won = np.flatnonzero(new == g[to])
            better, to, new = better[won], to[won], new[won]
            arcs = arcs[better]
            last[to] = arcs
            won = np.flatnonzero(last[to] == arcs)  # one of those with equal costs
            at, new, to = own_trip[owner[better[won]]], new[won], to[won]
            f_new = new if h is None else new + h(to - at * n, at)
            key, trip, cost, f = (np.concatenate((old[later], add)) for old, add in ((key, to), (trip, at), (cost, new), (f, f_new)))
            live = cost == g[key]
            if goal is not None:
                live &= f <= g[goal][trip]
            if limit is not None:
                live &= f < limit[trip]
            live = np.flatnonzero(live)
            key, trip, cost, f = key[live], trip[live], cost[live], f[live]

    def row(self, i: int):
        """Costs of trip i by node, NONE where there is no label; a view."""
        return self.g[i * self.n : (i + 1) * self.n]

    def path(self, i: int, s: int, t: int) -> list[int]:
        import numpy as np

        last, start, out = self.arc[i * self.n : (i + 1) * self.n], self.graph.start, [t]
        while out[-1] != s:
            out.append(int(np.searchsorted(start, last[out[-1]], "right")) - 1)
        return self.graph.ids[out[::-1]].tolist()

    def clear(self, trips: int) -> None:
        self.g[: trips * self.n] = NONE


def estimates(graph, t, criterion: str, heuristic: str, speeds: tuple[int, int], weight: tuple[int, int]):
    """A function of node indexes and trip numbers, in the integers of local_search.estimator; None where the estimate is 0."""
    import numpy as np

    num, den = weight
    if heuristic == "zero" or num == 0:
        return None
    if heuristic == "landmark":
        there, back = graph.landmarks[criterion]

        def far(v, trip):
            best = np.zeros(len(v), np.int64)
            for sign, side in ((1, there), (-1, back)):
                for d in side:
                    a, b = d[t[trip]].astype(np.int64), d[v].astype(np.int64)
                    np.maximum(best, np.where((a >= 0) & (b >= 0), sign * (a - b), 0), out=best)
            return best * num // den

        return far
    tx, ty, x, y = graph.x[t], graph.y[t], graph.x, graph.y

    def straight(v, trip):
        dx, dy = tx[trip] - x[v], ty[trip] - y[v]
        out = np.floor(10 * np.sqrt((dx * dx + dy * dy).astype(np.float64))).astype(np.int64)
        if criterion != "distance":
            out = 36 * out // (10 * speeds[0])
        return out if num == den else out * num // den

    return straight


def pocket(graph, s: int, t: int) -> int | None:
    """Nodes from which t is reached, if they are few and s is not among them: then there is no way. None: not known."""
    back = graph.__dict__.get("_back")
    if back is None:
        back = graph._back = graph.reversed()
    seen, queue = {t}, [t]
    while queue:
        v = queue.pop()
        a, b = back.start[v], back.start[v + 1]
        arcs = back.dst[a:b].tolist() if back.gone is None else back.dst[a:b][~back.gone[a:b]].tolist()
        for u in arcs:
            if u == s:
                return None
            if u not in seen:
                seen.add(u)
                queue.append(u)
        if len(seen) > POCKET:
            return None
    return len(seen) if s != t else None


def groups(graph, criterion: str, s, t):
    """The group's arrays, and the numbers of its trips, shortest first, so that those of a group end together."""
    import numpy as np

    work = Waves(graph, criterion, len(s))
    order = np.argsort((graph.x[s] - graph.x[t]) ** 2 + (graph.y[s] - graph.y[t]) ** 2, kind="stable")
    for a in range(0, len(order), work.size):
        yield work, order[a : a + work.size]


def routes(graph, s, t, criterion: str, heuristic: str, speeds: tuple[int, int], weight: tuple[int, int] = (1, 1)):
    """Trip number, cost (None: no way), settled nodes, path of node ids, seconds, for trips between node indexes."""
    import numpy as np

    s, t = np.asarray(s, np.int64), np.asarray(t, np.int64)
    begun, open_ = time.perf_counter(), []
    for i, (a, b) in enumerate(zip(s.tolist(), t.tolist())):
        few = pocket(graph, a, b)
        if few is None:
            open_.append(i)
        else:
            yield i, None, few, [], time.perf_counter() - begun
            begun = time.perf_counter()
    open_ = np.array(open_, np.int64)
    for work, own in groups(graph, criterion, s[open_], t[open_]):
        own, begun = open_[own], time.perf_counter()
        h = estimates(graph, t[own], criterion, heuristic, speeds, weight)
        work.run(s[own], t[own], h)
        seconds = (time.perf_counter() - begun) / len(own)
        for j, i in enumerate(own.tolist()):
            g = work.row(j)
            v = np.flatnonzero(g < NONE)
            cost, labels = int(g[t[i]]), g[v]
            if cost == NONE:
                yield i, None, len(v), [], seconds
                continue
            f = labels if h is None else labels + h(v, np.full(len(v), j))
            # those that a search of one node at a time takes before the target
            before = (f < cost) | ((f == cost) & ((labels < cost) | ((labels == cost) & (v < t[i]))))
            yield i, cost, int(np.count_nonzero(before)), work.path(j, int(s[i]), int(t[i])), seconds
        work.clear(len(own))


def costs(graph, s, criterion: str):
    """Source number and the cheapest costs from it by node index, -1 where there is no way."""
    import numpy as np

    for work, own in groups(graph, criterion, s, s):
        work.run(s[own])
        for j, i in enumerate(own.tolist()):
            g = work.row(j)
            yield i, np.where(g < NONE, g, -1)
        work.clear(len(own))


def counted(graph, s, t, criterion: str, heuristics: tuple[str, ...], speeds: tuple[int, int]):
    """Trip number and, for each estimate, the nodes whose cost and estimate stay below the trip's cost; trips without a way are left out."""
    import numpy as np

    s, t = np.asarray(s, np.int64), np.asarray(t, np.int64)
    for work, own in groups(graph, criterion, s, t):
        work.run(s[own], t[own])
        for j, i in enumerate(own.tolist()):
            g = work.row(j)
            cost = int(g[t[i]])
            v = np.flatnonzero(g < cost)
            if cost < NONE:
                found = [estimates(graph, t[i : i + 1], criterion, h, speeds, (1, 1)) for h in heuristics]
                yield i, [int(np.count_nonzero((g[v] if h is None else g[v] + h(v, np.zeros(len(v), np.int64))) < cost)) for h in found]
        work.clear(len(own))


def ranked(graph, s, t, criteria: tuple[str, ...]):
    """Trip number and the costs of its best way, least by the first criterion, among those by the second, and so on; None: no way.

    A way is cheapest by a criterion just if every arc of it raises the cheapest cost from the start by its own, so each criterion after
    the first is searched on the arcs that do so by all criteria before it."""
    import numpy as np

    s, t = np.asarray(s, np.int64), np.asarray(t, np.int64)
    works = [Waves(graph, c, len(s), LABELS // len(criteria)) for c in criteria]
    order = np.argsort((graph.x[s] - graph.x[t]) ** 2 + (graph.y[s] - graph.y[t]) ** 2, kind="stable")
    for a in range(0, len(order), works[0].size):
        own = order[a : a + works[0].size]
        for k, work in enumerate(works):
            work.run(s[own], t[own], ranks=works[:k])
        for j, i in enumerate(own.tolist()):
            found = [int(work.row(j)[t[i]]) for work in works]
            yield i, None if found[0] == NONE else tuple(found)
        [work.clear(len(own)) for work in works]
