"""Numeric kernels on one sensor's arrays, used inside Arrow operators.

``TileIndex`` is the two-level table of a sensor (or of a chunk of one): bounds of every slot of
the long probe against every tile of the history, and, by prefix sums along slot chains, bounds of
every probe length against every segment. Sliding the probe by a step recomputes only what the new
point can change.

Positions: slot b of a probe of length D covers probe positions [D-b-w, D-b), so it ends at
D-1-b. Aligned with tile r, the probe's last point falls on history position (r+1)w-1+b, hence a
segment of length d starts at t = (r+1)w + b - d; conversely b = (t+d) mod w, r = (t+d) div w - 1.
"""

from __future__ import annotations

from collections import Counter

import numpy as np

INF = np.inf


def running_envelope(x: np.ndarray, rho: int) -> tuple[np.ndarray, np.ndarray]:
    """Minimum and maximum over rho positions to each side, clipped at the ends."""
    if rho == 0 or len(x) == 0:
        return x.copy(), x.copy()
    pad = np.full(rho, INF)
    view = np.lib.stride_tricks.sliding_window_view
    return view(np.concatenate((pad, x, pad)), 2 * rho + 1).min(1), view(np.concatenate((-pad, x, -pad)), 2 * rho + 1).max(1)


def excess(x: np.ndarray, lo: np.ndarray, hi: np.ndarray) -> np.ndarray:
    e = np.maximum(np.maximum(x - hi, lo - x), 0.0)
    return e * e


def slack(tau):
    """A threshold widened by what sums of doubles may be off; it only ever keeps more."""
    return tau * (1 + 1e-9) + 1e-9


def banded_block(q: np.ndarray, segments: np.ndarray, rho: int, tau: float | np.ndarray = INF, count: Counter | None = None) -> np.ndarray:
    """Banded distances of ``q`` (one probe, or one a row) to each row of ``segments``; inf for rows that provably exceed ``tau``.

    The recurrence goes by diagonals i + j = s, whose cells do not depend on each other: all
    candidates' cells of a diagonal are one array, and only the last three diagonals are kept. A
    path crosses at least one of two neighbouring diagonals, so candidates whose both exceed tau leave.
    """
    n, d = segments.shape
    rho = min(rho, d)
    out = np.full(n, INF)
    if not n:
        return out
    live = np.arange(n)
    tau = slack(np.broadcast_to(np.asarray(tau, float), n))
    c = np.ascontiguousarray(segments.T)
    own = np.ndim(q) == 2
    q = np.ascontiguousarray(np.asarray(q).T) if own else np.asarray(q)[:, None]
    # cell (i, s - i) of a diagonal is row i + 1; rows beside the band are infinite
    one, two, new = (np.full((d + 2, n), INF) for _ in range(3))
    gap = np.empty((rho + 2, n))
    for s in range(2 * d - 1):
        a, b = max((s - rho + 1) // 2, s - d + 1, 0), min((s + rho) // 2, d - 1, s)
        if b < a:  # no cell of this diagonal is in a band of width 0
            one, two, new = new, one, two
            one[:] = INF
            continue
        g, cell = gap[: b - a + 1], new[a + 1 : b + 2]
        if count is not None:
            count["cells"] += g.size
        np.subtract(c[s - b : s - a + 1][::-1], q[a : b + 1], out=g)
        np.multiply(g, g, out=g)
        if s:
            np.minimum(one[a : b + 1], one[a + 1 : b + 2], out=cell)
            np.minimum(cell, two[a : b + 1], out=cell)
            cell += g
        else:
            cell[:] = g
        new[a] = INF
        new[b + 2 : b + 3] = INF
        one, two, new = new, one, two
        if s % 8 == 7 and s + 1 < 2 * d - 1:
            keep = np.minimum(one[a + 1 : b + 2].min(0), two[a : b + 3].min(0)) <= tau
            m = int(np.count_nonzero(keep))
            if not m:
                return out
            if m < 0.75 * len(keep):
                live, tau, c = live[keep], tau[keep], c[:, keep]
                one, two, new = one[:, keep], two[:, keep], new[:, keep]
                gap = np.empty((rho + 2, m))
                if own:
                    q = q[:, keep]
    out[live] = one[d]
    return out


def segments_of(c: np.ndarray, d: int) -> np.ndarray:
    return np.lib.stride_tricks.sliding_window_view(c, d) if len(c) >= d else np.zeros((0, d))


#: Numbers that a step of building slots holds at once.
CELLS = 1 << 20


class TileIndex:
    """Two-level lower bounds of a long probe that ends at ``t0`` against a history.

    ``c`` starts at position ``first`` (a multiple of omega). Slots are rows of two matrices, kept
    in a ring by their absolute end e = t0 - b, so that a step forward overwrites the oldest one.
    All arrays have room to grow: a step costs what the new point changes, not the history's length.
    """

    def __init__(self, c: np.ndarray, rho: int, omega: int, first: int = 0, known: int | None = None) -> None:
        self.rho, self.omega, self.first = rho, omega, first
        self.known = len(c) if known is None else known
        self.c = np.array(c, float)
        self.count: Counter = Counter()
        self.lo, self.hi = np.zeros(len(self.c)), np.zeros(len(self.c))
        self.lo[: self.known], self.hi[: self.known] = running_envelope(self.c[: self.known], rho)
        self.count["envelope"] += self.known * (2 * rho + 1)
        self.side = [np.zeros((0, 0)), np.zeros((0, 0))]
        self.slots = 0

    @property
    def tiles(self) -> int:
        return self.known // self.omega

    def _tiles(self, x: np.ndarray, a: int, b: int) -> np.ndarray:
        return x[a * self.omega : b * self.omega].reshape(b - a, self.omega)

    def _at(self, b: np.ndarray) -> np.ndarray:
        """Ring rows of slots."""
        return (self.t0 - b) % self.slots

    def _fill(self, which: int, b: np.ndarray, a: int, z: int) -> None:
        """Bounds of slots ``b`` against tiles [a, z), from the probe's envelope (0) or the data's (1)."""
        if not len(b) or z <= a:
            return
        at, w = self._at(b), self.omega
        windows = lambda x: np.lib.stride_tricks.sliding_window_view(x, w)[len(self.probe) - b - w][:, None]
        own = (windows(self.lo_q), windows(self.hi_q)) if which == 0 else (windows(self.probe),)
        step = max(1, CELLS // (len(b) * w))
        for i in range(a, z, step):
            j = min(z, i + step)
            if which == 0:
                e = excess(self._tiles(self.c, i, j)[None], *own)
            else:
                e = excess(own[0], self._tiles(self.lo, i, j)[None], self._tiles(self.hi, i, j)[None])
            self.side[which][at, i:j] = e.sum(2)
        self.count["lb_q" if which == 0 else "lb_c"] += len(b) * (z - a) * w

    def build(self, probe: np.ndarray, t0: int) -> None:
        self.probe, self.t0 = np.array(probe, float), t0
        self.lo_q, self.hi_q = running_envelope(self.probe, self.rho)
        self.slots = max(0, len(probe) - self.omega + 1)
        room = max(self.tiles, len(self.c) // self.omega)
        self.side = [np.zeros((self.slots, room)), np.zeros((self.slots, room))]
        for which in (0, 1):
            self._fill(which, np.arange(self.slots), 0, self.tiles)

    def _grow(self, value: float) -> None:
        """The point joins the history: the last rho positions get a wider envelope."""
        n = self.known
        if n >= len(self.c):
            room = max(64, len(self.c))
            self.c, self.lo, self.hi = (np.concatenate((x, np.zeros(room))) for x in (self.c, self.lo, self.hi))
        self.c[n] = value
        near = slice(max(0, n - self.rho), n)
        np.minimum(self.lo[near], value, out=self.lo[near])
        np.maximum(self.hi[near], value, out=self.hi[near])
        own = self.c[max(0, n - self.rho) : n + 1]
        self.lo[n], self.hi[n] = own.min(), own.max()
        self.count["envelope"] += 2 * len(own)
        self.known += 1
        if self.slots and self.tiles > self.side[0].shape[1]:
            wider = ((0, 0), (0, max(8, self.side[0].shape[1])))
            self.side = [np.pad(x, wider) for x in self.side]

    def slide(self, value: float, grown: bool = True) -> None:
        """One step: the newest slot replaces the oldest, the rho slots whose envelope the new point
        changes are refreshed; with ``grown`` the point also joins the history, whose last tiles'
        data-side bounds change and whose last tile may complete."""
        before = self.tiles
        self.probe = np.concatenate((self.probe[1:], (value,)))
        self.t0 += 1
        if grown:
            self._grow(value)
        # the oldest point left the probe: a kept, wider envelope there stays a bound
        self.lo_q, self.hi_q = running_envelope(self.probe, self.rho)
        self.count["envelope"] += len(self.probe) * (2 * self.rho + 1)
        if not self.slots:
            return
        old, every = self.tiles, np.arange(self.slots)
        changed = min(before, max(0, (self.known - 1 - self.rho) // self.omega)) if grown else old
        self._fill(0, every[: self.rho + 1], 0, old)
        self._fill(1, every[:1], 0, changed)
        self._fill(1, every, changed, old)
        self._fill(0, every[self.rho + 1 :], before, old)

    def bounds(self, lengths: tuple[int, ...]) -> dict[int, tuple[np.ndarray, np.ndarray]]:
        """(lb_q, lb_c) of every segment start of the known history, by length, in one pass over chains.

        Slots b0, b0 + w, ... on tiles r, r - 1, ... are summed for all b0 and r at once. A segment
        that ends with slot b0 on tile r has t + d = (r + 1) w + b0, so sums read tile by tile are in
        order of t.
        """
        w, n = self.omega, self.tiles
        out = {d: (np.zeros(max(0, self.known - d + 1)), np.zeros(max(0, self.known - d + 1))) for d in lengths}
        if not self.slots or not n:
            return out
        links = {d: np.maximum((d - np.arange(w)) // w, 0) for d in lengths}
        sums = [np.zeros((w, n)), np.zeros((w, n))]
        kept = {d: [np.zeros((w, n)), np.zeros((w, n))] for d in lengths}
        for j in range(min(max(int(x.max()) for x in links.values()), n)):
            b = np.arange(j * w, min((j + 1) * w, self.slots))
            for side in (0, 1):
                sums[side][: len(b), j:] += self.side[side][self._at(b), : n - j]
                for d in lengths:
                    own = links[d] > j
                    kept[d][side][own] = sums[side][own]
            self.count["chain"] += 2 * len(b) * (n - j)
        for d in lengths:
            for side in (0, 1):
                size = len(out[d][side])
                a, flat = max(0, w - d), kept[d][side].T.ravel()
                z = min(size, len(flat) + w - d)
                if z > a:
                    out[d][side][a:z] = flat[a + d - w : z + d - w]
        return out


def chosen(lb: tuple[np.ndarray, np.ndarray], bound: str) -> np.ndarray:
    return {"q": lb[0], "c": lb[1]}.get(bound) if bound != "max" else np.maximum(*lb)


def direct_bounds(c: np.ndarray, probe: np.ndarray, d: int, rho: int, count: Counter | None = None) -> tuple[np.ndarray, np.ndarray]:
    """Both bounds of every segment of length d against the probe's suffix, without tiles."""
    segs = segments_of(c, d)
    lo, hi = running_envelope(probe, rho)
    clo, chi = running_envelope(c, rho)
    if count is not None:
        count["direct"] += 2 * segs.size
    q = probe[len(probe) - d :]
    lo, hi = lo[len(probe) - d :], hi[len(probe) - d :]
    return excess(segs, lo, hi).sum(1), excess(q, segments_of(clo, d), segments_of(chi, d)).sum(1)


def smallest(dist: np.ndarray, t: np.ndarray, k: int) -> np.ndarray:
    """Indices of the k smallest by (distance, position)."""
    order = np.lexsort((t, dist))[:k]
    return order[np.isfinite(dist[order])]


#: Rows of one call of the warping kernel.
ROWS = 1024


def banded_many(probes: list[np.ndarray], series: list[np.ndarray], starts: list[np.ndarray], rho: int, tau: list[float] | None = None, count: Counter | None = None) -> list[np.ndarray]:
    """Banded distances of each probe to its series' segments at ``starts``, many probes a call.

    The kernel's cost for a step of the recurrence is shared by all rows of a block, so that short
    lists of candidates of many sensors cost no more than a long one of a single sensor.
    """
    out = [np.full(len(x), INF) for x in starts]
    by_length: dict[int, list[int]] = {}
    for i, q in enumerate(probes):
        if len(starts[i]):
            by_length.setdefault(len(q), []).append(i)
    for d, jobs in by_length.items():
        block: list[tuple[int, int, int]] = []
        rows = 0

        def flush(d=d):
            segs = np.concatenate([segments_of(series[i], d)[starts[i][a:b]] for i, a, b in block])
            n = [b - a for _, a, b in block]
            q = np.repeat(np.stack([probes[i] for i, *_ in block]), n, axis=0)
            most = INF if tau is None else np.repeat([tau[i] for i, *_ in block], n)
            dist, at = banded_block(q, segs, min(rho, d), most, count), 0
            for (i, a, b), size in zip(block, n, strict=True):
                out[i][a:b] = dist[at : at + size]
                at += size

        for i in jobs:
            a = 0
            while a < len(starts[i]):
                b = min(len(starts[i]), a + ROWS - rows)
                block.append((i, a, b))
                rows += b - a
                a = b
                if rows >= ROWS:
                    flush()
                    block, rows = [], 0
        if block:
            flush()
    return out


def reached_by(lb: np.ndarray, k: int, mode: str, carried: np.ndarray | None) -> np.ndarray | None:
    """The candidates whose distances give the threshold: old neighbours, or those with the k smallest bounds."""
    if carried is not None and mode.startswith("carry") and len(carried) >= k:
        return carried
    if len(lb) < k or not len(lb):
        return None
    if k < len(lb):
        part = np.argpartition(lb, k - 1)[:k]
        return part[np.lexsort((part, lb[part]))]
    return np.lexsort((np.arange(len(lb)), lb))[:k]


def reach(dist: np.ndarray, mode: str) -> float:
    """The threshold from the measured distances: their largest, or in literal modes the last one."""
    if not len(dist):
        return INF
    return float(dist[-1] if mode.endswith("literal") else dist.max())


def threshold(lb: np.ndarray, dtw_of, k: int, mode: str, carried: np.ndarray | None) -> float:
    """A value that at least k candidates reach: safe modes never lose a neighbour."""
    found = reached_by(lb, k, mode, carried)
    return INF if found is None else reach(dtw_of(found), mode)


def knn_many(jobs: list[dict], rho: int, mode: str = "bound", count: Counter | None = None) -> list[tuple[np.ndarray, np.ndarray, dict]]:
    """(starts, distances, measures) of the k nearest segments that start in [lowest, last], for each job.

    A job has c, q (the probe's suffix), k, last, and may have lowest, lb and carried. With bounds
    ``lb``: threshold, filter, verify, select; without: every segment is measured. Each phase
    measures all jobs together. A safe threshold is the largest distance of k real candidates; the
    literal forms take the last one's alone.
    """
    ready = []
    for j in jobs:
        d = len(j["q"])
        n = max(0, len(j["c"]) - d + 1)
        starts = np.arange(max(0, j.get("lowest", 0)), min(j["last"], n - 1) + 1)
        own = None if j.get("lb") is None else j["lb"][starts]
        pick = np.zeros(0, np.int64)
        if own is not None and len(starts):
            old = j.get("carried")
            if old is not None:
                old = old[(old >= starts[0]) & (old <= starts[-1])] - starts[0]
            found = reached_by(own, j["k"], mode, old)
            pick = np.zeros(0, np.int64) if found is None else starts[found]
        ready.append((starts, own, pick))
    probes, series = [j["q"] for j in jobs], [j["c"] for j in jobs]
    first = banded_many(probes, series, [r[2] for r in ready], rho, None, count)
    kept, taus, infos = [], [], []
    for (starts, own, _), dist in zip(ready, first, strict=True):
        tau = reach(dist, mode)
        keep = starts if own is None else starts[own <= slack(tau)]
        kept.append(keep)
        taus.append(tau)
        infos.append({"candidates": len(starts), "survivors": len(keep), "tau": tau})
    # the survivors with the smallest bounds first: the k-th distance so far is a tighter threshold for the rest
    near, far = [], []
    for j, (starts, own, _), keep in zip(jobs, ready, kept, strict=True):
        few = 2 * j["k"]
        if own is None or mode.endswith("literal") or len(keep) <= 2 * few:
            near.append(keep)
            far.append(keep[:0])
            continue
        order = np.argpartition(own[keep - starts[0]], few - 1)
        near.append(keep[order[:few]])
        far.append(keep[order[few:]])
    dists = banded_many(probes, series, near, rho, taus, count)
    for n, (j, (starts, own, pick)) in enumerate(zip(jobs, ready, strict=True)):
        if not len(far[n]):
            continue
        of = dict(zip(pick.tolist(), first[n].tolist(), strict=True)) | {t: x for t, x in zip(near[n].tolist(), dists[n].tolist(), strict=True) if np.isfinite(x)}
        taus[n] = min(taus[n], float(np.partition(np.array(list(of.values())), j["k"] - 1)[j["k"] - 1]))
        far[n] = far[n][own[far[n] - starts[0]] <= slack(taus[n])]
    last = banded_many(probes, series, far, rho, taus, count)
    out = []
    for j, a, b, x, y, info in zip(jobs, near, far, dists, last, infos, strict=True):
        keep, dist = np.concatenate((a, b)), np.concatenate((x, y))
        best = smallest(dist, keep, j["k"])
        out.append((keep[best], dist[best], info))
    return out


def knn(c: np.ndarray, probe: np.ndarray, d: int, k: int, last: int, rho: int, lb: np.ndarray | None = None, mode: str = "bound", carried: np.ndarray | None = None, lowest: int = 0, count: Counter | None = None) -> tuple[np.ndarray, np.ndarray, dict]:
    """``knn_many`` of one job."""
    return knn_many([{"c": c, "q": probe[len(probe) - d :], "k": k, "last": last, "lowest": lowest, "lb": lb, "carried": carried}], rho, mode, count)[0]


def cascade(c: np.ndarray, probe: np.ndarray, d: int, k: int, last: int, rho: int, lowest: int = 0, count: Counter | None = None) -> tuple[np.ndarray, np.ndarray]:
    """One candidate at a time: ends bound, both envelope bounds, then a distance that gives up
    above the k-th best so far."""
    import heapq

    q = probe[len(probe) - d :]
    segs = segments_of(c, d)
    lo, hi = running_envelope(probe, rho)
    lo, hi = lo[-d:], hi[-d:]
    clo, chi = running_envelope(c, rho)
    heap: list[tuple[float, int]] = []
    for t in range(max(0, lowest), min(last, len(segs) - 1) + 1):
        worst = -heap[0][0] if len(heap) == k else INF
        s = segs[t]
        cheap = (s[0] - q[0]) ** 2 + ((s[-1] - q[-1]) ** 2 if d > 1 else 0.0)
        wide = slack(worst)
        if cheap > wide or excess(s, lo, hi).sum() > wide or excess(q, clo[t : t + d], chi[t : t + d]).sum() > wide:
            continue
        dist = banded_block(q, s[None], rho, worst, count)[0]
        if dist < worst and np.isfinite(dist):
            if len(heap) == k:
                heapq.heapreplace(heap, (-dist, -t))
            else:
                heapq.heappush(heap, (-dist, -t))
    found = sorted((-a, -b) for a, b in heap)
    return np.array([t for _, t in found], np.int64), np.array([x for x, _ in found])
