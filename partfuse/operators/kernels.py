"""Dense kernels on a bounded number of weighted atoms.  All comparisons that decide something are made on integers, or on
correctly rounded quotients of integers below 2^53, which are equal exactly when the fractions are."""

from __future__ import annotations

from fractions import Fraction

import numpy as np


def numerators(codes: np.ndarray, weights: list[int], as_value: bool = False) -> np.ndarray:
    """Twice the weighted number of inputs that separate each pair; codes of -1 are missing and count half."""
    a, m = codes.shape
    out = np.zeros((a, a), dtype=np.int64)
    for i in range(m):
        c = codes[:, i]
        d = np.where(c[:, None] == c[None, :], 0, 2)
        if not as_value:
            gone = c < 0
            d[gone, :] = 1
            d[:, gone] = 1
        out += weights[i] * d
    return out


def own_numerators(codes: np.ndarray, weights: list[int], as_value: bool = False) -> np.ndarray:
    """Distance numerators between two copies of the same tuple."""
    return np.zeros(len(codes), np.int64) if as_value else (codes < 0).astype(np.int64) @ np.array(weights, dtype=np.int64)


def cost(num: np.ndarray, own: np.ndarray, cnt: np.ndarray, den: int, cluster: np.ndarray, split: np.ndarray | None = None) -> int:
    """den * E_D of a partition of atoms: numerators of kept pairs plus complements of cut ones."""
    same = cluster[:, None] == cluster[None, :]
    if split is not None:
        same &= ~(split[:, None] | split[None, :]) | np.eye(len(cnt), dtype=bool)
    pay = np.where(same, num, den - num).astype(object) if cnt.max(initial=0) > 1 << 20 else np.where(same, num, den - num)
    w = cnt.astype(object) if pay.dtype == object else cnt
    cross = (w @ pay @ w - (w * w * np.diag(pay)).sum()) // 2
    inside = [int(c) * (int(c) - 1) // 2 * int((den - o) if split is not None and s else o) for c, o, s in zip(cnt, own, split if split is not None else [False] * len(cnt), strict=True)]
    return int(cross) + sum(inside)


def ball_carving(num: np.ndarray, cnt: np.ndarray, den: int, alpha: float, order: str = "incident", keep_atoms: bool = False, seed: int = 0, own: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """own: distance numerators of two copies of an atom (0 where its labels are all known)."""
    own = np.zeros(len(cnt), np.int64) if own is None else own
    share = Fraction(str(alpha)).limit_denominator(10**6)
    a = len(cnt)
    if order == "incident":
        apart = num - np.diag(np.diag(num))
        visit = np.lexsort((np.arange(a), apart @ cnt + own * (cnt - 1)))
    elif order == "id":
        visit = np.arange(a)
    else:
        visit = np.random.default_rng(seed).permutation(a)
    free, cluster, split = np.ones(a, bool), np.full(a, -1), np.zeros(a, bool)
    for u in visit:
        if not free[u]:
            continue
        ball = free & (2 * num[u] <= den)
        ball[u] = True
        others = ball.copy()
        others[u] = False
        weight = int(cnt[ball].sum()) - 1
        if (int((num[u][others] * cnt[others]).sum()) + int(own[u]) * (int(cnt[u]) - 1)) * share.denominator <= share.numerator * den * weight or not weight:
            cluster[ball] = u
            free[ball] = False
        else:
            cluster[u], free[u] = u, False
            split[u] = not keep_atoms and cnt[u] > 1
    return cluster, split


def average_merge(num: np.ndarray, cnt: np.ndarray, den: int, stop: Fraction = Fraction(1, 2), k: int | None = None, log: list | None = None) -> np.ndarray:
    """Merges the pair of least mean distance while it is below stop (or until k clusters); ties go to the least ids."""
    a = len(cnt)
    total = (num * cnt[:, None] * cnt[None, :]).astype(np.float64)
    size, alive, owner = cnt.astype(np.float64).copy(), np.ones(a, bool), np.arange(a)
    mean = total / (size[:, None] * size[None, :])
    mean[np.tril_indices(a)] = np.inf
    best, left = (mean.argmin(axis=1), mean.min(axis=1)) if a else (np.zeros(0, int), np.zeros(0))
    clusters = a
    while clusters > max(1, k or 1):
        i = int(left.argmin())
        if not np.isfinite(left[i]):
            break
        j = int(best[i])
        if not int(total[i, j]) * stop.denominator < stop.numerator * den * int(size[i]) * int(size[j]) and k is None:
            break
        if k is not None and stop != Fraction(1, 2) and not left[i] < float(stop) * den:
            break
        if log is not None:
            log.append((i, j, left[i] / den))
        total[i, :] += total[j, :]
        total[:, i] = total[i, :]
        size[i] += size[j]
        alive[j], clusters = False, clusters - 1
        owner[owner == j] = i
        left[j] = np.inf
        mean[j, :] = mean[:, j] = np.inf
        now = total[i] / (size * size[i])
        now[~alive] = np.inf
        mean[i, i + 1 :] = now[i + 1 :]
        mean[:i, i] = now[:i]
        if i + 1 < a:
            best[i], left[i] = mean[i].argmin(), mean[i].min()
        stale = alive.copy()
        stale[j:] = False
        stale &= (best == i) | (best == j)
        stale[i] = False
        for r in np.flatnonzero(stale):
            best[r], left[r] = mean[r].argmin(), mean[r].min()
        rows = np.flatnonzero(alive[:i] & ((mean[:i, i] < left[:i]) | ((mean[:i, i] == left[:i]) & (i < best[:i]))))
        best[rows], left[rows] = i, mean[rows, i]
    return owner


def center_splitting(num: np.ndarray, own: np.ndarray, cnt: np.ndarray, den: int, k: int | None = None, assign: str = "center", log: list | None = None) -> np.ndarray:
    a = len(cnt)
    before, at = np.zeros(a, int), cost(num, own, cnt, den, np.zeros(a, int))
    if log is not None:
        log.append((1, at))
    if a < 2:
        return before
    far = num.copy()
    far[np.tril_indices(a)] = -1
    centres = list(divmod(int(far.argmax()), a))
    while True:
        d = num[:, centres].copy()
        d[centres, np.arange(len(centres))] = -1
        owner = d.argmin(axis=1)
        if assign == "cost":
            owner = _cheapest(num, cnt, den, owner, len(centres))
        now = cost(num, own, cnt, den, owner)
        if log is not None:
            log.append((len(centres), now))
        if k is None and now >= at:
            return before
        before, at = owner, now
        if (k is not None and len(centres) >= k) or len(centres) == a:
            return before
        nearest = num[:, centres].min(axis=1)
        nearest[centres] = -1
        if nearest.max() <= 0:
            return before
        centres.append(int(nearest.argmax()))


def _cheapest(num: np.ndarray, cnt: np.ndarray, den: int, owner: np.ndarray, k: int) -> np.ndarray:
    one = np.zeros((len(cnt), k), np.int64)
    one[np.arange(len(cnt)), owner] = cnt
    return ((2 * num - den) @ one).argmin(axis=1)


def local_moves(num: np.ndarray, cnt: np.ndarray, den: int, start: np.ndarray, max_sweeps: int = 1000, k: int | None = None, log: list | None = None) -> np.ndarray:
    """Sweeps the atoms in order; each goes to the cluster (or a new one) of strictly least cost, until a sweep moves none."""
    a = len(cnt)
    _, owner = np.unique(start, return_inverse=True)
    gain = cnt[None, :] * (2 * num - den)
    np.fill_diagonal(gain, 0)
    sums = np.zeros((a, a + 1), np.int64)
    for c in range(int(owner.max(initial=-1)) + 1):
        sums[:, c] = gain[:, owner == c].sum(axis=1)
    members = np.bincount(owner, minlength=a + 1)
    for sweep in range(max_sweeps):
        moves = 0
        for v in range(a):
            mine = owner[v]
            if k is not None and members[mine] == 1:
                continue
            row = np.where(members > 0, sums[v], np.iinfo(np.int64).max)
            to = int(row.argmin())
            if k is None and row[to] > 0:
                empty = int(np.flatnonzero(members == 0)[0])
                to, least = (mine, row[mine]) if members[mine] == 1 else (empty, 0)
            else:
                least = row[to]
            here = 0 if members[mine] == 1 else sums[v, mine]
            if to != mine and least < here:
                sums[:, mine] -= gain[:, v]
                sums[:, to] += gain[:, v]
                members[mine] -= 1
                members[to] += 1
                owner[v] = to
                moves += 1
        if log is not None:
            log.append((sweep + 1, moves))
        if not moves:
            break
    return owner


def partitions(n: int):
    """Every set partition of n objects as a list of labels."""

    def grow(prefix: list[int], top: int):
        if len(prefix) == n:
            yield list(prefix)
            return
        for c in range(top + 1):
            yield from grow([*prefix, c], max(top, c + 1))

    yield from grow([], 0)


def optimal_small(num: np.ndarray, own: np.ndarray, cnt: np.ndarray, den: int) -> tuple[int, np.ndarray]:
    """The least cost over all partitions; for at most nine atoms."""
    if len(cnt) > 9:
        raise ValueError("brute force is for at most nine objects")
    best = min(((cost(num, own, cnt, den, np.array(p)), p) for p in partitions(len(cnt))), default=(0, []))
    return best[0], np.array(best[1])


def linkage(points: np.ndarray, method: str, k: int) -> np.ndarray:
    """Single, complete, average or Ward linkage of points in the plane or space, cut at k clusters."""
    n = len(points)
    d = ((points[:, None, :] - points[None, :, :]) ** 2).sum(axis=2)
    if method != "ward":
        d = np.sqrt(d)
    np.fill_diagonal(d, np.inf)
    size, owner, alive = np.ones(n), np.arange(n), np.ones(n, bool)
    best, low = d.argmin(axis=1), d.min(axis=1)
    for _ in range(max(0, n - k)):
        i = int(np.where(alive, low, np.inf).argmin())
        j = int(best[i])
        i, j = min(i, j), max(i, j)
        if method == "single":
            row = np.minimum(d[i], d[j])
        elif method == "complete":
            row = np.maximum(np.where(np.isinf(d[i]), -1, d[i]), np.where(np.isinf(d[j]), -1, d[j]))
        elif method == "average":
            row = (size[i] * d[i] + size[j] * d[j]) / (size[i] + size[j])
        else:
            row = ((size[i] + size) * d[i] + (size[j] + size) * d[j] - size * d[i, j]) / (size[i] + size[j] + size)
        row[~alive] = np.inf
        row[[i, j]] = np.inf
        alive[j] = False
        size[i] += size[j]
        owner[owner == j] = i
        d[i, :] = d[:, i] = row
        d[j, :] = d[:, j] = np.inf
        low[j] = np.inf
        best[i], low[i] = d[i].argmin(), d[i].min()
        for r in np.flatnonzero(alive & ((best == i) | (best == j))):
            best[r], low[r] = d[r].argmin(), d[r].min()
        nearer = alive & (d[:, i] < low)
        best[nearer], low[nearer] = i, d[nearer, i]
    return owner


class _Spread:
    """Clusters of weighted points for the chain: centres and members.  No mean and no greatest distance is below that of the centres, so few others are looked at."""

    def __init__(self, x: np.ndarray, weight: np.ndarray, method: str):
        self.x, self.w, self.method = x, weight.astype(float), method
        self.ids, self.at = np.arange(len(x)), np.arange(len(x))
        self.centres, self.size = [np.array(c) for c in x.T], self.w.copy()
        self.alive, self.members = np.ones(len(x), bool), {}
        self.left = len(x)

    def of(self, i: int) -> np.ndarray:
        return self.members.get(i, np.array([i]))

    def first(self) -> int:
        return int(self.ids[int(self.alive.argmax())])

    def nearest(self, i: int) -> tuple[int, float]:
        p = self.at[i]
        low = sum((c - c[p]) ** 2 for c in self.centres)
        low[p] = np.inf
        if self.method == "ward":
            low *= 2 * self.size[p] * self.size / (self.size[p] + self.size)
            q = int(low.argmin())
            return int(self.ids[q]), float(low[q])
        best, found = np.inf, -1
        reach = self._exact(i, np.array([low.argmin()]))[0]
        near = np.flatnonzero(low <= reach * reach * (1 + 1e-9))
        near = near[np.argsort(low[near], kind="stable")]
        for lo in range(0, len(near), 16):
            part = near[lo : lo + 16]
            if low[part[0]] > best * best * (1 + 1e-9):
                break
            d = self._exact(i, part)
            least = d.min()
            q = int(part[d == least].min())
            if least < best or (least == best and q < found):
                best, found = float(least), q
        return int(self.ids[found]), best

    def _exact(self, i: int, places: np.ndarray) -> np.ndarray:
        """Mean or greatest distance of a cluster to each of some others."""
        own, others = self.of(i), [self.of(int(j)) for j in self.ids[places]]
        starts = np.cumsum([0, *(len(o) for o in others[:-1])])
        d = _block(self.x, self.w, own, np.concatenate(others), self.method)
        return np.maximum.reduceat(d, starts) if self.method == "complete" else np.add.reduceat(d, starts) / (self.size[self.at[i]] * self.size[places])

    def merge(self, i: int, j: int) -> None:
        p, q = self.at[i], self.at[j]
        total = self.size[p] + self.size[q]
        for c in self.centres:
            c[p] = (self.size[p] * c[p] + self.size[q] * c[q]) / total
            c[q] = np.inf
        self.size[p], self.alive[q] = total, False
        if self.method != "ward":
            self.members[i] = np.concatenate([self.of(i), self.of(j)])
            self.members.pop(j, None)
        self.left -= 1
        if 2 * self.left < len(self.ids):
            stay = self.alive
            self.ids, self.size, self.alive, self.centres = self.ids[stay], self.size[stay], self.alive[stay], [c[stay] for c in self.centres]
            self.at[self.ids] = np.arange(self.left)

    def table(self) -> _Table:
        """All pairs of the clusters that are left."""
        stay = np.flatnonzero(self.alive)
        ids, size, m = self.ids[stay], self.size[stay], len(stay)
        if self.method == "ward":
            d = sum((c[stay][:, None] - c[stay][None, :]) ** 2 for c in self.centres) * (2 * size[:, None] * size[None, :] / (size[:, None] + size[None, :]))
        else:
            groups = [self.of(int(i)) for i in ids]
            order, starts = np.concatenate(groups), np.cumsum([0, *(len(g) for g in groups)])
            d = np.zeros((m, m))
            for r in range(m - 1):
                far = _block(self.x, self.w, groups[r], order[starts[r + 1] :], self.method)
                cut = starts[r + 1 : -1] - starts[r + 1]
                d[r, r + 1 :] = np.maximum.reduceat(far, cut) if self.method == "complete" else np.add.reduceat(far, cut) / (size[r] * size[r + 1 :])
            d += d.T
        np.fill_diagonal(d, np.inf)
        return _Table(ids, size, d, self.method)


def _block(x: np.ndarray, w: np.ndarray, own: np.ndarray, others: np.ndarray, method: str) -> np.ndarray:
    """For each other point its greatest distance to own points, or the weighted sum of them; own points are taken in slices that stay in the cache."""
    out = np.zeros(len(others))
    columns = [c[others] for c in x.T]
    step = max(1, (1 << 17) // len(others))
    for lo in range(0, len(own), step):
        part = own[lo : lo + step]
        d = np.zeros((len(part), len(others)))
        for f, c in enumerate(columns):
            gap = x[part, f][:, None] - c[None, :]
            gap *= gap
            d += gap
        np.sqrt(d, out=d)
        if method == "complete":
            np.maximum(out, d.max(axis=0), out=out)
        else:
            out += w[part] @ d
    return out if method == "complete" else out * w[others]


class _Table:
    """Clusters with all of their distances, for the chain."""

    def __init__(self, ids: np.ndarray, size: np.ndarray, d: np.ndarray, method: str):
        self.ids, self.size, self.d, self.method, self.left = ids, size, d, method, len(ids)
        self.at = {int(v): p for p, v in enumerate(ids)}
        self.alive = np.ones(len(ids), bool)

    def first(self) -> int:
        return int(self.ids[int(self.alive.argmax())])

    def nearest(self, i: int) -> tuple[int, float]:
        row = self.d[self.at[i]]
        q = int(row.argmin())
        return int(self.ids[q]), float(row[q])

    def merge(self, i: int, j: int) -> None:
        p, q, d, size = self.at[i], self.at[j], self.d, self.size
        if self.method == "complete":
            row = np.maximum(d[p], d[q])
        elif self.method == "average":
            row = (size[p] * d[p] + size[q] * d[q]) / (size[p] + size[q])
        else:
            row = ((size[p] + size) * d[p] + (size[q] + size) * d[q] - size * d[p, q]) / (size[p] + size[q] + size)
        self.alive[q] = False
        row[~self.alive] = np.inf
        row[p] = np.inf
        d[p] = d[:, p] = row
        d[q] = d[:, q] = np.inf
        size[p] += size[q]
        self.left -= 1


def _chain(clusters: _Spread | _Table, until: int, merges: list[tuple[int, int, float]]) -> None:
    """Follows nearest neighbours to two that are nearest to each other and merges them; no merge brings a cluster nearer to a third one, so the order of merges does not matter."""
    path: list[int] = []
    steps: list[float] = []
    while clusters.left > until:
        if not path:
            path.append(clusters.first())
        j, d = clusters.nearest(path[-1])
        if steps and (j == path[-2] or d >= steps[-1]):
            a, b = sorted((path.pop(), path.pop()))
            merges.append((a, b, steps.pop()))
            if steps:
                steps.pop()
            clusters.merge(a, b)
        else:
            path.append(j)
            steps.append(d)


def _tree(x: np.ndarray) -> list[tuple[int, int, float]]:
    """The edges of the least spanning tree, point after point."""
    ids, columns = np.arange(len(x)), [np.array(c) for c in x.T]
    best, via, now, left = np.full(len(x), np.inf), np.zeros(len(x), int), 0, len(x)
    edges = []
    while left > 1:
        here, own = [c[now] for c in columns], int(ids[now])
        for c in columns:
            c[now] = np.inf
        best[now], left = np.inf, left - 1
        d = sum((c - v) ** 2 for c, v in zip(columns, here, strict=True))
        nearer = d < best
        best[nearer], via[nearer] = d[nearer], own
        now = int(best.argmin())
        edges.append((int(via[now]), int(ids[now]), float(np.sqrt(best[now]))))
        if 2 * left < len(ids):
            stay = np.isfinite(columns[0])
            now = int(stay[:now].sum())
            ids, best, via, columns = ids[stay], best[stay], via[stay], [c[stay] for c in columns]
    return edges


def linkage_of_many(points: np.ndarray, weight: np.ndarray, method: str, k: int, table: int = 1000) -> np.ndarray:
    """``linkage`` of distinct points that stand for so many copies, in memory that grows with the points; all pairs are kept of ``table`` clusters at most.

    Equal to ``linkage`` where no two distances tie.
    """
    n = len(points)
    merges: list[tuple[int, int, float]] = []
    if method == "single":
        merges = _tree(points)
    else:
        spread = _Spread(points, weight, method)
        _chain(spread, max(1, table), merges)
        if spread.left > 1:
            _chain(spread.table(), 1, merges)
    # the least n - k merges; none goes before those it is made of, whatever rounding says
    top, height = np.zeros(n), np.zeros(len(merges))
    for e, (i, j, d) in enumerate(merges):
        height[e] = d if method == "single" else max(d, top[i], top[j])
        top[min(i, j)] = height[e]
    owner = np.arange(n)

    def root(i: int) -> int:
        while owner[i] != i:
            owner[i] = owner[owner[i]]
            i = owner[i]
        return i

    for e in np.argsort(height, kind="stable")[: max(0, n - k)]:
        a, b = sorted((root(merges[e][0]), root(merges[e][1])))
        owner[b] = a
    return np.array([root(i) for i in range(n)], int)
