"""Numpy kernels that run inside one task: forming groups, eigen systems, halving, absorbing, drawing."""

from __future__ import annotations

from bisect import bisect_left, bisect_right, insort

import numpy as np

from anonspark.functions.packed import pack, triu, unpack

#: Relative size of a negative eigenvalue that counts as rounding.
EIGEN_TOLERANCE = 1e-9
#: Rows of a box. Tables of fewer rows than SCANNED, or of more dimensions than BOXED, are searched whole.
LEAF, SCANNED, BOXED = 64, 1_024, 8
#: What boxes have to lie nearer by than the distance that they are held against, so that rounding leaves none out.
SLACK = 1 + 1e-9
#: Numbers of a matrix of distances.
MATRIX = 4_000_000


def moments(x: np.ndarray) -> tuple[int, np.ndarray, np.ndarray]:
    """(count, sums, packed product sums) of rows."""
    return len(x), x.sum(0), pack(x.T @ x)


def covariance(n, fs: np.ndarray, sc: np.ndarray) -> np.ndarray:
    """Population covariance matrices, of one group or of a stack."""
    n = np.asarray(n, dtype=float)[..., None]
    mean = fs / n
    return unpack(sc / n, fs.shape[-1]) - mean[..., :, None] * mean[..., None, :]


def decompose(c: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(eigenvalues, non-increasing; axes as rows). Each axis's largest entry in size is positive, the first one on ties."""
    c = (c + np.swapaxes(c, -1, -2)) / 2
    values, vectors = np.linalg.eigh(c)
    values, axes = values[..., ::-1].copy(), np.swapaxes(vectors, -1, -2)[..., ::-1, :].copy()
    worst = values.min(-1) + EIGEN_TOLERANCE * np.maximum(1.0, np.abs(values).max(-1))
    if np.any(worst < 0):
        raise ValueError("a covariance matrix has a negative eigenvalue beyond rounding")
    size = np.abs(axes)
    top = np.argmax(size >= size.max(-1, keepdims=True) - 1e-12, axis=-1)
    sign = np.sign(np.take_along_axis(axes, top[..., None], -1))
    return np.maximum(values, 0.0), axes * np.where(sign == 0, 1.0, sign)


def halve(n: int, fs: np.ndarray, sc: np.ndarray, n1: int | None = None) -> list[tuple[int, np.ndarray, np.ndarray]]:
    """Two groups from the moments of one, cut across its longest axis under the uniform assumption.

    The first has n1 records (half by default) and lies on the axis's positive side. With shares p and 1 - p of the range a,
    the centroids move by a(1 - p)/2 and -ap/2 and the variances along the axis become p and 1 - p squared times the whole."""
    n1 = n // 2 if n1 is None else n1
    c = covariance(n, fs, sc)
    values, axes = decompose(c)
    e, v, a = axes[0], values[0], np.sqrt(12 * values[0])
    out = []
    for m, p, offset in ((n1, n1 / n, a * (1 - n1 / n) / 2), (n - n1, 1 - n1 / n, -a * (n1 / n) / 2)):
        mean = fs / n + offset * e
        part = c - (1 - p**2) * v * np.outer(e, e)
        out.append((m, m * mean, pack(m * part + m * np.outer(mean, mean))))
    return out


def halve_printed(n: int, fs: np.ndarray, sc: np.ndarray) -> list[tuple[int, np.ndarray, np.ndarray]]:
    """Ablation: a half's first-order sums are its centroid, not k times it. Does not conserve the moments."""
    out = []
    c = covariance(n, fs, sc)
    values, axes = decompose(c)
    c = c - 0.75 * values[0] * np.outer(axes[0], axes[0])
    for m, s, _ in halve(n, fs, sc):
        mean = s / m
        out.append((m, mean, pack(m * c + np.outer(mean, mean) / m)))
    return out


def halve_all(n: int, fs: np.ndarray, sc: np.ndarray, split: str) -> list[tuple[int, np.ndarray, np.ndarray]]:
    """:func:`halve`, or :func:`halve_printed`, of a stack of groups of n records each: the first halves, then the second ones."""
    c = covariance(np.full(len(fs), n), fs, sc)
    values, axes = decompose(c)
    e, v, a, n1, out = axes[:, 0, :], values[:, 0], np.sqrt(12 * values[:, 0]), n // 2, []
    outer = lambda y: y[:, :, None] * y[:, None, :]
    for m, p, offset in ((n1, n1 / n, a * (1 - n1 / n) / 2), (n - n1, 1 - n1 / n, -a * (n1 / n) / 2)):
        mean = fs / n + offset[:, None] * e
        if split == "corrected":
            out.append((m, m * mean, pack(m * (c - ((1 - p**2) * v)[:, None, None] * outer(e)) + m * outer(mean))))
        else:
            mean = m * mean / m
            out.append((m, mean, pack(m * (c - (0.75 * v)[:, None, None] * outer(e)) + outer(mean) / m)))
    return out


def cut_boxes(x: np.ndarray, limit: int) -> list[np.ndarray]:
    """Rows dealt to boxes of at most ``limit`` by median cuts of the widest axis; a pile of copies is cut in the middle."""
    stack, out = [np.arange(len(x))], []
    while stack:
        rows = stack.pop()
        if len(rows) <= limit:
            out.append(rows)
            continue
        y = x[rows]
        half = len(rows) // 2
        part = rows[np.argpartition(y[:, (y.max(0) - y.min(0)).argmax()], half)]
        stack += [part[half:], part[:half]]
    return out


def _gaps(low: np.ndarray, high: np.ndarray, v: np.ndarray) -> np.ndarray:
    """Squared distances from v to boxes, whose bounds are columns."""
    v = v[:, None]
    gap = np.maximum(low - v, v - high)
    np.maximum(gap, 0.0, out=gap)
    gap *= gap
    return gap.sum(0)


class _Live:
    """Live rows in boxes, for the k nearest of a row of them."""

    def __init__(self, x: np.ndarray, live: np.ndarray):
        self.x, self.start, self.count = x, len(live), len(live)
        self.rows = [np.sort(live[r]) for r in cut_boxes(x[live], LEAF)]
        self.held = np.array([len(r) for r in self.rows])
        self.of = np.zeros(len(x), dtype=np.int64)
        for b, r in enumerate(self.rows):
            self.of[r] = b
        self.low, self.high = (np.array([f(x[r], axis=0) for r in self.rows]).T.copy() for f in (np.min, np.max))

    def around(self, seed: int, k: int) -> np.ndarray:
        """Live rows, sorted, among which the k nearest of the seed are; the seed itself counts."""
        v = self.x[seed]
        gap = _gaps(self.low, self.high, v)
        near = self.rows[self.of[seed]]
        if len(near) < k:
            order = np.argsort(gap, kind="stable")
            near = np.concatenate([self.rows[b] for b in order[: np.searchsorted(np.cumsum(self.held[order]), k) + 1]])
        kth = np.partition(((self.x[near] - v) ** 2).sum(1), k - 1)[k - 1]
        inside = np.flatnonzero(gap <= kth * SLACK)
        return np.sort(np.concatenate([self.rows[b] for b in inside]))

    def drop(self, members: np.ndarray, alive: np.ndarray) -> None:
        for b in set(self.of[members].tolist()):
            self.rows[b] = r = self.rows[b][alive[self.rows[b]]]
            self.held[b] = len(r)
            if not len(r):
                self.low[:, b] = np.inf
        self.count -= len(members)


def _firsts(x: np.ndarray, k: int) -> np.ndarray:
    """Rows, in order, without those that have k copies before them: of equally near rows the earlier count, so that none is missed."""
    mixed = np.zeros(len(x), dtype=np.uint64)
    for v in (np.ascontiguousarray(x) + 0.0).view(np.uint64).T:
        mixed = (mixed ^ v) * np.uint64(0x9E3779B97F4A7C15)
        mixed ^= mixed >> np.uint64(29)
    order = np.argsort(mixed, kind="stable")
    far = order[k:]
    far = far[(x[far] == x[order[: len(order) - k]]).all(1)]  # the row k places before is equal, and so are those between, or of equal hash
    if not len(far):
        return np.arange(len(x))
    keep = np.ones(len(x), dtype=bool)
    # Rows that share their hash with others are kept unless each of the k before them is equal.
    place = np.empty(len(x), dtype=np.int64)
    place[order] = np.arange(len(x))
    same = np.ones(len(far), dtype=bool)
    for back in range(1, k):
        same &= (x[far] == x[order[place[far] - back]]).all(1)
    keep[far[same]] = False
    return np.flatnonzero(keep)


def _routed(train: np.ndarray, test: np.ndarray, most: int) -> tuple[list[np.ndarray], list[tuple[np.ndarray, np.ndarray]]]:
    """Training rows of boxes of at most LEAF / 2 by median cuts, and (training rows, test rows) of the boxes of at most 2 * LEAF that
    hold them; test rows go by the cuts, and a box's are dealt into lots of at most ``most``."""
    stack, boxes, lots = [(np.arange(len(train)), np.arange(len(test)))], [], []
    while stack:
        rows, asked = stack.pop()
        if asked is not None and len(rows) <= 2 * LEAF:
            lots += [(rows, asked[lo : lo + most]) for lo in range(0, len(asked), most)]
            asked = None
        if len(rows) <= LEAF // 2:
            boxes.append(rows)
            continue
        y = train[rows]
        half, axis = len(rows) // 2, (y.max(0) - y.min(0)).argmax()
        order = np.argpartition(y[:, axis], half)
        above = None if asked is None else test[asked, axis] >= y[order[half], axis]
        stack += [(rows[order[half:]], None if asked is None else asked[above]), (rows[order[:half]], None if asked is None else asked[~above])]
    return boxes, lots


def nearest_rows(train: np.ndarray, test: np.ndarray, k: int, digits: int | None = None) -> tuple[np.ndarray, np.ndarray]:
    """(index, squared distance) of the k nearest rows of each test row, nearest first; of equally near ones the earlier. Distances
    that are equal to so many ``digits`` are ties. Test rows meet the boxes of training rows that can hold a near one, those of one
    box together; in many dimensions, all rows."""
    n, d = train.shape
    k = min(k, n)
    index, distance = np.zeros((len(test), k), dtype=np.int64), np.zeros((len(test), k))
    if not k or not len(test):
        return index, distance
    kept = _firsts(train, k)
    if len(kept) < n:
        index, distance = nearest_rows(train[kept], test, k, digits)
        return kept[index], distance
    slack = 0.0 if digits is None else 10.0**-digits  # two distances in one tie differ by no more

    def best(row: np.ndarray, which: np.ndarray, far: np.ndarray, m: int) -> np.ndarray:
        """Places of the k nearest of each of m test rows among (test row, training row, distance); each has k at least."""
        order = np.lexsort((which, far if digits is None else np.rint(far * 10.0**digits), row))
        return order[np.searchsorted(row[order], np.arange(m))[:, None] + np.arange(k)]

    if n >= SCANNED and d <= BOXED:
        parts, lots = _routed(train, test, 128)
        low, high = (np.array([f(train[r], axis=0) for r in parts]).T.copy() for f in (np.min, np.max))
        held = np.array([len(r) for r in parts])
        places = np.full((len(parts), held.max()), n)
        places[np.arange(held.max()) < held[:, None]] = np.concatenate(parts)
        boxed = np.concatenate((train, np.full((1, d), np.inf)))[places].transpose(0, 2, 1).copy()
        for own, asked in lots:
            t = test[asked]
            below, above = t.min(0)[:, None], t.max(0)[:, None]
            wide = (np.maximum(np.maximum(low - above, below - high), 0.0) ** 2).sum(0)
            if len(own) < k:
                order = np.argsort(wide, kind="stable")
                own = np.concatenate([parts[b] for b in order[: np.searchsorted(np.cumsum(held[order]), k) + 1]])
            reach = np.partition(((t[:, None, :] - train[own][None, :, :]) ** 2).sum(2), k - 1, axis=1)[:, k - 1] * SLACK + slack
            inside = np.flatnonzero(wide <= reach.max())
            gap = np.zeros((len(t), len(inside)))
            for j in range(d):
                step = np.maximum(low[j, inside] - t[:, j, None], t[:, j, None] - high[j, inside])
                np.maximum(step, 0.0, out=step)
                step *= step
                gap += step
            # The boxes that lie nearest tell how far the others may lie.
            few = -(-8 * k // LEAF) + 7
            if len(inside) > 2 * few:
                some = inside[np.argpartition(gap, few, axis=1)[:, :few]]
                far = boxed[some]
                far -= t[:, None, :, None]
                far *= far
                reach = np.minimum(reach, np.partition(far.sum(2).reshape(len(t), -1), k - 1, axis=1)[:, k - 1] * SLACK + slack)
            row, box = np.nonzero(gap <= reach[:, None])
            found = []
            for lo in range(0, len(row), 4096):
                r, c = row[lo : lo + 4096], inside[box[lo : lo + 4096]]
                far = boxed[c]
                far -= t[r][:, :, None]
                far *= far
                at, j = np.nonzero(far.sum(1) <= reach[r, None])
                found.append((r[at], places[c[at], j]))
            row, which = (np.concatenate(c) for c in zip(*found, strict=True))
            far = ((train[which] - t[row]) ** 2).sum(1)
            at = best(row, which, far, len(t))
            index[asked], distance[asked] = which[at], far[at]
        return index, distance
    middle = train.mean(0)
    x, size = train - middle, ((train - middle) ** 2).sum(1)
    largest = size.max()
    narrow = largest < 1e30 and ((test - middle) ** 2).sum(1).max() < 1e30
    kind, rounding = (np.float32, 1.2e-7 * (d + 8)) if narrow else (np.float64, 1e-9)
    x, size, lot = x.astype(kind).T.copy(), size.astype(kind), max(1, min(512, MATRIX // max(1, min(n, 8192))))
    for lo in range(0, len(test), lot):
        # The rough distances only choose whom to measure exactly.
        t = test[lo : lo + lot]
        m, moved = len(t), (t - middle).astype(kind)
        square = (moved**2).sum(1)
        loose = rounding * (square + kind(largest)) + 1e-12
        row, which, far = np.empty(0, dtype=np.int64), np.empty(0, dtype=np.int64), np.empty(0)
        reach = None
        for start in range(0, n, 8192):
            rough = moved @ x[:, start : start + 8192]
            rough *= -2
            rough += size[start : start + 8192]
            if reach is None:
                first = min(k, rough.shape[1])
                bound = np.partition(rough, first - 1, axis=1)[:, first - 1] + 2 * loose + slack if first == k else np.full(m, np.inf)
            else:
                bound = reach - square + loose
            r, c = np.nonzero(rough <= bound[:, None])
            row, which = np.concatenate((row, r)), np.concatenate((which, c + start))
            far = np.concatenate((far, ((train[c + start] - t[r]) ** 2).sum(1)))
            if len(row) and (reach is None or len(r)) and start + 8192 >= k:
                at = best(row, which, far, m)
                kth = far[at].max(1)
                reach = kth * SLACK + slack
                keep = far <= reach[row]
                row, which, far = row[keep], which[keep], far[keep]
        at = best(row, which, far, m)
        index[lo : lo + lot], distance[lo : lo + lot] = which[at], far[at]
    return index, distance


def nearest_first(distance: np.ndarray, k: int) -> np.ndarray:
    """Indices of the k smallest, smaller index first among ties."""
    if len(distance) < k:
        return np.argsort(distance, kind="stable")
    kth = np.partition(distance, k - 1)[k - 1]
    below = np.flatnonzero(distance < kth)
    return np.concatenate((below, np.flatnonzero(distance == kth)[: k - len(below)]))


def form_groups(x: np.ndarray, k: int, order: np.ndarray, leftover: str = "frozen", seed_order: str = "random") -> np.ndarray:
    """Group ordinal of each row. Rows come sorted by id; ``order`` is the random order of seeds.

    The next live seed takes the k - 1 nearest live rows; fewer than k live rows go to the group of the nearest centroid,
    with centroids as they stand before (frozen) or updated by each (sequential). ``farthest`` takes as next seed the live row
    that is farthest from the last group's centroid."""
    n = len(x)
    if n < k:
        raise ValueError(f"{n} rows are fewer than k={k}")
    group = np.full(n, -1)
    if k == 1 and seed_order == "random":
        group[order] = np.arange(n)
        return group
    live = np.arange(n)  # stays sorted by id
    xs = x
    queue, alive, m, centroids = 0, np.ones(n, dtype=bool), 0, []
    last = None
    boxes = _Live(x, live) if n >= SCANNED and x.shape[1] <= BOXED and seed_order != "farthest" else None
    while (len(live) if boxes is None else boxes.count) >= k:
        if seed_order == "farthest" and last is not None:
            seed = live[int(((xs - last) ** 2).sum(1).argmax())]
        else:
            while not alive[order[queue]]:
                queue += 1
            seed = order[queue]
        near, xn = (live, xs) if boxes is None else ((at := boxes.around(seed, k)), x[at])
        distance = ((xn - x[seed]) ** 2).sum(1)
        distance[np.searchsorted(near, seed)] = -1.0  # a copy of the seed with a smaller id doesn't displace it
        members = near[nearest_first(distance, k)]
        group[members] = m
        last = x[members].mean(0)
        centroids.append(last)
        alive[members] = False
        if boxes is None:
            keep = alive[live]
            live, xs = live[keep], xs[keep]
        else:
            boxes.drop(members, alive)
            if 2 * boxes.count < boxes.start:
                live = np.flatnonzero(alive)
                boxes, xs = (_Live(x, live), x) if len(live) >= SCANNED else (None, x[live])
        m += 1
    live = np.flatnonzero(alive)
    if len(live):
        c = np.array(centroids)
        count = np.full(m, float(k))
        for i in order[np.isin(order, live)] if leftover == "sequential" else live:
            g = int(((c - x[i]) ** 2).sum(1).argmin())
            group[i] = g
            if leftover == "sequential":
                c[g] = (c[g] * count[g] + x[i]) / (count[g] + 1)
                count[g] += 1
    return group


def draw(n: int, fs: np.ndarray, sc: np.ndarray, u: np.ndarray, dist: str = "uniform", diagonal: bool = False, exact: bool = False) -> np.ndarray:
    """Synthetic rows, one for each row of uniforms: independent along each axis with the axis's variance.

    ``diagonal`` ignores correlations (the axes are the attributes). ``exact`` moves and scales the rows so that their own
    mean and covariance are the group's, where the rows span the group's axes."""
    c = covariance(n, fs, sc)
    values, axes = (np.maximum(np.diag(c), 0.0), np.eye(len(fs))) if diagonal else decompose(c)
    if dist == "uniform":
        z = (u - 0.5) * np.sqrt(12.0)
    elif dist == "gaussian":  # two uniforms an axis
        d = u.shape[1] // 2
        z = np.sqrt(-2 * np.log1p(-u[:, :d])) * np.cos(2 * np.pi * u[:, d:])
    else:
        raise ValueError(f"no distribution {dist}")
    if exact and len(z) > 1:
        z = z - z.mean(0)
        kept = values > EIGEN_TOLERANCE * max(1.0, values.max(initial=0.0))
        s = z[:, kept]
        cov = s.T @ s / len(s)
        w, q = np.linalg.eigh(cov)
        if kept.any() and w.min() > 1e-12:
            z[:, kept] = s @ (q / np.sqrt(w)) @ q.T
    return fs / n + (z * np.sqrt(values)) @ axes


def draw_all(groups: list[tuple], uniforms) -> np.ndarray:
    """The rows of :func:`draw` of each group, one group after the other; a group of one record is that record. ``uniforms`` gives
    (rows, axes) of them for a group's ordinal and count."""
    d = len(groups[0][1])
    out, lot = np.empty((sum(g[0] for g in groups), d)), max(1, MATRIX // (d * d))
    place = 0
    for lo in range(0, len(groups), lot):
        some = groups[lo : lo + lot]
        n, fs = np.array([g[0] for g in some]), np.array([g[1] for g in some])
        many = np.flatnonzero(n > 1)
        values, axes = decompose(covariance(n[many], fs[many], np.array([some[i][2] for i in many]))) if len(many) else (np.empty((0, d)), np.empty((0, d, d)))
        root, mean, at = np.sqrt(values), fs / n[:, None], 0
        for i, m in enumerate(n.tolist()):
            if m > 1:
                z = (uniforms(lo + i, m) - 0.5) * np.sqrt(12.0)
                out[place : place + m] = mean[i] + (z * root[at]) @ axes[at]
                at += 1
            else:
                out[place] = fs[i]
            place += m
    return out


def replay(parts: list[np.ndarray], k: int, split: str = "corrected") -> list[list[tuple]]:
    """(n, sums, product sums) of the groups of several cells, each of k rows at least in order of arrival: those that a :class:`Cell`
    started by its first k rows makes of the others one at a time. All cells take a step together, so that a step's cost is shared."""
    d, out = parts[0].shape[1], [[] for _ in parts]
    i0, i1 = triu(d)
    order = sorted(range(len(parts)), key=lambda c: -len(parts[c]))
    most = len(parts[order[0]]) // k + 1
    lot = max(1, min(128, 4 * MATRIX // (most * (len(i0) + 2 * d))))
    for lo in range(0, len(order), lot):
        cells = order[lo : lo + lot]
        size = np.array([len(parts[c]) for c in cells])
        rows = np.zeros((size[0], len(cells), d))
        n, number = np.zeros((len(cells), most), dtype=np.int64), np.zeros((len(cells), most), dtype=np.int64)
        fs, sc, mean = np.zeros((len(cells), most, d)), np.zeros((len(cells), most, len(i0))), np.full((d, len(cells), most), np.inf)
        for i, c in enumerate(cells):
            rows[: size[i], i] = parts[c]
            n[i, 0], fs[i, 0], sc[i, 0] = moments(parts[c][:k])
            mean[:, i, 0] = fs[i, 0] / k
        held = np.ones(len(cells), dtype=np.int64)
        distance, step = np.empty(len(cells) * most), np.empty(len(cells) * most)
        for t in range(k, size[0]):
            live = int(np.searchsorted(-size, -t))  # cells with a row more, which come first
            x, wide, all_ = rows[t, :live], int(held[:live].max()), np.arange(live)
            far, part = distance[: live * wide].reshape(live, wide), step[: live * wide].reshape(live, wide)
            for j in range(d):
                into = part if j else far
                np.subtract(mean[j, :live, :wide], x[:, j, None], out=into)
                np.multiply(into, into, out=into)
                if j:
                    far += part
            at = far.argmin(1)
            least = far[all_, at]
            tied = far == least[:, None]
            if np.count_nonzero(tied) > live:  # the earlier group on ties
                for i in np.flatnonzero(tied.sum(1) > 1):
                    same = np.flatnonzero(tied[i])
                    at[i] = same[number[i, same].argmin()]
            n[all_, at] += 1
            fs[all_, at] += x
            sc[all_, at] += x[:, i0] * x[:, i1]
            mean[:, all_, at] = (fs[all_, at] / n[all_, at][:, None]).T
            full = np.flatnonzero(n[all_, at] >= 2 * k)
            if len(full):
                halves = halve_all(2 * k, fs[full, at[full]], sc[full, at[full]], split)
                for (m, s, q), g in zip(halves, (at[full], held[full]), strict=True):
                    n[full, g], fs[full, g], sc[full, g], mean[:, full, g] = m, s, q, (s / m).T
                number[full, at[full]] = 2 * held[full] - 1
                number[full, held[full]] = 2 * held[full]
                held[full] += 1
        for i, c in enumerate(cells):
            out[c] = [(int(n[i, g]), fs[i, g].copy(), sc[i, g].copy()) for g in np.argsort(number[i, : held[i]], kind="stable").tolist()]
    return out


def _halve_number(n: int, s: float, q: float) -> list[tuple[int, float, float]]:
    """:func:`halve` in one dimension, without arrays."""
    mean = s / n
    c = q / n - mean * mean
    if c + EIGEN_TOLERANCE * max(1.0, abs(c)) < 0:
        raise ValueError("a covariance matrix has a negative eigenvalue beyond rounding")
    v, n1, out = max(c, 0.0), n // 2, []
    a = (12 * v) ** 0.5
    for m, p, offset in ((n1, n1 / n, a * (1 - n1 / n) / 2), (n - n1, 1 - n1 / n, -a * (n1 / n) / 2)):
        at, part = s / n + offset, c - (1 - p**2) * v
        out.append((m, m * at, m * part + m * (at * at)))
    return out


class Cell:
    """Groups of one cell, kept from moments alone, one arriving row at a time.

    A group keeps its place; the order of groups is that of their numbers, and a halved group's parts take new ones. Many groups lie in
    boxes, which are cut anew as groups move, so that an arrival meets only those that can be its nearest."""

    #: Groups of one list of :meth:`_absorb_numbers`.
    LIST = 256

    def __init__(self, d: int, k: int, split: str = "corrected"):
        self.d, self.k, self.split = d, k, split
        self.path: list[str] = []
        self.n = np.zeros(0, dtype=np.int64)
        self.fs, self.sc, self.mean = np.zeros((0, d)), np.zeros((0, d * (d + 1) // 2)), np.zeros((0, d))
        self.number, self.of = np.zeros(0, dtype=np.int64), np.zeros(0, dtype=np.int64)
        self.m, self.splits, self.numbered, self.since = 0, 0, 0, 0
        self.boxes: list[np.ndarray] | None = None
        self.pairs = triu(d)

    def _put(self, i: int, path: str, n: int, fs: np.ndarray, sc: np.ndarray) -> None:
        self.path[i : i + 1] = [path]
        self.n[i], self.fs[i], self.sc[i], self.mean[i], self.number[i] = n, fs, sc, np.asarray(fs) / n, self.numbered
        self.numbered += 1

    def add(self, path: str, n: int, fs: np.ndarray, sc: np.ndarray, box: int | None = None) -> None:
        if self.m == len(self.n):
            grow = max(8, self.m)
            self.n, self.number, self.of = (np.concatenate((a, np.zeros(grow, dtype=np.int64))) for a in (self.n, self.number, self.of))
            self.fs, self.sc, self.mean = (np.concatenate((a, np.zeros((grow, a.shape[1])))) for a in (self.fs, self.sc, self.mean))
        self._put(self.m, path, n, fs, sc)
        if box is None:
            self.boxes = None
        else:
            self.of[self.m] = box
            self.boxes[box] = np.append(self.boxes[box], self.m)
            self._moved(self.m)
        self.m += 1

    def _moved(self, i: int) -> None:
        b = self.of[i]
        self.low[:, b] = np.minimum(self.low[:, b], self.mean[i])
        self.high[:, b] = np.maximum(self.high[:, b], self.mean[i])

    def _cut(self) -> None:
        mean = self.mean[: self.m]
        self.boxes, self.since = cut_boxes(mean, LEAF), 0
        for b, r in enumerate(self.boxes):
            self.of[r] = b
        self.low, self.high = (np.array([f(mean[r], axis=0) for r in self.boxes]).T.copy() for f in (np.min, np.max))

    def _nearest(self, x: np.ndarray) -> int:
        if self.m < SCANNED or self.d > BOXED:
            distance = ((self.mean[: self.m] - x) ** 2).sum(1)
            near = np.flatnonzero(distance == distance.min())
        else:
            if self.boxes is None or self.since > max(SCANNED, self.m // 2):
                self._cut()
            self.since += 1
            gap = _gaps(self.low, self.high, x)
            at = self.boxes[gap.argmin()]
            distance = ((self.mean[at] - x) ** 2).sum(1)
            inside = np.flatnonzero(gap <= distance.min() * SLACK)
            if len(inside) > 1:
                at = np.concatenate([self.boxes[b] for b in inside])
                distance = ((self.mean[at] - x) ** 2).sum(1)
            near = at[np.flatnonzero(distance == distance.min())]
        return int(near[0] if len(near) == 1 else near[self.number[near].argmin()])

    def absorb(self, x: np.ndarray) -> None:
        """To the nearest centroid, the earlier group on ties; a group of 2k is halved, its halves go to the end."""
        square = x[self.pairs[0]] * x[self.pairs[1]]
        if not self.m:
            self.add("r", 1, x, square)
            return
        i = self._nearest(x)
        self.n[i] += 1
        self.fs[i] += x
        self.sc[i] += square
        self.mean[i] = self.fs[i] / self.n[i]
        if self.n[i] >= 2 * self.k:
            first, second = (halve if self.split == "corrected" else halve_printed)(int(self.n[i]), self.fs[i].copy(), self.sc[i].copy())
            path = self.path[i]
            self._put(i, f"{path}.0", *first)
            self.add(f"{path}.1", *second, box=None if self.boxes is None else int(self.of[i]))
            self.splits += 1
        if self.boxes is not None:
            self._moved(i)

    def absorb_all(self, rows: np.ndarray) -> None:
        """Rows one after the other."""
        if self.d == 1 and self.m and self.split == "corrected":
            self._absorb_numbers(rows[:, 0].tolist())
            return
        for v in rows:
            self.absorb(v)

    def _absorb_numbers(self, values: list[float]) -> None:
        """In one dimension centroids are kept in order, in short lists of (centroid, number, place), and an arrival looks at those beside it."""
        m, k, limit = self.m, self.k, 2 * self.LIST
        n, s, q, path, number = self.n[:m].tolist(), self.fs[:m, 0].tolist(), self.sc[:m, 0].tolist(), self.path, self.number[:m].tolist()
        order = sorted(zip(self.mean[:m, 0].tolist(), number, range(m), strict=True))
        lists = [order[lo : lo + self.LIST] for lo in range(0, m, self.LIST)]
        heads = [c[0] for c in lists]

        def insert(key: tuple) -> None:
            b = max(0, bisect_right(heads, key) - 1)
            part = lists[b]
            insort(part, key)
            if len(part) > limit:
                lists[b : b + 1] = [part[: self.LIST], part[self.LIST :]]
                heads[b : b + 1] = [part[0], part[self.LIST]]
            else:
                heads[b] = part[0]

        def remove(b: int, p: int) -> None:
            del lists[b][p]
            if lists[b]:
                heads[b] = lists[b][0]
            else:
                del lists[b], heads[b]

        for x in values:
            b = bisect_left(heads, (x,)) - 1  # the last list that starts below x
            if b < 0:
                b = p = 0
            else:
                p = bisect_left(lists[b], (x,))
            # The nearest lies just below or just above; equally near ones lie beside these.
            best, found, at_b, at_p = float("inf"), 0, 0, 0
            for way in (-1, 1):
                i, j = (b, p - 1) if way < 0 else (b, p)
                while True:
                    if j < 0:
                        i -= 1
                        if i < 0:
                            break
                        j = len(lists[i]) - 1
                    elif j >= len(lists[i]):
                        i += 1
                        if i >= len(lists):
                            break
                        j = 0
                    mean, earlier, _ = lists[i][j]
                    far = (mean - x) * (mean - x)
                    if far > best:
                        break
                    if far < best or earlier < found:
                        best, found, at_b, at_p = far, earlier, i, j
                    j += way
            part = lists[at_b]
            g = part[at_p][2]
            n[g] += 1
            s[g] += x
            q[g] += x * x
            if n[g] < 2 * k:
                key = (s[g] / n[g], found, g)
                if 0 < at_p < len(part) - 1 and part[at_p - 1] < key < part[at_p + 1]:
                    part[at_p] = key
                else:
                    remove(at_b, at_p)
                    insert(key) if lists else (lists.append([key]), heads.append(key))
                continue
            (n[g], s[g], q[g]), (n2, s2, q2) = _halve_number(n[g], s[g], q[g])
            n.append(n2)
            s.append(s2)
            q.append(q2)
            path.append(f"{path[g]}.1")
            path[g] = f"{path[g]}.0"
            number[g] = self.numbered
            number.append(self.numbered + 1)
            self.numbered += 2
            self.splits += 1
            remove(at_b, at_p)
            for h in (g, len(n) - 1):
                key = (s[h] / n[h], number[h], h)
                insert(key) if lists else (lists.append([key]), heads.append(key))
        self.m, self.boxes = len(n), None
        self.n, self.fs, self.sc, self.number, self.of = np.array(n, dtype=np.int64), np.array(s)[:, None], np.array(q)[:, None], np.array(number, dtype=np.int64), np.zeros(len(n), dtype=np.int64)
        self.mean = self.fs / self.n[:, None]

    def rows(self):
        for i in np.argsort(self.number[: self.m]).tolist():
            yield self.path[i], int(self.n[i]), self.fs[i].copy(), self.sc[i].copy()
