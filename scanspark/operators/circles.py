"""Which pairs of places can carry the best disk, found by bounds instead of a sweep of every pair.

A disk, or a half-plane as its limit, is A (x^2 + y^2) + B x + C y + E <= 0 with A >= 0, scaled so that the largest coefficient is 1 or -1. A box
of coefficients has places that are inside for all of it, places that are outside for all of it, and open ones between; the counts of its disks lie
between those of the first and those of the first with the open ones. Boxes that cannot reach a score already found are left out, the others halved.
The two places of a pair are on the circles of its states, hence open wherever such a circle is in the box: what is left at the end names the pairs.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np

from scanspark.functions.score import Bounds, direction_mask, phi_poisson_np
from scanspark.operators.prune import SLACK, Ceiling


def least_distance(x: np.ndarray, y: np.ndarray) -> float:
    """Least distance of two of the different places."""
    if len(np.unique(y)) > len(np.unique(x)):
        x, y = y, x
    order = np.lexsort((y, x))
    x, y, least = x[order], y[order], np.inf
    for lag in range(1, len(x)):
        dx, dy = x[lag:] - x[:-lag], y[lag:] - y[:-lag]
        least = min(least, float(np.hypot(dx, dy).min()))
        if dx.min() >= least:
            break
    return least


class Boxes:
    """Boxes of coefficients: centre, half widths, counts inside, and the open places of all of them in one array."""

    def __init__(self, centre, half, m, b, sizes, at):
        self.centre, self.half, self.m, self.b, self.sizes, self.at = centre, half, m, b, sizes, at

    def __len__(self) -> int:
        return len(self.sizes)

    def owner(self) -> np.ndarray:
        return np.repeat(np.arange(len(self)), self.sizes)

    def take(self, rows: np.ndarray) -> Boxes:
        starts, sizes = (np.cumsum(self.sizes) - self.sizes)[rows], self.sizes[rows]
        at = np.repeat(starts - (np.cumsum(sizes) - sizes), sizes) + np.arange(sizes.sum())
        return Boxes(self.centre[rows], self.half[rows], self.m[rows], self.b[rows], sizes, self.at[at])

    def open_places(self, k: int) -> np.ndarray:
        start = int(self.sizes[:k].sum())
        return self.at[start : start + int(self.sizes[k])]


class Circles:
    """Places (those of the net first, in the order of their numbers) and the search for pairs over them."""

    #: Open places up to which the states of a box are counted one by one, and open places of the boxes that are handled at a time.
    LEAF, STEP = 10, 1 << 19

    def __init__(self, x, y, m, b, n_net: int, bounds: Bounds, direction: str, net_only: bool):
        self.x, self.y, self.m, self.b, self.n_net = x, y, m, b, n_net
        self.bounds, self.direction, self.net_only = bounds, direction, net_only
        self.all_m, self.all_b = float(m.sum()), float(b.sum())
        self.ceiling = Ceiling(bounds, self.all_m, self.all_b, bool((b >= m).all()))
        self.scale = 1.0 / max(np.ptp(x), np.ptp(y))
        self.mid = ((x.max() + x.min()) / 2, (y.max() + y.min()) / 2)
        u, v = (x - self.mid[0]) * self.scale, (y - self.mid[1]) * self.scale
        self.terms = np.stack([u * u + v * v, u, v, np.ones(len(u))])
        self.sizes = np.abs(self.terms)
        lines, along = (x, y) if len(np.unique(x)) < len(np.unique(y)) else (y, x)
        self.line = np.unique(lines, return_inverse=True)[1]
        self.rank = np.empty(len(x), np.int64)
        self.rank[np.lexsort((along, lines))] = np.arange(len(x))
        self.lined = self.line.max() < len(x) / 2
        # Order values of the nearest pair are off by about its distance's inverse times the unit of rounding.
        self.noise = max(1e-12, 1e-14 / (least_distance(x, y) * self.scale))

    def scores(self, m: np.ndarray, b: np.ndarray) -> np.ndarray:
        mf, bf = m / self.all_m, b / self.all_b
        return np.where(self.bounds.mask(mf, bf) & direction_mask(mf, bf, self.direction), phi_poisson_np(mf, bf), -np.inf)

    def coefficients(self, p, q, omega) -> np.ndarray:
        """Scaled coefficients, along the last axis, of the circle of places p, q and order value omega; -inf is the half-plane."""
        (_, px, py, _), (_, qx, qy, _) = self.terms[:, p], self.terms[:, q]
        dx, dy, flat = qx - px, qy - py, np.isneginf(omega)
        w = np.where(flat, -1.0, omega)
        round_ = np.where(flat, 0.0, 1.0)
        out = np.stack([round_, -round_ * (px + qx) + w * dy, -round_ * (py + qy) - w * dx, round_ * (px * qx + py * qy) - w * (dy * px - dx * py)], axis=-1)
        return out / np.abs(out).max(axis=-1, keepdims=True)

    @staticmethod
    def faces(parts: int = 4) -> tuple[np.ndarray, np.ndarray]:
        """Boxes that cover all coefficients."""
        centre, half = [], []
        for fixed, value in [(0, 1.0)] + [(d, s) for d in (1, 2, 3) for s in (1.0, -1.0)]:
            lo, hi = np.array([0.0, -1, -1, -1]), np.ones(4)
            free = [d for d in range(4) if d != fixed]
            for cell in np.ndindex(*[parts] * 3):
                c, h = np.zeros(4), np.zeros(4)
                c[fixed] = value
                for d, k in zip(free, cell):
                    h[d] = (hi[d] - lo[d]) / parts / 2
                    c[d] = lo[d] + h[d] * (2 * k + 1)
                centre.append(c)
                half.append(h)
        return np.array(centre), np.array(half)

    def _sorted_out(self, boxes: Boxes, owner: np.ndarray) -> Boxes:
        """The same boxes after a look at their open places."""
        f, r = np.zeros(len(owner)), np.full(len(owner), self.noise)
        for d in range(4):
            f += boxes.centre[owner, d] * self.terms[d][boxes.at]
            r += boxes.half[owner, d] * self.sizes[d][boxes.at]
        inside, still = f < -r, np.abs(f) <= r
        add = lambda w: np.bincount(owner[inside], w[boxes.at[inside]], len(boxes))
        return Boxes(boxes.centre, boxes.half, boxes.m + add(self.m), boxes.b + add(self.b), np.bincount(owner[still], minlength=len(boxes)), boxes.at[still])

    def first(self, centre: np.ndarray, half: np.ndarray) -> Boxes:
        k, n = len(centre), len(self.x)
        boxes = Boxes(centre, half, np.zeros(k), np.zeros(k), np.full(k, n), np.tile(np.arange(n, dtype=np.int32), k))
        return self._sorted_out(boxes, boxes.owner())

    def halve(self, boxes: Boxes) -> Boxes:
        owner, k = boxes.owner(), len(boxes)
        spread = boxes.half * np.stack([np.bincount(owner, s[boxes.at], k) for s in self.sizes], axis=1)
        d, rows = spread.argmax(axis=1), np.arange(k)
        half, move = boxes.half.copy(), np.zeros_like(boxes.half)
        half[rows, d] /= 2
        move[rows, d] = half[rows, d]
        twice = lambda v: np.concatenate([v, v])
        both = Boxes(np.concatenate([boxes.centre - move, boxes.centre + move]), twice(half), twice(boxes.m), twice(boxes.b), twice(boxes.sizes), twice(boxes.at))
        return self._sorted_out(both, np.concatenate([owner, owner + k]))

    def judge(self, boxes: Boxes, least: float) -> Boxes:
        """The boxes that may hold a state of at least that score, most promising last."""
        owner = boxes.owner()
        more = lambda w: np.bincount(owner, w[boxes.at], len(boxes))
        top = self.ceiling(boxes.m, boxes.m + more(self.m), boxes.b, boxes.b + more(self.b))
        top[more(self._net()) < 2] = -np.inf
        order = np.argsort(top, kind="stable")
        kept = boxes.take(order[(top[order] >= least - SLACK) & (top[order] > -np.inf)])
        return kept.take(np.flatnonzero(self.ceiling_by_lines(kept) >= least - SLACK)) if self.lined and len(kept) else kept

    def ceiling_by_lines(self, boxes: Boxes) -> np.ndarray:
        """Greatest score of the states of each box, from that a disk holds neighbours of a line of one x or one y.

        A convex score is at most its bilinear interpolation between the corners of the counts, which adds up over the open places but for the
        corners' own difference; so each line adds at most its run of greatest sum.
        """
        owner = boxes.owner()
        order = np.argsort(owner * len(self.x) + self.rank[boxes.at], kind="stable")
        at = boxes.at[order]
        more = lambda w: np.bincount(owner, w[at], len(boxes))
        rest = self.b - self.m if self.ceiling.nested else self.b
        m0, r0 = boxes.m, boxes.b - boxes.m if self.ceiling.nested else boxes.b
        m1, r1 = m0 + more(self.m), r0 + more(rest)
        phi = lambda m, r: phi_poisson_np(m / self.all_m, np.minimum((m + r if self.ceiling.nested else r) / self.all_b, 1.0))
        base, by_m, by_r, both = phi(m0, r0), phi(m1, r0), phi(m0, r1), phi(m1, r1)
        sound = np.isfinite(base) & np.isfinite(by_m) & np.isfinite(by_r) & np.isfinite(both)
        each = lambda to, a, c: np.where(sound & (c > a), (np.where(sound, to, 0) - np.where(sound, base, 0)) / np.maximum(c - a, 1e-300), 0.0)
        gain = each(by_m, m0, m1)[owner] * self.m[at] + each(by_r, r0, r1)[owner] * rest[at]
        cross = np.where(sound, both, 0) - np.where(sound, by_m, 0) - np.where(sound, by_r, 0) + np.where(sound, base, 0)
        # Best runs of all lines at once: each starts so far below the one before that no least sum is carried over.
        new = np.concatenate([[True], (owner[1:] != owner[:-1]) | (self.line[at][1:] != self.line[at][:-1])])
        part, starts = np.cumsum(new) - 1, np.flatnonzero(new)
        sums = np.cumsum(gain)
        ahead = sums - gain
        own = ahead - ahead[starts][part]
        far = 2 * float(np.add.reduceat(np.abs(gain), starts).max()) + 1e-3
        least = np.minimum.accumulate(own - far * part) + far * part
        run = np.maximum.reduceat(own + gain - least, starts)
        total = np.bincount(owner[starts], np.maximum(run, 0.0), len(boxes))
        rounding = 1e-15 * (far * len(starts) + float(np.abs(gain).sum())) * int(np.bincount(owner[starts]).max())
        return np.where(sound, base + np.maximum(cross, 0.0) + total + rounding + 1e-10, np.inf)

    def _net(self) -> np.ndarray:
        return (np.arange(len(self.x)) < self.n_net).astype(float)

    def pieces(self, boxes: Boxes) -> list[Boxes]:
        """The boxes in order, as many at a time as have about STEP open places."""
        if not len(boxes):
            return []
        part = np.cumsum(boxes.sizes) // self.STEP
        return [boxes.take(np.flatnonzero(part == p)) for p in np.unique(part)]

    def _one_line(self, boxes: Boxes) -> np.ndarray:
        """Whether all open places of a box are on the line of its first and last one, as the sweep tells it."""
        starts, owner = np.cumsum(boxes.sizes) - boxes.sizes, boxes.owner()
        some = np.minimum(starts, len(boxes.at) - 1)
        p, q = boxes.at[some][owner], boxes.at[np.maximum(starts + boxes.sizes - 1, 0)][owner]
        x, y = self.x[boxes.at], self.y[boxes.at]
        off = (self.x[q] - self.x[p]) * (y - self.y[p]) - (self.y[q] - self.y[p]) * (x - self.x[p]) != 0
        return np.bincount(owner[off], minlength=len(boxes)) == 0

    def coarse(self, boxes: Boxes, least: float, size: int) -> Iterator[Boxes]:
        """The boxes halved until they have at most ``size`` open places."""
        stack = self.pieces(self.judge(boxes, least))
        while stack:
            boxes = stack.pop()
            small = boxes.sizes <= size
            if small.any():
                yield boxes.take(np.flatnonzero(small))
            if not small.all():
                stack += self.pieces(self.judge(self.halve(boxes.take(np.flatnonzero(~small))), least))

    def pairs(self, boxes: Boxes, least: float) -> tuple[dict[tuple[int, int], float], float]:
        """Pairs p < q of places that may reach the best score, each with its own (inf: not counted), and the best score known by now."""
        found: dict[tuple[int, int], float] = {}
        seen: set[bytes] = set()
        stack = self.pieces(self.judge(boxes, least))

        def note(p, q, phi):
            for key, v in zip(zip(p.tolist(), q.tolist()), phi.tolist()):
                if v > found.get(key, -np.inf):
                    found[key] = v

        while stack:
            boxes = self.judge(stack.pop(), least)
            if not len(boxes):
                continue
            few = boxes.sizes <= self.LEAF
            for at in np.array_split(np.flatnonzero(few)[::-1], max(1, int(few.sum()) // 256)):
                if len(at):
                    *states, least = self._leaves(boxes.take(at), least)
                    note(*states)
            line = ~few & self._one_line(boxes)
            for k in np.flatnonzero(line):
                at = boxes.open_places(k)
                key = hashlib.blake2b(at.tobytes() + boxes.m[k].tobytes() + boxes.b[k].tobytes(), digest_size=16).digest()
                if key not in seen:
                    seen.add(key)
                    *states, least = self._line(at, boxes.m[k], boxes.b[k], least)
                    note(*states)
            done = ~few & ~line & ((boxes.half * self.sizes.max(axis=1)).max(axis=1) <= self.noise / 4)
            for k in np.flatnonzero(done):
                at = boxes.open_places(k)
                p, q = np.triu_indices(int((at < self.n_net).sum()), 1)
                note(at[p], at[q], np.full(len(p), np.inf))
            rest = np.flatnonzero(~few & ~line & ~done)
            if len(rest):
                stack += self.pieces(self.judge(self.halve(boxes.take(rest)), least))
        return {k: v for k, v in found.items() if v >= least - SLACK}, least

    def _leaves(self, boxes: Boxes, least: float):
        """Pairs of boxes with few open places: every state whose circle is in its box, counted as the sweep counts."""
        k, t = len(boxes), self.LEAF
        at, real = np.zeros((k, t), int), np.arange(t)[None] < boxes.sizes[:, None]
        at[real] = boxes.at
        x, y = self.x[at], self.y[at]
        m, b = np.where(real, self.m[at], 0.0), np.where(real, self.b[at], 0.0)
        ends = real & (at < self.n_net)
        i, j = np.triu_indices(t, 1)
        box, pair = np.nonzero(ends[:, i] & ends[:, j])
        p, q = (box, i[pair]), (box, j[pair])
        px, py, qx, qy = (c[e][:, None] for e in (p, q) for c in (x, y))
        x, y, m, b = x[box], y[box], m[box], b[box]
        dx, dy = qx - px, qy - py
        cr = dx * (y - py) - dy * (x - px)
        dt = (x - px) * (x - qx) + (y - py) * (y - qy)
        with np.errstate(divide="ignore", invalid="ignore"):
            w = dt / cr + 0.0
        up, down, on = cr > 0, cr < 0, (cr == 0) & (dt <= 0)
        event = real[box] & (cr != 0) & (ends[box] if self.net_only else True)
        # States by their order value: the half-plane, then each event closed and just after; open places along the last axis.
        before = up[:, None, :] & (w[:, None, :] <= w[:, :, None])
        same = w[:, None, :] == w[:, :, None]
        after = before | (down[:, None, :] & (w[:, None, :] > w[:, :, None])) | on[:, None, :]
        closed = after | (down[:, None, :] & same)
        inside = np.concatenate([(down | on)[:, None, :], closed, after], axis=1)
        mc = boxes.m[box][:, None] + (inside * m[:, None, :]).sum(axis=2)
        bc = boxes.b[box][:, None] + (inside * b[:, None, :]).sum(axis=2)
        one = np.ones((len(box), 1), bool)
        omega = np.concatenate([np.full((len(box), 1), -np.inf), np.where(event, w, 0.0), np.where(event, w, 0.0)], axis=1)
        theta = self.coefficients(at[p][:, None], at[q][:, None], omega)
        apart = (np.abs(theta - boxes.centre[box][:, None, :]) - boxes.half[box][:, None, :]).max(axis=2)
        phi = np.where(np.concatenate([one, event, event], axis=1), self.scores(mc, bc), -np.inf)
        least = max(least, float(phi[apart <= 1e-14].max(initial=-np.inf)))
        phi = np.where(apart <= 1e-7, phi, -np.inf).max(axis=1, initial=-np.inf)
        keep = (phi >= least - SLACK) & (phi > -np.inf)
        return at[p][keep], at[q][keep], phi[keep], least

    def _line(self, at: np.ndarray, m: float, b: float, least: float):
        """Pairs of a box whose open places are on one line: a disk holds those between the two where its circle meets the line."""
        at = at[np.lexsort((self.y[at], self.x[at]))]
        cm, cb = (np.concatenate([[0.0], np.cumsum(w[at])]) for w in (self.m, self.b))
        ends = np.flatnonzero(at < self.n_net)
        out = [[], [], []]
        for rows in np.array_split(ends, max(1, len(ends) ** 2 // (1 << 22))):
            phi = self.scores(m + cm[ends + 1][None] - cm[rows][:, None], b + cb[ends + 1][None] - cb[rows][:, None])
            phi[rows[:, None] >= ends[None]] = -np.inf
            k = int(phi.argmax())
            if phi.ravel()[k] > least:  # counted over all places before others are left out for it
                r, c = divmod(k, len(ends))
                least = max(least, self.sweep(*sorted((int(at[rows[r]]), int(at[ends[c]])))))
            r, c = np.nonzero((phi >= least - SLACK) & (phi > -np.inf))
            p, q = at[rows[r]], at[ends[c]]
            for got, v in zip(out, (np.minimum(p, q), np.maximum(p, q), phi[r, c])):
                got.append(v)
        return *(np.concatenate(v) for v in out), least

    def sweep(self, p: int, q: int) -> float:
        """Best score of all states of a pair, as the scan counts them."""
        from scanspark.operators.disks import _sweep_pair

        net = (self.x[: self.n_net], self.y[: self.n_net]) if self.net_only else (None, None)
        _, _, mc, bc = _sweep_pair(self.x[p], self.y[p], self.x[q], self.y[q], self.x, self.y, self.m, self.b, *net)
        return float(self.scores(mc, bc).max(initial=-np.inf))
