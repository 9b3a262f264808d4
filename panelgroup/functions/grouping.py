"""Grouping methods on one block's dense distance matrix. Everything here runs inside one task.

A state is a boolean membership matrix (items, groups); an item may be in several groups.
"""

from __future__ import annotations

import copy
import hashlib
from dataclasses import dataclass, field, replace

import numpy as np


@dataclass(frozen=True)
class GroupingSpec:
    """k groups of low..high items; need: least f; lam: charge for an extra membership; gap: rounds an item rests after a move (int, or share of n).

    pair_moves: exchange two items where no single move gains any more; audit: check every rule after every move.
    """

    k: int
    low: int = 1
    high: int = 1 << 30
    need: int = 0
    lam: float = 1.0
    gap: float = 0
    explore: float = 0.0
    fallback: str = "none"
    allow_drop: bool = False
    tol: float = 1e-9
    window: int = 200
    max_iter: int = 100_000
    seed: int = 1
    cycle: int = 12
    trace_every: int = 1
    pair_moves: bool = False
    audit: bool = False


@dataclass
class Result:
    member: np.ndarray
    trace: list[float] = field(default_factory=list)
    moves: int = 0
    broken: int = 0  # moves after which a rule did not hold (counted with audit)


def uniform(seed: int, *parts) -> float:
    """Repeatable number in (0, 1): a task that is run again makes the same moves."""
    return (int(hashlib.md5(":".join(map(str, (seed, *parts))).encode()).hexdigest()[:13], 16) + 0.5) / 16**13


class Points:
    """Distances of points as the engines use them (product with memberships, one column), without the matrix: memory is linear in points."""

    def __init__(self, x: np.ndarray, squared: bool = False, most: int = 1 << 22):
        self.x, self.squared, self.most = np.asarray(x, float), squared, most

    def __len__(self) -> int:
        return len(self.x)

    def _to(self, i: int) -> np.ndarray:
        d2 = ((self.x - self.x[i]) ** 2).sum(1)
        return d2 if self.squared else np.sqrt(d2)

    def __getitem__(self, at: tuple) -> np.ndarray:
        rows, i = at
        return self._to(i)[rows]

    def __matmul__(self, m: np.ndarray) -> np.ndarray:
        x, xx = self.x, (self.x * self.x).sum(1)
        if self.squared:
            return xx[:, None] * m.sum(0) - 2 * x @ (x.T @ m) + xx @ m
        step = max(1, self.most // max(1, len(x)))
        return np.concatenate([np.sqrt(np.maximum(xx[i : i + step, None] + xx[None] - 2 * x[i : i + step] @ x.T, 0)) @ m for i in range(0, len(x), step)])


def product(d, m: np.ndarray, most: int = 1 << 22) -> np.ndarray:
    """d @ m in double precision; 32-bit distances are widened some rows at a time."""
    if not isinstance(d, np.ndarray) or d.dtype != np.float32:
        return d @ m
    step = max(1, most // max(1, len(d)))
    return np.concatenate([d[i : i + step].astype(float) @ m for i in range(0, len(d), step)]) if len(d) else np.zeros((0, m.shape[1]))


def cost(d: np.ndarray, member: np.ndarray) -> float:
    m = member.astype(float)
    return float((m * product(d, m)).sum())


def min_quality(counts: np.ndarray, member: np.ndarray) -> np.ndarray:
    """f per group: least count over the slots of the cycle; counts (items, slots)."""
    return (member.astype(np.int64).T @ counts).min(1)


def check(n: int, spec: GroupingSpec) -> None:
    if n < spec.k or n > spec.k * spec.high:
        raise ValueError(f"{n} items can't make {spec.k} groups of at most {spec.high}")


def farthest_first(d: np.ndarray, k: int, first: int = 0) -> list[int]:
    """k items, each farthest from those before it; ties go to the first."""
    chosen, near = [first], d[first].copy()
    while len(chosen) < k:
        near[chosen] = -np.inf
        chosen.append(int(near.argmax()))
        near = np.minimum(near, d[chosen[-1]])
    return chosen


def initial_groups(d: np.ndarray, counts: np.ndarray, spec: GroupingSpec, medoids: list[int] | None = None) -> np.ndarray:
    """Seed with far-apart medoids, then fill in four phases: size, quality up to lam, quality with overlap, everyone else."""
    check(len(d), spec)
    medoids = medoids or farthest_first(d, spec.k)
    return filled(d[:, medoids], medoids, counts, spec)


def filled(near: np.ndarray, medoids: list[int], counts: np.ndarray, spec: GroupingSpec) -> np.ndarray:
    """The four phases, from the distances of the items to the medoids only."""
    n, k = near.shape
    check(n, spec)
    member = np.zeros((n, k), bool)
    member[medoids, np.arange(k)] = True
    pairs = [(int(p) // k, int(p) % k) for p in np.argsort(near, axis=None, kind="stable")]
    free, sizes = ~member.any(1), member.sum(0)
    for i, c in pairs:  # phase 1
        if free[i] and sizes[c] < spec.low:
            member[i, c], free[i] = True, False
            sizes[c] += 1
    f = member.astype(np.int64).T @ counts
    for overlap in (False, True):  # phases 2 and 3
        for i, c in pairs:
            if member[i, c] or sizes[c] >= spec.high:
                continue
            if not overlap and (not free[i] or near[i, c] > spec.lam):
                continue
            if f[c].min() < spec.need or (overlap and sizes[c] < spec.low):
                member[i, c], free[i] = True, False
                sizes[c] += 1
                f[c] += counts[i]
    for i, c in pairs:  # phase 4
        if free[i] and sizes[c] < spec.high:
            member[i, c], free[i] = True, False
            sizes[c] += 1
    problems = feasible(member, counts, spec)
    if problems:
        raise ValueError("no feasible start: " + "; ".join(problems))
    return member


def random_groups(n: int, spec: GroupingSpec) -> np.ndarray:
    check(n, spec)
    order = sorted(range(n), key=lambda i: (hashlib.md5(f"{spec.seed}:{i}".encode()).hexdigest(), i))
    member = np.zeros((n, spec.k), bool)
    for at, i in enumerate(order):
        member[i, at * spec.k // n] = True
    return member


def feasible(member: np.ndarray, counts: np.ndarray, spec: GroupingSpec) -> list[str]:
    sizes, f = member.sum(0), min_quality(counts, member)
    out = [f"group {c} has {s} items" for c, s in enumerate(sizes) if not spec.low <= s <= spec.high]
    out += [f"group {c} has quality {x}" for c, x in enumerate(f) if x < spec.need]
    return out + [f"item {i} is in no group" for i in np.flatnonzero(~member.any(1))]


#: Two distances differ by RISE at most, so a move changes what an item gains by twice that. Taking the sums of part of the rows over costs about as much
#: as PART moves of all rows; it is done after PENDING moves at the latest.
RISE, PART, PENDING = 2.0, 12.0, 256


class _State:
    """What a move changes: item-group sums (two columns), sizes, slot counts per group."""

    def __init__(self, d: np.ndarray, member: np.ndarray, counts: np.ndarray, spec: GroupingSpec):
        self.d, self.counts, self.spec = d, counts, spec
        self.member = member.copy()
        self.sums = product(d, member.astype(float))
        self.sizes = member.sum(0)
        self.slots = member.astype(np.int64).T @ counts
        self.cost = float((self.member * self.sums).sum())
        self.others = np.where(self.member, np.inf, self.sums)  # sums to groups that an item isn't in
        self.best = self.others.argmin(1)

    def _refresh(self, groups: tuple[int, ...]) -> None:
        """The nearest other group of each item after some columns changed: rows whose nearest one changed are searched again, the others only compared."""
        if self.others.shape[1] == 2:
            for c in groups:
                self.others[:, c] = np.where(self.member[:, c], np.inf, self.sums[:, c])
            self.best = (self.others[:, 1] < self.others[:, 0]).astype(np.int64)
            return
        rows = np.arange(len(self.best))
        near = self.others[rows, self.best]
        again = np.isin(self.best, groups)
        for c in groups:
            own = np.where(self.member[:, c], np.inf, self.sums[:, c])
            self.others[:, c] = own
            closer = ~again & ((own < near) | ((own == near) & (c < self.best)))
            self.best[closer], near[closer] = c, own[closer]
        again = np.flatnonzero(again)
        self.best[again] = self.others[again].argmin(1)

    def offers(self, source: np.ndarray, keep_negative: bool = False) -> tuple[np.ndarray, np.ndarray]:
        """Weight and target of the best move of each item out of its source group; -inf where none is allowed."""
        spec, n = self.spec, len(self.d)
        rows = np.arange(n)
        room = self.sizes < spec.high
        if spec.fallback == "none":
            target, offered = self.best.copy(), self.others
        else:
            offered = np.where(room, self.others, np.inf)
            target = offered.argmin(1)
        gain = self.sums[rows, source] - offered[rows, target]
        ok = np.isfinite(gain) & room[target] & (self.sizes[source] > spec.low)
        if spec.need > 0:
            ok &= (self.slots[source] - self.counts).min(1) >= spec.need
        if spec.allow_drop:
            several = self.member.sum(1) > 1
            drop = self.sums[rows, source] + spec.lam / 2
            can = several & (self.sizes[source] > spec.low) & ((self.slots[source] - self.counts).min(1) >= spec.need)
            better = can & (drop > np.where(ok, gain, -np.inf))
            gain, target, ok = np.where(better, drop, gain), np.where(better, source, target), ok | can
        gain = np.where(ok, gain, -np.inf)
        return (gain if keep_negative else np.maximum(gain, 0.0)), target

    def move(self, i: int, a: int, b: int) -> None:
        """From group a to group b; a == b drops the membership."""
        self.cost -= 2 * (self.sums[i, a] - (self.sums[i, b] if a != b else 0.0))
        column = self.d[:, i]
        self.member[i, a] = False
        self.sums[:, a] -= column
        self.sizes[a] -= 1
        self.slots[a] -= self.counts[i]
        if a != b:
            self.member[i, b] = True
            self.sums[:, b] += column
            self.sizes[b] += 1
            self.slots[b] += self.counts[i]
        self._refresh((a, b) if a != b else (a,))

    def part(self, rows: np.ndarray) -> _State:
        """The state of some rows, of which alone it moves items and keeps sums."""
        own = copy.copy(self)
        own.d, own.counts, own.member, own.sums, own.others, own.best = self.d.part(rows), self.counts[rows], self.member[rows], self.sums[rows], self.others[rows], self.best[rows]
        own.sizes, own.slots = self.sizes.copy(), self.slots.copy()
        return own

    def settle(self, own: _State, rows: np.ndarray, moves: list[tuple[int, int, int]]) -> None:
        """Takes over part(rows) after its moves (item, from, to), which the sums of the other rows still lack."""
        self.member[rows], self.sums[rows], self.sizes, self.slots, self.cost = own.member, own.sums, own.sizes, own.slots, own.cost
        rest = np.ones(len(self.member), bool)
        rest[rows] = False
        change = np.zeros((len(moves), self.member.shape[1]))
        for at, (_, a, b) in enumerate(moves):
            change[at, a], change[at, b] = -1.0, 1.0
        if moves and rest.any():
            self.sums[rest] += self.d.sums(np.flatnonzero(rest), np.array([i for i, _, _ in moves]), change)
        self.others = np.where(self.member, np.inf, self.sums)
        self.best = self.others.argmin(1)

    def awake(self, most: int) -> tuple[np.ndarray, float]:
        """Rows to keep up to date, and by how much the gains of the others may rise before one of them can gain anything: the more rows, the later."""
        n = len(self.member)
        at = np.arange(n)
        gain = self.sums[at, self.member.argmax(1)] - self.others[at, self.best]
        below = np.sort(-gain[gain <= 0])
        best = (n + PART * n / most, np.inf)  # rows measured per move, and those taken over
        for share in (0.0, 0.02, 0.05, 0.1, 0.2, 0.3, 0.4, 0.6, 0.8):
            slack = float(below[int(share * (len(below) - 1))]) if len(below) else 0.0
            if slack > 2 * RISE:
                best = min(best, (n - len(below) + share * len(below) + PART * n / min(slack / RISE, most), slack))
        if np.isinf(best[1]):
            return at, np.inf
        return np.flatnonzero(gain > -best[1]), best[1]

    def holds(self) -> bool:
        spec = self.spec
        sizes = self.member.sum(0)
        return bool((sizes == self.sizes).all() and (sizes >= spec.low).all() and (sizes <= spec.high).all() and self.member.any(1).all() and (spec.need <= 0 or min_quality(self.counts, self.member).min() >= spec.need))

    def exchange(self) -> tuple[int, int, int, int] | None:
        """The exchange of two items of different groups (i, j, group of i, group of j) that gains most and keeps the quality; items in one group only."""
        n, one = len(self.d), self.member.sum(1) == 1
        own = self.member.argmax(1)
        here = self.sums[np.arange(n), own]
        away = self.sums[:, own]  # of i to the group of j
        gain = here[:, None] - away + here[None] - away.T + 2 * np.asarray(self.d, float)
        gain[(own[:, None] == own[None]) | ~one[:, None] | ~one[None]] = -np.inf
        for at in np.argsort(-gain, axis=None, kind="stable")[: 4 * n]:
            i, j = int(at) // n, int(at) % n
            if gain[i, j] <= 1e-9:
                return None
            a, b = int(own[i]), int(own[j])
            change = self.counts[j] - self.counts[i]
            if self.spec.need <= 0 or min((self.slots[a] + change).min(), (self.slots[b] - change).min()) >= self.spec.need:
                return i, j, a, b
        return None


def _sources(member: np.ndarray, rng: np.random.Generator) -> np.ndarray:
    """One of each item's groups, drawn anew: an item in one group has no choice."""
    single = member.argmax(1)
    for i in np.flatnonzero(member.sum(1) > 1):
        own = np.flatnonzero(member[i])
        single[i] = own[int(rng.integers(len(own)))]
    return single


def _seed(spec: GroupingSpec) -> int:
    return int(hashlib.md5(f"relocate:{spec.seed}".encode()).hexdigest()[:12], 16)


def _relocate_awake(d, member: np.ndarray, counts: np.ndarray, spec: GroupingSpec) -> Result:
    """relocate() of items in one group each, with distances that are measured when they are asked for. Items whose moves can't gain soon, as distances
    are 0 to 2, sleep: their sums take over the moves of a while together, in one product. The draws are those of relocate()."""
    whole = _State(d, member, counts, spec)
    rng = np.random.default_rng(_seed(spec))
    out, mark, it, done = Result(member, [whole.cost]), whole.cost, 0, False
    while not done:
        rows, slack = whole.awake(PENDING)
        state, moves = whole.part(rows), []
        source, into, out_of = state.member.argmax(1), np.zeros(member.shape[1]), np.zeros(member.shape[1])
        while not done and len(moves) < PENDING and _rise(into, out_of) < slack - 1e-6:
            if it == spec.max_iter:
                done = True
                break
            it += 1
            weight, target = state.offers(source)
            total = weight.sum()
            if total <= 1e-12:
                done = True
                break
            i = int(min(np.searchsorted(np.cumsum(weight), rng.random() * total, "right"), len(rows) - 1))
            while weight[i] <= 0:
                i -= 1
            a, b = int(source[i]), int(target[i])
            state.move(i, a, b)
            source[i] = b
            moves.append((int(rows[i]), a, b))
            into[b] += 1
            out_of[a] += 1
            out.moves += 1
            if out.moves % spec.trace_every == 0:
                out.trace.append(state.cost)
            if it % spec.window == 0:
                done = mark - state.cost < spec.tol * max(1.0, abs(mark))
                mark = state.cost
        whole.settle(state, rows, moves)
    out.member = whole.member
    return out


def _rise(into: np.ndarray, out_of: np.ndarray) -> float:
    """How much more a move out of some group may gain after so many moves into and out of each: its sum rose, that of another one fell."""
    two = np.sort(out_of)[-2:]
    other = np.where(out_of == two[-1], two[0] if (out_of == two[-1]).sum() == 1 else two[-1], two[-1]) if len(out_of) > 1 else np.zeros(1)
    return float(RISE * (into + other).max())


def relocate(d: np.ndarray, member: np.ndarray, counts: np.ndarray, spec: GroupingSpec) -> Result:
    """Gain-weighted relocation: one item a round, drawn with chance proportional to what its move gains; constraints hold throughout."""
    if hasattr(d, "part") and not (spec.gap or spec.explore or spec.allow_drop or spec.pair_moves or spec.audit) and len(member) and (member.sum(1) == 1).all():
        return _relocate_awake(d, member, counts, spec)
    state = _State(d, member, counts, spec)
    n = len(d)
    rest = int(spec.gap * n) if 0 < spec.gap < 1 else int(spec.gap)
    cool = np.zeros(n, np.int64)
    rng = np.random.default_rng(_seed(spec))
    out = Result(member, [state.cost])
    mark = state.cost
    # memberships beyond one per item are charged; only drops change their number
    charge = lambda: spec.lam * (int(state.member.sum()) - n) if spec.allow_drop else 0.0
    out.trace[0] += charge()
    for it in range(1, spec.max_iter + 1):
        source = _sources(state.member, rng)
        weight, target = state.offers(source)
        frozen = cool > 0
        awake = np.where(frozen, 0.0, weight)
        total = awake.sum()
        cool = np.maximum(cool - 1, 0)
        if total <= 1e-12:
            if not frozen.any() or weight.sum() <= 1e-12:
                if spec.pair_moves and (pair := state.exchange()):
                    i, j, a, b = pair
                    state.move(i, a, b)
                    state.move(j, b, a)
                    out.moves += 1
                    out.trace.append(state.cost + charge())
                    continue
                break
            continue
        if spec.explore and rng.random() < spec.explore:
            able = np.flatnonzero(awake > 0)
            i = int(able[int(rng.integers(len(able)))])
        else:
            i = int(min(np.searchsorted(np.cumsum(awake), rng.random() * total, "right"), n - 1))
            while awake[i] <= 0:
                i -= 1
        state.move(i, int(source[i]), int(target[i]))
        cool[i] = rest
        out.moves += 1
        if spec.audit:
            out.broken += not state.holds()
        if out.moves % spec.trace_every == 0:
            out.trace.append(state.cost + charge())
        if it % spec.window == 0:
            if mark - state.cost < spec.tol * max(1.0, abs(mark)):
                break
            mark = state.cost
    out.member = state.member
    return out


def best_prefix(d: np.ndarray, member: np.ndarray, counts: np.ndarray, spec: GroupingSpec, allow_negative: bool = True) -> Result:
    """Deterministic twin: passes of best moves, each item once a pass, of which the prefix with the largest summed gain is kept."""
    out = Result(member.copy(), [cost(d, member)])
    for _ in range(100):
        state = _State(d, out.member, counts, spec)
        locked = np.zeros(len(d), bool)
        done: list[tuple[int, int, int]] = []
        gains: list[float] = []
        best, best_at, total = 0.0, 0, 0.0
        while not locked.all() and len(done) < len(d):
            source = state.member.argmax(1)
            gain, target = state.offers(source, keep_negative=True)
            gain = np.where(locked, -np.inf, gain)
            i = int(gain.argmax())
            if not np.isfinite(gain[i]) or (gain[i] <= 0 and not allow_negative):
                break
            before = state.cost
            state.move(i, int(source[i]), int(target[i]))
            locked[i] = True
            done.append((i, int(source[i]), int(target[i])))
            gains.append(before - state.cost)
            total += gains[-1]
            if total > best + 1e-12:
                best, best_at = total, len(gains)
        if best <= spec.tol * max(1.0, out.trace[-1]):
            break
        for (i, a, b), g in zip(done[:best_at], gains, strict=False):
            out.member[i, a] = False
            if a != b:
                out.member[i, b] = True
            out.trace.append(out.trace[-1] - g)
            out.moves += 1
    return out


def medoids_of(d: np.ndarray, label: np.ndarray, k: int, candidates: str = "members") -> np.ndarray:
    out = np.full(k, -1)
    for c in range(k):
        own = np.flatnonzero(label == c)
        if own.size:
            pool = own if candidates == "members" else np.arange(len(d))
            out[c] = pool[d[np.ix_(pool, own)].sum(1, dtype=float).round(9).argmin()]
    return out


def kmedoids(d: np.ndarray, label: np.ndarray, k: int, tol: float = 0.0, max_iter: int = 100, candidates: str = "members") -> tuple[np.ndarray, list[tuple[float, float]]]:
    """Labels, and per iteration (medoid cost, within-group cost)."""
    trace: list[tuple[float, float]] = []
    for _ in range(max_iter):
        m = medoids_of(d, label, k, candidates)
        live = np.flatnonzero(m >= 0)
        new = live[d[:, m[live]].argmin(1)]
        c = float(d[np.arange(len(d)), m[new]].sum())
        trace.append((c, cost(d, one_hot(new, k))))
        stop = (new == label).all() or (len(trace) > 1 and trace[-2][0] - c <= tol * trace[-2][0])
        label = new
        if stop:
            break
    return label, trace


def one_hot(label: np.ndarray, k: int) -> np.ndarray:
    out = np.zeros((len(label), k), bool)
    out[np.arange(len(label)), label] = True
    return out


def pam(d: np.ndarray, medoids: list[int], max_iter: int = 50) -> tuple[list[int], np.ndarray, list[float]]:
    """Swaps of a medoid and another item that lower the within-group cost most, until none does. All candidates of a slot are measured at once: those
    nearer to a candidate than to every other medoid leave their group for the candidate's."""
    medoids = list(medoids)
    k, n = len(medoids), len(d)
    label = d[:, medoids].argmin(1)
    trace = [cost(d, one_hot(label, k))]
    for _ in range(max_iter):
        best = (trace[-1] - 1e-9, -1, -1)
        for slot in range(k):
            others = [m for i, m in enumerate(medoids) if i != slot]
            place = np.array([i for i in range(k) if i != slot], np.int64)
            if others:
                own = d[:, others].argmin(1)
                near, inside = d[np.arange(n), np.array(others)[own]], np.where(own[:, None] == own[None], d, 0.0)
                joins = ((d < near[:, None]) | ((d == near[:, None]) & (slot < place[own])[:, None])).astype(float)
            else:
                inside, joins = np.zeros_like(d), np.ones((n, n))
            rest = inside.sum(1)
            total = rest.sum() - 2 * rest @ joins + (joins * ((inside + d) @ joins)).sum(0)
            total[medoids] = np.inf
            x = int(total.argmin())
            best = min(best, (float(total[x]), slot, x))
        if best[1] < 0:
            break
        medoids[best[1]] = best[2]
        trace.append(cost(d, one_hot(d[:, medoids].argmin(1), k)))
    return medoids, d[:, medoids].argmin(1), trace


def kernighan_lin(d: np.ndarray, in_a: np.ndarray, passes: int = 20) -> tuple[np.ndarray, list[float]]:
    """Two halves of equal size: passes of best swaps, best prefix kept."""
    side = in_a.copy()
    total = lambda s: float(d[np.ix_(s, s)].sum() + d[np.ix_(~s, ~s)].sum())
    trace = [total(side)]
    for _ in range(passes):
        s = side.copy()
        free = np.ones(len(d), bool)
        swaps, gain, best, best_at = [], 0.0, 0.0, 0
        while (free & s).any() and (free & ~s).any():
            a, b = np.flatnonzero(free & s), np.flatnonzero(free & ~s)
            to_a, to_b = d[:, s].sum(1, dtype=float), d[:, ~s].sum(1, dtype=float)
            g = 2 * ((to_a - to_b)[a][:, None] + (to_b - to_a)[b][None, :] + 2 * d[np.ix_(a, b)])
            i, j = np.unravel_index(g.argmax(), g.shape)
            x, y = int(a[i]), int(b[j])
            s[x], s[y] = False, True
            free[x] = free[y] = False
            gain += float(g[i, j])
            swaps.append((x, y))
            if gain > best + 1e-9:
                best, best_at = gain, len(swaps)
        if best_at == 0:
            break
        for x, y in swaps[:best_at]:
            side[x], side[y] = False, True
        trace.append(total(side))
    return side, trace


def kernel_kmeans(affinity: np.ndarray, label: np.ndarray, k: int, shift: float = 0.0, max_iter: int = 100) -> tuple[np.ndarray, int]:
    """Weighted kernel k-means whose kernel is that of the normalised cut. Returns labels and iterations; groups may become empty."""
    w = affinity.sum(1)
    for it in range(1, max_iter + 1):
        m = one_hot(label, k).astype(float)
        size = m.T @ w
        to = affinity @ m
        inner = (m * to).sum(0)
        with np.errstate(divide="ignore", invalid="ignore"):
            dist = -2 * (shift * m + to / w[:, None]) / size + (shift * size + inner) / size**2
        dist[:, size <= 0] = np.inf
        new = dist.round(12).argmin(1)
        if (new == label).all():
            return label, it
        label = new
    return label, max_iter


def spectral(affinity: np.ndarray, k: int, seed: int = 1) -> np.ndarray:
    """Leading eigenvectors of the normalised affinity, rows to unit length, then k-means from far-apart rows."""
    scale = 1 / np.sqrt(np.maximum(affinity.sum(1), 1e-12))
    _, v = np.linalg.eigh(affinity * scale[:, None] * scale[None, :])
    x = v[:, -k:]
    x = x / np.maximum(np.linalg.norm(x, axis=1, keepdims=True), 1e-12)
    return kmeans(x, farthest_label(x, k), k)[0]


def farthest_label(x: np.ndarray, k: int) -> np.ndarray:
    """Nearest of k far-apart rows, whose distances are computed as they are chosen: k passes over the rows, no matrix."""
    nearest, label = np.full(len(x), np.inf), np.zeros(len(x), np.int64)
    seed = 0
    for c in range(min(k, len(x))):
        own = ((x - x[seed]) ** 2).sum(1)
        closer = own < nearest
        nearest[closer], label[closer] = own[closer], c
        seed = int(nearest.argmax())
    return label


def bisections(d: np.ndarray, k: int, passes: int = 20) -> tuple[np.ndarray, list[float]]:
    """k groups of about equal size by halving the largest one again and again, each half improved by swaps; the within cost after each cut."""
    label, trace = np.zeros(len(d), np.int64), []
    for new in range(1, min(k, len(d))):
        own = np.flatnonzero(label == np.bincount(label).argmax())
        part, _ = kernighan_lin(np.asarray(d[np.ix_(own, own)], float), np.arange(len(own)) % 2 == 0, passes)
        label[own[~part]] = new
        trace.append(cost(d, one_hot(label, k)))
    return label, trace


def kmeans(x: np.ndarray, label: np.ndarray, k: int, max_iter: int = 100) -> tuple[np.ndarray, list[float]]:
    trace = []
    for _ in range(max_iter):
        centre = np.stack([x[label == c].mean(0) if (label == c).any() else np.full(x.shape[1], np.inf) for c in range(k)])
        dist = ((x[:, None] - centre[None]) ** 2).sum(-1)
        new = np.where(np.isfinite(dist), dist, np.inf).argmin(1)
        trace.append(float(dist[np.arange(len(x)), new].sum()))
        if (new == label).all():
            break
        label = new
    return label, trace


def repair_sizes(d: np.ndarray, label: np.ndarray, low: int, high: int) -> np.ndarray:
    """Split groups over `high` into equal runs by distance to their medoid; glue groups under `low` to the nearest with room."""
    out, new = np.zeros(len(label), np.int64), 0
    for c in np.unique(label):
        own = np.flatnonzero(label == c)
        m = own[d[np.ix_(own, own)].sum(1).argmin()]
        own = own[np.argsort(d[own, m], kind="stable")]
        for part in np.array_split(own, -(-len(own) // high)):
            out[part] = new
            new += 1
    while True:
        names, sizes = np.unique(out, return_counts=True)
        small = names[sizes < low]
        if not len(small) or len(names) < 2:
            return np.unique(out, return_inverse=True)[1]
        c = small[sizes[sizes < low].argmin()]
        own = out == c
        room = [g for g, s in zip(names, sizes, strict=True) if g != c and s + own.sum() <= high]
        if not room:
            return np.unique(out, return_inverse=True)[1]
        out[own] = min(room, key=lambda g: (d[np.ix_(own, out == g)].mean(), g))


def with_options(spec: GroupingSpec, **changes) -> GroupingSpec:
    return replace(spec, **changes)
