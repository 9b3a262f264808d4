"""Grouping engines: one task per block with exact sequential moves, and a batched engine over score vectors for one giant block."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import grouping as g
from .steps import unit

#: Items of a block: its matrix has 4 bytes for a pair, 0.9 GB at most, and the tiles that it comes from hold half of that again.
BLOCK_ITEMS = 15_000
METHODS = ("relocate", "twin", "kmedoids", "pam", "kernighan_lin", "kernel", "kernel_repaired", "spectral", "random", "initial")


def block_distance(items: np.ndarray, p: np.ndarray, q: np.ndarray, d: np.ndarray, na: float = 1.0) -> np.ndarray:
    """Dense 32-bit distances from pairs; pairs that are absent are na apart."""
    out = np.full((len(items), len(items)), na, np.float32)
    np.fill_diagonal(out, 0.0)
    i, j = np.searchsorted(items, p), np.searchsorted(items, q)
    out[i, j] = out[j, i] = d
    return out


def from_tiles(rows: pd.DataFrame, na: float = 1.0) -> tuple[np.ndarray, np.ndarray]:
    """(items, dense 32-bit distances) of a block from its tiles, each written in place."""
    items = np.unique(np.concatenate([*rows.p, *rows.q]))
    if len(items) > BLOCK_ITEMS:
        raise ValueError(f"block {rows.block.iloc[0]} has {len(items)} items")
    out = np.empty((len(items), len(items)), np.float32)
    for p, q, raw in zip(rows.p, rows.q, rows.d, strict=True):
        i, j = np.searchsorted(items, p), np.searchsorted(items, q)
        d = np.frombuffer(raw, np.float32).reshape(len(p), len(q))
        d = np.where(np.isnan(d), np.float32(na), d)
        out[np.ix_(i, j)] = d
        out[np.ix_(j, i)] = d.T
    np.fill_diagonal(out, 0.0)
    return items, out


def run_method(method: str, d: np.ndarray, counts: np.ndarray, spec: g.GroupingSpec, start: np.ndarray | None = None) -> g.Result:
    """All methods from the same start: far-apart medoids filled in phases, unless one is given."""
    if start is None:
        start = g.random_groups(len(d), spec) if method == "random" else g.initial_groups(d, counts, spec)
    label = start.argmax(1)
    if method == "relocate":
        return g.relocate(d, start, counts, spec)
    if method == "twin":
        return g.best_prefix(d, start, counts, spec)
    if method == "kmedoids":
        best, trace = g.kmedoids(d, label, spec.k)
        return g.Result(g.one_hot(best, spec.k), [g.cost(d, start), *[c for _, c in trace]], len(trace))
    if method == "pam":
        medoids, best, trace = g.pam(np.asarray(d, float), [int(m) for m in g.medoids_of(d, label, spec.k) if m >= 0])
        return g.Result(g.one_hot(best, spec.k), [g.cost(d, start), *trace], len(trace))
    if method == "kernighan_lin":
        best, trace = g.bisections(d, spec.k)
        return g.Result(g.one_hot(best, spec.k), [g.cost(d, start), *trace], len(trace))
    if method in ("kernel", "kernel_repaired"):
        best, it = g.kernel_kmeans(np.clip(1 - d / 2, 0, 1), label, spec.k)
        if method == "kernel_repaired":
            best = g.repair_sizes(d, best, spec.low, spec.high)
            k = int(best.max()) + 1
            return g.Result(g.one_hot(best, k), [g.cost(d, start), g.cost(d, g.one_hot(best, k))], it)
        return g.Result(g.one_hot(best, spec.k), [g.cost(d, start), g.cost(d, g.one_hot(best, spec.k))], it)
    if method == "spectral":
        best = g.spectral(np.clip(1 - d / 2, 0, 1), spec.k, spec.seed)
        return g.Result(g.one_hot(best, spec.k), [g.cost(d, start), g.cost(d, g.one_hot(best, spec.k))], 1)
    return g.Result(start, [g.cost(d, start)], 0)


def by_block(distance: DataFrame, series: DataFrame | None, spec: g.GroupingSpec, *, methods: tuple[str, ...] = ("relocate",), seeds: tuple[int, ...] = (1,), gaps: tuple[float, ...] = (0,), items_per_group: int | None = None, trials: int = 1) -> DataFrame:
    """Groups of every block, in one task per block; distance (block, p, q, d): pairs of items, or tiles of similarity.distance_tiles();
    series (block, item_id, period) for quality.

    Returns (block, method, seed, gap, item_id, group_id, moves, trace array<double>). A block over BLOCK_ITEMS items is refused: use batched().
    With items_per_group, k follows the block's size. With trials, a seeded run starts so many times, from `trials` seeds of its own, and the best result counts.
    """
    runs = [(m, s, float(x)) for m in methods for s in (seeds if m in ("relocate", "random") else seeds[:1]) for x in (gaps if m == "relocate" else gaps[:1])]
    tiled = dict(distance.dtypes)["d"] == "binary"

    def solve(rows: pd.DataFrame, slots: pd.DataFrame) -> pd.DataFrame:
        if not len(rows):
            return pd.DataFrame({c: [] for c in ("block", "method", "seed", "gap", "item_id", "group_id", "moves", "trace")})
        if tiled:
            items, dense = from_tiles(rows)
        else:
            items = np.unique(np.concatenate((rows.p, rows.q)))
            if len(items) > BLOCK_ITEMS:
                raise ValueError(f"block {rows.block.iloc[0]} has {len(items)} items")
            dense = block_distance(items, rows.p.to_numpy(), rows.q.to_numpy(), rows.d.to_numpy())
        counts = np.zeros((len(items), spec.cycle), np.int64)
        if len(slots):
            own = slots[np.isin(slots.item_id, items)]
            counts[np.searchsorted(items, own.item_id), own.slot.to_numpy(int)] = own.n
        out = []
        for method, seed, gap in runs:
            k = spec.k if items_per_group is None else max(2, len(items) // items_per_group)
            tried = [run_method(method, dense, counts, g.with_options(spec, seed=s, gap=gap, k=k)) for s in (range(seed * trials, (seed + 1) * trials) if trials > 1 else (seed,))]
            done = min(tried, key=lambda r: g.cost(dense, r.member))
            i, c = np.nonzero(done.member)
            n = len(i)
            out.append(pd.DataFrame({"block": [str(rows.block.iloc[0])] * n, "method": [method] * n, "seed": [seed] * n, "gap": [gap] * n, "item_id": items[i], "group_id": c, "moves": [done.moves] * n, "trace": [done.trace] * n}))
        return pd.concat(out)

    schema = "block string, method string, seed int, gap double, item_id long, group_id int, moves long, trace array<double>"
    if series is None:
        none = pd.DataFrame({"item_id": np.zeros(0, np.int64), "slot": np.zeros(0, np.int64), "n": np.zeros(0, np.int64)})
        return distance.groupBy("block").applyInPandas(lambda rows: solve(rows, none), schema)
    slots = series.select(F.col("block").cast("string").alias("block"), "item_id", (F.col("period") % spec.cycle).alias("slot")).groupBy("block", "item_id", "slot").agg(F.count(F.lit(1)).alias("n"))
    return distance.withColumn("block", F.col("block").cast("string")).groupBy("block").cogroup(slots.groupBy("block")).applyInPandas(solve, schema)


#: Items that lack the same periods are a class from so many on: distances to and from it are summed up without its pairs. The second number is for those
#: that are summed up, as that takes one pass over the rows for each of their classes.
CLASS, OTHERS = 16, 4


class Correlations:
    """block_distance() of series as the engines use it (product with memberships, one column, the columns of some rows), without the matrix: memory is
    linear in items.

    y: (items, periods) with NaN. Distances are 1 - correlation in 32 bits; na where periods are too few or a side is constant.
    """

    def __init__(self, y: np.ndarray, min_overlap: int = 3, na: float = 1.0, most: int = 1 << 18):
        seen = ~np.isnan(y)
        self.min_overlap, self.na, self.most = min_overlap, na, most
        _, first, self.kind = np.unique(np.packbits(seen, 1), axis=0, return_index=True, return_inverse=True) if len(y) else (None, np.zeros(0, int), np.zeros(0, int))
        self.kind, self.kinds = self.kind.reshape(-1), seen[first].astype(float)
        x = np.where(seen, y - (np.where(seen, y, 0.0).sum(1) / np.maximum(1, seen.sum(1)))[:, None], 0.0)
        length = np.sqrt((x * x).sum(1))
        varied = (np.where(seen, y, -np.inf).max(1, initial=-np.inf) > np.where(seen, y, np.inf).min(1, initial=np.inf)) & (length > 0)
        self.x, self.whole = np.where(varied[:, None], x / np.where(varied, length, 1.0)[:, None], 0.0), varied.astype(float)

    def __len__(self) -> int:
        return len(self.x)

    def part(self, rows: np.ndarray) -> _Rows:
        return _Rows(self, rows)

    def strips(self, rows: np.ndarray, to: np.ndarray):
        """(some of rows, their distances to the items to), of a bounded size."""
        step = max(1, self.most // max(1, len(to)))
        for at in range(0, len(rows), step):
            own = self.part(rows[at : at + step])
            yield own.rows, own.to(to)

    def __getitem__(self, at: int | tuple) -> np.ndarray:
        rows, i = at if isinstance(at, tuple) else (slice(None), at)
        found = self.part(np.arange(len(self))[rows]).to(np.atleast_1d(i))
        return found if isinstance(i, list) else found[:, 0]

    def __matmul__(self, m: np.ndarray) -> np.ndarray:
        return self.sums(np.arange(len(self)), np.arange(len(self)), np.asarray(m, float))

    def _by_kind(self, rows: np.ndarray, least: int) -> tuple[list[_Rows], np.ndarray]:
        """The classes of so many rows at least, and the other rows."""
        size = np.bincount(self.kind[rows], minlength=len(self.kinds))
        return [self.part(rows[self.kind[rows] == k]) for k in np.flatnonzero(size >= least)], rows[size[self.kind[rows]] < least]

    def sums(self, rows: np.ndarray, items: np.ndarray, weights: np.ndarray) -> np.ndarray:
        """Distances of rows to items times the items' weights; rows are ascending."""
        out = np.zeros((len(self), weights.shape[1]))
        at = np.zeros(len(self), np.int64)
        left, few = self._by_kind(rows, CLASS)
        order = np.argsort(items, kind="stable")
        items, weights = items[order], weights[order]
        first = np.flatnonzero(np.diff(items, prepend=-1))
        items, weights = items[first], np.add.reduceat(weights, first) if len(first) else weights
        at[items] = np.arange(len(items))
        right, rest = self._by_kind(items, OTHERS)
        for u in left:
            for v in right:
                out[u.rows] += self._class_sums(u, v, weights[at[v.rows]])
            for own, d in self.strips(u.rows, rest):
                out[own] += d.astype(float) @ weights[at[rest]]
            inside = u.rows[np.isin(u.rows, np.concatenate([np.zeros(0, np.int64), *[v.rows for v in right]]))]
            undefined = np.isnan(u.side(u.kind[0])[1])[np.searchsorted(u.rows, inside)]
            out[inside[undefined]] -= self.na * weights[at[inside[undefined]]]  # an item is no distance from itself
        for own, d in self.strips(few, items):
            out[own] += d.astype(float) @ weights
        return out[rows]

    def _class_sums(self, u: _Rows, v: _Rows, weights: np.ndarray) -> np.ndarray:
        """sums() of two classes: a correlation is a product of unit vectors, and so is a sum of correlations."""
        cells = self.kinds[u.kind[0]] * self.kinds[v.kind[0]]
        length, (sx, theirs) = u.side(v.kind[0])[1], v.side(u.kind[0])
        known, fine = ~np.isnan(length), ~np.isnan(theirs)
        share = np.where(fine, theirs, 0.0)[:, None] * weights
        total = cells[:, None] * (v.x.T @ share - (sx / max(1.0, cells.sum())) @ share)
        both = known[:, None] * (fine @ weights)
        return both - np.where(known, length, 0.0)[:, None] * (u.x @ total) + self.na * (weights.sum(0) - both)


class _Rows:
    """Some rows of Correlations."""

    def __init__(self, d: Correlations, rows: np.ndarray):
        self.d, self.rows, self.x, self.kind, self.whole, self.sides = d, rows, d.x[rows], d.kind[rows], d.whole[rows], {}

    def __len__(self) -> int:
        return len(self.rows)

    def __getitem__(self, at: tuple) -> np.ndarray:
        rows, i = at
        return self.to(self.rows[i : i + 1])[rows, 0]

    def side(self, kind: int) -> tuple[np.ndarray, np.ndarray]:
        """Sums of the rows over the cells that items of this kind have too, and one by the rows' length there; NaN where there is no correlation."""
        if kind not in self.sides:
            kinds, d = self.d.kinds, self.d
            n, lack = (kinds @ kinds[kind])[self.kind], np.flatnonzero(kinds[kind] == 0)
            left = self.x[:, lack]  # a row is centred over all its cells and of length one: its sums over common ones lack these
            sx, sxx = -left.sum(1), self.whole - (left * left).sum(1)
            weak = np.flatnonzero(sxx < 1e-6)
            common = np.delete(self.x[weak], lack, 1)
            sx[weak], sxx[weak] = common.sum(1), (common * common).sum(1)
            vx = sxx - sx * sx / np.maximum(1, n)
            good = (vx > 1e-12) & (n >= d.min_overlap)
            if len(self.sides) > 7:
                self.sides.clear()
            self.sides[kind] = sx, np.where(good, 1 / np.sqrt(np.where(good, vx, 1.0)), np.nan)
        return self.sides[kind]

    def to(self, items: np.ndarray) -> np.ndarray:
        """Distances to these items."""
        d, kind = self.d, self.d.kind[items]
        out = np.empty((len(self), len(items)), np.float32)
        for k in np.unique(kind):
            at = np.flatnonzero(kind == k)
            y, (sx, length) = d.x[items[at]], self.side(k)
            n, sy, syy = np.maximum(1, d.kinds @ d.kinds[k])[:, None], d.kinds @ y.T, d.kinds @ (y * y).T  # by kind of row
            vy = syy - sy * sy / n
            theirs = np.where(vy > 1e-12, 1 / np.sqrt(np.where(vy > 1e-12, vy, 1.0)), np.nan)
            r = self.x @ y.T if len(at) > 1 else (self.x @ y[0])[:, None]
            r -= sx[:, None] * (sy / n)[self.kind]
            r *= length[:, None]
            r *= theirs[self.kind]
            gap = 1 - np.clip(r, -1, 1, out=r)
            gap[np.isnan(gap)] = d.na
            out[:, at] = gap
        if len(items) == 1:
            out[np.flatnonzero(self.rows == items[0]), 0] = 0.0
        else:
            out[self.rows[:, None] == items[None]] = 0.0
        return out


def with_partner(y: np.ndarray, min_overlap: int, step: int = 1024) -> np.ndarray:
    """Which rows share min_overlap cells or more with another row."""
    kinds, kind, count = np.unique(~np.isnan(y), axis=0, return_inverse=True, return_counts=True)
    found = np.zeros(len(kinds), bool)
    f = kinds.astype(float)
    for at in range(0, len(kinds), step):
        n = f[at : at + step] @ f.T >= min_overlap
        i = np.arange(len(n))
        n[i, at + i] &= count[at + i] > 1
        found[at : at + step] = n.any(1)
    return found[kind.ravel()]


def trials_of_series(series: DataFrame, spec: g.GroupingSpec, *, methods: tuple[str, ...] = ("random", "relocate"), seed: int = 1, trials: int = 5, min_overlap: int = 3) -> DataFrame:
    """by_block() with trials for one block of any size, from 1 - correlation of series: (method, item_id, group_id, moves, trace, cost) of the trial with the
    least cost of each method. Each trial is a task that holds all series, items x periods, but no pairs; a move takes one pass over those that may move next."""
    unknown = set(methods) - {"random", "relocate"}
    if unknown:
        raise ValueError(f"these need the matrix of pairs: {sorted(unknown)}")
    packed = series.groupBy("item_id").agg(F.sort_array(F.collect_list(F.struct("period", "value"))).alias("c")).select("item_id", F.col("c.period").alias("periods"), F.col("c.value").alias("values"))
    tried = F.array(*[F.struct(F.lit(m).alias("method"), F.lit(s).alias("trial")) for m in methods for s in range(seed * trials, (seed + 1) * trials)])

    def run(key: tuple, rows: pd.DataFrame) -> pd.DataFrame:
        rows = rows.sort_values("item_id", ignore_index=True)
        periods = np.unique(np.concatenate(rows.periods.to_numpy()))
        y = np.full((len(rows), len(periods)), np.nan)
        for row, at, values in zip(y, rows.periods, rows["values"], strict=True):
            row[np.searchsorted(periods, at)] = values
        met = with_partner(y, min_overlap)
        if not met.any():
            return pd.DataFrame({c: [] for c in ("method", "trial", "item_ids", "group_ids", "moves", "trace", "cost")})
        items, y = rows.item_id.to_numpy()[met], y[met]
        del rows
        d = Correlations(y, min_overlap)
        done = run_method(key[0], d, np.zeros((len(d), spec.cycle), np.int64), g.with_options(spec, seed=int(key[1])))
        i, c = np.nonzero(done.member)
        final = g.cost(d, done.member) if done.moves else done.trace[0]  # the start's
        return pd.DataFrame({"method": [key[0]], "trial": [key[1]], "item_ids": [items[i]], "group_ids": [c.astype(np.int32)], "moves": [done.moves], "trace": [done.trace], "cost": [final]})

    schema = "method string, trial int, item_ids array<long>, group_ids array<int>, moves long, trace array<double>, cost double"
    dealt = packed.select(F.explode(tried).alias("run"), "item_id", "periods", "values").select("run.*", "item_id", "periods", "values")
    best = dealt.groupBy("method", "trial").applyInPandas(run, schema).groupBy("method").agg(F.min_by(F.struct("item_ids", "group_ids", "moves", "trace", "cost"), F.struct("cost", "trial")).alias("b")).select("method", "b.*")
    return best.select("method", F.explode(F.arrays_zip("item_ids", "group_ids")).alias("x"), "moves", "trace", "cost").select("method", F.col("x.item_ids").alias("item_id"), F.col("x.group_ids").alias("group_id"), "moves", "trace", "cost")


def initial(series: DataFrame, spec: g.GroupingSpec, min_overlap: int = 3, na: float = 1.0) -> DataFrame:
    """(item_id, group_id): the start of by_block() for one block of any size, from 1 - correlation of series. Items are those with a partner; a pass over the
    pairs finds them, then each medoid takes a pass over the items, and one task holds items x groups distances."""
    from ..operators.objective import item_slots
    from ..operators.similarity import group_sums, packed, to_few
    from ..sources.scratch import checkpointed

    series = packed(series)
    near = group_sums(series, series.select("item_id", F.lit(0).alias("group_id")), min_overlap=min_overlap).select("item_id", F.array().cast("array<float>").alias("near"))
    near = checkpointed(near)
    chosen: list[int] = []
    while len(chosen) < spec.k:
        free = near.where(~F.col("item_id").isin(chosen))
        last = free.agg(F.max_by("item_id", F.struct(F.array_min("near"), -F.col("item_id"))).alias("m")).first()["m"]
        if last is None:
            break
        chosen.append(last)
        to = to_few(series, series.sparkSession.createDataFrame([(0, last)], "group_id int, medoid long"), min_overlap).select("item_id", "d")
        own = F.when(F.col("item_id") == last, 0.0).otherwise(F.coalesce("d", F.lit(na))).cast("float")
        near = checkpointed(near.join(to, "item_id", "left").select("item_id", F.concat("near", F.array(own)).alias("near")))
    rows = near.join(item_slots(series, spec.cycle).withColumnRenamed("counts", "slots"), "item_id").withColumn("block", F.lit(0))

    def run(rows: pd.DataFrame) -> pd.DataFrame:
        rows = rows.sort_values("item_id")
        items = rows.item_id.to_numpy()
        member = g.filled(np.stack(rows.near.to_numpy()).astype(np.float32), np.searchsorted(items, chosen).tolist(), np.stack(rows.slots.to_numpy()), spec)
        i, c = np.nonzero(member)
        return pd.DataFrame({"item_id": items[i], "group_id": c})

    return rows.groupBy("block").applyInPandas(run, "item_id long, group_id int")


def batched(scores: DataFrame, start: DataFrame, *, low: int, high: int, rounds: int = 60, per_round: int | None = None, seed: int = 1, tol: float = 1e-6, series: DataFrame | None = None, need: int = 0, cycle: int = 12, gap: int = 0) -> tuple[DataFrame, list[tuple[int, float, int]]]:
    """Relocation for squared Euclidean distances between score vectors, without a distance matrix; start (item_id, group_id) may hold an item in
    several groups.

    Group moments (groups x dims) give every item's summed distance to every group in one narrow stage. A round takes the winners of an
    exponential race per (old, new) group pair and keeps a set in which no group and no item occurs twice: gains of such moves
    add up exactly, so constraints hold and the cost never rises. With need, a group keeps that many observations of `series` (item_id, period) in
    every slot of the cycle; with gap, an item rests so many rounds after its move. The driver sees at most groups^2 rows. per_round=1 gives the
    sequential law.
    """
    from ..sources.scratch import checkpointed

    state = scores.select("item_id", F.col("t").cast("array<double>").alias("t")).join(start.select("item_id", "group_id"), "item_id").withColumn("rest", F.lit(0))
    if need > 0:
        slots = series.groupBy("item_id").agg(*[F.count(F.when(F.col("period") % cycle == s, 1)).alias(f"s{s}") for s in range(cycle)]).select("item_id", F.array(*[f"s{s}" for s in range(cycle)]).alias("slots"))
        state = state.join(slots, "item_id", "left").withColumn("slots", F.coalesce("slots", F.array_repeat(F.lit(0).cast("long"), cycle)))
    else:
        state = state.withColumn("slots", F.array().cast("array<long>"))
    state = checkpointed(state)
    trace: list[tuple[int, float, int]] = []
    spark = scores.sparkSession
    for it in range(rounds):
        long = state.select("group_id", F.posexplode("t").alias("dim", "x"))
        moments = long.groupBy("group_id", "dim").agg(F.count(F.lit(1)).alias("n"), F.sum("x").alias("s"), F.sum(F.col("x") * F.col("x")).alias("q")).collect()  # groups x dims
        groups: dict[int, list] = {}
        for r in moments:
            own = groups.setdefault(r["group_id"], [r["n"], {}, 0.0])
            own[1][r["dim"]] = r["s"]
            own[2] += r["q"]
        total = sum(2 * (n * q - sum(v * v for v in s.values())) for n, s, q in groups.values())
        held = {r["group_id"]: [r[f"s{s}"] for s in range(cycle)] for r in state.groupBy("group_id").agg(*[F.sum(F.col("slots")[s]).alias(f"s{s}") for s in range(cycle)]).collect()} if need > 0 else {}  # groups x slots
        table = F.broadcast(spark.createDataFrame([(c, int(n), [s[d] for d in sorted(s)], float(q), held.get(c, [])) for c, (n, s, q) in groups.items()], "g int, n long, s array<double>, q double, held array<long>"))
        dot = F.aggregate(F.zip_with("t", "s", lambda a, b: a * b), F.lit(0.0), lambda a, b: a + b)
        square = F.aggregate("t", F.lit(0.0), lambda a, b: a + b * b)
        here, mine = F.col("g") == F.col("group_id"), F.array_contains("mine", F.col("g"))
        several = state.groupBy("item_id").agg(F.collect_set("group_id").alias("mine"))  # at most the number of groups
        rows = state.join(several, "item_id").crossJoin(table).select("item_id", "group_id", "g", "n", "rest", "mine", "held", "slots", (F.col("n") * square - 2 * dot + F.col("q")).alias("m"))
        keeps = F.array_min(F.zip_with("held", "slots", lambda a, b: a - b)) >= need if need > 0 else F.lit(True)
        per = rows.groupBy("item_id", "group_id").agg(F.max("rest").alias("rest"), F.max(F.when(here, F.col("m"))).alias("here"), F.max(F.when(here, F.col("n"))).alias("n_here"), F.max(F.when(here, keeps)).alias("keeps"), F.min(F.when(~mine & (F.col("n") < high), F.struct("m", "g"))).alias("best"))
        gain = per.where((F.col("n_here") > low) & F.col("best").isNotNull() & F.col("keeps")).select("item_id", "group_id", "rest", F.col("best.g").alias("to"), (F.col("here") - F.col("best.m")).alias("wt")).where(F.col("wt") > tol)
        race = gain.withColumn("time", F.when(F.col("rest") == 0, -F.log(unit(f"{seed}:{it}", "item_id", "group_id")) / F.col("wt"))).groupBy("group_id", "to").agg(F.min(F.when(F.col("time").isNotNull(), F.struct("time", "item_id", "wt"))).alias("w"), F.count(F.lit(1)).alias("willing"))
        found = race.collect()
        winners = sorted((r["w"]["time"], r["w"]["item_id"], r["group_id"], r["to"], r["w"]["wt"]) for r in found if r["w"] is not None)
        used: set[int] = set()
        moved: set[int] = set()
        moves = []
        for _, item, a, b, wt in winners:
            if a not in used and b not in used and item not in moved and (per_round is None or len(moves) < per_round):
                used |= {a, b}
                moved.add(item)
                moves.append((item, a, b, wt))
        trace.append((it, total, len(moves)))
        if not found:
            break
        chosen = F.broadcast(spark.createDataFrame([(i, a, b) for i, a, b, _ in moves], "item_id long, group_id int, moved int"))
        rested = F.when(F.col("moved").isNotNull(), F.lit(gap)).otherwise(F.greatest(F.col("rest") - 1, F.lit(0)))
        state = state.join(chosen, ["item_id", "group_id"], "left").select("item_id", "t", F.coalesce("moved", "group_id").alias("group_id"), rested.alias("rest"), "slots")
        if it % 5 == 4:
            state = checkpointed(state)
    return state.select("item_id", "group_id"), trace


def kmeans(scores: DataFrame, k: int, max_iter: int = 100) -> tuple[DataFrame, list[float]]:
    """Centroid k-means of all items from far-apart seeds: ((item_id, group_id), objective per iteration). One narrow pass per seed and per iteration;
    the driver sees k rows of sums per task."""
    from ..sources.scratch import checkpointed

    rows = checkpointed(scores.select("item_id", F.col("t").cast("array<double>").alias("t")).where("t is not null"))
    first = rows.orderBy("item_id").first()
    if first is None:
        return rows.select("item_id", F.lit(0).alias("group_id")), []
    seeds = [np.array(first["t"])]
    while len(seeds) < k:
        far = rows.mapInPandas(_farthest(np.stack(seeds)), "d double, item_id long, t array<double>").orderBy(F.desc("d"), "item_id").first()
        if far["d"] <= 0:
            break  # fewer different points than groups
        seeds.append(np.array(far["t"]))
    before, trace = np.stack(seeds), []
    centre = _means(rows, before, before)[0]
    for _ in range(max_iter):
        new, objective, changed = _means(rows, centre, before)
        trace.append(objective)
        before = centre
        if not changed:
            break
        centre = new
    return rows.mapInPandas(_labels(before), "item_id long, group_id int"), trace


def _nearest_of(x: np.ndarray, centre: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Squared distance to, and number of, each row's nearest centre; a centre that is not finite has no items."""
    d2 = np.stack([((x - c) ** 2).sum(1) if np.isfinite(c).all() else np.full(len(x), np.inf) for c in centre], 1)
    label = d2.argmin(1)
    return d2[np.arange(len(x)), label], label


def _farthest(seeds: np.ndarray):
    def run(batches):
        for own in batches:
            if len(own):
                d2, _ = _nearest_of(np.stack(own.t.to_numpy()), seeds)
                d2 = np.round(d2, 12)
                at = np.lexsort((own.item_id.to_numpy(), -d2))[0]
                yield pd.DataFrame({"d": [d2[at]], "item_id": [own.item_id.iloc[at]], "t": [own.t.iloc[at]]})

    return run


def _labels(centre: np.ndarray):
    def run(batches):
        for own in batches:
            if len(own):
                yield pd.DataFrame({"item_id": own.item_id, "group_id": _nearest_of(np.stack(own.t.to_numpy()), centre)[1].astype(np.int32)})

    return run


def _means(rows: DataFrame, centre: np.ndarray, before: np.ndarray) -> tuple[np.ndarray, float, int]:
    """Means of the items nearest to each centre, their summed squared distance, and how many items were nearest to another centre before."""
    k, dims = centre.shape

    def run(batches):
        n, s, total, changed = np.zeros(k), np.zeros((k, dims)), 0.0, 0
        for own in batches:
            if len(own):
                x = np.stack(own.t.to_numpy())
                d2, label = _nearest_of(x, centre)
                n += np.bincount(label, minlength=k)
                np.add.at(s, label, x)
                total += d2.sum()
                changed += int((label != _nearest_of(x, before)[1]).sum())
        yield pd.DataFrame({"n": [n], "s": [s.ravel()], "total": [total], "changed": [changed]})

    parts = rows.mapInPandas(run, "n array<double>, s array<double>, total double, changed long").collect()  # one row per task
    n, s = sum(np.array(r["n"]) for r in parts), sum(np.array(r["s"]) for r in parts).reshape(k, dims)
    with np.errstate(invalid="ignore", divide="ignore"):
        mean = np.where(n[:, None] > 0, s / n[:, None], np.inf)
    return mean, float(sum(r["total"] for r in parts)), sum(r["changed"] for r in parts)
