"""Intervals with counts: the two rank measures, the pruning rule, and the window that must hold the answer.

Entries have an interval [f_lo, f_hi] of scores and a count. omega_low(e) counts entries that begin at or below e's upper end, omega_high(e) those that end at or
above e's lower end. An entry goes low if fewer than k points can be at or below its upper end, and high if fewer than n - k + 1 can be at or above its lower end.
Equivalently: with L the least v such that the counts with f_lo <= v reach k, and U the same for f_hi, the kth score lies in [L, U], and an entry
stays exactly if its interval meets [L, U]. Both ends are tie-safe. The array forms serve the driver's frontier (bounded by the manifest),
the DataFrame forms a manifest of any size.
"""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..sources.tables import work_path

#: values next to a hint that are sorted first
NEAR = 64
#: points that come one leaf after the other are sorted among so many
FRESH = 1024


def omega_low(f_lo: np.ndarray, f_hi: np.ndarray, cnt: np.ndarray) -> np.ndarray:
    """Counts of the entries that begin at or below each upper end: one sort and a running sum."""
    order = np.argsort(f_lo, kind="stable")
    total = np.concatenate([[0], np.cumsum(cnt[order])])
    return total[np.searchsorted(f_lo[order], f_hi, side="right")]


def omega_high(f_lo: np.ndarray, f_hi: np.ndarray, cnt: np.ndarray) -> np.ndarray:
    order = np.argsort(f_hi, kind="stable")
    total = np.concatenate([[0], np.cumsum(cnt[order])])
    return total[-1] - total[np.searchsorted(f_hi[order], f_lo, side="left")]


def omega_incremental(f_lo: np.ndarray, f_hi: np.ndarray, cnt: np.ndarray) -> np.ndarray:
    """omega_low by walking both ends in order and adding only what each step brings in."""
    begins, ends, out = np.argsort(f_lo, kind="stable"), np.argsort(f_hi, kind="stable"), np.empty(len(cnt), cnt.dtype)
    at, total = 0, cnt.dtype.type(0)
    for e in ends:
        while at < len(begins) and f_lo[begins[at]] <= f_hi[e]:
            total += cnt[begins[at]]
            at += 1
        out[e] = total
    return out


def weighted_rank(values: np.ndarray, cnt: np.ndarray, k: float) -> float:
    """The least value at which the counts of values up to it reach k; the largest if they never do."""
    order = values.argsort(kind="stable")
    at = int(cnt[order].cumsum().searchsorted(k - 1e-9))
    return float(values[order[min(at, len(order) - 1)]])


def rank_near(values: np.ndarray, cnt: np.ndarray, k: float, hint: float) -> float:
    """weighted_rank of whole counts, which add up to the same in any order, by sorting only the NEAR values next to a hint; where the answer lies further off, those on its side. Any hint will do."""
    under = values < hint
    before = cnt[under].sum()
    if down := before >= k - 1e-9:
        under, before = ~under, 0.0
    own, weight = values[~under], cnt[~under]
    if len(own) <= 2 * NEAR:
        return weighted_rank(own, weight, k - before) if len(own) else weighted_rank(values, cnt, k)
    at = len(own) - NEAR if down else NEAR - 1
    cut = np.partition(own, at)[at]
    low = own < cut if down else own <= cut
    count = before + weight[low].sum()
    if count < k - 1e-9 and not low.all():
        low, before = ~low, count
    return weighted_rank(own[low], weight[low], k - before)


def feasible_window(f_lo: np.ndarray, f_hi: np.ndarray, cnt: np.ndarray, k: float) -> tuple[float, float]:
    return weighted_rank(f_lo, cnt, k), weighted_rank(f_hi, cnt, k)


def rank_bounds(f_lo: np.ndarray, f_hi: np.ndarray, cnt: np.ndarray, value: float) -> tuple[int, int]:
    """(at least, at most) so many points score at or below value."""
    return int(cnt[f_hi <= value].sum()), int(cnt[f_lo <= value].sum())


@dataclass
class Frontier:
    """The unresolved entries of one query. `ident` names an entry (a node, or -1 for a point); `level` is -1 for points."""

    k: float
    n: float
    f_lo: np.ndarray
    f_hi: np.ndarray
    cnt: np.ndarray
    level: np.ndarray
    ident: np.ndarray
    low: float = 0  # counts that went low
    high: float = 0
    reserve: list = field(default_factory=list)  # what went high, for a later and larger rank
    peak: int = 0
    whole: bool = False  # counts are whole numbers: the window is looked for next to the last one
    last: tuple[float, float] | None = None

    FIELDS = ("f_lo", "f_hi", "cnt", "level", "ident")

    @property
    def held(self) -> int:
        """Entries, with those in reserve."""
        return len(self.cnt) + sum(len(x["cnt"]) for x in self.reserve)

    def keep(self, mask: np.ndarray) -> None:
        for name in self.FIELDS:
            setattr(self, name, getattr(self, name)[mask])

    def add(self, **columns: np.ndarray) -> None:
        for name in self.FIELDS:
            setattr(self, name, np.concatenate([getattr(self, name), columns[name]]))
        self.peak = max(self.peak, len(self.cnt))

    def open(self, at: int, **columns: np.ndarray) -> None:
        """One entry goes, and what it holds comes."""
        for name in self.FIELDS:
            own = getattr(self, name)
            setattr(self, name, np.concatenate([own[:at], own[at + 1 :], columns[name]]))
        self.peak = max(self.peak, len(self.cnt))

    def window(self, sides: str = "both") -> tuple[float, float]:
        """Both ends; the upper one is infinite where only the low side is asked for."""
        k, ends = self.k - self.low, []
        for i, values in enumerate((self.f_lo, self.f_hi) if sides == "both" else (self.f_lo,)):
            ends.append(rank_near(values, self.cnt, k, self.last[i]) if self.whole and self.last else weighted_rank(values, self.cnt, k))
        self.last = (ends[0], ends[1] if sides == "both" else np.inf)
        return self.last

    def prune(self, sides: str = "both", hold: bool = False) -> tuple[float, float]:
        """Drop what cannot hold the answer; the last entry never goes, which estimated counts would allow."""
        low, up = self.window(sides)
        below = self.f_hi < low
        above = (self.f_lo > up) if sides == "both" else np.zeros(len(below), bool)
        gone = below | above
        if not gone.any():
            return low, up
        if gone.all():
            spared = int(np.argmax(self.f_hi))
            below[spared] = above[spared] = False
        self.low += self.cnt[below].sum()
        self.high += self.cnt[above].sum()
        if hold and above.any():
            self.reserve.append({name: getattr(self, name)[above] for name in self.FIELDS})
        self.keep(~(below | above))
        return low, up

    def restore(self, k: float) -> None:
        """For a larger rank: what went high comes back, what went low stays away."""
        self.k, self.high = k, 0
        for held in self.reserve:
            self.add(**held)
        self.reserve = []

    @property
    def nodes(self) -> np.ndarray:
        """Places of the nodes."""
        return np.flatnonzero(self.level >= 0)

    def low_entry(self) -> int:
        return int(np.argmin(self.f_hi))

    def high_entry(self) -> int:
        return int(np.argmax(self.f_lo))

    def low_end(self) -> float:
        """The least upper end."""
        return self.f_hi.min()

    def high_start(self) -> float:
        """The greatest lower end."""
        return self.f_lo.max()

    def pick(self, rule: str, phi: float, sides: str, rng: np.random.Generator) -> int:
        """The entry to open next; -1 if no node is left. The default is the largest node that overlaps the low (phi <= 0.5, or one side only) or high entry."""
        nodes = self.nodes
        if not len(nodes):
            return -1
        if rule == "fifo":
            return int(nodes[0])
        if rule == "random":
            return int(rng.choice(nodes))
        if rule == "widest":
            return int(nodes[np.argmax(self.f_hi[nodes] - self.f_lo[nodes])])
        overlap = self.f_lo[nodes] <= self.low_end()
        if rule == "max_component" and sides == "both" and phi > 0.5:
            overlap = self.f_hi[nodes] >= self.high_start()
        elif rule == "both_sides":
            overlap |= self.f_hi[nodes] >= self.high_start()
        own = nodes[overlap] if overlap.any() else nodes
        return int(own[np.argmax(self.cnt[own])])

    def low_resolved(self) -> float | None:
        """The score of the low entry if it and all that begin at or below it are points: the kth score, ties included."""
        e = self.low_entry()
        if self.level[e] >= 0 or (self.level[self.f_lo <= self.f_hi[e]] >= 0).any():
            return None
        return float(self.f_hi[e])

    def rest(self) -> float:
        """The answer where points only are left."""
        return weighted_rank(self.f_lo, self.cnt, min(self.k - self.low, self.cnt.sum()))


def rank_among(values: np.ndarray, cnt: np.ndarray, runs: Sequence[np.ndarray], k: float, hint: float) -> float:
    """weighted_rank of values with whole counts together with sorted runs of single values, by looking only between a hint and the answer. Any hint will do."""
    at = [int(x.searchsorted(hint, "right")) for x in runs]
    within = cnt @ (values <= hint) + sum(at)
    if within < k:  # up from the hint: a run gives no more values than are missing
        most, past, ahead = int(k - within), values > hint, [x[i:] for x, i in zip(runs, at, strict=True)]
        if ends := [x[most - 1] for x in ahead if len(x) >= most]:
            end = min(ends)
            past &= values <= end
            ahead = [x[: min(most, int(x.searchsorted(end, "right")))] for x in ahead]
        own, weight = np.concatenate([values[past], *ahead]), np.concatenate([cnt[past], np.ones(sum(map(len, ahead)))])
        if not len(own):  # the counts don't reach k
            return float(max([*values, *(x[-1] for x in runs if len(x))]))
        return weighted_rank(own, weight, k - within) if len(own) <= 2 * NEAR else rank_near(own, weight, k - within, hint)
    at = [int(x.searchsorted(hint, "left")) for x in runs]
    past = values < hint
    over = cnt @ past + sum(at) - k
    if over < 0:
        return hint
    # down from the hint: the largest value with more than what is over from it to the hint
    most, behind = int(over) + 1, [x[:i] for x, i in zip(runs, at, strict=True)]
    if ends := [x[-most] for x in behind if len(x) >= most]:
        end = max(ends)
        past &= values >= end
        behind = [x[max(len(x) - most, int(x.searchsorted(end, "left"))) :] for x in behind]
    own, weight = np.concatenate([values[past], *behind]), np.concatenate([cnt[past], np.ones(sum(map(len, behind)))])
    return -(weighted_rank(-own, weight, most) if len(own) <= 2 * NEAR else rank_near(-own, weight, most, -hint))


@dataclass
class SplitFrontier(Frontier):
    """A frontier with whole counts: same window, drops and picks. Its points are held apart from its nodes, as two sorted runs, so an opening touches the nodes and the few points that the window moves over,
    however many lie inside it. The fields hold the nodes only, in the order in which they came."""

    points: np.ndarray = field(default_factory=lambda: np.empty(0))
    fresh: np.ndarray = field(default_factory=lambda: np.empty(0))  # the points that came last
    last: tuple[float, float] = (-np.inf, np.inf)
    steady: bool = False  # all that was opened since the last window, and what it held, lies inside: no end moves, nothing falls out

    @property
    def held(self) -> int:
        return super().held + len(self.points) + len(self.fresh) + sum(len(x["points"]) for x in self.reserve)

    @property
    def nodes(self) -> np.ndarray:
        return np.arange(len(self.cnt))

    def take(self, points: np.ndarray) -> None:
        """Points come in."""
        self.fresh = np.concatenate([self.fresh, points])
        self.fresh.sort(kind="stable")
        if len(self.fresh) > max(FRESH, len(self.points) // 64):
            self.points, self.fresh = np.concatenate([self.points, self.fresh]), self.fresh[:0]
            self.points.sort(kind="stable")

    def add(self, points: np.ndarray, **nodes: np.ndarray) -> None:
        super().add(**nodes)
        self.take(points)

    def restore(self, k: float) -> None:
        super().restore(k)
        self.steady = False

    def open(self, at: int, **columns: np.ndarray) -> None:
        low, up = self.last
        self.steady = self.steady and low < self.f_lo[at] and self.f_hi[at] < up and low < columns["f_lo"].min() and columns["f_hi"].max() < up
        if columns["level"][0] >= 0:
            super().open(at, **columns)
        else:  # a node holds nodes or points
            for name in self.FIELDS:
                own = getattr(self, name)
                setattr(self, name, np.concatenate([own[:at], own[at + 1 :]]))
            self.take(columns["f_lo"])

    def window(self, sides: str = "both") -> tuple[float, float]:
        k, runs = self.k - self.low, [x for x in (self.points, self.fresh) if len(x)]
        if not runs:
            return super().window(sides)
        self.last = (rank_among(self.f_lo, self.cnt, runs, k, self.last[0]), rank_among(self.f_hi, self.cnt, runs, k, self.last[1]) if sides == "both" else np.inf)
        return self.last

    def prune(self, sides: str = "both", hold: bool = False) -> tuple[float, float]:
        if self.steady:
            return self.last
        low, up = self.window(sides)
        self.steady = True
        below, above = self.f_hi < low, self.f_lo > up
        over = []
        for name in ("points", "fresh"):
            own = getattr(self, name)
            first, last = int(own.searchsorted(low, "left")), int(own.searchsorted(up, "right"))
            self.low, self.high = self.low + first, self.high + len(own) - last
            over.append(own[last:])
            setattr(self, name, own[first:last])
        gone = below | above
        if gone.any():
            self.low += self.cnt[below].sum()
            self.high += self.cnt[above].sum()
        if hold and (above.any() or any(map(len, over))):
            self.reserve.append({"points": np.concatenate(over)} | {name: getattr(self, name)[above] for name in self.FIELDS})
        if gone.any():
            self.keep(~gone)
        return low, up

    def low_end(self) -> float:
        return min([x[0] for x in (self.points, self.fresh) if len(x)] + ([self.f_hi.min()] if len(self.cnt) else []))

    def high_start(self) -> float:
        return max([x[-1] for x in (self.points, self.fresh) if len(x)] + ([self.f_lo.max()] if len(self.cnt) else []))

    def low_resolved(self) -> float | None:
        end = self.low_end()
        return None if (self.f_lo <= end).any() else float(end)

    def rest(self) -> float:
        return weighted_rank(own := np.concatenate([self.points, self.fresh]), np.ones(len(own)), min(self.k - self.low, len(own)))


# -- the same as tables


def running_total(df: DataFrame, order: list[str], value: str, out: str) -> DataFrame:
    """df with the running sum of value in an order (rows that tie get different totals): range partitions, sums inside them, and the sums of those before.

    No partition holds more than its share of the rows; the partition sums are one row each. The sorted rows are written once to the shared
    folder, since both uses must see the same partitions.
    """
    spark = df.sparkSession
    path = work_path(spark, "running")
    n = int(spark.conf.get("spark.sql.shuffle.partitions"))
    order = [*order, "__tie"]  # equal entries are spread, too
    df.withColumn("__tie", F.monotonically_increasing_id()).repartitionByRange(n, *order).sortWithinPartitions(*order).drop("__tie").withColumn("__at", F.monotonically_increasing_id()).withColumn("__part", F.shiftright("__at", 33)).write.parquet(path)
    rows = spark.read.parquet(path)
    sums = rows.groupBy("__part").agg(F.sum(value).alias("__sum"))  # a row for each partition
    before = sums.withColumn("__before", F.coalesce(F.sum("__sum").over(W.partitionBy(F.lit(0)).orderBy("__part").rowsBetween(W.unboundedPreceding, -1)), F.lit(0))).drop("__sum")
    own = F.sum(value).over(W.partitionBy("__part").orderBy("__at").rowsBetween(W.unboundedPreceding, 0))
    return rows.withColumn("__own", own).join(F.broadcast(before), "__part").withColumn(out, F.col("__own") + F.col("__before")).drop("__own", "__before", "__part", "__at")


def window_bounds(entries: DataFrame, ks: list[tuple[int, int]]) -> DataFrame:
    """(phi_ppm, l, u) for entries(f_lo, f_hi, cnt) and pairs (phi_ppm, k): two running sums serve all ranks."""
    spark = entries.sparkSession
    wanted = F.broadcast(spark.createDataFrame(ks, "phi_ppm long, k long"))
    ends = []
    for column, name in (("f_lo", "l"), ("f_hi", "u")):
        running = running_total(entries.select(column, "cnt"), [column], "cnt", "total")
        ends.append(running.join(wanted, F.col("total") >= F.col("k")).groupBy("phi_ppm").agg(F.min(column).alias(name)))
    return ends[0].join(ends[1], "phi_ppm")


def omegas(entries: DataFrame) -> DataFrame:
    """entries(cell, f_lo, f_hi, cnt) with omega_low and omega_high, by running sums over all interval ends."""
    begin = entries.select(F.col("f_lo").alias("v"), F.lit(0).alias("side"), "cnt", F.lit(None).cast("long").alias("cell"))
    ask = entries.select(F.col("f_hi").alias("v"), F.lit(1).alias("side"), F.lit(0).cast("long").alias("cnt"), "cell")
    low = running_total(begin.unionByName(ask), ["v", "side"], "cnt", "omega_low").filter("cell is not null").select("cell", "omega_low")
    end = entries.select((-F.col("f_hi")).alias("v"), F.lit(0).alias("side"), "cnt", F.lit(None).cast("long").alias("cell"))
    ask = entries.select((-F.col("f_lo")).alias("v"), F.lit(1).alias("side"), F.lit(0).cast("long").alias("cnt"), "cell")
    high = running_total(end.unionByName(ask), ["v", "side"], "cnt", "omega_high").filter("cell is not null").select("cell", "omega_high")
    return entries.join(low, "cell").join(high, "cell")


def omegas_by_definition(entries: DataFrame) -> DataFrame:
    """The same by comparing every pair of intervals: the quadratic definition, a baseline for small manifests."""
    a, b = entries.alias("a"), F.broadcast(entries.select(F.col("f_lo").alias("x"), F.col("f_hi").alias("y"), F.col("cnt").alias("c")))
    return a.join(b, (F.col("x") <= F.col("f_hi")) | (F.col("y") >= F.col("f_lo"))).groupBy("cell", "f_lo", "f_hi", "cnt").agg(F.sum(F.when(F.col("x") <= F.col("f_hi"), F.col("c")).otherwise(0)).alias("omega_low"), F.sum(F.when(F.col("y") >= F.col("f_lo"), F.col("c")).otherwise(0)).alias("omega_high"))
