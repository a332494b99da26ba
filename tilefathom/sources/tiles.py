"""Counted tiles: points packed into Parquet tiles, and a manifest of boxes and counts for the tiles and their ancestors.

A leaf tile is a group of near points of about `tile_rows`; `fanout` consecutive entries of a level make one entry of the next, up to one root. Tile data are
sorted by tile and partitioned by zone (a run of consecutive tiles), so a scan of some tiles reads only their zones and row groups. The manifest has one row
an entry; up to MOST_ENTRIES it is held on the driver as arrays.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator, Sequence
from dataclasses import dataclass, replace
from functools import reduce
from math import ceil

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import from_arrow_schema

from ..functions.scores import Score
from .points import PointSet
from .tables import work_path

MOST_ENTRIES = 2_000_000
ROWS_A_PARTITION = 10_000_000
MOST_PAGE_ROWS = 20_000_000
#: points in one piece of a page on its way to a task
PIECE = 64


@dataclass
class Level:
    lo: np.ndarray
    hi: np.ndarray
    cnt: np.ndarray

    def __len__(self) -> int:
        return len(self.cnt)


def with_slab(df: DataFrame, x: str, cuts: pa.Table) -> DataFrame:
    """df with `__slab`: how many of its code's sorted cuts are below x, by a binary search of whole batches. cuts(code, cuts) travels as arrays, one number for each slab of each code: its steps as columns
    take the driver seconds and hundreds of MB to plan, and a function over an array of steps would be interpreted for each row."""
    cuts = cuts.sort_by("code")
    known = cuts["code"].to_numpy()
    shared = df.sparkSession.sparkContext.broadcast((known, np.concatenate([x.flatten().to_numpy() for x in cuts["cuts"].chunks]).reshape(len(known), -1)))

    @F.arrow_udf("int")
    def slab(code: pa.Array, x: pa.Array) -> pa.Array:
        codes, steps = shared.value
        own, values = np.minimum(np.searchsorted(codes, code.to_numpy()), len(codes) - 1), x.to_numpy()
        at, most = np.zeros(len(values), np.int32), steps.shape[1]
        for bit in reversed(range(most.bit_length())):
            more = at + (1 << bit)
            at = np.where((more <= most) & (steps[own, np.minimum(more, most) - 1] < values), more, at)
        return pa.array(at, pa.int32())

    return df.withColumn("__slab", slab("code", x))


def sort_tile_codes(df: DataFrame, dims: Sequence[str], tiles: int) -> DataFrame:
    """df with `code`: slabs of near equal counts along the first axis, each cut again along the next, and so on. Cuts are approximate quantiles: they decide the
    shape of tiles only. A level's cuts are as many numbers as it has slabs, the last as many as there are tiles, and pass the driver as Arrow columns."""
    slabs = max(1, round(tiles ** (1 / len(dims))))
    shares = [i / slabs for i in range(1, slabs)]
    out = df.withColumn("code", F.lit(0).cast("long"))
    if not shares:
        return out
    for c in dims:
        cuts = out.groupBy("code").agg(F.percentile_approx(c, shares, 10_000).alias("cuts")).toArrow()
        out = with_slab(out, c, cuts).withColumn("code", F.col("code") * slabs + F.col("__slab")).drop("__slab")
    return out


def morton_key(dims: Sequence[str], lo: Sequence[float], hi: Sequence[float], bits: int | None = None) -> Column:
    """Bits of the quantised coordinates, interleaved; of more axes than the key has bits only the first take part."""
    bits = bits or max(1, min(16, 62 // len(dims)))
    dims = dims[: 62 // bits]
    cells = [F.least(F.lit((1 << bits) - 1), F.floor((F.col(c) - a) / ((b - a) or 1.0) * (1 << bits))).cast("long") for c, a, b in zip(dims, lo, hi, strict=False)]
    parts = [F.shiftleft(F.shiftright(x, b).bitwiseAND(F.lit(1)), b * len(dims) + i) for b in range(bits) for i, x in enumerate(cells)]
    return reduce(lambda a, b: a.bitwiseOR(b), parts)


def grid_cell(dims: Sequence[str], g: int) -> Column:
    """Cell number in a grid of g cells an axis over [0, 1]."""
    cells = [F.floor(F.least(F.col(c) * g, F.lit(float(g - 1)))).cast("long") for c in dims]
    return reduce(lambda a, b: a * g + b, cells)


@dataclass
class TileTree:
    spark: SparkSession
    path: str
    dims: list[str]
    key: str | None
    n: int
    fanout: int
    zone_tiles: int
    ids: np.ndarray  # tile number of each leaf entry
    levels: list[Level]  # leaves first, the root last
    counted: bool = True

    # -- reading

    @property
    def height(self) -> int:
        return len(self.levels)

    @property
    def nodes(self) -> int:
        return sum(map(len, self.levels))

    @property
    def box(self) -> tuple[np.ndarray, np.ndarray]:
        return self.levels[-1].lo[0], self.levels[-1].hi[0]

    def root_interval(self, score: Score) -> tuple[float, float]:
        """The interval of the root's box: no data is read."""
        lo, hi = score.intervals(self.levels[-1].lo, self.levels[-1].hi)
        return float(lo[0]), float(hi[0])

    def children(self, level: int, entry: int) -> np.ndarray:
        return np.arange(entry * self.fanout, min((entry + 1) * self.fanout, len(self.levels[level - 1])))

    def points(self, entries: np.ndarray, columns: Sequence[str] | None = None) -> DataFrame:
        """Rows of some leaf tiles. Few tiles become a predicate that prunes zones and row groups, many a broadcast of their numbers (at most the manifest's)."""
        rows = self.spark.read.parquet(self.path)
        ids = self.ids[entries]
        columns = ["tile_id", *(columns or self.dims)]
        if len(ids) == len(self.ids):
            return rows.select(*columns)
        zones = np.unique(ids // self.zone_tiles)
        if len(zones) <= 2000:
            rows = rows.filter(F.col("zone").isin([int(z) for z in zones]))
        if len(ids) <= 2000:
            return rows.filter(F.col("tile_id").isin([int(i) for i in ids])).select(*columns)
        wanted = self.spark.createDataFrame([(int(i),) for i in ids], "tile_id long")
        return rows.join(F.broadcast(wanted), "tile_id", "left_semi").select(*columns)

    def scan_scored(self, entries: np.ndarray, score: Score, low: float | None = None, high: float | None = None, extra: Sequence[str] = ()) -> DataFrame:
        """(tile_id, score) of the points of some tiles, with scores in [low, high]; a range of scores also becomes a range of coordinates for the reader."""
        rows = self.points(entries, [*self.dims, *extra])
        if high is not None:
            rows = rows.filter(score.predicate(self.dims, high, *self.box))
        rows = rows.select("tile_id", score.column(self.dims).alias("score"), *extra)
        if low is not None:
            rows = rows.filter(F.col("score") >= low)
        return rows.filter(F.col("score") <= high) if high is not None else rows

    def pages(self) -> "Pages":
        """All points on the driver, by leaf: for a small tree at hand (MOST_PAGE_ROWS rows at most, checked). Queries use on_pages, which keeps points off the driver."""
        if self.n > MOST_PAGE_ROWS:
            raise ValueError(f"{self.n} rows are too many for pages on the driver")
        found = self.points(np.arange(len(self.ids))).toPandas().sort_values("tile_id", kind="stable")
        at = np.searchsorted(found["tile_id"].to_numpy(), self.ids)
        return Pages(found[self.dims].to_numpy(float), np.append(at, len(found)))

    def page_pieces(self) -> DataFrame:
        """(tile_id, points): the leaves' coordinates as bytes, in pieces of PIECE points at most, made where the tiles are read."""
        dims = len(self.dims)

        def packed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                ids = batch.column(0).to_numpy()
                if not len(ids):
                    continue
                first = np.flatnonzero(np.append(True, ids[1:] != ids[:-1]))
                place = np.arange(len(ids)) - np.repeat(first, np.diff(np.append(first, len(ids))))
                at = np.flatnonzero(place % PIECE == 0)
                points = np.column_stack([batch.column(1 + i).to_numpy() for i in range(dims)]).astype(float)
                ends = (np.append(at, len(ids)) * dims * 8).astype(np.int32)
                yield pa.RecordBatch.from_arrays([pa.array(ids[at], pa.int64()), pa.Array.from_buffers(pa.binary(), len(at), [None, pa.py_buffer(ends), pa.py_buffer(points)])], ["tile_id", "points"])

        return self.points(np.arange(len(self.ids))).mapInArrow(packed, "tile_id long, points binary")

    def on_pages(self, tasks: int, work: Callable[["TileTree", "Pages", int], list[tuple]], schema: pa.Schema) -> DataFrame:
        """The rows that work(tree, pages, task) returns in each of some tasks. Every task gets all points in one shuffle, up to MOST_PAGE_ROWS rows (checked: a worker holds them); the driver gets none.
        The tree travels without its session."""
        if self.n > MOST_PAGE_ROWS:
            raise ValueError(f"{self.n} rows are too many for the pages of a task")
        shared = self.spark.sparkContext.broadcast(replace(self, spark=None))

        def held(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            tree, task = shared.value, None
            begin = np.append(0, np.cumsum(tree.levels[0].cnt)).astype(np.int64)
            points, free = None, begin[:-1].copy()
            for batch in batches:
                if not batch.num_rows:
                    continue
                if points is None:
                    points = np.empty((tree.n, len(tree.dims)))
                task = batch.column(2)[0].as_py()
                for leaf, piece in zip(np.searchsorted(tree.ids, batch.column(0).to_numpy()), batch.column(1), strict=True):
                    own = np.frombuffer(piece.as_buffer(), float).reshape(-1, len(tree.dims))
                    points[free[leaf] : free[leaf] + len(own)] = own
                    free[leaf] += len(own)
            if task is None:
                return
            if (free != begin[1:]).any():
                raise ValueError("a task has not got each page once")
            rows = work(tree, Pages(points, begin), task)
            yield pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], f.type) for i, f in enumerate(schema)], schema=schema)

        pieces = self.page_pieces().withColumn("task", F.explode(F.sequence(F.lit(0), F.lit(tasks - 1))))
        return pieces.repartitionById(tasks, "task").mapInArrow(held, from_arrow_schema(schema))

    # -- manifest

    def manifest(self) -> DataFrame:
        """One row an entry: level, entry, parent, cnt, lo, hi."""
        rows = []
        for depth, level in enumerate(self.levels):
            for i in range(len(level)):
                parent = None if depth == self.height - 1 else i // self.fanout
                rows.append((depth, i, parent, int(level.cnt[i]) if self.counted else None, level.lo[i].tolist(), level.hi[i].tolist()))
        return self.spark.createDataFrame(rows, "level int, entry long, parent long, cnt long, lo array<double>, hi array<double>")

    def without_counts(self) -> "TileTree":
        """The same boxes with expected counts: a leaf has the mean occupancy, an inner entry that of its level (leaf mean times fanout to the power of the level)."""
        mean = self.n / len(self.levels[0])
        return replace(self, counted=False, levels=[Level(x.lo, x.hi, np.full(len(x), expected_count(depth, mean, self.fanout))) for depth, x in enumerate(self.levels)])

    def stats(self) -> DataFrame:
        rows = [(depth, len(x), int(x.cnt.sum()), float(x.cnt.mean()), int(x.cnt.max())) for depth, x in enumerate(self.levels)]
        return self.spark.createDataFrame(rows, "level int, entries long, points long, mean_count double, max_count long")

    def append(self, ps: PointSet, tile_rows: int) -> "TileTree":
        """More points of the same normalisation as new tiles behind the others; only they are packed and written, the inner levels are stacked anew."""
        first = (int(self.ids.max()) // self.zone_tiles + 1) * self.zone_tiles
        leaf = _write_tiles(ps, tile_rows, "str", self.path, self.zone_tiles, first, "append")
        ids, level = _leaf_arrays(leaf, self.dims)
        old = self.levels[0]
        both = Level(np.concatenate([old.lo, level.lo]), np.concatenate([old.hi, level.hi]), np.concatenate([old.cnt, level.cnt]))
        return replace(self, n=self.n + ps.n, ids=np.concatenate([self.ids, ids]), levels=stack_levels(both, self.fanout))

    def compact(self, tile_rows: int, layout: str = "str", path: str | None = None) -> "TileTree":
        """All points packed anew in another folder, as after many appends: one shuffle of the points. The old files stay."""
        rows = self.spark.read.parquet(self.path).drop("tile_id", "zone")
        return build_tiles(PointSet(rows, self.dims, self.key, self.n, *(x.tolist() for x in self.box)), tile_rows, self.fanout, layout, path)


@dataclass
class Pages:
    points: np.ndarray
    begin: np.ndarray

    def of(self, leaf: int) -> np.ndarray:
        return self.points[self.begin[leaf] : self.begin[leaf + 1]]


def page_capacity(d: int, page: int = 1024, number: int = 8) -> tuple[int, int]:
    """(points in a leaf, children of an inner node) that a page of so many bytes holds: coordinates and a record number, or a box, a page number and a count."""
    return page // (number * d + 4), page // (2 * number * d + 8)


def expected_count(level: int, leaf_mean: float, fanout: int) -> float:
    return leaf_mean * float(fanout) ** level


def stack_levels(leaf: Level, fanout: int) -> list[Level]:
    levels = [leaf]
    while len(levels[-1]) > 1:
        x = levels[-1]
        at = np.arange(0, len(x), fanout)
        levels.append(Level(np.minimum.reduceat(x.lo, at), np.maximum.reduceat(x.hi, at), np.add.reduceat(x.cnt, at)))
    return levels


def grid_levels(cells: DataFrame, dims: int, g: int) -> DataFrame:
    """(level, cell, cnt, lo0, hi0, ...) of a grid manifest and its ancestors of half the cells an axis, as one table."""
    coords = [F.floor(F.col("cell") / g ** (dims - 1 - i)) % g for i in range(dims)]
    current = cells.select(F.lit(0).alias("level"), *[c.cast("long").alias(f"g{i}") for i, c in enumerate(coords)], "cnt", *[f"{s}{i}" for i in range(dims) for s in ("lo", "hi")])
    out, size, level = current, g, 0
    while size > 1:
        size, level = size // 2, level + 1
        current = current.groupBy(*[F.floor(F.col(f"g{i}") / 2).alias(f"g{i}") for i in range(dims)]).agg(F.sum("cnt").alias("cnt"), *[f(f"{s}{i}").alias(f"{s}{i}") for i in range(dims) for s, f in (("lo", F.min), ("hi", F.max))]).withColumn("level", F.lit(level))
        out = out.unionByName(current)
    return out


def _write_tiles(ps: PointSet, tile_rows: int, layout: str, path: str, zone_tiles: int, first: int, mode: str) -> DataFrame:
    spark = ps.df.sparkSession
    n_tiles = max(1, ceil(ps.n / tile_rows))
    parts = max(1, min(n_tiles, max(int(spark.conf.get("spark.sql.shuffle.partitions")), ps.n // ROWS_A_PARTITION)))
    if layout == "str":
        rows = sort_tile_codes(ps.df, ps.dims, n_tiles).withColumn("tile_id", F.col("code") + first).drop("code")
        rows = rows.repartitionByRange(parts, "tile_id")
    elif layout == "cells":
        side = max(1, ceil(n_tiles ** (1 / ps.d)))
        rows = ps.df.withColumn("tile_id", grid_cell(ps.dims, side) + first).repartitionByRange(parts, "tile_id")
    elif layout in ("morton", "grid"):
        side = max(1, ceil(n_tiles ** (1 / ps.d)))
        key = morton_key(ps.dims, ps.lo, ps.hi) if layout == "morton" else grid_cell(ps.dims, side)
        rows = ps.df.withColumn("code", key).repartitionByRange(parts, "code", *ps.dims).sortWithinPartitions("code", *ps.dims)
        at = F.monotonically_increasing_id()
        # a tile is a run of rows in curve order; tile numbers leave room for the tiles of each partition
        rows = rows.withColumn("tile_id", first + F.shiftright(at, 33) * (1 << 24) + F.floor(at.bitwiseAND(F.lit((1 << 33) - 1)) / tile_rows)).drop("code")
    else:
        raise ValueError("layout is str, morton, grid (runs of rows in the order of grid cells) or cells (a tile is a grid cell, of any count)")
    rows.withColumn("zone", F.floor(F.col("tile_id") / zone_tiles)).sortWithinPartitions("zone", "tile_id").write.mode(mode).partitionBy("zone").parquet(path)
    packed = spark.read.parquet(path).filter(F.col("zone") >= first // zone_tiles)
    return packed.groupBy("tile_id").agg(F.count("*").alias("cnt"), *[f(c).alias(f"{s}{c}") for c in ps.dims for s, f in (("lo", F.min), ("hi", F.max))])


def _leaf_arrays(leaf: DataFrame, dims: Sequence[str]) -> tuple[np.ndarray, Level]:
    """The manifest's leaves as arrays. They come as Arrow columns: as rows, some hundred thousand tiles would take the driver hundreds of MB."""
    rows = leaf.limit(MOST_ENTRIES + 1).toArrow().sort_by("tile_id")
    if rows.num_rows > MOST_ENTRIES:
        raise ValueError(f"more than {MOST_ENTRIES} tiles: use larger tiles, or the DataFrame form of the frontier")
    lo, hi = (np.column_stack([rows[f"{s}{c}"].to_numpy() for c in dims]).astype(float) for s in ("lo", "hi"))
    return rows["tile_id"].to_numpy(), Level(lo, hi, rows["cnt"].to_numpy())


def build_tiles(ps: PointSet, tile_rows: int = 1000, fanout: int = 32, layout: str = "str", path: str | None = None) -> TileTree:
    """Pack a point set: one shuffle of the points, then a manifest of one row a tile."""
    path = path or work_path(ps.df.sparkSession, "tiles")
    zone_tiles = fanout * fanout
    ids, level = _leaf_arrays(_write_tiles(ps, tile_rows, layout, path, zone_tiles, 0, "overwrite"), ps.dims)
    return TileTree(ps.df.sparkSession, path, list(ps.dims), ps.key, ps.n, fanout, zone_tiles, ids, stack_levels(level, fanout))


def check_tree(tt: TileTree) -> DataFrame:
    """Violated invariants (none in a sound tree): leaf counts against the rows, boxes against the points, children inside parents, counts adding up."""
    faults: list[tuple[str, int, int]] = []
    for depth in range(1, tt.height):
        up, down = tt.levels[depth], tt.levels[depth - 1]
        for e in range(len(up)):
            own = tt.children(depth, e)
            if down.cnt[own].sum() != up.cnt[e]:
                faults.append(("count", depth, e))
            if (down.lo[own] < up.lo[e]).any() or (down.hi[own] > up.hi[e]).any():
                faults.append(("box", depth, e))
    leaf = tt.levels[0]
    known = tt.spark.createDataFrame([(int(t), i, int(c), *lo, *hi) for i, (t, c, lo, hi) in enumerate(zip(tt.ids, leaf.cnt, leaf.lo.tolist(), leaf.hi.tolist(), strict=True))], "tile_id long, entry long, cnt long, " + ", ".join(f"{s}{c} double" for s in ("lo", "hi") for c in tt.dims))
    rows = tt.points(np.arange(len(tt.ids)))
    outside = reduce(lambda a, b: a | b, [(F.col(c) < F.col(f"lo{c}")) | (F.col(c) > F.col(f"hi{c}")) for c in tt.dims])
    joined = rows.join(F.broadcast(known), "tile_id", "left")
    wrong = joined.groupBy("tile_id").agg(F.count("*").alias("rows"), F.first("cnt").alias("cnt"), F.first("entry").alias("entry"), F.count_if(outside).alias("out")).filter("cnt is null or rows != cnt or out > 0")
    return wrong.select(F.lit("leaf").alias("fault"), F.lit(0).alias("level"), "entry").unionByName(tt.spark.createDataFrame(faults, "fault string, level int, entry long"))


def check_bounds(tt: TileTree, score: Score) -> DataFrame:
    """Points whose score leaves the interval of their tile's box: none, for sound bounds."""
    low, high = score.intervals(tt.levels[0].lo, tt.levels[0].hi)
    known = tt.spark.createDataFrame([(int(t), float(a), float(b)) for t, a, b in zip(tt.ids, low, high, strict=True)], "tile_id long, f_lo double, f_hi double")
    return tt.scan_scored(np.arange(len(tt.ids)), score).join(F.broadcast(known), "tile_id").filter("score < f_lo or score > f_hi")


def bound_slack(tt: TileTree, score: Score) -> DataFrame:
    """(tile_id, slack): how much wider a tile's interval is than the spread of its scores."""
    low, high = score.intervals(tt.levels[0].lo, tt.levels[0].hi)
    known = tt.spark.createDataFrame([(int(t), float(b - a)) for t, a, b in zip(tt.ids, low, high, strict=True)], "tile_id long, width double")
    spread = tt.scan_scored(np.arange(len(tt.ids)), score).groupBy("tile_id").agg((F.max("score") - F.min("score")).alias("spread"))
    return spread.join(F.broadcast(known), "tile_id").select("tile_id", (F.col("width") - F.col("spread")).alias("slack"))
