"""Exact top-k inner-product search with a KD-tree per shard.

Vectors become integers, floor(scale * x) with x as double. They are dealt to shards by place: a coarse KD-tree, its medians taken on a bounded sample
(`sample_rows`), names a cell for every vector, and a cell of more rows than a shard should hold is dealt further by row number. Every shard gets a KD-tree, built once and
stored: the rows of a node are split at the median of the component of the widest spread, down to `leaf_rows`; each node keeps its tight bounding
box. The largest inner product of a query with any point of a box is the sum over components of max(q * low, q * high): an upper bound for all rows below.

A search in a tree is best first: each query has a priority queue of nodes, takes the one of the highest bound, and either queues its children or scores its rows; it ends when the
highest bound is below its kth score so far. Queries go to shards in the same way. Each first searches the shard it lies in; then, in waves of more and more shards, those whose box
bounds are highest and reach its kth score, which every wave hands on to the next. The boxes of the shards are a small table (`most_shards` at about twice the number, checked by
construction). Queries travel, in blocks of up to `block_rows`; a tree is sent once for each `BLOCKS_A_TREE` blocks that ask for it, so a shard that all queries want is searched by several
tasks, and what is shuffled grows with the queries.

A vector that is null, empty, or has a null or non-finite component takes no part; vectors of another length than the query's are no candidates. Rows that share the query's id are not its
candidates; rows that repeat a query's id are queries of their own. Ties go to the smaller id. Scores are integers: exact in doubles up to 2**53, else in 64-bit integers, and beyond those in
Python's, set to the nearest end of +-(2**63 - 1) before they are compared. An empty table gives no rows. Extra columns are ignored.
"""

from __future__ import annotations

import heapq
import io
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .frames import partitions_for, stash
from .near_dedup import _grouped

#: blocks of queries that one copy of a tree serves
BLOCKS_A_TREE = 16
#: each wave visits this many times the shards of the one before
GROWTH = 8
NONE = -(2**63)  # a kth score that isn't known; scores are above it
_TOP = 2**63 - 1


def smallest_type(low: float, high: float) -> np.dtype:
    """The narrowest type that holds whole numbers of a range."""
    for kind in (np.int16, np.int32):
        if np.iinfo(kind).min <= low and high <= np.iinfo(kind).max:
            return np.dtype(kind)
    return np.dtype(np.float64)


def _whole(x: np.ndarray) -> np.ndarray:
    return np.frompyfunc(int, 1, 1)(x.astype(float))


class Arithmetic:
    """Exact inner products of whole-number vectors, by the cheapest type that holds every partial sum."""

    def __init__(self, queries: np.ndarray, low: np.ndarray, high: np.ndarray):
        reach = float(np.abs(queries.astype(float)).max(initial=0)) * max(float(np.abs(low.astype(float)).max(initial=0)), float(np.abs(high.astype(float)).max(initial=0))) * queries.shape[1]
        self.convert = (lambda x: x.astype(float)) if reach < 2**53 else (lambda x: x.astype(np.int64)) if reach < 2**63 else _whole
        self.clip = reach >= 2**63
        self.type = np.dtype(float if reach < 2**53 else np.int64)

    def done(self, x: np.ndarray) -> np.ndarray:
        return np.clip(x, -_TOP, _TOP).astype(np.int64) if self.clip else x


class Tree:
    """A KD-tree in arrays: node i has the children left[i] and left[i] + 1, or the rows begin[i] to end[i] (left[i] is 0)."""

    FIELDS = ("ids", "points", "left", "begin", "end", "low", "high")

    def __init__(self, ids: np.ndarray, points: np.ndarray, leaf_rows: int):
        order = np.arange(len(ids))
        spans, left, low, high = [(0, len(ids))], [], [], []
        i = 0
        while i < len(spans):
            a, b = spans[i]
            rows = points[order[a:b]]
            low.append(rows.min(axis=0))
            high.append(rows.max(axis=0))
            axis = int(np.argmax(high[-1].astype(float) - low[-1]))
            if b - a > leaf_rows and high[-1][axis] > low[-1][axis]:
                middle = (b - a) // 2
                order[a:b] = order[a:b][np.argpartition(rows[:, axis], middle)]
                left.append(len(spans))
                spans += [(a, a + middle), (a + middle, b)]
            else:
                left.append(0)
            i += 1
        self.ids, self.points = ids[order], points[order]
        self.left = np.array(left)
        self.begin, self.end = np.array(spans).T
        self.low, self.high = np.array(low), np.array(high)

    def stored(self) -> bytes:
        out = io.BytesIO()
        np.savez(out, **{f: getattr(self, f) for f in self.FIELDS})
        return out.getvalue()

    @classmethod
    def read(cls, blob) -> "Tree":
        tree = cls.__new__(cls)
        with np.load(io.BytesIO(blob), allow_pickle=False) as found:
            for f in cls.FIELDS:
                setattr(tree, f, found[f])
        return tree

    def search(self, names: np.ndarray, queries: np.ndarray, k: int, kth: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """(query rows, ids, scores) of up to k best rows for each query among those of at least its kth score; and how many rows each query has scored."""
        how = Arithmetic(queries, self.low[0], self.high[0])
        least = -np.inf if how.type == float else NONE
        q = how.convert(queries)
        up, down = np.maximum(q, 0), np.minimum(q, 0)
        low, high, points = how.convert(self.low), how.convert(self.high), how.convert(self.points)
        bounds = lambda own, nodes: how.done(up[own] @ high[nodes].T + down[own] @ low[nodes].T)
        kth = np.where(kth == NONE, least, kth).astype(how.type)
        queue = np.full((len(names), len(self.left)), least, how.type)  # a row is a query's queue: the bounds of the nodes that wait
        live = np.arange(len(names))
        queue[:, 0] = bounds(live, [0])[:, 0]
        top = np.full((len(names), k), least, how.type)
        scored = np.zeros(len(names), np.int64)
        found: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = []
        while len(live):
            node = queue[live].argmax(axis=1)
            bound = queue[live, node]
            go = (bound >= kth[live]) & (bound > least)
            live, node = live[go], node[go]
            queue[live, node] = least
            order = np.argsort(node, kind="stable")
            edges = np.flatnonzero(np.append(True, np.diff(node[order]) != 0)) if len(node) else []
            for own in np.split(order, edges[1:]) if len(node) else []:
                at, own = int(node[own[0]]), live[own]
                if self.left[at]:
                    children = self.left[at] + np.arange(2)
                    queue[own[:, None], children] = bounds(own, children)
                    continue
                rows = slice(self.begin[at], self.end[at])
                scores = how.done(q[own] @ points[rows].T)
                scored[own] += scores.shape[1]
                usable = self.ids[None, rows] != names[own, None]
                r, c = np.nonzero(usable & (scores >= kth[own, None]))
                found.append((own[r], self.ids[rows][c], scores[r, c]))
                both = np.concatenate([top[own], np.where(usable, scores, least)], axis=1)
                top[own] = np.partition(both, both.shape[1] - k, axis=1)[:, both.shape[1] - k :]
                kth[own] = np.maximum(kth[own], top[own].min(axis=1))
        rows, ids, scores = (np.concatenate(x) for x in zip(*found, strict=True)) if found else (np.zeros(0, np.int64),) * 3
        keep = scores >= kth[rows]
        rows, ids, scores = rows[keep], ids[keep], scores[keep]
        order = np.lexsort((ids, -scores, rows))
        rows, ids, scores = rows[order], ids[order], scores[order]
        keep = np.arange(len(rows)) - np.searchsorted(rows, rows) < k
        return rows[keep], ids[keep], scores[keep].astype(np.int64), scored


class Cells:
    """Median splits of a sample: a coarse KD-tree whose leaves are numbered. A leaf of few sampled rows, or of equal ones, isn't split."""

    def __init__(self, sample: np.ndarray, wanted: int, least_rows: int = 16):
        self.axis, self.cut, self.left = [0], [0.0], [0]
        heap, leaves = [(-len(sample), 0)], 1
        rows = {0: sample}
        while heap and leaves < wanted:
            size, node = heapq.heappop(heap)
            own = rows.pop(node)
            axis = int(np.argmax(np.ptp(own, axis=0)))
            values = np.sort(own[:, axis])
            if -size < 2 * least_rows or values[0] == values[-1]:
                continue
            cut = values[len(values) // 2]
            cut = cut if cut > values[0] else values[values > values[0]][0]
            self.axis[node], self.cut[node], self.left[node] = axis, float(cut), len(self.left)
            for part in (own[own[:, axis] < cut], own[own[:, axis] >= cut]):
                child = len(self.left)
                self.axis.append(0), self.cut.append(0.0), self.left.append(0)
                rows[child] = part
                heapq.heappush(heap, (-len(part), child))
            leaves += 1

    def of(self, points: np.ndarray) -> np.ndarray:
        axis, cut, left = map(np.array, (self.axis, self.cut, self.left))
        node = np.zeros(len(points), int)
        while (inner := np.flatnonzero(left[node])).size:
            own = node[inner]
            node[inner] = left[own] + (points[inner, axis[own]] >= cut[own])
        return node


def scaled(vectors: DataFrame, scale: float = 64.0, id_col: str = "vec_id", vector_col: str = "embedding") -> DataFrame:
    """(vec_id, v array<double>): the integer vectors that take part."""
    x = F.col(vector_col)
    finite = F.forall(x, lambda e: e.isNotNull() & ~F.isnan(e) & (F.abs(e) < F.lit(float("inf"))))
    # a double of 2**53 or more is a whole number already, and may be past the range of floor's result
    whole = lambda e: F.when(F.abs(e) < 2.0**53, F.floor(e).cast("double")).otherwise(e)
    return vectors.filter(x.isNotNull() & F.col(id_col).isNotNull() & (F.size(x) > 0)).filter(finite).select(F.col(id_col).cast("long").alias("vec_id"), F.transform(x, lambda e: whole(e.cast("double") * scale)).alias("v"))


def _rows(column: pa.Array) -> np.ndarray:
    return column.flatten().to_numpy().reshape(len(column), -1)


def _by_length(batch: pa.RecordBatch, column: str) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
    """(length, row numbers, matrix) for the vectors of each length in a batch."""
    vectors = batch.column(batch.schema.get_field_index(column))
    sizes = np.diff(vectors.offsets.to_numpy())
    for d in np.unique(sizes).tolist():
        own = np.flatnonzero(sizes == d)
        yield d, own, _rows(vectors.take(pa.array(own)))


def _dealt(points: DataFrame, cells: dict[int, Cells]) -> DataFrame:
    """points with the number of each vector's cell; 0 for lengths that need no cells."""
    if not cells:
        return points.withColumn("cell", F.lit(0))
    shared = points.sparkSession.sparkContext.broadcast(cells)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            cell = np.zeros(batch.num_rows, np.int32)
            for d, own, rows in _by_length(batch, "v"):
                if d in shared.value:
                    cell[own] = shared.value[d].of(rows)
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(cell)], [*batch.schema.names, "cell"])

    return points.mapInArrow(run, ", ".join(f"{n} {t}" for n, t in points.dtypes) + ", cell int")


def top_k(
    vectors: DataFrame, is_query: Column, k: int = 20, shard_rows: int = 8192, block_rows: int = 1024, leaf_rows: int = 256, scale: float = 64.0, id_col: str = "vec_id", vector_col: str = "embedding", most_shards: int = 1024,
    sample_rows: int = 20_000, report: dict | None = None,
) -> DataFrame:
    """(query_id, rank, vec_id, score) of the k best rows for each row of vectors for which is_query (a condition on vec_id) holds.

    shard_rows grows with the table beyond most_shards of them. report receives the number of (query, row) pairs that were scored, that of all pairs, and the shards.
    """
    spark = vectors.sparkSession
    parts = partitions_for(spark)
    points = scaled(vectors, scale, id_col, vector_col).select("vec_id", "v", F.size("v").alias("d"), F.coalesce(is_query, F.lit(False)).alias("asks"), F.monotonically_increasing_id().alias("row"))
    points = stash(points, "integer-vectors")
    sizes = {r["d"]: r["n"] for r in points.groupBy("d").agg(F.count("*").alias("n")).collect()}  # a row for each length
    each = max(shard_rows, -(-sum(sizes.values()) // most_shards))
    cells = {}
    for d, n in sizes.items():
        if n > each:
            sample = points.filter(F.col("d") == d).orderBy(F.xxhash64("row")).limit(sample_rows).select("v").toArrow().column("v")
            cells[d] = Cells(np.concatenate([_rows(x) for x in sample.chunks]), -(-n // each))
    dealt = _dealt(points, cells)
    filled = dealt.groupBy("d", "cell").agg(F.count("*").alias("n")).collect() if cells else [{"d": d, "cell": 0, "n": n} for d, n in sizes.items()]
    deal, shards = [], 0
    for r in filled:  # cells: about most_shards at most, and one for each length
        deal.append((r["d"], r["cell"], shards, -(-r["n"] // (2 * each))))
        shards += deal[-1][3]
    table = spark.createDataFrame(deal, "d int, cell int, first int, pieces int")
    placed = dealt.join(F.broadcast(table), ["d", "cell"]).withColumn("shard", F.col("first") + F.pmod(F.xxhash64("row"), F.col("pieces")).cast("int"))

    def build(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for group in _grouped(batches, 1):
            rows = group.column("v").combine_chunks()
            rows = _rows(rows.chunk(0) if isinstance(rows, pa.ChunkedArray) else rows)
            kind = smallest_type(rows.min(), rows.max())
            tree = Tree(group.column("vec_id").to_numpy(), rows.astype(kind), max(leaf_rows, len(rows) // 512))
            ends = [x[0].astype("<f8").tobytes() for x in (tree.low, tree.high)]
            yield pa.RecordBatch.from_arrays([group.column(0).slice(0, 1).combine_chunks().cast(pa.int32()), pa.array([rows.shape[1]], pa.int32()), pa.array([tree.stored()], pa.binary()), *(pa.array([x], pa.binary()) for x in ends)], ["shard", "d", "tree", "low", "high"])

    ordered = placed.select("shard", "vec_id", "v").repartition(max(parts, shards), "shard").sortWithinPartitions("shard", "vec_id")
    trees = stash(ordered.mapInArrow(build, "shard int, d int, tree binary, low binary, high binary"), "kd-trees")
    queries = stash(placed.filter("asks").select("row", "vec_id", "v", F.col("shard").alias("home")), "queries")
    boxes = _boxes(trees)
    shared = spark.sparkContext.broadcast(boxes)

    best: DataFrame | None = None
    ranked = W.partitionBy("row").orderBy(F.desc("score"), "vec_id")
    first, width, scored = 0, 1, 0
    while first < max(1, max((len(x[0]) for x in boxes.values()), default=0)):
        asked = queries.withColumn("kth", F.lit(NONE))
        if best is not None:
            kth = best.groupBy("row").agg(F.count("*").alias("n"), F.min("score").alias("least")).filter(F.col("n") >= k)
            asked = queries.join(kth.select("row", F.col("least").alias("kth")), "row", "left").withColumn("kth", F.coalesce("kth", F.lit(NONE)))
        blocks = stash(asked.select("row", "vec_id", "v", "home", "kth").mapInArrow(_router(shared, first, width, block_rows), "shard int, names binary, rows binary, points binary, kind string, kth binary"), "query-blocks")
        wanted = blocks.groupBy("shard").agg(F.count("*").alias("blocks")).collect()  # a row for each shard
        if not wanted and first:
            break
        copies = spark.createDataFrame([(r["shard"], -(-r["blocks"] // BLOCKS_A_TREE)) for r in wanted], "shard int, copies int")
        empty = F.lit(None).cast("binary")
        sent = trees.join(F.broadcast(copies), "shard").select("shard", F.explode(F.sequence(F.lit(0), F.col("copies") - 1)).alias("copy"), F.lit(0).alias("turn"), F.col("tree").alias("a"), *[empty.alias(c) for c in "bcd"], F.lit("").alias("kind"))
        turns = blocks.join(F.broadcast(copies), "shard").select("shard", F.pmod(F.monotonically_increasing_id(), F.col("copies")).cast("int").alias("copy"), F.lit(1).alias("turn"), F.col("names").alias("a"), F.col("rows").alias("b"), F.col("points").alias("c"), F.col("kth").alias("d"), "kind")
        tasks = max(parts, sum(-(-r["blocks"] // BLOCKS_A_TREE) for r in wanted))
        searched = sent.unionByName(turns).repartition(tasks, "shard", "copy").sortWithinPartitions("shard", "copy", "turn").mapInArrow(_searcher(k), "row long, query_id long, vec_id long, score long")
        hits = stash(searched, "hits")
        if report is not None:  # rows without an id carry the numbers of scored rows
            scored += hits.filter("vec_id is null").agg(F.sum("score")).first()[0] or 0
        hits = hits.filter("vec_id is not null")
        merged = hits if best is None else best.unionByName(hits)
        best = stash(merged.withColumn("rank", F.row_number().over(ranked)).filter(F.col("rank") <= k).drop("rank"), "best")
        first, width = (first + width, width * GROWTH) if first else (1, GROWTH - 1)
    if report is not None:
        asks = queries.count()
        report |= {"scored": scored, "pairs": asks * sum(sizes.values()), "shards": shards}
    return best.withColumn("rank", F.row_number().over(ranked)).select("query_id", "rank", "vec_id", "score")


def _boxes(trees: DataFrame) -> dict[int, tuple[np.ndarray, ...]]:
    """length -> (shards, lows, highs): the boxes of the shards, a few thousand rows at most."""
    out: dict[int, tuple[list, list, list]] = {}
    for r in trees.select("shard", "d", "low", "high").orderBy("shard").collect():
        own = out.setdefault(r["d"], ([], [], []))
        own[0].append(r["shard"])
        own[1].append(np.frombuffer(r["low"], "<f8"))
        own[2].append(np.frombuffer(r["high"], "<f8"))
    return {d: tuple(map(np.array, own)) for d, own in out.items()}


def _router(shared, first: int, width: int, block_rows: int):
    """Map function: blocks of queries for the shards of a wave. The wave with first = 0 visits the shard a query lies in, later ones the next `width` shards by their bounds."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows, names, home, kth = (batch.column(c).to_numpy() for c in (0, 1, 3, 4))
            for d, own, points in _by_length(batch, "v"):
                shards, low, high = shared.value[d]
                kind = smallest_type(points.min(), points.max())
                if first:
                    how = Arithmetic(points, low, high)
                    q, a, b = map(how.convert, (points, low, high))
                    bound = how.done(np.maximum(q, 0) @ b.T + np.minimum(q, 0) @ a.T)
                    order = np.argsort(-bound, axis=1, kind="stable")
                    # the home shard comes first and is left out, the others in the order of their bounds
                    at_home = shards[order] == home[own, None]
                    order = np.take_along_axis(order, np.argsort(~at_home, axis=1, kind="stable"), axis=1)[:, first : first + width]
                    reach = np.take_along_axis(bound, order, axis=1) >= np.where(kth[own] == NONE, -np.inf if how.type == float else NONE, kth[own])[:, None].astype(how.type)
                    who, column = np.nonzero(reach)
                    where = shards[order[who, column]]
                else:
                    who, where = np.arange(len(own)), home[own]
                by = np.argsort(where, kind="stable")
                who, where = who[by], where[by]
                cut = np.flatnonzero(np.append(True, np.diff(where) != 0)) if len(where) else []
                for part in np.split(np.arange(len(where)), cut[1:]) if len(where) else []:
                    for i in range(0, len(part), block_rows):
                        some = who[part[i : i + block_rows]]
                        blobs = [x[own[some]].astype("<i8").tobytes() for x in (names, rows, kth)]
                        yield pa.RecordBatch.from_arrays(
                            [pa.array([int(where[part[0]])], pa.int32()), pa.array(blobs[:1], pa.binary()), pa.array(blobs[1:2], pa.binary()), pa.array([points[some].astype(kind).tobytes()], pa.binary()), pa.array([kind.str]), pa.array(blobs[2:], pa.binary())],
                            ["shard", "names", "rows", "points", "kind", "kth"],
                        )

    return run


def _searcher(k: int):
    """Map function over trees, each followed by the blocks that ask for it."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tree: Tree | None = None
        for batch in batches:
            for i in range(batch.num_rows):
                own = [batch.column(batch.schema.get_field_index(c))[i] for c in ("a", "b", "c", "d", "kind", "turn")]
                if not own[5].as_py():
                    tree = Tree.read(own[0].as_buffer())
                    continue
                names, rows, kth = (np.frombuffer(own[c].as_buffer(), "<i8") for c in (0, 1, 3))
                points = np.frombuffer(own[2].as_buffer(), own[4].as_py()).reshape(len(names), -1)
                q, ids, scores, scored = tree.search(names, points, k, kth)
                yield pa.RecordBatch.from_arrays([pa.array(np.append(rows[q], rows)), pa.array(np.append(names[q], names)), pa.array(np.append(ids, np.zeros(len(rows), np.int64)), mask=np.append(np.zeros(len(q), bool), np.ones(len(rows), bool))), pa.array(np.append(scores, scored))], ["row", "query_id", "vec_id", "score"])

    return run
