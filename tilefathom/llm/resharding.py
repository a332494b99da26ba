"""Minimum-cost-flow resharding.

Rows lie in old shards; the new shards take counts at most one apart (law `rows`). The rows of an old shard are blocks by size class (the power of two of the row's
bytes). A flow sends the rows of each block either to the shard of the same number, which costs nothing, or elsewhere, which costs the block's
bytes a row; each new shard takes floor(rows / shards), and as many shards as are left over one more, also chosen by the flow. Inside a block the
smallest rows move. A shard with too many rows is left by its smallest; one more place saves the largest of these, its edge row. That row is a
block of its own with its true size, so the flow of least cost moves the fewest bytes, whatever the sizes in a class.

Everything data-sized is built-in DataFrame code: sizes, one sort by range, and ranks as place in a sorted partition plus the counts before it.
The driver sees one row per old shard and size class, one per sorted partition and block at its ends, and the edge rows; none grows with the rows.

Size of a row: UTF-8 bytes of the text plus 16; a null text has none and the checksum of no bytes. Null ids lie in old shard 0 unless `old_shard`
says otherwise; repeated rows are rows of their own. Extra columns are ignored.
"""

from __future__ import annotations

import heapq

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .frames import partitions_for, stash

ROW_OVERHEAD = 16


class Flow:
    """Minimum-cost flow by successive shortest paths with node potentials; integer capacities and costs of 0 or more."""

    def __init__(self, nodes: int):
        self.out: list[list[int]] = [[] for _ in range(nodes)]
        self.to: list[int] = []
        self.room: list[int] = []
        self.cost: list[int] = []

    def arc(self, a: int, b: int, room: int, cost: int) -> int:
        for node, other, r, c in ((a, b, room, cost), (b, a, 0, -cost)):
            self.out[node].append(len(self.to))
            self.to.append(other)
            self.room.append(r)
            self.cost.append(c)
        return len(self.to) - 2

    def sent(self, arc: int) -> int:
        return self.room[arc + 1]

    def solve(self, source: int, sink: int) -> tuple[int, int]:
        """(amount, cost) of a largest flow of least cost."""
        n, far = len(self.out), float("inf")
        height, amount, total = [0] * n, 0, 0
        while True:
            dist, via, heap = [far] * n, [-1] * n, [(0, source)]
            dist[source] = 0
            done = [False] * n
            while heap:
                d, x = heapq.heappop(heap)
                if done[x]:
                    continue
                done[x] = True
                if x == sink:
                    break
                for arc in self.out[x]:
                    y = self.to[arc]
                    if self.room[arc] and not done[y] and (e := d + self.cost[arc] + height[x] - height[y]) < dist[y]:
                        dist[y], via[y] = e, arc
                        heapq.heappush(heap, (e, y))
            if dist[sink] == far:
                return amount, total
            for x in range(n):
                height[x] += min(dist[x], dist[sink]) if done[x] or dist[x] < far else dist[sink]
            step, x = None, sink
            while x != source:
                step = self.room[via[x]] if step is None else min(step, self.room[via[x]])
                x = self.to[via[x] ^ 1]
            x = sink
            while x != source:
                self.room[via[x]] -= step
                self.room[via[x] ^ 1] += step
                total += step * self.cost[via[x]]
                x = self.to[via[x] ^ 1]
            amount += step


def edge_ranks(blocks: dict[tuple[int, int], tuple[int, int]], n_shards: int) -> dict[tuple[int, int], int]:
    """(old shard, class) -> rank in that block of the row which stays if the shard gets one row more; for each shard with too many rows."""
    low = sum(n for n, _ in blocks.values()) // n_shards
    count: dict[int, int] = {}
    for (s, _), (n, _) in blocks.items():
        count[s] = count.get(s, 0) + n
    out, before = {}, {}
    for s, cls in sorted(blocks):
        rank = count[s] - low - 1 - before.get(s, 0)
        if 0 <= s < n_shards and 0 <= rank < blocks[s, cls][0]:
            out[s, cls] = rank
        before[s] = before.get(s, 0) + blocks[s, cls][0]
    return out


def plan_transfers(blocks: dict[tuple[int, int], tuple[int, int]], n_shards: int, edges: dict[tuple[int, int], tuple[int, int]] | None = None) -> list[tuple[int, int, int, int, int]]:
    """blocks: (old shard, class) -> (rows, bytes). Transfers (old shard, class, first rank, end rank, new shard); ranks count from the smallest row.

    edges: (old shard, class) -> (rank, bytes) of edge_ranks' rows. Without them a row costs the mean of its block, which is exact for equal sizes.
    """
    rows = sum(n for n, _ in blocks.values())
    low, over = divmod(rows, n_shards)
    names = []  # (old shard, class, first rank, rows, cost of a row); costs are fourfold, so the rows around an edge row can lie a little below and above it
    for (old, cls), (n, size) in sorted(blocks.items()):
        if edge := (edges or {}).get((old, cls)):
            rank, own = edge
            names += [(old, cls, a, b - a, cost) for a, b, cost in ((0, rank, 4 * own - 1), (rank, rank + 1, 4 * own), (rank + 1, n, 4 * own + 1)) if b > a]
        else:
            names.append((old, cls, 0, n, 4 * max(1, round(size / n))))
    source, sink, hub, extra = range(4)
    flow = Flow(4 + n_shards + len(names))
    shard, block = (lambda s: 4 + s), (lambda i: 4 + n_shards + i)
    stay, leave, enter = {}, {}, {}
    for i, (old, _, _, n, cost) in enumerate(names):
        flow.arc(source, block(i), n, 0)
        if 0 <= old < n_shards:
            stay[i] = flow.arc(block(i), shard(old), n, 0)
        leave[i] = flow.arc(block(i), hub, n, cost)
    for s in range(n_shards):
        enter[s] = flow.arc(hub, shard(s), rows, 0)
        flow.arc(shard(s), sink, low, 0)
        flow.arc(shard(s), extra, 1, 0)
    flow.arc(extra, sink, over, 0)
    sent, _ = flow.solve(source, sink)
    assert sent == rows, (sent, rows)
    places = [[s, flow.sent(a)] for s, a in enter.items() if flow.sent(a)]
    out = []
    for i, (old, cls, at, _, _) in enumerate(names):
        left = flow.sent(leave[i])
        while left:
            step = min(left, places[-1][1])
            out.append((old, cls, at, at + step, places[-1][0]))
            at, left = at + step, left - step
            places[-1][1] -= step
            if not places[-1][1]:
                places.pop()
        if i in stay and flow.sent(stay[i]):
            out.append((old, cls, at, at + flow.sent(stay[i]), old))
    return out


def reshard(docs: DataFrame, old_shard: Column, n_shards: int = 40) -> DataFrame:
    """(doc_id, size, text_crc32, old_shard, shard, slot, moved) of each row of docs(doc_id, text); slots of a shard have no gaps."""
    spark = docs.sparkSession
    text = F.coalesce("text", F.lit(""))
    size = (F.octet_length(text) + ROW_OVERHEAD).cast("long")
    rows = docs.select("doc_id", size.alias("size"), F.crc32(text.cast("binary")).alias("text_crc32"), F.coalesce(old_shard.cast("int"), F.lit(0)).alias("old_shard"))
    rows = stash(rows.withColumn("class", F.floor(F.log2(F.col("size"))).cast("int")), "row-sizes")
    key, order = ["old_shard", "class"], ["old_shard", "class", "size", "doc_id", "text_crc32"]
    placed = rows.repartitionByRange(partitions_for(spark), *order).sortWithinPartitions(*order).withColumn("at", F.monotonically_increasing_id())
    placed = stash(placed.withColumn("part", F.shiftright("at", 33)), "sorted-rows")
    ends = placed.groupBy("part", *key).agg(F.min("at").alias("first"), F.count("*").alias("n"), F.sum("size").alias("bytes"))
    ends = ends.withColumn("before", F.coalesce(F.sum("n").over(W.partitionBy(*key).orderBy("part").rowsBetween(W.unboundedPreceding, -1)), F.lit(0)))
    found = ends.collect()  # a row for each sorted partition, and one for each block
    blocks: dict[tuple[int, int], tuple[int, int]] = {}
    for r in found:
        n, b = blocks.get((r["old_shard"], r["class"]), (0, 0))
        blocks[r["old_shard"], r["class"]] = n + r["n"], b + r["bytes"]
    starts = spark.createDataFrame([(r["part"], r["old_shard"], r["class"], r["before"] - r["first"]) for r in found], "part long, old_shard int, class int, shift long")
    ranked = placed.join(F.broadcast(starts), ["part", *key]).withColumn("rank", F.col("at") + F.col("shift"))
    wanted = spark.createDataFrame([(*k, rank) for k, rank in edge_ranks(blocks, n_shards).items()], "old_shard int, class int, rank long")
    edges = {(r["old_shard"], r["class"]): (r["rank"], r["size"]) for r in ranked.join(F.broadcast(wanted), [*key, "rank"]).collect()}  # a row for each new shard at most
    segments, used = [], [0] * n_shards
    for old, cls, a, b, new in plan_transfers(blocks, n_shards, edges):
        segments.append((old, cls, a, b, new, used[new]))
        used[new] += b - a
    plan = spark.createDataFrame(segments, "old_shard int, class int, low long, high long, shard int, slot0 long")
    joined = ranked.join(F.broadcast(plan), key).filter("rank >= low and rank < high")
    return joined.select("doc_id", "size", "text_crc32", "old_shard", "shard", (F.col("slot0") + F.col("rank") - F.col("low")).alias("slot"), (F.col("shard") != F.col("old_shard")).alias("moved"))


def rewrite_affected(docs: DataFrame, plan: DataFrame, path: str) -> DataFrame:
    """Write the files of the shards that lose or gain rows, as path/shard=N, and return (shard, affected); files of the others stay.

    Folders of shards that lose all their rows are removed. docs needs a unique doc_id; it may be read from path, its columns shard and slot are
    replaced. At most the rows of affected shards are shuffled.
    """
    spark = docs.sparkSession
    moved = plan.filter("moved")
    touched = moved.select("shard").union(moved.select("old_shard")).distinct()
    affected = plan.join(F.broadcast(touched), "shard", "left_semi").select("doc_id", "shard", "slot")
    rows = docs.drop("shard", "slot").join(affected, "doc_id").repartition("shard", (F.col("slot") / 100_000).cast("int")).sortWithinPartitions("shard", "slot")
    ended = [r["shard"] for r in touched.join(plan.select("shard").distinct(), "shard", "left_anti").collect()]
    # only the folders of shards that are written are replaced
    rows.write.mode("overwrite").option("partitionOverwriteMode", "dynamic").partitionBy("shard").parquet(path)
    for shard in ended:
        folder = spark._jvm.org.apache.hadoop.fs.Path(path, f"shard={shard}")
        folder.getFileSystem(spark._jsc.hadoopConfiguration()).delete(folder, True)
    return plan.select("shard").distinct().join(touched.withColumn("affected", F.lit(True)), "shard", "left").fillna({"affected": False})
