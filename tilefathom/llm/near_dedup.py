"""MinHash near-dedup as a chosen-path set similarity join.

A text is lower-cased (A-Z), cut to words at ASCII white space, and stands for the set of its distinct `shingle`-word runs (all its words as
one, if fewer). Texts are linked if 100 * intersection >= percent * union; components of links are the groups.

1. Texts with equal sets become one class; from here on only the smallest doc_id of each class counts (its set has a signature of `tokens`
   minwise values).
2. Chosen paths: each of `trees` independent trees sends a document from the root to the node of its value in one chosen minwise token. A node
   of more than `node_rows` documents branches again, by two tokens chosen from the node's path, up to `depth` times. A pair of similarity s misses
   all nodes of the first level with probability (1 - s) ** trees: 6e-8 at 0.75 with 12 trees, and less above. Where all its nodes branch
   twice it misses with 1.0e-6 at 0.75 (tokens taken as independent).
3. A small node is compared exhaustively on signatures; what may be similar (estimate over `slack` standard deviations below the threshold)
   is tied together, by a tie to the smallest member; at 0.75 the estimate is too low for 1.0e-7 of the pairs. A node that is still large after `depth` levels shares that many
   minwise tokens more: it is tied as a whole. Ties have as many rows as members, never all pairs.
4. Components of the ties are clusters. Inside a cluster all pairs of fitting sizes are confirmed on the full sets, without the estimate, unless they are linked
   already through others. A cluster of up to `cluster_rows` is one group of rows. In a larger one every member is first confirmed
   against the smallest member; those linked to it are one component, so only the others ("outsiders") are left to be confirmed, against all
   members, in blocks of `cluster_rows` / 2 outsiders by as many members.
5. Components of the confirmed links, spread over the classes.

Nulls and texts without words have no shingles and are linked with nothing. Rows with a null doc_id pass with null component_id and kept.
Rows that repeat a doc_id are one document; all of them get its component, and the query keeps what it is given.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import textkernel as K
from .components import components
from .frames import map_arrow, maybe_among, partitions_for, spread_join, stash

TOKENS = 64
_HASH_BITS = 52
_MULTIPLIERS = np.random.default_rng(7).integers(1, 1 << 62, 256, dtype=np.uint64) * np.uint64(2) + np.uint64(1)


def shingle_sets(column: pa.Array, k: int) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """(first text, end text, set sizes, hashes) of slices; the distinct shingle hashes of each text are sorted and follow each other."""
    for i, j, words in K.word_slices(column):
        for a in range(i, j, 2048):  # the text's number takes the bits that the hash leaves
            b = min(j, a + 2048)
            first = words.first[a - i : b - i + 1]
            hashes = K.span_hashes(words.data, words.start[first[0] : first[-1]], words.end[first[0] : first[-1]], lower=True)
            first = first - first[0]
            counts = np.diff(first)
            owner = np.repeat(np.arange(b - a), counts)
            grams = K.gram_hashes(hashes, k)
            inside = owner[: len(grams)] == owner[len(owner) - len(grams) :] if len(grams) else np.zeros(0, bool)
            short = np.flatnonzero((counts > 0) & (counts < k))
            whole = K.run_hashes(hashes, first[short], first[short + 1])
            keys = (np.concatenate([owner[: len(grams)][inside], short]).astype(np.uint64) << np.uint64(_HASH_BITS)) | (np.concatenate([grams[inside], whole]) >> np.uint64(64 - _HASH_BITS))
            keys.sort()
            if len(keys):
                keys = keys[np.append(True, keys[1:] != keys[:-1])]
            owner = (keys >> np.uint64(_HASH_BITS)).astype(np.int64)
            yield a, b, np.bincount(owner, minlength=b - a), keys & np.uint64((1 << _HASH_BITS) - 1)


def signatures(sizes: np.ndarray, hashes: np.ndarray, tokens: int) -> np.ndarray:
    """Minwise values (32 bits) of each set; zeros for an empty one."""
    out = np.zeros((len(sizes), tokens), np.uint32)
    full = np.flatnonzero(sizes)
    if len(full):
        begin = (np.cumsum(sizes) - sizes)[full]
        seeds = K.mix(hashes + np.uint64(1))
        for t in range(tokens):
            out[full, t] = (np.minimum.reduceat(seeds * _MULTIPLIERS[t], begin) >> np.uint64(32)).astype(np.uint32)
    return out


def _features(docs: DataFrame, k: int, tokens: int) -> DataFrame:
    """(doc_id, n_shingles, set_a, set_b, signature): the set by two 64-bit sums of hashes of its members."""

    def batch(part: pa.RecordBatch) -> Iterator[pa.RecordBatch]:
        for a, b, sizes, hashes in shingle_sets(part.column(1), k):
            sums = [np.concatenate([np.zeros(1, np.uint64), np.cumsum(K.mix(hashes ^ np.uint64(c)))]) for c in (0x5BD1E995, 0xC2B2AE3D27D4EB4F)]
            end = np.cumsum(sizes)
            fields = [(s[end] - s[end - sizes]).view(np.int64) for s in sums]
            signature = signatures(sizes, hashes, tokens).view(np.int32)
            yield pa.RecordBatch.from_arrays(
                [part.column(0).slice(a, b - a), pa.array(sizes.astype(np.int64)), *map(pa.array, fields), pa.ListArray.from_arrays(np.arange(0, signature.size + 1, tokens, dtype=np.int32), pa.array(signature.ravel()))],
                ["doc_id", "n_shingles", "set_a", "set_b", "signature"],
            )

    return map_arrow(docs, batch, "doc_id long, n_shingles long, set_a long, set_b long, signature array<int>")


def _grouped(batches: Iterator[pa.RecordBatch], keys: int) -> Iterator[pa.Table]:
    """Groups of rows that are equal in the first columns, from batches sorted by them; a group is held as a whole."""
    rest: pa.Table | None = None
    for batch in batches:
        if not batch.num_rows:
            continue
        table = pa.Table.from_batches([batch])
        if rest is not None:
            table = pa.concat_tables([rest, table])
        change = np.zeros(table.num_rows - 1, bool)
        for c in range(keys):
            x = table.column(c).to_numpy()
            change |= x[1:] != x[:-1]
        cut = [0, *(np.flatnonzero(change) + 1).tolist()]
        for a, b in zip(cut[:-1], cut[1:], strict=True):
            yield table.slice(a, b - a)
        rest = table.slice(cut[-1]).combine_chunks()
    if rest is not None:
        yield rest


def _matrix(column: pa.ChunkedArray) -> np.ndarray:
    column = column.combine_chunks()
    column = column.chunk(0) if isinstance(column, pa.ChunkedArray) else column
    values = column.flatten().to_numpy()
    return values.reshape(len(column), -1)


def agreement(signature: np.ndarray, others: np.ndarray) -> np.ndarray:
    """Share of equal minwise values of each row with each other row."""
    total = np.zeros((len(signature), len(others)), np.int16)
    for t in range(signature.shape[1]):
        total += signature[:, t, None] == others[None, :, t]
    return total / signature.shape[1]


def least_share(percent: int, tokens: int, slack: float) -> float:
    p = percent / 100
    return p - slack * (p * (1 - p) / tokens) ** 0.5


def _tie(members: np.ndarray, sizes: np.ndarray, signature: np.ndarray, percent: int, least: float) -> np.ndarray:
    """For each member the smallest one of those it may be similar to, directly or through others."""
    m = len(members)
    labels = np.arange(m)
    near = np.zeros((m, m), bool)
    for a in range(0, m, 256):
        near[a : a + 256] = (agreement(signature[a : a + 256], signature) >= least) & (100 * np.minimum(sizes[a : a + 256, None], sizes) >= percent * np.maximum(sizes[a : a + 256, None], sizes))
    rows, columns = np.nonzero(near)
    while True:
        low = labels.copy()
        np.minimum.at(low, rows, labels[columns])
        low = low[low]
        if (low == labels).all():
            return members[labels]
        labels = low


def _with_heads(level: DataFrame, heads: DataFrame) -> DataFrame:
    """Rows (node, doc_id) with the columns of heads(doc_id, ...): joined once a document on the list of its nodes, which `trees` and `depth` bound, so a signature isn't copied before it is needed."""
    listed = level.groupBy("doc_id").agg(F.collect_list("node").alias("nodes"))
    return listed.join(heads, "doc_id").withColumn("node", F.explode("nodes")).drop("nodes")


def _paths(reps: DataFrame, trees: int, tokens: int, node_rows: int, depth: int) -> tuple[DataFrame, DataFrame]:
    """(node, doc_id) of the small nodes, and of the large nodes of the last level."""
    token = lambda key: F.element_at("signature", (F.pmod(key, F.lit(tokens)) + 1).cast("int"))
    chosen = [t * (tokens // trees) for t in range(trees)]
    level = reps.select("doc_id", F.explode(F.array(*[F.xxhash64(F.lit(t), F.col("signature")[t]) for t in chosen])).alias("node"))
    small: DataFrame | None = None
    for d in range(depth + 1):
        sized = level.groupBy("node").agg(F.count("*").alias("n"), F.bit_xor(F.xxhash64("doc_id")).alias("who")).filter("n > 1")
        # equal nodes of several trees are compared once; those that branch again do so in each tree
        again = F.lit(d < depth) & (F.col("n") > node_rows)
        sized = sized.groupBy("n", "who", F.when(again, F.col("node")).alias("own")).agg(F.min("node").alias("node"))
        level = stash(spread_join(level, sized.select("node", "n", F.col("n").alias("rows")), ["node"], "rows"), f"nodes-{d}")
        found = level.filter(F.col("n") <= node_rows).select("node", "doc_id")
        small = found if small is None else small.unionByName(found)
        level = level.filter(F.col("n") > node_rows)
        if d == depth or level.isEmpty():
            return small, level.select("node", "doc_id")
        wide = _with_heads(level.select("node", "doc_id"), reps.select("doc_id", "signature"))
        keys = [F.xxhash64("node", F.lit(c)) for c in (1, 2)]
        # read twice, for the sizes and for the members: written once, not joined and branched twice
        level = stash(wide.select("doc_id", F.explode(F.array(*[F.xxhash64(k, token(k)) for k in keys])).alias("node")), f"branches-{d}")
    raise AssertionError


def _confirm(ids: np.ndarray, sets: list[np.ndarray], percent: int, linked: np.ndarray, todo: np.ndarray) -> list[tuple[int, int]]:
    """Links that join the labels `linked` of a group: row by row of `todo` against all others not yet joined with it."""
    sizes = np.fromiter(map(len, sets), np.int64, len(sets))
    out = []
    for i in todo.tolist():
        others = np.flatnonzero((linked != linked[i]) & (100 * np.minimum(sizes, sizes[i]) >= percent * np.maximum(sizes, sizes[i])))
        for a in range(0, len(others), 256):
            some = others[a : a + 256]
            some = some[linked[some] != linked[i]]
            if not len(some):
                continue
            both = np.concatenate([sets[j] for j in some])
            at = np.minimum(np.searchsorted(sets[i], both), sizes[i] - 1)
            begin = np.cumsum(sizes[some]) - sizes[some]
            common = np.add.reduceat((sets[i][at] == both).astype(np.int64), begin)
            for j in some[100 * common >= percent * (sizes[i] + sizes[some] - common)].tolist():
                if linked[j] != linked[i]:
                    linked[linked == linked[j]] = linked[i]
                    out.append((int(ids[i]), int(ids[j])))
    return out


def _links(docs: DataFrame, clusters: DataFrame, percent: int, k: int, cluster_rows: int) -> DataFrame:
    """(a, b): confirmed links that connect all similar members of each cluster(node, root)."""
    parts = partitions_for(docs.sparkSession)
    members = clusters.select(F.col("node").alias("doc_id"), F.col("root").alias("cluster"))
    sizes = members.groupBy("cluster").agg(F.count("*").alias("m"), F.count("*").alias("n"))
    members = spread_join(members, sizes, ["cluster"], "n")
    near = maybe_among(docs, members.select("doc_id")).join(members, "doc_id").select("doc_id", "text", "cluster", "m")

    def sets(part: pa.RecordBatch) -> Iterator[pa.RecordBatch]:
        for a, b, n, hashes in shingle_sets(part.column(1), k):
            cut = np.concatenate([[0], np.cumsum(n)])
            blobs = pa.array([hashes[x:y].tobytes() for x, y in zip(cut[:-1], cut[1:], strict=True)], pa.binary())
            yield pa.RecordBatch.from_arrays([*(part.column(c).slice(a, b - a) for c in (2, 3, 0)), blobs], ["cluster", "m", "doc_id", "shingles"])

    whole = stash(map_arrow(near, sets, "cluster long, m long, doc_id long, shingles binary"), "cluster-sets").dropDuplicates(["cluster", "doc_id"])

    def read(group: pa.Table) -> tuple[np.ndarray, list[np.ndarray]]:
        blobs = group.column("shingles")
        return group.column("doc_id").to_numpy(), [np.frombuffer(x.as_buffer(), np.uint64) for x in blobs]

    def compare(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for group in _grouped(batches, 1):
            ids, own = read(group)
            found = _confirm(ids, own, percent, np.arange(len(ids)), np.arange(len(ids)))
            yield pa.RecordBatch.from_arrays([pa.array([x[c] for x in found], pa.int64()) for c in (0, 1)], ["a", "b"])

    small = whole.filter(F.col("m") <= cluster_rows).select("cluster", "doc_id", "shingles").repartition(parts, "cluster").sortWithinPartitions("cluster", "doc_id")
    links = small.mapInArrow(compare, "a long, b long")
    large = whole.filter(F.col("m") > cluster_rows)
    if large.isEmpty():
        return links

    def against_first(part: pa.RecordBatch) -> Iterator[pa.RecordBatch]:
        linked = np.zeros(part.num_rows, bool)
        for i, (x, y) in enumerate(zip(part.column("shingles"), part.column("leader"), strict=True)):
            x, y = np.frombuffer(x.as_buffer(), np.uint64), np.frombuffer(y.as_buffer(), np.uint64)
            common = int((y[np.minimum(np.searchsorted(y, x), len(y) - 1)] == x).sum())
            linked[i] = 100 * common >= percent * (len(x) + len(y) - common)
        yield pa.RecordBatch.from_arrays([part.column("cluster"), part.column("doc_id"), pa.array(linked), part.column("m"), part.column("salt")], ["cluster", "doc_id", "linked", "m", "salt"])

    # members of a cluster are dealt over tasks of about cluster_rows / 2 of them; what they look up is copied to each
    half = max(1, cluster_rows // 2)
    tasks = F.ceil(F.col("m") / half).cast("int")
    large = large.withColumn("salt", F.pmod(F.xxhash64("doc_id", F.lit(3)), tasks).cast("int"))
    to_all = lambda df: df.withColumn("salt", F.explode(F.sequence(F.lit(0), tasks - 1))).drop("m")
    leaders = to_all(large.filter("cluster = doc_id").select("cluster", "m", F.col("shingles").alias("leader")))
    first = map_arrow(large.join(leaders, ["cluster", "salt"]).select("cluster", "doc_id", "shingles", "leader", "m", "salt"), against_first, "cluster long, doc_id long, linked boolean, m long, salt int")
    first = stash(first, "leader-links")
    links = links.unionByName(first.filter("linked and doc_id != cluster").select(F.col("doc_id").alias("a"), F.col("cluster").alias("b")))
    outside = first.filter("not linked").select("cluster", "doc_id")
    counts = to_all(first.filter("not linked").groupBy("cluster").agg(F.ceil(F.count("*") / half).cast("int").alias("out_blocks"), F.max("m").alias("m")))
    all_rows = large.join(counts, ["cluster", "salt"]).withColumn("in_blocks", tasks).drop("salt")
    block = lambda n, seed: F.pmod(F.xxhash64("doc_id", F.lit(seed)), F.col(n)).cast("int")
    outer = all_rows.join(outside, ["cluster", "doc_id"]).withColumns({"o": block("out_blocks", 1), "i": F.explode(F.sequence(F.lit(0), F.col("in_blocks") - 1)), "outside": F.lit(True)})
    inner = all_rows.withColumns({"i": block("in_blocks", 2), "o": F.explode(F.sequence(F.lit(0), F.col("out_blocks") - 1)), "outside": F.lit(False)})
    wanted = ["cluster", "o", "i", "outside", "doc_id", "shingles"]
    blocks = outer.select(*wanted).unionByName(inner.select(*wanted)).join(first.select("cluster", "doc_id", "linked"), ["cluster", "doc_id"]).select(*wanted, "linked")

    def blockwise(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for group in _grouped(batches, 3):
            ids, own = read(group)
            _, same = np.unique(ids, return_inverse=True)  # an outsider can stand on both sides
            linked = np.where(group.column("linked").to_numpy(), -1, same)  # all that are linked to the first member are one already
            todo = np.flatnonzero(group.column("outside").to_numpy())
            found = _confirm(ids, own, percent, linked, todo)
            yield pa.RecordBatch.from_arrays([pa.array([x[c] for x in found], pa.int64()) for c in (0, 1)], ["a", "b"])

    dealt = blocks.repartition(parts, "cluster", "o", "i").sortWithinPartitions("cluster", "o", "i", "doc_id")
    return links.unionByName(dealt.mapInArrow(blockwise, "a long, b long"))


def near_duplicates(
    docs: DataFrame, percent: int = 75, shingle: int = 5, trees: int = 12, tokens: int = TOKENS, node_rows: int = 500, depth: int = 2, cluster_rows: int = 1000, slack: float = 5.5
) -> DataFrame:
    """(doc_id, n_shingles, component_id, kept) of each row of docs(doc_id, text)."""
    parts = partitions_for(docs.sparkSession)
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    least = least_share(percent, tokens, slack)
    features = stash(_features(docs, shingle, tokens), "shingle-features")
    named = features.filter("n_shingles > 0 and doc_id is not null")
    sets = ["n_shingles", "set_a", "set_b"]
    classes = stash(named.groupBy(*sets).agg(F.min("doc_id").alias("rep"), F.count("*").alias("copies")), "classes")
    reps = named.join(classes.select(F.col("rep").alias("doc_id"), *sets), ["doc_id", *sets], "left_semi").dropDuplicates(["doc_id"]).select("doc_id", "n_shingles", "signature")
    reps = stash(reps, "class-heads")
    small, large = _paths(reps, trees, tokens, node_rows, depth)

    def tie(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows: list[np.ndarray] = []
        held = 0
        for group in _grouped(batches, 1):
            ids = group.column("doc_id").to_numpy()
            to = _tie(ids, group.column("n_shingles").to_numpy(), _matrix(group.column("signature")), percent, least)
            rows.append(np.stack([ids, to])[:, ids != to])
            held += rows[-1].shape[1]
            if held > 20_000:
                yield pa.RecordBatch.from_arrays(list(map(pa.array, np.concatenate(rows, axis=1))), ["a", "b"])
                rows, held = [], 0
        if rows:
            yield pa.RecordBatch.from_arrays(list(map(pa.array, np.concatenate(rows, axis=1))), ["a", "b"])

    compared = _with_heads(small, reps).select("node", "doc_id", "n_shingles", "signature").repartition(parts, "node").sortWithinPartitions("node", "doc_id").mapInArrow(tie, "a long, b long")
    tied_whole = spread_join(large, large.groupBy("node").agg(F.min("doc_id").alias("b"), F.count("*").alias("n")), ["node"], "n").select(F.col("doc_id").alias("a"), "b")
    clusters = components(compared.unionByName(tied_whole))
    links = _links(docs, clusters, percent, shingle, cluster_rows)
    groups = components(links).withColumnRenamed("node", "rep")
    roots = classes.join(groups, "rep", "left").select(*sets, F.coalesce("root", "rep").alias("component_id"))
    found = features.select("doc_id", *sets).join(roots, sets, "left")
    component = F.when(F.col("doc_id").isNotNull(), F.coalesce("component_id", "doc_id"))
    return found.select("doc_id", "n_shingles", component.alias("component_id")).withColumn("kept", F.col("doc_id") == F.col("component_id"))


def deduplicated(docs: DataFrame, percent: int = 75, **options) -> DataFrame:
    """The rows of docs of which no smaller document of their group exists."""
    gone = near_duplicates(docs, percent, **options).filter("not kept").select("doc_id").distinct()
    gone = stash(gone, "near-copies")
    maybe, rest = maybe_among(docs, gone, split=True)
    return maybe.join(gone, "doc_id", "left_anti").select(*docs.columns).unionByName(rest)
