"""The point sets of the given tables, and their tile trees, kept for the session that built them."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .points import PointSet
from .tables import table
from .tiles import TileTree, build_tiles, page_capacity


@dataclass(frozen=True)
class Spec:
    """Where a set comes from: table, key, columns, and the same as SQL for the oracle (coordinates as doubles)."""

    table: str
    key: str | None
    columns: tuple[str, ...]
    sql: tuple[str, ...]
    carry: tuple[str, ...] = ()


SETS = {
    "orders2": Spec("orders", "o_orderkey", ("o_totalprice", "o_orderdate"), ("o_totalprice", "epoch_us(o_orderdate)::DOUBLE")),
    "events2": Spec("events", "event_id", ("ts", "value"), ("epoch_us(ts)::DOUBLE", "value")),
    "lineitem2": Spec("lineitem", None, ("l_extendedprice", "l_quantity"), ("l_extendedprice", "l_quantity"), ("l_returnflag",)),
    "lineitem3": Spec("lineitem", None, ("l_extendedprice", "l_quantity", "l_discount"), ("l_extendedprice", "l_quantity", "l_discount")),
    "lineitem4": Spec("lineitem", None, ("l_extendedprice", "l_quantity", "l_discount", "l_tax"), ("l_extendedprice", "l_quantity", "l_discount", "l_tax")),
    "lineitem2t": Spec("lineitem", None, ("l_extendedprice", "l_shipdate"), ("l_extendedprice", "epoch_us(l_shipdate)::DOUBLE")),
    "part2": Spec("part", "p_partkey", ("p_size", "p_retailprice"), ("p_size::DOUBLE", "p_retailprice")),
    "customer2": Spec("customer", "c_custkey", ("c_acctbal", "c_nationkey"), ("c_acctbal", "c_nationkey::DOUBLE"), ("c_mktsegment", "c_nationkey")),
    "supplier2": Spec("supplier", "s_suppkey", ("s_acctbal", "s_nationkey"), ("s_acctbal", "s_nationkey::DOUBLE")),
}


def normalised_sql(name: str, where: str = "") -> str:
    """The set as a SQL query of (key, c0, c1, ...), by the same arithmetic."""
    spec = SETS[name]
    d = range(len(spec.columns))
    raw = f"SELECT {spec.key or 'NULL'} AS key, {', '.join(f'({e}) AS x{i}' for i, e in enumerate(spec.sql))}{''.join(f', {c}' for c in spec.carry)} FROM {spec.table}"
    ends = ", ".join(f"min(x{i}) AS a{i}, max(x{i}) - min(x{i}) AS s{i}" for i in d)
    return f"SELECT key, {', '.join(f'(x{i} - a{i}) / s{i} AS c{i}' for i in d)}{''.join(f', {c}' for c in spec.carry)} FROM ({raw}) AS raw, (SELECT {ends} FROM ({raw}) AS again) AS ends {where}"


_KEPT: dict[tuple, PointSet | TileTree] = {}


def _kept(spark: SparkSession, key: tuple, make):
    key = (spark.sparkContext.applicationId, *key)
    for k in [k for k in _KEPT if k[0] != key[0]]:
        del _KEPT[k]
    if key not in _KEPT:
        _KEPT[key] = make()
    return _KEPT[key]


def point_set(spark: SparkSession, sf_dir: str, name: str) -> PointSet:
    spec = SETS[name]
    return _kept(spark, (sf_dir, name), lambda: PointSet.from_df(table(spark, sf_dir, spec.table), list(spec.columns), spec.key, carry=spec.carry))


def tile_rows_for(n: int) -> int:
    """Small tiles for small sets, so that there is a tree; then about 1000 tiles, so that there is something to prune, up to tiles of a million rows, near one large row group."""
    return 64 if n < 5_000 else 250 if n < 75_000 else max(1000, min(1_000_000, n // 1000))


def tile_tree(spark: SparkSession, sf_dir: str, name: str, layout: str = "str") -> TileTree:
    ps = point_set(spark, sf_dir, name)
    return _kept(spark, (sf_dir, name, layout), lambda: build_tiles(ps, tile_rows_for(ps.n), 32, layout))


def page_tree(spark: SparkSession, sf_dir: str, name: str, layout: str = "str") -> TileTree:
    """The set packed at the experiments' page size, so that node counts of different sets compare."""
    ps = point_set(spark, sf_dir, name)
    leaf, inner = page_capacity(ps.d)
    return _kept(spark, (sf_dir, name, layout, "pages"), lambda: build_tiles(ps, leaf, inner, layout))


#: a prime below 2**31, and odd multipliers: two rounds of squaring scatter row numbers evenly, in 64-bit arithmetic that Spark and SQL share
_PRIME, _STEPS = 2_147_483_629, (1_103_515_245, 1_664_525_013, 1_013_904_223, 1_220_703_125)


def uniform_sql(rows: str, d: int) -> str:
    """(key, c0, ...): that many points with independent uniform coordinates in [0, 1)."""
    once = ", ".join(f"(id * {_STEPS[i]} + {i + 7}) % {_PRIME} AS a{i}" for i in range(d))
    twice = ", ".join(f"(a{i} * a{i} + {_STEPS[i]}) % {_PRIME} AS b{i}" for i in range(d))
    last = ", ".join(f"((b{i} * b{i} + id) % {_PRIME})::DOUBLE / {float(_PRIME)} AS c{i}" for i in range(d))
    return f"SELECT id AS key, {last} FROM (SELECT id, {twice} FROM (SELECT id, {once} FROM (SELECT unnest(range(({rows})::BIGINT)) AS id) AS ids) AS x) AS y"


def uniform_set(spark: SparkSession, sf_dir: str, rows: int, d: int) -> PointSet:
    """The same, made inside Spark."""

    def make() -> PointSet:
        df = spark.range(rows)
        df = df.select("id", *[((F.col("id") * _STEPS[i] + (i + 7)) % _PRIME).alias(f"a{i}") for i in range(d)])
        df = df.select("id", *[((F.col(f"a{i}") * F.col(f"a{i}") + _STEPS[i]) % _PRIME).alias(f"b{i}") for i in range(d)])
        df = df.select(F.col("id").alias("key"), *[(((F.col(f"b{i}") * F.col(f"b{i}") + F.col("id")) % _PRIME).cast("double") / F.lit(float(_PRIME))).alias(f"c{i}") for i in range(d)])
        return PointSet.from_df(df, [f"c{i}" for i in range(d)], "key", normalize=False)

    return _kept(spark, (sf_dir, "uniform", rows, d), make)


def uniform_tree(spark: SparkSession, sf_dir: str, rows: int, d: int) -> TileTree:
    leaf, inner = page_capacity(d)
    return _kept(spark, (sf_dir, "uniform", rows, d, "pages"), lambda: build_tiles(uniform_set(spark, sf_dir, rows, d), leaf, inner))


def customer_orders(spark: SparkSession, sf_dir: str) -> PointSet:
    """Orders per customer and their total spend: a set made by a join and an aggregation."""
    orders, customers = table(spark, sf_dir, "orders"), table(spark, sf_dir, "customer")
    totals = orders.groupBy("o_custkey").agg(F.count("*").cast("double").alias("n"), F.sum(F.col("o_totalprice").cast("decimal(18,2)")).cast("double").alias("spend"))
    return PointSet.from_df(totals.join(customers.select("c_custkey"), totals["o_custkey"] == F.col("c_custkey"), "left_semi"), ["n", "spend"], "o_custkey")


def document_sizes(spark: SparkSession, sf_dir: str) -> PointSet:
    docs = table(spark, sf_dir, "documents").select("doc_id", "n_chars", F.size(F.split("text", " ")).alias("n_words"))
    return PointSet.from_df(docs, ["n_chars", "n_words"], "doc_id")


def embedding_distance(spark: SparkSession, sf_dir: str, vec_id: int = 0) -> tuple[DataFrame, Column]:
    """Vectors, and their distance to one of them. One row is fetched; 64 axes don't prune, so this set has no tiles."""
    vectors = table(spark, sf_dir, "embeddings").select("vec_id", "embedding")
    q = [float(x) for x in vectors.filter(F.col("vec_id") == vec_id).first()["embedding"]]
    terms = F.zip_with("embedding", F.array(*map(F.lit, q)), lambda a, b: (a.cast("double") - b) * (a.cast("double") - b))
    return vectors, F.sqrt(F.aggregate(terms, F.lit(0.0), lambda s, x: s + x))
