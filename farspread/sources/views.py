"""Point views of the given tables: (id, coord), integers wherever an oracle compares them."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from farspread.operators.points import PointSet, point_set, sharded
from farspread.sources.tables import load

BIG = "bigint"


def _cents(c: str):
    return F.floor(F.col(c) * 100).cast(BIG)


def customer_bal(s: SparkSession, d: str) -> DataFrame:
    return load(s, d, "customer", ["c_custkey", "c_acctbal"]).select(F.col("c_custkey").alias("id"), _cents("c_acctbal").alias("coord"))


def supplier_bal(s: SparkSession, d: str) -> DataFrame:
    return load(s, d, "supplier", ["s_suppkey", "s_acctbal"]).select(F.col("s_suppkey").alias("id"), _cents("s_acctbal").alias("coord"))


def customer_mixed(s: SparkSession, d: str) -> DataFrame:
    return load(s, d, "customer").select(F.col("c_custkey").alias("id"), F.array(_cents("c_acctbal"), F.col("c_nationkey").cast(BIG)).alias("coord"))


def customer_plane(s: SparkSession, d: str) -> DataFrame:
    """Balance and nation, the latter stretched so that both count."""
    return load(s, d, "customer", ["c_custkey", "c_acctbal", "c_nationkey"]).select(F.col("c_custkey").alias("id"), F.array(_cents("c_acctbal"), F.col("c_nationkey").cast(BIG) * 40000).alias("coord"))


def supplier_mixed(s: SparkSession, d: str) -> DataFrame:
    return load(s, d, "supplier").select(F.col("s_suppkey").alias("id"), F.array(_cents("s_acctbal"), F.col("s_nationkey").cast(BIG)).alias("coord"))


def part_feat(s: SparkSession, d: str) -> DataFrame:
    return load(s, d, "part").select(F.col("p_partkey").alias("id"), F.array(F.col("p_size").cast(BIG) * 100, _cents("p_retailprice")).alias("coord"))


def part_name(s: SparkSession, d: str) -> DataFrame:
    return load(s, d, "part").select(F.col("p_partkey").alias("id"), F.col("p_name").alias("coord"))


def order_feat(s: SparkSession, d: str) -> DataFrame:
    day = F.datediff(F.col("o_orderdate"), F.lit("1995-01-01").cast("date")).cast(BIG)
    return load(s, d, "orders").select(F.col("o_orderkey").alias("id"), F.array(F.floor("o_totalprice").cast(BIG), day * 200).alias("coord"))


#: Widths in bits of the parts of a lineitem id (price, day, discount; quantity takes the rest of 62).
PRICE_BITS, DAY_BITS, DISCOUNT_BITS = 30, 16, 7


def lineitem_feat(s: SparkSession, d: str) -> DataFrame:
    """Distinct coordinate tuples; the table has no key, so the id packs the tuple itself and can't collide.

    A value that does not fit its part is an error.
    """
    day = F.datediff(F.col("l_shipdate"), F.lit("1995-01-01").cast("date")).cast(BIG)
    parts = {"qty": F.floor("l_quantity").cast(BIG), "price": F.floor("l_extendedprice").cast(BIG), "disc": F.floor(F.col("l_discount") * 100 + 0.5).cast(BIG), "day": day}
    rows = load(s, d, "lineitem", ["l_quantity", "l_extendedprice", "l_discount", "l_shipdate"]).select(*[v.alias(k) for k, v in parts.items()]).distinct()
    shifted = F.col("day") + F.lit(1 << (DAY_BITS - 1))
    inside = lambda c, bits: (c >= 0) & (c < F.lit(1 << bits))
    fits = inside(F.col("price"), PRICE_BITS) & inside(shifted, DAY_BITS) & inside(F.col("disc"), DISCOUNT_BITS) & inside(F.col("qty"), 62 - PRICE_BITS - DAY_BITS - DISCOUNT_BITS)
    key = ((F.col("qty") * F.lit(1 << DISCOUNT_BITS) + F.col("disc")) * F.lit(1 << DAY_BITS) + shifted) * F.lit(1 << PRICE_BITS) + F.col("price")
    key = F.when(fits, key).otherwise(F.raise_error(F.lit("a lineitem value does not fit its part of the id")).cast(BIG))
    return rows.select(key.alias("id"), F.array(F.col("qty") * 1000, "price", F.col("disc") * 500, F.col("day") * 20).alias("coord"))


#: Event types are coordinates of a user; more of them than this are refused.
MOST_TYPES = 1000


def event_types(s: SparkSession, d: str) -> list[str]:
    """The event types in order; an error beyond MOST_TYPES, as each is a coordinate."""
    kinds = [r[0] for r in load(s, d, "events", ["event_type"]).where("event_type is not null").distinct().limit(MOST_TYPES + 1).collect()]
    if len(kinds) > MOST_TYPES:
        raise ValueError(f"more than {MOST_TYPES} event types")
    return sorted(kinds, key=lambda k: k.encode())


def event_user(s: SparkSession, d: str) -> DataFrame:
    kinds = event_types(s, d)
    counts = [F.sum((F.col("event_type") == k).cast(BIG)) for k in kinds]
    return load(s, d, "events").groupBy(F.col("user_id").alias("id")).agg(F.array(*counts, F.sum(F.floor(F.col("value") * 100).cast(BIG))).alias("coord"))


def event_time(s: SparkSession, d: str) -> DataFrame:
    return load(s, d, "events", ["event_id", "ts"]).select(F.col("event_id").alias("id"), F.unix_micros(F.to_timestamp(F.col("ts").cast("string"))).alias("coord"))


def event_prop(s: SparkSession, d: str) -> DataFrame:
    return load(s, d, "events", ["event_id", "props"]).select(F.col("event_id").alias("id"), F.get_json_object("props", "$.k").cast(BIG).alias("coord"))


def emb_q(s: SparkSession, d: str) -> DataFrame:
    return load(s, d, "embeddings").select(F.col("vec_id").alias("id"), F.transform("embedding", lambda x: F.floor(x.cast("double") * 10000).cast(BIG)).alias("coord"))


def emb_f(s: SparkSession, d: str) -> DataFrame:
    return load(s, d, "embeddings").select(F.col("vec_id").alias("id"), F.col("embedding").cast("array<double>").alias("coord"))


def _codes(words):
    """Sets as 64-bit codes of their members: what the distance kernels take as they are."""
    return F.array_distinct(F.transform(words, lambda w: F.xxhash64(w)))


def doc_words(s: SparkSession, d: str) -> DataFrame:
    """Word sets of documents, of all of them, whole."""
    return load(s, d, "documents", ["doc_id", "text"]).select(F.col("doc_id").alias("id"), _codes(F.split("text", " ")).alias("coord"))


def doc_shingles(s: SparkSession, d: str) -> DataFrame:
    """Whole texts of documents, null as empty; their metric makes sets of 5-character shingles of them where they are
    compared, as such a set is eight or more times as long as its text."""
    return load(s, d, "documents", ["doc_id", "text"]).select(F.col("doc_id").alias("id"), F.coalesce("text", F.lit("")).alias("coord"))


def bench_words(s: SparkSession, d: str) -> DataFrame:
    return load(s, d, "benchmark").select(F.col("item_id").alias("id"), _codes(F.split("text", " ")).alias("coord"))


def url_tokens(s: SparkSession, d: str) -> DataFrame:
    return load(s, d, "pages", ["page_id", "url"]).select(F.col("page_id").alias("id"), _codes(F.split("url", "[/?&#=.]")).alias("coord"))


def url_str(s: SparkSession, d: str) -> DataFrame:
    return load(s, d, "pages", ["page_id", "url"]).select(F.col("page_id").alias("id"), F.col("url").alias("coord"))


def conv_feat(s: SparkSession, d: str) -> DataFrame:
    c = load(s, d, "conversations")
    return c.groupBy(F.col("conv_id").alias("id")).agg(F.array(F.count(F.lit(1)) * 100, F.sum(F.length("text").cast(BIG)), F.sum((F.col("role") == "user").cast(BIG)) * 100).alias("coord"))


def nation_hier(s: SparkSession, d: str) -> DataFrame:
    return load(s, d, "nation").select(F.col("n_nationkey").cast(BIG).alias("id"), F.array(F.col("n_nationkey").cast(BIG), F.col("n_regionkey").cast(BIG)).alias("coord"))


def nation_line(s: SparkSession, d: str) -> DataFrame:
    return load(s, d, "nation").select(F.col("n_nationkey").cast(BIG).alias("id"), ((F.col("n_nationkey").cast(BIG) * 37) % 101).alias("coord"))


@dataclass(frozen=True)
class View:
    rows: Callable[[SparkSession, str], DataFrame]
    metric: str


VIEWS: dict[str, View] = {
    "customer_bal": View(customer_bal, "abs1d"),
    "supplier_bal": View(supplier_bal, "abs1d"),
    "customer_mixed": View(customer_mixed, "mixed"),
    "customer_plane": View(customer_plane, "l1"),
    "supplier_mixed": View(supplier_mixed, "mixed"),
    "part_feat": View(part_feat, "l1"),
    "part_name": View(part_name, "levenshtein"),
    "order_feat": View(order_feat, "linf"),
    "lineitem_feat": View(lineitem_feat, "l1"),
    "event_user": View(event_user, "l1"),
    "event_time": View(event_time, "abs1d"),
    "event_prop": View(event_prop, "discrete"),
    "emb_q": View(emb_q, "l1"),
    "emb_l2": View(emb_f, "l2"),
    "emb_angular": View(emb_f, "angular"),
    "doc_words": View(doc_words, "jaccard"),
    "doc_shingles": View(doc_shingles, "shingles"),
    "bench_words": View(bench_words, "jaccard"),
    "url_tokens": View(url_tokens, "jaccard"),
    "url_str": View(url_str, "levenshtein"),
    "conv_feat": View(conv_feat, "l1"),
    "nation_hier": View(nation_hier, "hierarchy"),
    "nation_line": View(nation_line, "abs1d"),
}


#: Bytes of a source for which another task is worth while.
TASK_BYTES = 64 << 10


def spread(rows: DataFrame) -> DataFrame:
    """Rows of a source that Spark would read in fewer tasks than there are cores, dealt out by id.

    Narrow rows pack so well that a million of them are one task's; every later pass has the tasks of the first.
    """
    plan = rows._jdf.queryExecution().optimizedPlan()
    most = min(rows.sparkSession.sparkContext.defaultParallelism, int(str(plan.stats().sizeInBytes())) // TASK_BYTES)
    if most < 2 or "Aggregate" in plan.toString():
        return rows  # grouped rows are dealt out already, and to ask for their tasks would run them
    return rows.repartition(most, "id") if rows.rdd.getNumPartitions() < most else rows


def points(spark: SparkSession, folder: str, view: str, m: int | None = 4, shard: str = "mod", store: bool = True, k: int = 16) -> PointSet:
    """A view as a point set, written once to the shared folder so that rounds do not rescan the source.

    m None: as many shards as the number of points and k ask for.
    """
    v = VIEWS[view]
    if m is None:
        return sharded(v.rows(spark, folder), v.metric, k)
    rows = v.rows(spark, folder)
    ps = point_set(spread(rows) if store else rows, v.metric, m, shard)
    return ps.stored() if store else ps
