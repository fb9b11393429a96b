"""Graphs from the tables: co-occurrence, succession, nearness in time, shelves, links, terms and vectors."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..graph import Graph, from_edges, largest_component, numbered
from ..session import saved, ship
from .tables import load_table


def _together(rows: DataFrame, group: list[str], node: str = "node") -> DataFrame:
    """Pairs of different nodes in one group, smaller first."""
    a = rows.select(*group, F.col(node).alias("src")).distinct()
    b = rows.select(*group, F.col(node).alias("dst")).distinct()
    return a.join(b, group).where("src < dst").select("src", "dst")


def co_return(spark: SparkSession, sf_dir: str) -> Graph:
    rows = load_table(spark, sf_dir, "lineitem").where("l_returnflag = 'R'").select("l_orderkey", F.col("l_partkey").alias("node"))
    return from_edges(_together(rows, ["l_orderkey"]))


def co_return_sized(spark: SparkSession, sf_dir: str) -> Graph:
    """Parts returned together; a path is longer by one and the difference of sizes for each edge."""
    edges = co_return(spark, sf_dir).edges.drop("weight")
    size = load_table(spark, sf_dir, "part").select("p_partkey", "p_size")
    ends = edges.join(size.toDF("src", "a"), "src").join(size.toDF("dst", "b"), "dst")
    return Graph(ends.select("src", "dst", (F.abs(F.col("a") - F.col("b")) + 1).cast("double").alias("weight"), "cap"))


def co_basket(spark: SparkSession, sf_dir: str) -> Graph:
    return from_edges(_together(load_table(spark, sf_dir, "lineitem").select("l_orderkey", F.col("l_partkey").alias("node")), ["l_orderkey"]))


def co_ship(spark: SparkSession, sf_dir: str) -> Graph:
    rows = load_table(spark, sf_dir, "lineitem").select("l_suppkey", F.col("l_shipdate").cast("date").alias("day"), F.col("l_partkey").alias("node"))
    return from_edges(_together(rows, ["l_suppkey", "day"]))


def handoff(spark: SparkSession, sf_dir: str) -> Graph:
    """Consecutive events of different users; the number of such pairs is both capacity and weight."""
    return handoff_of(load_table(spark, sf_dir, "events"))


def handoff_of(events: DataFrame) -> Graph:
    events = events.select("user_id", "ts", "event_id")
    # succession over all users: days are ordered apart, and the last event of each day is carried to the next one
    day = events.withColumn("day", F.to_date("ts"))
    inside = day.withColumn("next", F.lead("user_id").over(Window.partitionBy("day").orderBy("ts", "event_id")))
    ends = day.groupBy("day").agg(F.max_by("user_id", F.struct("ts", "event_id")).alias("user_id"), F.min_by("user_id", F.struct("ts", "event_id")).alias("first"))
    over = ends.withColumn("next", F.lead("first").over(Window.orderBy("day"))).select("user_id", "next")  # one row a day
    pairs = inside.select("user_id", "next").unionByName(over).where("next is not null and user_id <> next")
    counted = pairs.groupBy(F.least("user_id", "next").alias("src"), F.greatest("user_id", "next").alias("dst")).agg(F.count("*").alias("n"))
    return from_edges(counted, weight="n", cap="n")


def near10s(spark: SparkSession, sf_dir: str, seconds: int = 10) -> Graph:
    """Users with events at most ``seconds`` apart: an interval join by buckets of that width."""
    t = load_table(spark, sf_dir, "events").select("user_id", F.unix_micros(F.col("ts").cast("timestamp")).alias("at"))
    width = seconds * 1_000_000
    a = t.select(F.col("user_id").alias("src"), F.col("at").alias("at1"), F.floor(F.col("at") / width).alias("bucket"))
    b = t.select(F.col("user_id").alias("dst"), F.col("at").alias("at2"), F.explode(F.array(*[F.floor(F.col("at") / width) + k for k in (-1, 0, 1)])).alias("bucket"))
    return from_edges(a.join(b, "bucket").where(f"src < dst and abs(at1 - at2) <= {width}"))


def part_shelf(spark: SparkSession, sf_dir: str) -> Graph:
    """Parts in a chain by (price, key) inside each type and inside each brand."""
    part = load_table(spark, sf_dir, "part").select("p_partkey", "p_retailprice", "p_type", "p_brand")
    chains = [part.select(F.col("p_partkey").alias("src"), F.lead("p_partkey").over(Window.partitionBy(c).orderBy("p_retailprice", "p_partkey")).alias("dst")) for c in ("p_type", "p_brand")]
    return from_edges(chains[0].unionByName(chains[1]))


def page_link_keys(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(a, b): page and the target of each of its links, page and its host, as strings."""
    pages = load_table(spark, sf_dir, "pages").select(F.concat(F.lit("page:"), F.col("page_id").cast("string")).alias("page"), "url", "html")
    links = pages.select(F.col("page").alias("a"), F.explode(F.regexp_extract_all("html", F.lit(r'href="([^"]*)"'), 1)).alias("t")).select("a", F.concat(F.lit("to:"), "t").alias("b"))
    hosts = pages.select(F.col("page").alias("a"), F.concat(F.lit("host:"), F.regexp_extract("url", r"^[a-z]+://([^/]+)", 1)).alias("b"))
    return links.unionByName(hosts).distinct()


def page_link(spark: SparkSession, sf_dir: str) -> Graph:
    keys = page_link_keys(spark, sf_dir)
    ids = numbered(keys.select(F.explode(F.array("a", "b")).alias("key")))
    ends = keys.join(ids.withColumnsRenamed({"key": "a", "node": "src"}), "a").join(ids.withColumnsRenamed({"key": "b", "node": "dst"}), "b")
    return from_edges(ends)


def term_sentence(spark: SparkSession, sf_dir: str, table: str = "documents") -> Graph:
    """All terms (runs of letters, of any script and length) of texts in any language that share a sentence; the largest component.

    A sentence is the sorted list of its terms, and equal lists stand once; pairs come from the list itself, so a term in
    many sentences meets no other row by its key.
    """
    text = load_table(spark, sf_dir, table).where("text is not null").select(F.lower("text").alias("text"))
    lines = text.select(F.explode(F.split("text", r"[\n.!?\u3002\uff01\uff1f\u061f\u0964]")).alias("line"))
    lists = lines.select(F.array_sort(F.array_distinct(F.regexp_extract_all("line", F.lit(r"[\p{L}\p{M}]+"), 0))).alias("terms")).where("size(terms) > 1").distinct()
    firsts = lists.select(F.posexplode("terms").alias("n", "a"), "terms")
    pairs = firsts.select("a", F.explode(F.expr("slice(terms, n + 2, size(terms))")).alias("b")).distinct()
    pairs = saved(spark, pairs, "term-pairs")
    ids = numbered(pairs.select(F.explode(F.array("a", "b")).alias("key")))
    ends = pairs.join(ids.withColumnsRenamed({"key": "a", "node": "src"}), "a").join(ids.withColumnsRenamed({"key": "b", "node": "dst"}), "b")
    return largest_component(from_edges(ends))


#: Rows that builders which looked at all pairs by a join accepted; none is bound by it now.
MAX_ALL_PAIRS = 100_000
#: Vectors of a block of :func:`embed_knn` where there are few, and the blocks where there are many.
KNN_BLOCK, KNN_BLOCKS = 1024, 32
#: Vectors of one block that are multiplied with the other at once.
KNN_ROWS = 256


def _near_pairs(a: pa.Table, b: pa.Table, k: int) -> pa.Table:
    """(src, dst, c) of the pairs of two blocks that can be among the ``k`` nearest of a vector of ``a``: those within the rounding of the k-th.

    A product of matrices finds them; their cosine is then summed dimension by dimension, as a sum over two arrays is.
    """
    if not a.num_rows or not b.num_rows:
        return pa.table({"src": pa.array([], pa.int64()), "dst": pa.array([], pa.int64()), "c": pa.array([], pa.float64())})
    ids, names, na, nb = (t[c].to_numpy() for c in ("vec_id", "n") for t in (a, b))
    own, others = (t["v"].combine_chunks().flatten().to_numpy().reshape(t.num_rows, -1) for t in (a, b))
    with np.errstate(all="ignore"):
        left, right = own / na[:, None], (others / nb[:, None]).T
    odd = not (np.isfinite(left).all() and np.isfinite(right).all())
    shared = np.isin(ids, names).any()
    found = []
    for at in range(0, len(ids), KNN_ROWS):
        part = slice(at, at + KNN_ROWS)
        with np.errstate(all="ignore"):
            c = left[part] @ right
        if odd:
            c[np.isnan(c)] = np.inf  # no number ranks first, as in an order by
        if shared:
            c[ids[part, None] == names] = -np.inf
        kth = np.partition(c, len(names) - k, axis=1)[:, len(names) - k] if len(names) > k else np.full(len(c), -np.inf)
        i, j = np.nonzero(c >= np.maximum(kth, -2.0)[:, None] - 2e-6)
        i += at
        dot = np.zeros(len(i))
        with np.errstate(all="ignore"):
            for d in range(own.shape[1]):
                dot += own[i, d] * others[j, d]
            found.append((ids[i], names[j], dot / (na[i] * nb[j])))
    src, dst, c = (np.concatenate(x) for x in zip(*found))
    return pa.table({"src": pa.array(src, pa.int64()), "dst": pa.array(dst, pa.int64()), "c": pa.array(c, pa.float64())})


def embed_knn(spark: SparkSession, sf_dir: str, k: int = 10, labels: int | None = None) -> Graph:
    """Each vector and its ``k`` nearest by cosine rounded to six places, then id; an edge if either names the other.

    All pairs are looked at, two blocks in a task. Vectors of different lengths have no cosine.
    """
    ship(spark)
    v = load_table(spark, sf_dir, "embeddings").where("embedding is not null").select(F.col("vec_id").cast("bigint").alias("vec_id"), F.col("embedding").cast("array<double>").alias("v"))
    norm = lambda c: F.sqrt(F.aggregate(F.transform(c, lambda x: x * x), F.lit(0.0), lambda a, x: a + x))
    v = saved(spark, v.withColumn("n", norm("v")).where("n > 0"), "vectors")
    blocks = min(KNN_BLOCKS, 1 + v.count() // KNN_BLOCK)
    v = v.withColumn("size", F.size("v")).withColumn("block", F.pmod(F.xxhash64("vec_id"), F.lit(blocks)))
    every = F.explode(F.sequence(F.lit(0).cast("bigint"), F.lit(blocks - 1).cast("bigint")))
    side = lambda own, x, y: v.select("vec_id", "v", "n", "size", F.col("block").alias(x), F.lit(own).alias("own")).withColumn(y, every)
    both = side(True, "x", "y").unionByName(side(False, "y", "x"))

    def near(t: pa.Table) -> pa.Table:
        return _near_pairs(t.filter(t["own"]), t.filter(pc.invert(t["own"])), k)

    # the deal is fixed, since small blocks would come together in one task, however long they take
    dealt = both.repartition(min(blocks * blocks, 4 * spark.sparkContext.defaultParallelism), "size", "x", "y")
    pairs = dealt.groupBy("size", "x", "y").applyInArrow(near, "src bigint, dst bigint, c double").withColumn("c", F.round("c", 6))
    best = pairs.withColumn("r", F.row_number().over(Window.partitionBy("src").orderBy(F.desc("c"), "dst"))).where(f"r <= {k}")
    return from_edges(best)


#: Keys of :func:`hash_graph` that may be broadcast.
MAX_LOCAL_KEYS = 3_000_000


def hash_graph(spark: SparkSession, sf_dir: str, below: int) -> Graph:
    """Part pairs a < b kept when a fixed polynomial of both, modulo 10007, is under ``below``: the same in any engine.

    The polynomial depends on both keys' remainders alone (keys are not negative), so it is tried on pairs of these, and keys
    meet by the pairs that pass: no more rows are made than twice the edges. The edges grow with the square of the keys, so
    no edge is moved: the keys and the pairs are broadcast, and edges are made where the first key is (above ``MAX_LOCAL_KEYS`` by exchanges).
    """
    keys = load_table(spark, sf_dir, "part").select(F.col("p_partkey").cast("bigint").alias("key")).where("key is not null").distinct().withColumn("r", F.col("key") % 10007)
    keys = saved(spark, keys, "keys")
    ra, rb = keys.select(F.col("r").alias("ra")).distinct(), keys.select(F.col("r").alias("rb")).distinct()
    kept = ra.crossJoin(rb).where(f"(31 * ra * ra + 17 * rb * rb + 13 * ra * rb + 7 * ra + 11 * rb) % 10007 < {below}")
    kept = saved(spark, kept, "remainders")
    local = keys.count() <= MAX_LOCAL_KEYS
    first, second = keys.select(F.col("key").alias("src"), F.col("r").alias("ra")), keys.select(F.col("key").alias("dst"), F.col("r").alias("rb"))
    if local:
        first, kept, second = first.repartition(4 * spark.sparkContext.defaultParallelism), F.broadcast(kept), F.broadcast(second)
    ends = first.join(kept, "ra").join(second, "rb").where("src < dst")
    return Graph(ends.select("src", "dst", F.lit(1.0).alias("weight"), F.lit(1).cast("bigint").alias("cap")))
