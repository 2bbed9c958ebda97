"""Graphs, activations and topics of the given tables, and readers and writers for users' own."""

from __future__ import annotations

from collections.abc import Iterator, Sequence

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from cutwatch.sources.scratch import Scratch

EDGES = "src long, dst long"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _edges(df: DataFrame, src: str, dst: str) -> DataFrame:
    fine = F.col(src).isNotNull() & F.col(dst).isNotNull()
    return df.filter(fine).select(F.col(src).cast("long").alias("src"), F.col(dst).cast("long").alias("dst")).distinct()


def order_succession(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Customer to the customer who ordered next on the same day."""
    w = W.partitionBy("o_orderdate").orderBy("o_orderkey")
    return _edges(table(spark, sf_dir, "orders").select("o_custkey", F.lead("o_custkey").over(w).alias("next")), "o_custkey", "next")


def reply(spark: SparkSession, sf_dir: str, per_type: bool = False) -> DataFrame:
    """Author to the author of the previous event; ``per_type`` looks back within the event's type. Otherwise events
    are ranged over tasks by time, and each range's first event follows the last of the range before: one row a range
    is all that meets in one task."""
    events, order = table(spark, sf_dir, "events").select("user_id", "event_type", "ts", "event_id"), ["ts", "event_id"]
    if per_type:
        w = W.partitionBy("event_type").orderBy(*order)
        return _edges(events.select("user_id", F.lag("user_id").over(w).alias("last")), "user_id", "last")
    ranged = events.drop("event_type").repartitionByRange(*order).withColumn("part", F.spark_partition_id())
    ranged = Scratch(spark, "reply").save(ranged, "ranged")
    ends = ranged.groupBy("part").agg(F.max_by("user_id", F.struct(*order)).alias("end"))
    before = ends.select("part", F.lag("end").over(W.orderBy("part")).alias("before"))
    w = W.partitionBy("part").orderBy(*order)
    each = ranged.withColumn("last", F.lag("user_id").over(w)).withColumn("nth", F.row_number().over(w)).join(F.broadcast(before), "part")
    return _edges(each.select("user_id", F.when(F.col("nth") == 1, F.col("before")).otherwise(F.col("last")).alias("last")), "user_id", "last")


def basket(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Part to the next part of the same order."""
    w = W.partitionBy("l_orderkey").orderBy("l_linenumber", "l_partkey", "l_suppkey")
    return _edges(table(spark, sf_dir, "lineitem").select("l_partkey", F.lead("l_partkey").over(w).alias("next")), "l_partkey", "next")


def trade(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Customer to supplier; supplier ids follow the customers'."""
    orders, items = table(spark, sf_dir, "orders"), table(spark, sf_dir, "lineitem")
    shift = table(spark, sf_dir, "customer").agg((F.max("c_custkey") + 1).alias("shift"))
    met = orders.join(items, orders.o_orderkey == items.l_orderkey).select("o_custkey", "l_suppkey").distinct()
    return met.join(F.broadcast(shift), F.lit(True)).select(F.col("o_custkey").alias("src"), (F.col("l_suppkey") + F.col("shift")).alias("dst"))


def nation_trade(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Customer's nation to supplier's nation."""
    orders, items = table(spark, sf_dir, "orders"), table(spark, sf_dir, "lineitem")
    c, s = table(spark, sf_dir, "customer"), table(spark, sf_dir, "supplier")
    met = orders.join(items, orders.o_orderkey == items.l_orderkey).select("o_custkey", "l_suppkey").distinct()
    met = met.join(c, met.o_custkey == c.c_custkey).join(s, met.l_suppkey == s.s_suppkey)
    return _edges(met, "c_nationkey", "s_nationkey")


def knn(spark: SparkSession, sf_dir: str, k: int = 8, block: int = 8192) -> DataFrame:
    """Vector to its k most cosine-similar others, ties by id. Vectors ask in passes of about ``block``, each broadcast
    over all rows; a task returns its best k of each. Vectors that are null or hold a null take no part; vectors
    compare with those of their own length; a vector of zeros is similar to none."""
    e = table(spark, sf_dir, "embeddings").select(F.col("vec_id").cast("long").alias("vec_id"), F.transform("embedding", lambda x: x.cast("double")).alias("v"))
    scratch = Scratch(spark, "knn")
    e = scratch.save(e.filter("vec_id is not null and size(v) > 0 and not exists(v, x -> x is null or isnan(x))"), "vectors")
    passes, out = max(1, -(-e.count() // block)), None

    def unit(vs: list) -> np.ndarray:
        v = np.array(vs, dtype=np.float64)
        size = np.sqrt((v * v).sum(axis=1, keepdims=True))
        return v / np.where(size > 0, size, np.nan)

    def best_of(asked):
        def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
            for pdf in batches:
                for dim, rows in pdf.groupby(pdf["v"].map(len)):
                    src, q = asked.value.get(dim, ((), ()))
                    if not len(src):
                        continue
                    dst, sims = rows["vec_id"].to_numpy(), np.round(unit(q) @ unit(rows["v"].to_list()).T, 9)
                    for one, s in zip(src, sims, strict=True):
                        at = np.flatnonzero((dst != one) & ~np.isnan(s))
                        at = at[np.lexsort((dst[at], -s[at]))][:k]
                        yield pd.DataFrame({"src": one, "dst": dst[at], "sim": s[at]})

        return run

    for p in range(passes):
        own: dict[int, tuple[list, list]] = {}
        for r in e.filter(F.pmod(F.xxhash64("vec_id"), F.lit(passes)) == p).toLocalIterator():  # about ``block`` rows
            ids, vs = own.setdefault(len(r.v), ([], []))
            ids.append(r.vec_id)
            vs.append(r.v)
        one = e.mapInPandas(best_of(spark.sparkContext.broadcast(own)), "src long, dst long, sim double")
        one = scratch.save(one, f"pass-{p}") if passes > 1 else one
        out = one if out is None else out.union(one)
    w = W.partitionBy("src").orderBy(F.desc("sim"), "dst")
    return out.withColumn("nth", F.row_number().over(w)).filter(F.col("nth") <= k).select("src", "dst")


def named_links(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(src, dst) strings: a page's url to each link target in its html."""
    pages = table(spark, sf_dir, "pages").select(F.col("url").alias("src"), F.explode(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1))).alias("dst"))
    return pages.distinct()


def vertex_dictionary(names: DataFrame, name: str = "name") -> DataFrame:
    """(name, id): dense ids from 0 in the order of names. Names are ranged over tasks and kept so; each range is
    numbered by itself and starts after the counts of those before it, so no task sees all names."""
    each = names.select(F.col(name).alias("name")).filter("name is not null").distinct()
    ranged = Scratch(names.sparkSession, "names").save(each.repartitionByRange("name").withColumn("part", F.spark_partition_id()), "ranged")
    counts = ranged.groupBy("part").agg(F.count(F.lit(1)).alias("n"))
    before = counts.withColumn("base", F.sum("n").over(W.orderBy("part")) - F.col("n")).drop("n")
    nth = F.row_number().over(W.partitionBy("part").orderBy("name"))
    return ranged.withColumn("nth", nth).join(F.broadcast(before), "part").select("name", (F.col("base") + F.col("nth") - 1).cast("long").alias("id"))


def links(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Link graph of the pages over dictionary ids."""
    named = named_links(spark, sf_dir)
    ids = vertex_dictionary(named.select(F.col("src").alias("name")).union(named.select(F.col("dst").alias("name"))))
    a, b = ids.toDF("src", "s"), ids.toDF("dst", "d")
    return named.join(a, "src").join(b, "dst").select(F.col("s").alias("src"), F.col("d").alias("dst")).distinct()


def activations(spark: SparkSession, sf_dir: str, kinds: Sequence[str] | None = None) -> DataFrame:
    """(event_id, ts, user, labels): an event's labels are its type and the key in its properties; ``kinds`` keeps
    some types only."""
    return as_activations(table(spark, sf_dir, "events"), kinds)


def as_activations(events: DataFrame, kinds: Sequence[str] | None = None) -> DataFrame:
    events = events.filter(F.col("event_type").isin(*kinds)) if kinds else events
    k = F.from_json("props", "k int")["k"]
    labels = F.array_compact(F.array(F.col("event_type"), F.concat(F.lit("k="), k.cast("string"))))
    return events.select("event_id", F.col("ts").cast("timestamp").alias("ts"), F.col("user_id").alias("user"), labels.alias("labels"))


def by_topic(act: DataFrame, prefix: str | None = None) -> DataFrame:
    """(event_id, ts, user, topic): one row a label; ``prefix`` 'k=' keeps the keys, '' the types."""
    each = act.select("event_id", "ts", "user", F.explode("labels").alias("topic"))
    if prefix is None:
        return each
    return each.filter(F.col("topic").startswith("k=") if prefix else ~F.col("topic").startswith("k="))


def by_type(events: DataFrame) -> DataFrame:
    """``by_topic(as_activations(events), "")`` without reading the properties."""
    own = events.filter("event_type is not null and not startswith(event_type, 'k=')")
    return own.select("event_id", F.col("ts").cast("timestamp").alias("ts"), F.col("user_id").alias("user"), F.col("event_type").alias("topic"))


def merge_crawls(*crawls: DataFrame) -> DataFrame:
    """One row per event of overlapping crawls, in time order."""
    all_ = crawls[0]
    for c in crawls[1:]:
        all_ = all_.unionByName(c)
    return all_.dropDuplicates(["event_id"]).orderBy("ts", "event_id")


def words(text: Column) -> Column:
    return F.filter(F.split(F.lower(text), r"[^\p{L}]+"), lambda w: w != "")


def hashtags(text: Column) -> Column:
    return F.regexp_extract_all(text, F.lit(r"#(\p{L}+)"), F.lit(1))


def url_host(url: Column) -> Column:
    return F.lower(F.regexp_extract(url, r"://([^/?#]*)", 1))


def read_edges(spark: SparkSession, path: str, format: str = "csv", sep: str = "\t") -> DataFrame:
    """Edge list with the schema ``EDGES`` from CSV/TSV (comments start with #), JSON, ORC or Parquet."""
    reader = spark.read.schema(EDGES)
    if format == "csv":
        return reader.option("sep", sep).option("comment", "#").csv(path)
    return reader.format(format).load(path)


def read_activations(spark: SparkSession, path: str) -> DataFrame:
    """Activations from JSON lines {event_id, ts, user, labels}."""
    return spark.read.schema("event_id long, ts timestamp, user long, labels array<string>").json(path)


def stream_activations(spark: SparkSession, path: str, files: int = 1, kinds: Sequence[str] | None = None) -> DataFrame:
    """Stream of activations from a folder of event files."""
    schema = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"
    return as_activations(spark.readStream.schema(schema).option("maxFilesPerTrigger", files).parquet(path), kinds)


def write_series(df: DataFrame, path: str, by: Sequence[str] = ("topic",)) -> None:
    """Writes a series partitioned by topic, each file sorted by the window's end."""
    df.repartition(*by).sortWithinPartitions("window_end").write.mode("overwrite").partitionBy(*by).parquet(path)
