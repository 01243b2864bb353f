"""The tables as collections of sequences: points (seq_id, pos, vec) in the unit cube."""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..functions.features import moving_average, reflected, start_byte
from ..functions.kernels import displaced
from ..operators.rows import by_sequence, edges, lists, vectors, whole


def read(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def number_points(rows: DataFrame, order: list, features: list[Column]) -> DataFrame:
    """Positions by a total order within each sequence."""
    pos = F.row_number().over(Window.partitionBy("seq_id").orderBy(*order)).cast("long")
    return rows.select(F.col("seq_id").cast("string").alias("seq_id"), pos.alias("pos"), F.array(*[f.cast("double") for f in features]).alias("vec"))


def walk(rows: DataFrame, order: list, steps: list[Column], divisors: list[float]) -> DataFrame:
    """Running sums of whole-number steps, divided once and folded into the unit cube."""
    by = Window.partitionBy("seq_id").orderBy(*order)
    run = [F.sum(s.cast("long")).over(by.rowsBetween(Window.unboundedPreceding, 0)) for s in steps]
    vec = F.array(*[reflected(start_byte(F.col("seq_id"), d) + r / F.lit(float(v))) for d, (r, v) in enumerate(zip(run, divisors, strict=True))])
    return rows.select(F.col("seq_id").cast("string").alias("seq_id"), F.row_number().over(by).cast("long").alias("pos"), vec.alias("vec"))


def _events(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, list[str], list[Column]]:
    rows = read(spark, sf_dir, "events").withColumn("seq_id", F.col("user_id").cast("string"))
    k = F.get_json_object("props", "$.k").cast("int")
    return rows, ["ts", "event_id"], [F.col("value"), k, F.hour("ts")]


def ev_raw(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows, order, (value, k, hour) = _events(spark, sf_dir)
    return number_points(rows, order, [F.least(value, F.lit(250.0)) / 250, k / 99, hour / 23])


def ev_walk(spark: SparkSession, sf_dir: str, f: int = 1) -> DataFrame:
    rows, order, (value, k, hour) = _events(spark, sf_dir)
    cents = F.round(value * 100).cast("long")
    return walk(rows, order, [F.least(cents, F.lit(25000)) - 4900, 2 * k - 99, 2 * hour - 23], [f * 100000, f * 1200, f * 300])


def ev_frac(spark: SparkSession, sf_dir: str, dev: float = 0.4, scale: float = 0.5) -> DataFrame:
    """Midpoint displacement over the events of a user: from the first to the last, each middle displaced by its own event."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in whole(batches, 1):
            ends, v = edges(batch, 1).tolist(), vectors(batch.column(2))
            x = np.concatenate([displaced(v[a], v[b - 1], b - a, dev, scale, v[a:b].__getitem__) for a, b in zip(ends[:-1], ends[1:], strict=True)])
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), lists(x)], names=["seq_id", "pos", "vec"])

    return by_sequence(ev_raw(spark, sf_dir), ["seq_id"], ["pos"]).mapInArrow(run, "seq_id string, pos long, vec array<double>")


def ev_ma(spark: SparkSession, sf_dir: str, w: int = 8) -> DataFrame:
    return moving_average(ev_raw(spark, sf_dir), w)


_SUP_ORDER = ["l_shipdate", "l_orderkey", "l_linenumber", "l_partkey", "l_extendedprice"]


def li_sup(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = read(spark, sf_dir, "lineitem").withColumn("seq_id", F.col("l_suppkey").cast("string"))
    return number_points(rows, _SUP_ORDER, [F.col("l_quantity") / 50, F.col("l_extendedprice") / 105000, F.col("l_discount") / 0.10])


def li_part(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = read(spark, sf_dir, "lineitem").withColumn("seq_id", F.col("l_partkey").cast("string"))
    order = ["l_shipdate", "l_orderkey", "l_linenumber", "l_suppkey", "l_extendedprice"]
    return number_points(rows, order, [F.col("l_quantity") / 50, F.col("l_extendedprice") / 105000, F.col("l_discount") / 0.10])


def li_grp(spark: SparkSession, sf_dir: str, f: int = 1) -> DataFrame:
    rows = read(spark, sf_dir, "lineitem").withColumn("seq_id", F.concat(F.col("l_suppkey").cast("string"), "l_returnflag", "l_linestatus"))
    steps = [2 * F.col("l_quantity").cast("long") - 51, F.round(F.col("l_extendedprice") * 100).cast("long") - 5250000, F.round(F.col("l_discount") * 100).cast("long") - 5]
    return walk(rows, _SUP_ORDER, steps, [f * 1100, f * 1e8, f * 120])


def or_cust(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = read(spark, sf_dir, "orders").withColumn("seq_id", F.col("o_custkey").cast("string"))
    priority = F.substring("o_orderpriority", 1, 1).cast("int") - 1
    status = F.when(F.col("o_orderstatus") == "F", 0).when(F.col("o_orderstatus") == "O", 1).otherwise(2)
    return number_points(rows, ["o_orderdate", "o_orderkey"], [F.least(F.col("o_totalprice") / 500000, F.lit(1.0)), F.coalesce(priority, F.lit(0)) / 4, status / 2])


def emb(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = read(spark, sf_dir, "embeddings")
    pos = F.row_number().over(Window.partitionBy("label").orderBy("vec_id")).cast("long")
    return rows.select(F.col("label").cast("string").alias("seq_id"), pos.alias("pos"), F.transform("embedding", lambda x: (x.cast("double") + 1) / 2).alias("vec"))


def words(rows: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """One point per word: its length, its share of vowels, a byte of its digest."""
    each = rows.select(F.col(id_col).cast("string").alias("seq_id"), F.posexplode(F.filter(F.split(text_col, r"\s+"), lambda w: w != "")).alias("p", "w"))
    vowels = F.length("w") - F.length(F.translate(F.lower("w"), "aeiou", ""))
    vec = F.array(F.least(F.length("w") / 20, F.lit(1.0)), vowels / F.length("w"), F.conv(F.substring(F.md5("w"), 1, 2), 16, 10).cast("int") / F.lit(255.0))
    return each.select("seq_id", (F.col("p") + 1).cast("long").alias("pos"), vec.alias("vec"))


def packed_words(rows: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """The same points as a row per text, as `operators.packed` has them, without taking the texts apart."""
    vowels = lambda w: F.length(w) - F.length(F.translate(F.lower(w), "aeiou", ""))
    vec = lambda w: F.array(F.least(F.length(w) / 20, F.lit(1.0)), vowels(w) / F.length(w), F.conv(F.substring(F.md5(w), 1, 2), 16, 10).cast("int") / F.lit(255.0))
    each = rows.select(F.col(id_col).cast("string").alias("seq_id"), F.filter(F.split(text_col, r"\s+"), lambda w: w != "").alias("ws")).where(F.size("ws") > 0)  # asked of the words, as a filter works its columns out again
    n, zero = F.size("ws").cast("long"), F.lit(0).cast("long")
    return each.select("seq_id", zero.alias("chunk"), zero.alias("begin"), n.alias("own"), n.alias("points"), F.flatten(F.transform("ws", vec)).alias("vecs"))


def doc_words(spark: SparkSession, sf_dir: str) -> DataFrame:
    return words(read(spark, sf_dir, "documents"), "doc_id", "text")


def bench_words(spark: SparkSession, sf_dir: str) -> DataFrame:
    return words(read(spark, sf_dir, "benchmark"), "item_id", "text")


def conv(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = read(spark, sf_dir, "conversations").withColumn("seq_id", F.col("conv_id").cast("string")).withColumn("t", F.coalesce("text", F.lit("")))
    rank = F.when(F.col("role") == "system", 0).when(F.col("role") == "user", 1).otherwise(2)
    vowels = F.length("t") - F.length(F.translate(F.lower("t"), "aeiou", ""))
    return number_points(rows, ["turn", "role", "t"], [rank / 2, F.least(F.length("t") / 2000, F.lit(1.0)), vowels / F.greatest(F.length("t"), F.lit(1))])


def page_chars(spark: SparkSession, sf_dir: str, size: int = 64) -> DataFrame:
    rows = read(spark, sf_dir, "pages").where(F.length("html") > 0)
    each = rows.select(F.col("page_id").cast("string").alias("seq_id"), F.explode(F.sequence(F.lit(0), F.floor((F.length("html") - 1) / size).cast("int"))).alias("p"), "html")
    each = each.select("seq_id", "p", F.expr(f"substring(html, p * {size} + 1, {size})").alias("c"))
    share = lambda pattern: F.length(F.regexp_replace("c", pattern, "")) / F.length("c")
    return each.select("seq_id", (F.col("p") + 1).cast("long").alias("pos"), F.array(share("[^<>]"), share("[^A-Za-z]"), share("[^0-9]")).alias("vec"))


def ts_bucket(spark: SparkSession, sf_dir: str, unit: str = "hour") -> DataFrame:
    """Mean value per event type and bucket of time; empty buckets repeat the last known value (0 before the first)."""
    seen = read(spark, sf_dir, "events").groupBy(F.col("event_type").alias("seq_id"), F.date_trunc(unit, F.col("ts").cast("timestamp")).alias("t")).agg(F.avg("value").alias("v"))
    ends = seen.agg(F.min("t").alias("a"), F.max("t").alias("b"))
    grid = seen.select("seq_id").distinct().crossJoin(ends).select("seq_id", F.explode(F.sequence("a", "b", F.expr(f"INTERVAL 1 {unit}"))).alias("t"))  # one row per type and bucket
    by = Window.partitionBy("seq_id").orderBy("t")
    filled = F.coalesce(F.last("v", ignorenulls=True).over(by.rowsBetween(Window.unboundedPreceding, 0)), F.lit(0.0))
    return grid.join(seen, ["seq_id", "t"], "left").select("seq_id", F.row_number().over(by).cast("long").alias("pos"), F.array(F.least(filled / 250, F.lit(1.0))).alias("vec"))


def ts_rev(spark: SparkSession, sf_dir: str, by: str = "c_mktsegment") -> DataFrame:
    """Revenue per day and segment (or nation), in cents summed exactly, scaled by each series' highest day."""
    rows = read(spark, sf_dir, "orders").join(read(spark, sf_dir, "customer").select("c_custkey", by), F.col("o_custkey") == F.col("c_custkey"))
    days = rows.groupBy(F.col(by).cast("string").alias("seq_id"), F.to_date("o_orderdate").alias("d")).agg(F.sum(F.round(F.col("o_totalprice") * 100).cast("long")).alias("cents"))
    top = F.max("cents").over(Window.partitionBy("seq_id"))
    return days.select("seq_id", F.row_number().over(Window.partitionBy("seq_id").orderBy("d")).cast("long").alias("pos"), F.array(F.col("cents") / top).alias("vec"))


def grid_sup(spark: SparkSession, sf_dir: str, bits: int = 3) -> DataFrame:
    """Cells (seq_id, cell_x, cell_y, vec) of an image per supplier: quantity by discount; share of rows, mean price, mean tax."""
    side = 1 << bits
    rows = read(spark, sf_dir, "lineitem").select(
        F.col("l_suppkey").cast("string").alias("seq_id"),
        F.least(F.floor((F.col("l_quantity") - 1) * side / 50), F.lit(side - 1)).cast("int").alias("cell_x"),
        F.least(F.floor(F.round(F.col("l_discount") * 100) * side / 11), F.lit(side - 1)).cast("int").alias("cell_y"),
        F.round(F.col("l_extendedprice") * 100).cast("long").alias("cents"),
        F.round(F.col("l_tax") * 100).cast("long").alias("tax"),
    )
    seen = rows.groupBy("seq_id", "cell_x", "cell_y").agg(F.count("*").alias("n"), F.sum("cents").alias("cents"), F.sum("tax").alias("tax"))
    total = rows.groupBy("seq_id").agg(F.count("*").alias("total"))
    grid = total.select("seq_id", "total", F.explode(F.sequence(F.lit(0), F.lit(side - 1))).alias("cell_x")).select("*", F.explode(F.sequence(F.lit(0), F.lit(side - 1))).alias("cell_y"))
    full = grid.join(seen, ["seq_id", "cell_x", "cell_y"], "left").na.fill(0, ["n", "cents", "tax"])
    n = F.greatest("n", F.lit(1))
    return full.select("seq_id", "cell_x", "cell_y", F.array(F.col("n") / F.col("total"), F.least(F.col("cents") / n / 10500000, F.lit(1.0)), F.col("tax") / n / 8).alias("vec"))


VIEWS = {"ev_raw": ev_raw, "ev_walk": ev_walk, "ev_frac": ev_frac, "ev_ma": ev_ma, "li_sup": li_sup, "li_part": li_part, "li_grp": li_grp, "or_cust": or_cust, "emb": emb, "doc_words": doc_words, "bench_words": bench_words, "conv": conv, "page_chars": page_chars, "ts_bucket": ts_bucket, "ts_rev": ts_rev}


def validated(points: DataFrame, dims: int) -> DataFrame:
    """Fails on vectors that are null, of another size, or hold a null or a NaN."""
    bad = F.col("vec").isNull() | (F.size("vec") != dims) | F.exists("vec", lambda x: x.isNull() | F.isnan(x))
    return points.withColumn("vec", F.when(bad, F.raise_error(F.concat(F.lit("unusable point in sequence "), F.coalesce("seq_id", F.lit("null")))).cast("array<double>")).otherwise(F.col("vec")))


def pack(points: DataFrame) -> DataFrame:
    """One row per sequence with its points in order."""
    return points.groupBy("seq_id").agg(F.sort_array(F.collect_list(F.struct("pos", "vec"))).alias("points"))


def unpack(packed: DataFrame) -> DataFrame:
    return packed.select("seq_id", F.explode("points").alias("p")).select("seq_id", "p.pos", "p.vec")


def union(*collections: DataFrame) -> DataFrame:
    return reduce(DataFrame.unionByName, collections)
