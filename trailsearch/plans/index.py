"""Stored boxes: layouts, pushed-down look-up, grid join for many queries, packed tree levels.

Boxes are written with one column per corner and dimension, so that Parquet's ranges skip files and row groups.
"""

from __future__ import annotations

import math
from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..functions.columns import box_gap_flat
from ..operators import packed as P
from ..operators.rows import small
from ..sources.curves import z_key

LAYOUTS = ("flat", "zorder", "rtree", "grid")  # of boxes; `build_packed` stores whole sequences
#: Up to so many query boxes a look-up is a pushed-down filter and a broadcast; beyond, a join on grid cells.
LITERAL_BOXES = 64
BROADCAST_BOXES = 20_000
#: Slabs of the packed tree.
MAX_SLABS = 1_024
#: Bytes of a row group of packed rows, as encoded.
ROW_GROUP = 4 << 20


def flat(boxes: DataFrame, dims: int) -> DataFrame:
    corners = [F.col(side)[d].alias(f"{side}_{d}") for d in range(dims) for side in ("lo", "hi")]
    return boxes.select("seq_id", "mbr_no", "start", "n", *corners)


def corners(df: DataFrame, dims: int, prefix: str = "") -> list[tuple[Column, Column]]:
    return [(df[f"{prefix}lo_{d}"], df[f"{prefix}hi_{d}"]) for d in range(dims)]


def unflat(boxes: DataFrame, dims: int) -> DataFrame:
    return boxes.select("seq_id", "mbr_no", "start", "n", *[F.array(*[F.col(f"{side}_{d}") for d in range(dims)]).alias(side) for side in ("lo", "hi")])


def centre_cell(dims: int, bits: int) -> list[Column]:
    side = (1 << bits) - 1
    return [F.least(F.greatest(F.floor((F.col(f"lo_{d}") + F.col(f"hi_{d}")) / 2 * side), F.lit(0)), F.lit(side)).cast("long") for d in range(dims)]


def z_order(dims: int, bits: int = 10) -> Column:
    """Interleaved bits of the boxes' centres, over all dimensions."""
    cells = centre_cell(dims, bits)
    if dims == 2:
        return z_key(cells[0], cells[1], bits)
    out = F.lit(0).cast("long")
    use = min(bits, 62 // dims)
    for b in range(use):
        for d, c in enumerate(cells):
            out = out + F.shiftleft(F.shiftright(c, b + bits - use).bitwiseAND(1), b * dims + dims - 1 - d)
    return out


def build(boxes: DataFrame, path: str, dims: int, layout: str = "zorder", files: int | None = None, cells: int = 8, fanout: int = 64) -> None:
    """Writes the boxes in a layout. Tree levels above the boxes go beside them, to <path>_levels."""
    rows = flat(boxes, dims)
    if layout == "flat":
        rows = rows.sortWithinPartitions("lo_0")
    elif layout == "zorder":
        rows = rows.withColumn("z", z_order(dims))
        rows = (rows.repartitionByRange(files, "z") if files else rows.repartitionByRange("z")).sortWithinPartitions("z").drop("z")
    elif layout == "grid":
        cell = F.least(F.greatest(F.floor(F.col("lo_0") * cells), F.lit(0)), F.lit(cells - 1)).cast("int")
        rows = rows.withColumn("wide", F.col("hi_0") - F.col("lo_0") > 1 / cells).withColumn("cell", cell).repartition("wide", "cell").sortWithinPartitions("wide", "cell", "lo_0")
        rows.write.mode("overwrite").partitionBy("wide", "cell").parquet(path)
        return
    elif layout == "rtree":
        leaf = tree_leaves(rows, dims, fanout)
        leaf.repartitionByRange("leaf").sortWithinPartitions("leaf").write.mode("overwrite").parquet(path)
        tree_levels(leaf.sparkSession.read.parquet(path), dims, fanout).write.mode("overwrite").partitionBy("level").parquet(f"{path}_levels")
        return
    else:
        raise ValueError(f"layout must be one of {LAYOUTS}")
    rows.write.mode("overwrite").parquet(path)


def open_index(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.parquet(path)


@dataclass(frozen=True)
class Packed:
    """A stored collection of packed boxes. reach: the most points of a query; chunked: whether some sequence has several
    rows."""

    rows: DataFrame
    dims: int
    reach: int
    chunked: bool

    def holds(self, points: int) -> None:
        if self.chunked and points > self.reach:
            raise ValueError(f"a query of {points} points needs an index built with a reach of at least as many, not {self.reach}")


def write_packed(rows: DataFrame, path: str) -> None:
    """Packed rows in small row groups: a reader takes no batch over the end of one, and long sequences lie together."""
    rows.write.mode("overwrite").option("parquet.block.size", ROW_GROUP).parquet(path)


def build_packed(boxes: DataFrame, path: str, dims: int, reach: int = P.REACH, files: int | None = None) -> None:
    """A row per sequence with all its boxes, and the corners of the whole in columns, clustered along the Z curve."""
    rows = boxes if P.is_packed(boxes) else P.pack_boxes(boxes, reach)
    axis = lambda side, d: F.filter(side, lambda x, i: i % dims == d)
    ends = [f(axis(side, d)).alias(f"{side}_{d}") for d in range(dims) for side, f in (("lo", F.array_min), ("hi", F.array_max))]
    rows = rows.select("*", *ends, F.lit(reach).cast("long").alias("reach")).withColumn("z", z_order(dims))
    rows = (rows.repartitionByRange(files, "z") if files else rows.repartitionByRange("z")).sortWithinPartitions("z").drop("z")
    write_packed(rows, path)


def open_packed(spark: SparkSession, path: str, dims: int = 3) -> Packed:
    rows = spark.read.parquet(path)
    most = rows.agg(F.max("chunk"), F.max("reach")).first()
    return Packed(rows, dims, most[1] or P.REACH, bool(most[0]))


def unpacked(index: Packed) -> DataFrame:
    """The boxes that each row answers for, flat, as a look-up by boxes needs them."""
    n = index.dims
    one = F.posexplode(F.transform(F.sequence(F.lit(0), F.size("n") - 1), lambda i: F.struct(F.get("n", i).alias("n"), F.slice("lo", i * n + 1, n).alias("lo"), F.slice("hi", i * n + 1, n).alias("hi"))))
    rows = index.rows.select("seq_id", "own_lo", "own_hi", one.alias("i", "b")).where("i >= own_lo AND i < own_hi")
    corners = [F.col(f"b.{side}")[d].alias(f"{side}_{d}") for d in range(n) for side in ("lo", "hi")]
    return rows.select("seq_id", (F.col("i") + 1).cast("long").alias("mbr_no"), *corners)


def grid_candidates(index: Packed, query_boxes: DataFrame, eps: float) -> DataFrame:
    """(query_id, seq_id) with a pair of boxes within eps, for a large query set."""
    return grid_lookup(unpacked(index), asked(query_boxes, index.dims), eps, index.dims).select("query_id", "seq_id").distinct()


def near_filter(dims: int, queries: list, eps: float) -> Column:
    """Literal ranges that any box within eps of some query box must meet; reaches the Parquet scan."""
    one = lambda q: reduce(Column.__and__, [(F.col(f"lo_{d}") <= q["hi"][d] + eps) & (F.col(f"hi_{d}") >= q["lo"][d] - eps) for d in range(dims)])
    return reduce(Column.__or__, [one(q) for q in queries])


def asked(query_boxes: DataFrame, dims: int) -> DataFrame:
    return flat(query_boxes, dims).select(F.col("seq_id").alias("query_id"), F.col("mbr_no").alias("qbox"), *[F.col(f"{s}_{d}").alias(f"q{s}_{d}") for d in range(dims) for s in ("lo", "hi")])


def _meet(dims: int, eps: float) -> Column:
    return reduce(Column.__and__, [(F.col(f"lo_{d}") <= F.col(f"qhi_{d}") + eps) & (F.col(f"hi_{d}") >= F.col(f"qlo_{d}") - eps) for d in range(dims)])


def _with_gap(pairs: DataFrame, eps: float, dims: int) -> DataFrame:
    gap = box_gap_flat([(F.col(f"qlo_{d}"), F.col(f"qhi_{d}")) for d in range(dims)], [(F.col(f"lo_{d}"), F.col(f"hi_{d}")) for d in range(dims)])
    return pairs.select("query_id", "qbox", "seq_id", "mbr_no", gap.alias("gap")).where(F.col("gap") <= eps)


def lookup(index: DataFrame, query_boxes: DataFrame, eps: float, dims: int, cells: int = 8) -> DataFrame:
    """(query_id, qbox, seq_id, mbr_no, gap) for all pairs of boxes within eps."""
    q = asked(query_boxes, dims)
    few = query_boxes.select("lo", "hi").limit(LITERAL_BOXES + 1).collect()  # bounded
    columns = ["seq_id", "mbr_no", *(["wide", "cell"] if "cell" in index.columns else []), *[f"{s}_{d}" for d in range(dims) for s in ("lo", "hi")]]
    index = index.select(*columns)
    if 0 < len(few) <= LITERAL_BOXES:
        index = index.where(near_filter(dims, few, eps))
        if "cell" in columns:
            index = index.where(reduce(Column.__or__, [near_cells(q, eps, cells) for q in few]))
    if len(few) <= LITERAL_BOXES or q.count() <= BROADCAST_BOXES:
        return _with_gap(index.join(F.broadcast(q), _meet(dims, eps)), eps, dims)
    return grid_lookup(index, q, eps, dims)


def near_cells(q, eps: float, cells: int) -> Column:
    """Directories of the grid layout that may hold boxes within eps of a query box along the first dimension."""
    clip = lambda x: min(max(math.floor(x * cells), 0), cells - 1)
    return (F.col("cell") <= clip(q["hi"][0] + eps)) & (F.col("wide") | (F.col("cell") >= clip(q["lo"][0] - eps) - 1))


def grid_lookup(index: DataFrame, q: DataFrame, eps: float, dims: int, cells: int | None = None) -> DataFrame:
    """The look-up of a large query set, by a join on grid cells; these are about as wide as a query's reach."""
    cells = cells or int(min(16, max(2, 0.5 / max(eps, 1e-3))))
    return _with_gap(grid_pairs(index, q, eps, dims, cells).where(_meet(dims, eps)), eps, dims)


def grid_pairs(index: DataFrame, q: DataFrame, eps: float, dims: int, cells: int, salts: int = 16) -> DataFrame:
    """Pairs that share a grid cell of the first three dimensions, met once: in the cell of the larger of the low corners.

    A cell's data boxes are dealt to `salts` parts and its query boxes copied to each, so a hot cell spreads.
    """
    use = range(min(3, dims))
    clip = lambda x: F.least(F.greatest(F.floor(x * cells), F.lit(0)), F.lit(cells - 1)).cast("int")
    index = index.withColumn("salt", F.pmod(F.xxhash64("seq_id", "mbr_no"), F.lit(salts)).cast("int"))
    q = q.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))))
    for d in use:
        index = index.withColumn(f"c{d}", F.explode(F.sequence(clip(F.col(f"lo_{d}")), clip(F.col(f"hi_{d}")))))
        q = q.withColumn(f"c{d}", F.explode(F.sequence(clip(F.col(f"qlo_{d}") - eps), clip(F.col(f"qhi_{d}") + eps))))
    pairs = index.join(q, ["salt", *[f"c{d}" for d in use]])
    once = reduce(Column.__and__, [F.col(f"c{d}") == clip(F.greatest(F.col(f"lo_{d}"), F.col(f"qlo_{d}") - eps)) for d in use])
    return pairs.where(once)


def at_ranks(values: DataFrame, ranks: list[int]) -> list[float]:
    """The values (column x) at the given ranks from 1, exactly: ordered in ranges, of which the counts are fetched first."""
    if not ranks:
        return []
    counts = values.groupBy("x").agg(F.count("*").alias("c")).repartitionByRange("x").sortWithinPartitions("x").withColumn("part", F.spark_partition_id()).localCheckpoint()
    before, at, wanted = 0, {}, sorted(set(ranks))
    for r in counts.groupBy("part").agg(F.sum("c").alias("c")).orderBy("part").collect():  # a row per partition
        at[r["part"]] = before
        before += r["c"]
    running = F.sum("c").over(Window.partitionBy("part").orderBy("x"))
    start = F.create_map(*[F.lit(v) for kv in at.items() for v in kv])[F.col("part")] if at else F.lit(0)
    ends = counts.select("x", "c", (running + start).alias("upto"))
    held = F.exists(F.array(*map(F.lit, wanted)), lambda r: (r <= F.col("upto")) & (r > F.col("upto") - F.col("c")))
    found = sorted((r["upto"], r["x"]) for r in ends.where(held).collect())  # a row per rank at most
    return [next(x for upto, x in found if upto >= r) for r in ranks]


def tree_leaves(rows: DataFrame, dims: int, fanout: int = 64) -> DataFrame:
    """Sort-tile packing: slabs by the first centre, tiles by the second inside each slab; `leaf` numbers the tiles."""
    total = rows.count()
    leaves = max(1, -(-total // fanout))
    slabs = min(MAX_SLABS, max(1, round(leaves**0.5)))
    x, y = (F.col(f"lo_{d}") + F.col(f"hi_{d}") for d in (0, min(1, dims - 1)))
    cuts = at_ranks(rows.select(x.alias("x")), [math.ceil(i * total / slabs) for i in range(1, slabs)])
    slab = F.size(F.filter(F.array(*[F.lit(float(c)) for c in cuts[: slabs - 1]]).cast("array<double>"), lambda c: c < x)) if slabs > 1 else F.lit(0)
    in_slab = Window.partitionBy("slab").orderBy(y, "seq_id", "mbr_no")
    return rows.withColumn("slab", slab).withColumn("tile", F.floor((F.row_number().over(in_slab) - 1) / fanout)).withColumn("leaf", F.col("slab").cast("long") * (1 << 24) + F.col("tile")).drop("slab", "tile")


def tree_levels(leaves: DataFrame, dims: int, fanout: int = 64) -> DataFrame:
    """(level, node, parent, children, corners): level 1 holds the leaves' boxes, the last one a single root.

    A leaf's number gives its rank (tiles are numbered inside each slab, and a slab's tiles follow those of the slabs
    before it), and its ancestors are the rank divided by powers of the fan-out: one aggregation makes all levels. Only
    the slabs, about the root of the number of leaves, are ordered in one place.
    """
    agg = [f(F.col(f"{s}_{d}")).alias(f"{s}_{d}") for d in range(dims) for s, f in (("lo", F.min), ("hi", F.max))]
    nodes = leaves.groupBy("leaf").agg(F.count("*").alias("boxes"), *agg).withColumn("slab", F.shiftright("leaf", 24))
    slabs = nodes.groupBy("slab").agg(F.count("*").alias("tiles")).withColumn("before", F.coalesce(F.sum("tiles").over(Window.orderBy("slab").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)))
    total = nodes.count()
    height = 1
    while fanout ** (height - 1) < total:
        height += 1
    ranked = nodes.join(slabs, "slab").withColumn("rank", F.col("before") + F.col("leaf").bitwiseAND(F.lit((1 << 24) - 1)))
    width = F.pow(F.lit(fanout), F.col("level") - 1).cast("long")
    every = ranked.select("*", F.explode(F.sequence(F.lit(1), F.lit(height))).alias("level"))
    placed = every.withColumn("node", F.when(F.col("level") == 1, F.col("leaf")).otherwise(F.floor(F.col("rank") / width))).withColumn("parent", F.floor(F.col("rank") / (width * fanout)))
    below = F.floor(F.col("rank") / F.pow(F.lit(fanout), F.greatest(F.col("level") - 2, F.lit(0))).cast("long"))
    children = F.when(F.col("level") == 1, F.sum("boxes")).otherwise(F.max("below") - F.min("below") + 1)
    out = placed.withColumn("below", below).groupBy("level", "node", "parent").agg(children.alias("children"), *agg)
    return out.select("level", "node", "parent", F.col("children").cast("long").alias("children"), *[f"{s}_{d}" for d in range(dims) for s in ("lo", "hi")])


def tree_lookup(index: DataFrame, levels: DataFrame, query_boxes: DataFrame, eps: float, dims: int) -> DataFrame:
    """The look-up by levels: from the root down only children of nodes near a query box are read."""
    q = small(flat(query_boxes, dims).select(F.col("seq_id").alias("query_id"), F.col("mbr_no").alias("qbox"), *[F.col(f"{s}_{d}").alias(f"q{s}_{d}") for d in range(dims) for s in ("lo", "hi")]))
    near = reduce(Column.__and__, [(F.col(f"lo_{d}") <= F.col(f"qhi_{d}") + eps) & (F.col(f"hi_{d}") >= F.col(f"qlo_{d}") - eps) for d in range(dims)])
    top = levels.agg(F.max("level")).first()[0]
    alive = levels.where(F.col("level") == top).join(q, near).select("query_id", "qbox", "node")
    for level in range(top - 1, 0, -1):
        below = levels.where(F.col("level") == level).join(alive.withColumnRenamed("node", "parent"), "parent")
        alive = below.join(q, ["query_id", "qbox"]).where(near).select("query_id", "qbox", "node")
    pairs = index.join(alive.withColumnRenamed("node", "leaf"), "leaf").join(q, ["query_id", "qbox"]).where(near)
    gap = box_gap_flat([(F.col(f"qlo_{d}"), F.col(f"qhi_{d}")) for d in range(dims)], [(F.col(f"lo_{d}"), F.col(f"hi_{d}")) for d in range(dims)])
    return pairs.select("query_id", "qbox", "seq_id", "mbr_no", gap.alias("gap")).where(F.col("gap") <= eps)
