"""Exact nearest neighbours, near and as-of joins, global ranks and prefix sums."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from privnn.operators import quadtree
from privnn.util import settle


def dist2(ax, ay, bx, by):
    return (ax - bx) * (ax - bx) + (ay - by) * (ay - by)


def exact_nn(points: DataFrame, queries: DataFrame, ties: str = "min", max_queries: int = 100_000) -> DataFrame:
    """(qid, pid, dist2) by comparing all points with a query set of checked size;
    beyond max_queries use exact_nn_tiled. ties: 'min' or 'all'."""
    if queries.limit(max_queries + 1).count() > max_queries:
        raise ValueError("too many queries to broadcast: use exact_nn_tiled")
    q = F.broadcast(queries.select("qid", F.col("x").alias("_qx"), F.col("y").alias("_qy")))
    pairs = points.join(q).select("qid", F.struct(dist2(F.col("x"), F.col("y"), F.col("_qx"), F.col("_qy")).alias("dist2"), "pid").alias("b"))
    best = pairs.groupBy("qid").agg(F.min("b").alias("b"))
    if ties == "min":
        return best.select("qid", "b.pid", "b.dist2")
    return pairs.join(F.broadcast(best.select("qid", F.col("b.dist2").alias("_d"))), "qid").where("b.dist2 = _d").select("qid", "b.pid", "b.dist2")


def exact_nn_tiled(points: DataFrame, queries: DataFrame, per_tile: int = 64) -> DataFrame:
    """The same for many queries: a quadtree over the points names, for every query,
    the tiles that can hold its neighbour, and one join on tiles compares. No round
    depends on how far neighbours are; coordinates may be fractional."""
    tree, n = quadtree.plan(points, per_tile)
    if not n:
        return queries.select("qid", F.lit(None).cast("long").alias("pid"), F.lit(None).cast("double").alias("dist2")).where("false")
    return quadtree.nearest(quadtree.with_leaf(points, tree), tree, queries)


def _sorted_parts(df: DataFrame, order: list[str], parts: int) -> DataFrame:
    return df.repartitionByRange(parts, *order).sortWithinPartitions(*order).withColumn("_part", F.spark_partition_id())


def global_rank(df: DataFrame, order: list[str], name: str = "rank", parts: int = 32) -> DataFrame:
    """Dense positions 1.. over the whole order: ranges, counts of ranges, offsets.
    No window sees more than one range."""
    ranged = settle(_sorted_parts(df, order, parts), "ranged")
    offsets = ranged.groupBy("_part").count().select("_part", (F.sum("count").over(Window.orderBy("_part")) - F.col("count")).alias("_before"))
    inner = ranged.withColumn("_k", F.row_number().over(Window.partitionBy("_part").orderBy(*order)))
    return inner.join(F.broadcast(offsets), "_part").withColumn(name, (F.col("_k") + F.col("_before")).cast("long")).drop("_part", "_k", "_before")


def prefix_sum(df: DataFrame, order: list[str], value: str, name: str = "running", parts: int = 32) -> DataFrame:
    """Running total of value over the whole order, in two passes."""
    ranged = settle(_sorted_parts(df, order, parts), "ranged")
    offsets = ranged.groupBy("_part").agg(F.sum(value).alias("s")).select("_part", (F.sum("s").over(Window.orderBy("_part")) - F.col("s")).alias("_before"))
    inner = ranged.withColumn("_k", F.sum(value).over(Window.partitionBy("_part").orderBy(*order).rowsBetween(Window.unboundedPreceding, 0)))
    return inner.join(F.broadcast(offsets), "_part").withColumn(name, F.col("_k") + F.col("_before")).drop("_part", "_k", "_before")


def neighbours(df: DataFrame, key: str = "v", parts: int = 32) -> DataFrame:
    """df with _prev and _next, the values before and after in the whole order of
    distinct key values; ranges hand their edges on."""
    ranged = settle(_sorted_parts(df, [key], parts), "ranged")
    edges = ranged.groupBy("_part").agg(F.min(key).alias("lo"), F.max(key).alias("hi"))
    w = Window.orderBy("_part")
    edges = edges.select("_part", F.lag("hi").over(w).alias("_before"), F.lead("lo").over(w).alias("_after"))
    own = Window.partitionBy("_part").orderBy(key)
    return ranged.join(F.broadcast(edges), "_part").select(*df.columns, F.coalesce(F.lag(key).over(own), F.col("_before")).alias("_prev"), F.coalesce(F.lead(key).over(own), F.col("_after")).alias("_next"))


def around_1d(points: DataFrame, queries: DataFrame, parts: int = 32) -> DataFrame:
    """(pid, v), (qid, v) -> (qid, v, l, r): the nearest values at or below and at or
    above with their smallest ids, by one sorted pass over both. Each side is a
    running window from its own end, so a row costs the same in any range."""
    p = points.groupBy("v").agg(F.min("pid").alias("pid")).select("v", F.struct("v", "pid").alias("p"), F.lit(None).cast("long").alias("qid"))
    q = queries.select("v", F.lit(None).cast("struct<v:bigint,pid:bigint>").alias("p"), "qid")
    ranged = settle(_sorted_parts(p.unionByName(q), ["v"], parts), "ranged")
    edges = ranged.where("p is not null").groupBy("_part").agg(F.min("p").alias("lo"), F.max("p").alias("hi"))
    numbers = ranged.select("_part").distinct().join(edges, "_part", "left")
    before, after = Window.orderBy("_part").rowsBetween(Window.unboundedPreceding, -1), Window.orderBy(F.desc("_part")).rowsBetween(Window.unboundedPreceding, -1)
    numbers = numbers.select("_part", F.last("hi", True).over(before).alias("_b"), F.last("lo", True).over(after).alias("_a"))
    up = Window.partitionBy("_part").orderBy("v").rangeBetween(Window.unboundedPreceding, 0)
    down = Window.partitionBy("_part").orderBy(F.desc("v")).rangeBetween(Window.unboundedPreceding, 0)
    both = ranged.join(F.broadcast(numbers), "_part").select("qid", "v", F.coalesce(F.last("p", True).over(up), F.col("_b")).alias("l"), F.coalesce(F.last("p", True).over(down), F.col("_a")).alias("r"))
    return both.where("qid is not null")


def exact_nn_1d(points: DataFrame, queries: DataFrame, parts: int = 32) -> DataFrame:
    """(pid, v), (qid, v) -> (qid, pid, dist); ties go to the smallest id."""
    pick = lambda c: F.when(F.col(c).isNotNull(), F.struct(F.abs(F.col(f"{c}.v") - F.col("v")).alias("dist"), F.col(f"{c}.pid").alias("pid")))
    return around_1d(points, queries, parts).select("qid", F.least(pick("l"), pick("r")).alias("b")).select("qid", "b.pid", "b.dist")


def asof_join(left: DataFrame, right: DataFrame, on: str, by: str, value: str, direction: str = "backward") -> DataFrame:
    """left with value of the latest row of right at or before on (or the first
    one at or after), within by."""
    cols = [c for c in left.columns if c not in (on, by)]
    a = left.select(by, on, F.struct(*cols).alias("_l"), F.lit(None).cast(right.schema[value].dataType).alias("_v"), F.lit(1).alias("_o"))
    b = right.select(by, on, F.lit(None).cast(a.schema["_l"].dataType).alias("_l"), F.col(value).alias("_v"), F.lit(0).alias("_o"))
    w = Window.partitionBy(by).orderBy(F.col(on), F.col("_o")) if direction == "backward" else Window.partitionBy(by).orderBy(F.col(on).desc(), F.col("_o"))
    got = F.last("_v", True).over(w.rowsBetween(Window.unboundedPreceding, 0))
    return a.unionByName(b).withColumn(f"{value}_asof", got).where("_l is not null").select(by, on, "_l.*", f"{value}_asof")


def asof_global(left: DataFrame, right: DataFrame, on: str, value: str, parts: int = 32) -> DataFrame:
    """left with value of the last row of right at or before on, over the whole
    order: ranges hand their last value on, so no window sees more than one range."""
    cols = [c for c in left.columns if c != on]
    a = left.select(on, F.struct(*cols).alias("_l"), F.lit(None).cast(right.schema[value].dataType).alias("_v"), F.lit(1).alias("_o"))
    b = right.select(on, F.lit(None).cast(a.schema["_l"].dataType).alias("_l"), F.col(value).alias("_v"), F.lit(0).alias("_o"))
    ranged = settle(_sorted_parts(a.unionByName(b), [on, "_o"], parts), "ranged")
    edges = ranged.groupBy("_part").agg(F.max(F.when(F.col("_o") == 0, F.struct(on, "_v"))).alias("last"))  # one row a range
    before = edges.select("_part", F.last("last._v", True).over(Window.orderBy("_part").rowsBetween(Window.unboundedPreceding, -1)).alias("_b"))
    own = F.last("_v", True).over(Window.partitionBy("_part").orderBy(on, "_o").rowsBetween(Window.unboundedPreceding, 0))
    return ranged.join(F.broadcast(before), "_part").withColumn(value, F.coalesce(own, F.col("_b"))).where("_l is not null").select(on, "_l.*", value)


def theta_join(left: DataFrame, right: DataFrame, condition, most: int = 10_000) -> DataFrame:
    """Any condition, for a right side of checked size; larger ones need range_join,
    interval_join or asof_join."""
    if right.limit(most + 1).count() > most:
        raise ValueError(f"over {most} rows to compare with every row")
    return left.join(F.broadcast(right), condition)


def covered(left: DataFrame, right: DataFrame, keys: list[str]) -> DataFrame:
    return left.join(right, keys, "left_semi")


def uncovered(left: DataFrame, right: DataFrame, keys: list[str]) -> DataFrame:
    return left.join(right, keys, "left_anti")


def difference(a: DataFrame, b: DataFrame, keys: list[str]) -> DataFrame:
    """Rows of either side alone: (keys.., side) with side 'a' or 'b'."""
    both = a.select(*keys).distinct().withColumn("_a", F.lit(True)).join(b.select(*keys).distinct().withColumn("_b", F.lit(True)), keys, "full")
    return both.where("_a is null or _b is null").select(*keys, F.when(F.col("_b").isNull(), "a").otherwise("b").alias("side"))


def range_join(points: DataFrame, rects: DataFrame, box: tuple[float, float, float, float], bins: int = 64) -> DataFrame:
    """points with the half-open rectangles that hold them: an equi-join on bins
    and a residual test, never a nested loop."""
    x_lo, x_hi, y_lo, y_hi = box
    wx, wy = max((x_hi - x_lo) / bins, 1e-9), max((y_hi - y_lo) / bins, 1e-9)
    at = lambda c, lo, w: F.greatest(F.lit(0), F.least(F.lit(bins - 1), F.floor((c - F.lit(float(lo))) / F.lit(w)).cast("int")))
    r = rects.withColumn("_bx", F.explode(F.sequence(at(F.col("x_lo"), x_lo, wx), at(F.col("x_hi"), x_lo, wx)))).withColumn("_by", F.explode(F.sequence(at(F.col("y_lo"), y_lo, wy), at(F.col("y_hi"), y_lo, wy))))
    p = points.withColumn("_bx", at(F.col("x"), x_lo, wx)).withColumn("_by", at(F.col("y"), y_lo, wy))
    last_x, last_y = F.col("x_hi") >= F.lit(float(x_hi)), F.col("y_hi") >= F.lit(float(y_hi))
    inside = (F.col("x") >= F.col("x_lo")) & ((F.col("x") < F.col("x_hi")) | (last_x & (F.col("x") <= F.col("x_hi")))) & (F.col("y") >= F.col("y_lo")) & ((F.col("y") < F.col("y_hi")) | (last_y & (F.col("y") <= F.col("y_hi"))))
    return p.join(r, ["_bx", "_by"]).where(inside).drop("_bx", "_by")


def interval_join(left: DataFrame, right: DataFrame, width: int) -> DataFrame:
    """Pairs of half-open intervals (id, lo, hi) that overlap, each once: buckets,
    and only the first common bucket reports."""
    spread = lambda d, n: d.select(F.col("id").alias(f"{n}_id"), F.col("lo").alias(f"{n}_lo"), F.col("hi").alias(f"{n}_hi"), F.explode(F.sequence(F.floor(F.col("lo") / width), F.floor((F.col("hi") - 1) / width))).alias("_b"))
    a, b = spread(left, "left"), spread(right, "right")
    first = F.greatest(F.floor(F.col("left_lo") / width), F.floor(F.col("right_lo") / width))
    return a.join(b, "_b").where((F.col("left_lo") < F.col("right_hi")) & (F.col("right_lo") < F.col("left_hi")) & (F.col("_b") == first)).select("left_id", "right_id")
