"""Algebra of intervals and the containment join, which Spark has only as a nested loop."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..conf import DEFAULT, EngineConf
from ..storage import saved


def contains(lo: Column, hi: Column, at: Column) -> Column:
    return at.between(lo, hi)


def maximal(intervals: DataFrame, by: str = "src") -> DataFrame:
    """Of nested or disjoint intervals (by, lo, hi, ...), those that lie in no other; one of equal ones."""
    order = Window.partitionBy(by).orderBy("lo", F.desc("hi"))
    reach = F.max("hi").over(order.rowsBetween(Window.unboundedPreceding, -1))
    return intervals.withColumn("__reach", reach).filter("__reach is null or hi > __reach").drop("__reach")


def _blocks_of(points: DataFrame, at: str, cut: DataFrame) -> DataFrame:
    """points with the aligned block of each size that occurs in ``cut`` (column __block) which ``at`` lies in."""
    sizes = [r[0] for r in cut.select("__block.level").distinct().collect()]
    keys = F.array(*(F.struct(F.lit(j).alias("level"), F.shiftright(F.col(at), j).alias("number")) for j in sorted(sizes))) if sizes else F.array().cast("array<struct<level:int,number:bigint>>")
    return points.withColumn("__block", F.explode(keys))


def outermost(intervals: DataFrame, rows: int, by: str = "src", conf: EngineConf = DEFAULT) -> DataFrame:
    """As maximal, of at most ``rows`` intervals.  Where these are more than conf.task_rows, by an equi-join on ``by`` and aligned
    blocks: then those of one source are dealt over many tasks."""
    if rows <= conf.task_rows:
        return maximal(intervals, by)
    one = saved(intervals.dropDuplicates([by, "lo", "hi"]))
    cut = one.select(by, F.col("lo").alias("__a"), F.col("hi").alias("__b"), F.explode(dyadic_blocks()).alias("__block"))
    points = _blocks_of(one.select(by, "lo", "hi"), "lo", cut)
    inner = points.join(cut, [by, "__block"]).filter("__a < lo or __a = lo and __b > hi").select(by, "lo", "hi").distinct()
    return one.join(inner, [by, "lo", "hi"], "left_anti")


def outside(rows: DataFrame, intervals: DataFrame, pairs: int, at: str = "lo", by: str = "src", conf: EngineConf = DEFAULT) -> DataFrame:
    """Rows whose ``at`` lies in none of the disjoint intervals (by, lo, hi) with the same ``by``.  Where one ``by``
    might have more than conf.task_pairs comparisons to make, of ``pairs`` in all, by blocks as in outermost."""
    if pairs <= conf.task_pairs:
        inside = intervals.select(F.col(by).alias("__by"), F.col("lo").alias("__a"), F.col("hi").alias("__b"))
        return rows.join(inside, (F.col(by) == F.col("__by")) & F.col(at).between(F.col("__a"), F.col("__b")), "left_anti")
    cut = intervals.select(by, F.explode(dyadic_blocks()).alias("__block"))
    held = _blocks_of(rows.select(by, at).distinct(), at, cut).join(cut, [by, "__block"], "left_semi").select(by, at).distinct()
    return rows.join(held, [by, at], "left_anti")


def gaps(outer: DataFrame, inner: DataFrame, by: str = "src") -> DataFrame:
    """(by, lo, hi) of what outer intervals leave when the disjoint inner ones that lie in them are taken away."""
    inside = outer.select(by, F.col("lo").alias("a"), F.col("hi").alias("b")).join(inner.select(by, "lo", "hi"), by).filter("lo >= a and hi <= b")
    order = Window.partitionBy(by, "a").orderBy("lo")
    before = inside.select(by, (F.coalesce(F.lag("hi").over(order), F.col("a") - 1) + 1).alias("x"), (F.col("lo") - 1).alias("y"))
    after = inside.groupBy(by, "a", "b").agg((F.max("hi") + 1).alias("x")).select(by, "x", F.col("b").alias("y"))
    free = outer.join(inside.select(by, F.col("a").alias("lo")).distinct(), [by, "lo"], "left_anti").select(by, F.col("lo").alias("x"), F.col("hi").alias("y"))
    return before.unionByName(after).unionByName(free).filter("x <= y").select(by, F.col("x").alias("lo"), F.col("y").alias("hi"))


def contain_join(intervals: DataFrame, points: DataFrame, at: str = "pre", method: str = "auto", conf: EngineConf = DEFAULT, sizes: tuple[int, int] | None = None) -> DataFrame:
    """Rows of intervals (lo, hi, ...) and points joined where lo <= at <= hi.

    broadcast: a nested loop over the intervals, whose number and product with the points' are checked; dyadic: an equi-join on aligned blocks, each
    interval cut into at most two of each size; bins: on equal stretches, for intervals of about that length; auto: the
    first where it is cheap enough, otherwise the second.  sizes: the numbers of both, or bounds, where they are known."""
    if method == "auto":
        n = sizes[0] if sizes else intervals.limit(conf.broadcast_rows + 1).count()
        method = "broadcast" if n <= conf.broadcast_rows and n * (sizes[1] if sizes else points.count()) <= conf.loop_pairs else "dyadic"
    inside = F.col(at).between(F.col("lo"), F.col("hi"))
    if method == "broadcast":
        return points.join(F.broadcast(intervals), inside)
    if method == "bins":
        width = intervals.agg(F.coalesce(F.expr("percentile_approx(hi - lo + 1, 0.5)"), F.lit(1))).first()[0]
        cut = intervals.withColumn("__bin", F.explode(F.sequence(F.expr(f"lo div {width}"), F.expr(f"hi div {width}"))))
        return points.withColumn("__bin", F.expr(f"{at} div {width}")).join(cut, "__bin").filter(inside).drop("__bin")
    if method == "dyadic":
        cut = intervals.withColumn("__block", F.explode(dyadic_blocks()))
        return _blocks_of(points, at, cut).join(cut, "__block").drop("__block")
    raise ValueError(f"no method {method}")


def dyadic_blocks(levels: int = 42) -> Column:
    """The aligned blocks that lo..hi is made of: going up in size, an odd left end and an even right end are cut off."""
    step = f"""
      aggregate(sequence(0, {levels}),
        named_struct('a', lo, 'b', hi, 'out', cast(array() as array<struct<level:int,number:bigint>>)),
        (s, j) -> named_struct(
          'a', case when s.a <= s.b then shiftright(s.a + (s.a & 1), 1) else s.a end,
          'b', case when s.a <= s.b then shiftright(s.b - 1 + (s.b & 1), 1) else s.b end,
          'out', concat(s.out,
            case when s.a <= s.b and s.a & 1 = 1 then array(named_struct('level', cast(j as int), 'number', s.a)) else array() end,
            case when s.a <= s.b and s.b & 1 = 0 and not (s.a & 1 = 1 and s.a = s.b) then array(named_struct('level', cast(j as int), 'number', s.b)) else array() end)),
        s -> s.out)"""
    return F.expr(step)


def sweep_join(intervals: DataFrame, points: DataFrame, at: str = "pre", by: str = "src") -> DataFrame:
    """As contain_join, for intervals that are disjoint within each ``by`` and points that have that column too: the last
    interval that starts before a point is the only one that can hold it."""
    starts = intervals.select(by, F.col("lo").alias("__at"), F.lit(0).alias("__kind"), F.struct("lo", "hi").alias("__in"))
    both = starts.unionByName(points.withColumnsRenamed({at: "__at"}).withColumn("__kind", F.lit(1)), allowMissingColumns=True)
    order = Window.partitionBy(by).orderBy("__at", "__kind").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    held = both.withColumn("__in", F.last("__in", ignorenulls=True).over(order)).filter("__kind = 1 and __at <= __in.hi")
    return held.select(*[F.col("__at").alias(at) if c == at else F.col(c) for c in points.columns], F.col("__in.lo").alias("lo"), F.col("__in.hi").alias("hi"))
