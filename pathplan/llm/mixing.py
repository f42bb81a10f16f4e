"""Mixing sources to target weights along a curriculum.

Every source has a weight that sets its share of the words, and a schedule that says how its share moves over the training
run.  Integrating a schedule gives the words that the run has asked of the source up to any time; a document whose words
begin at some place of its source's stream is trained on at the time at which the demand reaches that place, so the demand
is inverted for each document.  A source's stream is its documents in the order of a hash, over again where more is asked
than there is.

Places in a stream are prefix sums in two levels, over 4096 hash ranges of each source and then inside a range, so that
no task holds a source.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

WEIGHTS = (5, 2, 1)
#: Most times that a source's words are taken.
MOST_REPEATS = 3
#: Knots (time, relative weight) of the schedules, dealt to the sources as the weights are: rising, level, falling.
SCHEDULES = (((0.0, 0.5), (0.5, 1.0), (1.0, 1.5)), ((0.0, 1.0), (1.0, 1.0)), ((0.0, 1.5), (0.5, 1.0), (1.0, 0.5)))
WORD = r"[^\x20\x09-\x0D]+"


def cumulative(knots: Sequence[tuple[float, float]]) -> tuple[list[float], list[float], list[float]]:
    """Times, weights and cumulative shares at the knots, scaled to an integral of 1."""
    area = [0.0]
    for (t0, w0), (t1, w1) in zip(knots, knots[1:], strict=False):
        area.append(area[-1] + (t1 - t0) * (w0 + w1) / 2)
    return [float(t) for t, _ in knots], [w / area[-1] for _, w in knots], [a / area[-1] for a in area]


def _by_turn(values: Sequence, turn: Column) -> Column:
    out = F.lit(values[0]) if not isinstance(values[0], list) else F.array(*map(F.lit, values[0]))
    for i, v in enumerate(values[1:], 1):
        out = F.when(turn % len(values) == i, F.array(*map(F.lit, v)) if isinstance(v, list) else F.lit(v)).otherwise(out)
    return out


def with_sizes(docs: DataFrame, text_col: str = "text") -> DataFrame:
    """docs, and __size: the words of the text (null: 0)."""
    return docs.withColumn("__size", F.coalesce(F.regexp_count(F.col(text_col), F.lit(WORD)), F.lit(0)).cast("long"))


def source_targets(sizes: DataFrame, weights: Sequence[int] = WEIGHTS, schedules: Sequence = SCHEDULES) -> DataFrame:
    """One row a source (__source): its size, its target in words and the knots of its schedule.

    Sorted by how soon they reach their limit of MOST_REPEATS times their size, the sources that do are a prefix: the
    first whose weighted share of what the earlier ones leave is within its limit ends it."""
    everything = Window.orderBy("__source")
    ranked = sizes.groupBy("__source").agg(F.sum("__size").alias("source_size")).withColumn("turn", F.row_number().over(everything) - 1)
    ranked = ranked.withColumn("weight", _by_turn(list(weights), F.col("turn")).cast("long")).withColumn("limit", F.col("source_size") * MOST_REPEATS)
    by_limit = Window.orderBy(F.col("limit") / F.col("weight"), "__source")
    before = by_limit.rowsBetween(Window.unboundedPreceding, -1)
    after = by_limit.rowsBetween(Window.currentRow, Window.unboundedFollowing)
    total = F.sum("source_size").over(by_limit.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing))
    shared = ranked.withColumn("left", total - F.coalesce(F.sum("limit").over(before), F.lit(0))).withColumn("open", F.sum("weight").over(after))
    full = F.col("limit").cast("double") * F.col("open") < F.col("left").cast("double") * F.col("weight")
    free = shared.withColumn("full", full)
    level = F.first(F.when(~F.col("full"), F.struct("left", "open")), ignorenulls=True).over(by_limit.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing))
    share = (F.col("level.left") * F.col("weight")).cast("double") / F.col("level.open").cast("double")
    times, heights, areas = (list(x) for x in zip(*map(cumulative, schedules), strict=True))
    return free.withColumn("level", level).select(
        "__source",
        F.col("source_size").alias("__source_size"),
        F.when(F.col("full"), F.col("limit").cast("double")).otherwise(share).alias("__target"),
        *(_by_turn(v, F.col("turn")).alias(name) for v, name in ((times, "__times"), (heights, "__heights"), (areas, "__areas"))),
    )


def _source_key(source_col: str) -> Column:
    """Sources sort by code point, the missing one last."""
    return F.struct(F.col(source_col).isNull().alias("missing"), F.coalesce(F.col(source_col), F.lit("")).alias("name"))


def time_of(share: Column) -> Column:
    """The time at which the schedule's integral reaches a share: within a piece, the root of a quadratic."""
    i = F.least(F.size(F.filter("__areas", lambda a: a <= share)), F.size("__areas") - 1)
    t0, t1, w0, w1, a0 = (F.element_at(c, i + k) for c, k in (("__times", 0), ("__times", 1), ("__heights", 0), ("__heights", 1), ("__areas", 0)))
    rest = share - a0
    root = w0 + F.sqrt(F.greatest(F.lit(0.0), w0 * w0 + F.lit(2.0) * (w1 - w0) / (t1 - t0) * rest))
    return F.when(rest <= 0, t0).otherwise(F.least(t1, t0 + F.lit(2.0) * rest / root))


def plan_mix(docs: DataFrame, id_col: str = "doc_id", source_col: str = "source", text_col: str = "text", seed: str = "mix", weights: Sequence[int] = WEIGHTS, schedules: Sequence = SCHEDULES) -> DataFrame:
    """docs and, for each row, __size, __source_size, __target, __start (its place in the source's stream), __taken and
    __position (the time, from 0 to 1, at which the run first comes to it; null where it never does).

    Null texts have no words and are never taken; null sources form one source, the last; rows with equal or null ids
    are ordered by a hash of their text; equal rows share their place in any order.  Columns of docs keep their names and
    values (names that start with two underscores are ours).  An empty table gives an empty result."""
    key = F.md5(F.concat_ws(":", F.lit(seed), F.coalesce(F.col(id_col).cast("string"), F.lit("null"))).cast("binary"))
    keyed = with_sizes(docs, text_col).withColumns({"__source": _source_key(source_col), "__key": key, "__tie": F.md5(F.coalesce(F.col(text_col), F.lit("")).cast("binary"))})
    keyed = keyed.withColumn("__range", F.substring("__key", 1, 3))
    ranges = keyed.groupBy("__source", "__range").agg(F.sum("__size").alias("__size"))
    earlier = Window.partitionBy("__source").orderBy("__range").rowsBetween(Window.unboundedPreceding, -1)
    starts = ranges.select("__source", "__range", F.coalesce(F.sum("__size").over(earlier), F.lit(0)).alias("__before"))
    starts = starts.join(F.broadcast(source_targets(ranges, weights, schedules)), "__source")
    inside = Window.partitionBy("__source", "__range").orderBy("__key", "__tie", "__size").rowsBetween(Window.unboundedPreceding, -1)
    placed = keyed.withColumn("__inside", F.coalesce(F.sum("__size").over(inside), F.lit(0))).join(starts, ["__source", "__range"])
    start = F.col("__before") + F.col("__inside")
    asked = F.floor("__target").cast("long")
    passes = F.when(F.col("__source_size") > 0, F.expr("cast(floor(__target) as bigint) div __source_size")).otherwise(F.lit(0))
    rest = asked - passes * F.col("__source_size")
    taken = passes * F.col("__size") + F.least(F.greatest(rest - start, F.lit(0)), F.col("__size"))
    placed = placed.withColumns({"__start": start, "__taken": taken})
    position = F.when(F.col("__taken") > 0, time_of(F.col("__start").cast("double") / F.col("__target")))
    own = [F.col(f"`{c}`") for c in docs.columns]
    return placed.select(*own, "__size", "__source_size", "__target", "__start", "__taken", position.alias("__position"), "__times", "__heights", "__areas")


def training_order(docs: DataFrame, **options) -> DataFrame:
    """The rows of docs as the run takes them: as often as whole texts come nearest to the words taken of each, every take
    at the place of its pass, sorted by position over all partitions.  Columns are those of docs."""
    planned = plan_mix(docs, **options)
    times = F.expr("cast(__taken div __size as int)") + F.when(2 * (F.col("__taken") % F.col("__size")) >= F.col("__size"), 1).otherwise(0)
    takes = planned.filter(F.col("__taken") > 0).withColumn("__pass", F.explode(F.sequence(F.lit(1), F.greatest(times, F.lit(1))))).filter(F.col("__pass") <= times)
    place = F.least(F.lit(1.0), ((F.col("__pass") - 1) * F.col("__source_size") + F.col("__start")).cast("double") / F.col("__target"))
    ordered = takes.withColumn("__at", time_of(place)).repartitionByRange("__at").sortWithinPartitions("__at")
    return ordered.select(*[F.col(f"`{c}`") for c in docs.columns])


def digest(planned: DataFrame) -> DataFrame:
    """Digest columns of plan_mix's rows, sorted by position."""
    rows = planned.select("doc_id", F.col("__size").alias("size"), F.col("__source_size").alias("source_size"), F.col("__target").alias("target"), F.col("__taken").alias("taken"), F.round("__position", 6).alias("position"))
    return rows.repartitionByRange("position", "doc_id").sortWithinPartitions("position", "doc_id")


ORACLE_SQL = r"""
with docs as (
  select doc_id, source is null as missing, coalesce(source, '') as name,
         coalesce(len(regexp_extract_all(text, '[^\x20\x09-\x0D]+')), 0)::bigint as size,
         md5('mix:' || coalesce(doc_id::varchar, 'null')) as k, md5(coalesce(text, '')) as tie
  from documents
), sources as (
  select missing, name, sum(size)::bigint as source_size, row_number() over (order by missing, name) - 1 as turn
  from docs group by missing, name
), limits as (
  select *, case turn % 3 when 0 then 5 when 1 then 2 else 1 end as weight, source_size * 3 as top from sources
), shared as (
  select *, (sum(source_size) over () - coalesce(sum(top) over (order by top / weight, missing, name rows between unbounded preceding and 1 preceding), 0))::bigint as free,
         (sum(weight) over (order by top / weight, missing, name rows between current row and unbounded following))::bigint as open
  from limits
), marked as (
  select *, top::double * open < free::double * weight as is_full from shared
), level as (
  select free, open from marked where not is_full order by top / weight, missing, name limit 1
), targets as (
  select m.missing, m.name, source_size, turn, case when is_full then top::double else (l.free * m.weight)::double / l.open::double end as target
  from marked m, level l
), placed as (
  select d.*, t.source_size, t.turn, t.target,
         coalesce(sum(size) over (partition by d.missing, d.name order by k, tie, size rows between unbounded preceding and 1 preceding), 0)::bigint as start
  from docs d join targets t on d.missing = t.missing and d.name = t.name
), taken as (
  select *, case when source_size > 0 then floor(target)::bigint // source_size else 0 end as passes from placed
), amounts as (
  select *, (passes * size + least(greatest(floor(target)::bigint - passes * source_size - start, 0), size))::bigint as words, start::double / target as u from taken
), pieces as (
  select *, case turn % 3 when 0 then 0.5::double when 1 then 1.0::double else 1.5::double end as w0,
         case turn % 3 when 0 then 1.0::double when 1 then 0.0::double else -1.0::double end as slope,
         case turn % 3 when 0 then 0.375::double when 1 then 2.0::double else 0.625::double end as half from amounts where words > 0
), timed as (
  select doc_id, size, source_size, target, words, u, slope,
         case when u >= half then 0.5::double else 0.0::double end as t0, case when u >= half then u - half else u end as rest,
         case when u >= half then 1.0::double else w0 end as w
  from pieces
)
select doc_id, size, source_size, target, words as taken,
       round(case when rest <= 0 then t0 else t0 + 2.0::double * rest / (w + sqrt(greatest(0.0::double, w * w + 2.0::double * slope * rest))) end, 6) as position
from timed
union all
select doc_id, size, source_size, target, words, null from amounts where words <= 0
"""
