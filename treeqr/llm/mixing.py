"""Mixing sources to target weights over a time-varying curriculum.

Sources share the mix by weight, none above ``cap`` times its own size; what one can't give is reshared by weight
among the others. Within a source documents stand in the order of a hash of their id (without one: of their place in the table), pass after pass, and a copy is
taken while its middle lies within the target. Each source's weight varies over training time from a start to an
end value; the integral of that schedule, scaled to the target, is the source's cumulative demand, and inverting it
at a copy's middle gives the copy's training position. Mixed documents are range-sorted by position.

Sums within a source run over hash ranges first, so that a source with a third of all rows is many small sums.

Size is the number of runs of anything but space and U+0009 to U+000D (null: 0). A null source is a source of its own,
after all others. Repeated rows each take part; rows that tie on hash, id and size are alike in the result up to
which of them is which; documents without words are taken but take nothing; other columns are ignored by ``plan_mix``
and kept by ``mixed``; an empty table gives an empty result.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import ROW, with_row, written

WORD = r"[^\x20\x09-\x0D]+"

#: Weights and (start, end) schedules, repeated over the sources in code point order.
WEIGHTS = (5, 2, 1)
SCHEDULES = ((1.5, 0.5), (1.0, 1.0), (0.5, 1.5))


def by_rank(values) -> str:
    return f"case (rn - 1) % {len(values)} " + " ".join(f"when {i} then {v!r}" for i, v in enumerate(values)) + " end"


def targets_sql(sizes: str, weights, schedules, share: float, cap: float) -> str:
    """A row per source from ``sizes(source, source_size)``. Sources are levelled in the order in which they reach
    their caps; the first that doesn't reach it sets the level for all after it."""
    return f"""
    with ranked as (select source, source_size, row_number() over (order by source nulls last) as rn from {sizes}),
    weighed as (select *, cast({by_rank(weights)} as double) as w, cast({by_rank([a for a, _ in schedules])} as double) as w_start,
        cast({by_rank([b for _, b in schedules])} as double) as w_end from ranked),
    ordered as (select *, row_number() over (order by source_size / w, rn) as k, sum(source_size) over () as total,
        coalesce(sum(source_size) over (order by source_size / w, rn rows between unbounded preceding and 1 preceding), 0) as full_before,
        sum(w) over (order by source_size / w, rn rows between current row and unbounded following) as w_left from weighed),
    levels as (select *, (cast({share!r} as double) * total - cast({cap!r} as double) * full_before) / w_left as level from ordered),
    first_free as (select min(k) as k_free, min_by(level, k) as level_free from levels where level * w <= cast({cap!r} as double) * source_size)
    select source, cast(source_size as bigint) as source_size, w_start, w_end,
        case when k_free is null or k < k_free then cast({cap!r} as double) * source_size else level_free * w end as target
    from levels cross join first_free"""


def sized(df: DataFrame, id_col: str, text_col: str, source_col: str) -> DataFrame:
    docs = df.select(ROW, df[id_col].alias("doc_id"), df[source_col].alias("source"), F.coalesce(F.regexp_count(df[text_col], F.lit(WORD)), F.lit(0)).cast("bigint").alias("size"))
    return docs.withColumns({"none": F.col("source").isNull(), "name": F.coalesce("source", F.lit("")), "h": F.md5(F.coalesce(F.col("doc_id").cast("string"), F.col(ROW).cast("string")))})


def plan_mix(df: DataFrame, weights=WEIGHTS, schedules=SCHEDULES, share: float = 1.5, cap: float = 2.0, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source", digits: int = 3) -> DataFrame:
    """``doc_id, size, source_size, target, taken, copies, first_position, last_position``, range-sorted by training
    position: per row what the mix takes of it, and where in training (0 to 1) its first and last copies stand; null, and
    after all others, where none is taken."""
    planned = places(with_row(df), weights, schedules, share, cap, id_col, text_col, source_col, digits)
    last = F.greatest(*(F.when(F.col("copies") > k, position(k)) for k in passes(cap)), F.lit(None).cast("double"))
    out = planned.select("doc_id", "size", "source_size", "target", (F.col("size") * F.col("copies")).alias("taken"), "copies", F.when(F.col("copies") > 0, position(0)).alias("first_position"), last.alias("last_position"), "h")
    return in_order(out, [F.col("first_position").asc_nulls_last(), F.col("h"), F.col("size")]).drop("h")


def passes(cap: float) -> range:
    return range(int(-(-cap // 1)))


def in_order(df: DataFrame, order: list) -> DataFrame:
    """Range partitions of about equal size, sorted inside; so files, read one after the other, are in order."""
    return df.repartitionByRange(*order).sortWithinPartitions(*order)


def places(df: DataFrame, weights, schedules, share: float, cap: float, id_col: str, text_col: str, source_col: str, digits: int = 3) -> DataFrame:
    """Every row of ``with_row`` with its source's facts, its place within the source (``at``) and how many ``copies`` the mix
    takes. The order within a source is that of a hash of the id; rows without one go by their own place in the table."""
    docs = written(sized(df, id_col, text_col, source_col), "sized").withColumn("slot", F.substring("h", 1, digits))
    spark = df.sparkSession
    slots = docs.groupBy("none", "name", "slot").agg(F.sum("size").alias("n"))
    sizes = slots.groupBy("none", "name").agg(F.sum("n").alias("source_size"))
    sizes = sizes.select(F.when(~F.col("none"), F.col("name")).alias("source"), "source_size")
    # both small: a row per source, and a row per source and slot
    targets = spark.sql(targets_sql("{sizes}", weights, schedules, share, cap), sizes=sizes)
    targets = targets.withColumns({"none": F.col("source").isNull(), "name": F.coalesce("source", F.lit(""))}).drop("source")
    earlier = F.expr("coalesce(sum(n) over (partition by none, name order by slot rows between unbounded preceding and 1 preceding), 0)")
    bases = slots.select("none", "name", "slot", earlier.alias("base")).join(targets, ["none", "name"])
    inside = F.expr("coalesce(sum(size) over (partition by none, name, slot order by h, doc_id, size rows between unbounded preceding and 1 preceding), 0)")
    placed = docs.withColumn("inside", inside).join(bases, ["none", "name", "slot"]).withColumn("at", F.col("base") + F.col("inside"))
    copies = sum((F.when(2 * (F.lit(k) * F.col("source_size") + F.col("at")) + F.col("size") <= 2 * F.col("target"), 1).otherwise(0) for k in passes(cap)), F.lit(0))
    return placed.withColumn("copies", copies)


def position(k):
    """Where in training the demand reaches the middle of a copy of pass ``k`` (a number or a column): the root of a
    quadratic, in the form that also holds for a constant schedule."""
    middle = k * F.col("source_size") + F.col("at") + F.col("size") / 2.0
    part = F.coalesce(F.least(F.lit(1.0), middle / F.when(F.col("target") > 0, F.col("target"))), F.lit(0.0))
    mean = (F.col("w_start") + F.col("w_end")) / 2.0
    root = F.sqrt(F.col("w_start") * F.col("w_start") + 2.0 * (F.col("w_end") - F.col("w_start")) * part * mean)
    return 2.0 * part * mean / (F.col("w_start") + root)


def mixed(df: DataFrame, weights=WEIGHTS, schedules=SCHEDULES, share: float = 1.5, cap: float = 2.0, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source") -> DataFrame:
    """The documents that the mix takes, a row per copy, range-sorted by training position. Every copy has the position of
    its own pass. Rows meet their plan by a column that is different in every row, so ids may repeat or be null."""
    rows = with_row(df)
    plan = places(rows, weights, schedules, share, cap, id_col, text_col, source_col)
    taken = plan.where("copies > 0").select("*", F.explode(F.sequence(F.lit(0), F.col("copies") - 1)).alias("pass"))
    taken = taken.select(ROW, F.col("h").alias("mix_tie"), position(F.col("pass")).alias("mix_position"))
    return in_order(rows.join(taken, ROW), [F.col("mix_position"), F.col("mix_tie")]).select(*df.columns)


#: The same by other means: the level is looked for among all sources' caps, and sums run over whole sources.
SQL = f"""
with sized as (select doc_id, source, cast(len(regexp_extract_all(coalesce(text, ''), '{WORD}')) as bigint) as size, md5(cast(doc_id as varchar)) as h from documents),
sizes as (select source, sum(size) as source_size, row_number() over (order by source nulls last) - 1 as place from sized group by source),
weighed as (select *, [5.0, 2.0, 1.0][place % 3 + 1]::double as w, [1.5, 1.0, 0.5][place % 3 + 1]::double as a, [0.5, 1.0, 1.5][place % 3 + 1]::double as b from sizes),
goal as (select 1.5::double * sum(source_size) as words from weighed),
tried as (select x.source_size * 2.0::double / x.w as level, sum(least(2.0::double * y.source_size, x.source_size * 2.0::double / x.w * y.w)) as given from weighed x, weighed y group by x.place, x.source_size, x.w),
low as (select coalesce(max(level), 0) as level from tried, goal where given <= words),
levels as (select (any_value(words) - coalesce(sum(2.0::double * source_size) filter (where 2.0::double * source_size <= low.level * w * (1 + 1e-12)), 0)) / sum(w) filter (where 2.0::double * source_size > low.level * w * (1 + 1e-12)) as level from weighed, low, goal),
targets as (select weighed.*, least(2.0::double * source_size, coalesce(levels.level * w, 2.0::double * source_size)) as target from weighed, levels),
placed as (select s.*, t.source_size, t.target, t.a, t.b, coalesce(sum(s.size) over (partition by s.source order by s.h, s.doc_id, s.size rows between unbounded preceding and 1 preceding), 0) + s.size / 2.0::double as middle
    from sized s join targets t on s.source is not distinct from t.source),
counted as (select *, case when middle > target then 0 when middle + source_size > target then 1 else 2 end as copies from placed),
reached as (select *, least(1.0::double, middle / nullif(target, 0)) as f, least(1.0::double, (middle + source_size * greatest(copies - 1, 0)) / nullif(target, 0)) as l from counted),
-- demand a t + (b - a) t^2 / 2 of a schedule from a to b, over its whole of (a + b) / 2 = 1
positions as (select *, case when a = b then f else (sqrt(a * a + 2 * (b - a) * f) - a) / (b - a) end as p, case when a = b then l else (sqrt(a * a + 2 * (b - a) * l) - a) / (b - a) end as q from reached)
select doc_id, size, source_size::bigint as source_size, round(target, 6) as target, cast(size * copies as bigint) as taken, cast(copies as integer) as copies,
    case when copies > 0 then round(coalesce(p, 0), 9) end as first_position, case when copies > 0 then round(coalesce(q, 0), 9) end as last_position
from positions"""
