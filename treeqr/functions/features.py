"""Design matrices: terms that turn table columns into doubles, selected before any row leaves the JVM."""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T


def intercept() -> Column:
    return F.lit(1.0)


def numeric(c: str, kind: T.DataType, scale: float = 1.0) -> Column:
    """Any numeric, boolean, date, time or interval column as a double (days or seconds since 1970), over ``scale``."""
    col = F.col(c)
    if isinstance(kind, T.DateType):
        col = F.datediff(col, F.lit("1970-01-01"))
    elif isinstance(kind, (T.TimestampType, T.TimestampNTZType)):
        col = F.unix_micros(col.cast("timestamp")) / 1e6
    elif isinstance(kind, T.DayTimeIntervalType):
        col = F.expr(f"extract(second from {c}) + 60 * (extract(minute from {c}) + 60 * (extract(hour from {c}) + 24 * extract(day from {c})))")
    return col.cast("double") / scale


def one_hot(c: str, levels: list[str], drop_first: bool = True) -> list[Column]:
    return [F.when(F.col(c) == v, 1.0).otherwise(0.0) for v in levels[1 if drop_first else 0 :]]


def harmonics(c: str, orders: int = 1) -> list[Column]:
    angle = F.dayofyear(c) * (2 * 3.141592653589793 / 365.25)
    return [f(angle * k) for k in range(1, orders + 1) for f in (F.sin, F.cos)]


def powers(x: Column, degree: int) -> list[Column]:
    return [F.pow(x, d) for d in range(1, degree + 1)]


def json_number(c: str, path: str) -> Column:
    return F.get_json_object(c, path).cast("double")


def hashed_counts(df: DataFrame, c: str, buckets: int) -> DataFrame:
    """``x``: per row an array of word counts by hash bucket (the first 32 bits of a word's MD5). Words are hashed in the JVM
    and counted in batches, a step per word whatever the number of buckets."""
    words = F.filter(F.split(F.lower(F.coalesce(F.col(c), F.lit(""))), r"[\x09-\x0D\x20]+"), lambda w: w != "")
    slots = df.select(F.transform(words, lambda w: (F.conv(F.substring(F.md5(w), 1, 8), 16, 10).cast("bigint") % buckets).cast("int")).alias("slots"))

    def count(batches):
        import pyarrow as pa

        for b in batches:
            for i in range(0, len(b), 1024):
                column = b.column(0).slice(i, 1024)
                at = column.offsets.to_numpy()
                own = np.repeat(np.arange(len(column)), np.diff(at)) * buckets + column.values.to_numpy()[at[0] : at[-1]]
                x = np.bincount(own, minlength=len(column) * buckets).astype(float)
                yield pa.RecordBatch.from_arrays([pa.ListArray.from_arrays(pa.array(np.arange(len(column) + 1, dtype=np.int32) * buckets), pa.array(x))], names=["x"])

    return slots.mapInArrow(count, "x array<double>")


def sparse_row(c: str, n: int) -> Column:
    """A map from column number to value as a dense array."""
    return F.transform(F.sequence(F.lit(0), F.lit(n - 1)), lambda j: F.coalesce(F.element_at(c, j), F.lit(0.0)))


def design(df: DataFrame, terms: dict[str, Column], nulls: str = "error") -> DataFrame:
    """The named terms as doubles. Rows with a null are an error, dropped, or filled with zeros."""
    out = df.select(*(c.cast("double").alias(n) for n, c in terms.items()))
    if nulls == "drop":
        return out.dropna()
    if nulls == "zero":
        return out.fillna(0.0)
    return out


def standardised(df: DataFrame, cols: list[str]) -> DataFrame:
    """Centred and scaled by one aggregation's means and deviations (two numbers per column reach the driver)."""
    s = df.agg(*(f(c).alias(f"{c}_{k}") for c in cols for k, f in (("m", F.avg), ("s", F.stddev)))).first()
    return df.withColumns({c: (F.col(c) - (s[f"{c}_m"] or 0.0)) / (s[f"{c}_s"] or 1.0) for c in cols})


# rows beside other rows


def with_previous(df: DataFrame, keys: list[str], order: list[str], cols: list[str]) -> DataFrame:
    """As-of join with the last earlier row of the same keys: ``previous_*`` of the columns, rows without one left out. One
    pass over each key's rows in order instead of a join by time."""
    from pyspark.sql import Window

    w = Window.partitionBy(*keys).orderBy(*order)
    out = df.withColumns({f"previous_{c}": F.lag(F.struct(c)).over(w) for c in cols})
    return out.where(F.col(f"previous_{cols[0]}").isNotNull()).withColumns({f"previous_{c}": F.col(f"previous_{c}.{c}") for c in cols})


def banded(df: DataFrame, c: str, bands: DataFrame, width: float) -> DataFrame:
    """Range join: each row with the band of ``bands(band, low, high)`` that holds ``low <= c < high``. Bands are cut into cells
    of ``width``, so rows meet them by an equality on the cell and only then by the bounds."""
    cells = F.sequence(F.floor(F.col("low") / width), F.floor((F.col("high") - 1e-9) / width))
    spread = bands.select("band", "low", "high", F.explode(cells).alias("cell"))
    return df.withColumn("cell", F.floor(F.col(c) / width)).join(spread, "cell").where((F.col("low") <= F.col(c)) & (F.col(c) < F.col("high"))).drop("cell", "low", "high")


# the standing fixtures


def line5(lineitem: DataFrame) -> DataFrame:
    return design(lineitem, {"x0": intercept(), "x1": F.col("l_quantity") / 50, "x2": 10 * F.col("l_discount"), "x3": 10 * F.col("l_tax"), "x4": F.col("l_extendedprice") / 1e5})


def line20(lineitem: DataFrame) -> DataFrame:
    base = {"x0": intercept(), "x1": F.col("l_quantity") / 50, "x2": 10 * F.col("l_discount"), "x3": 10 * F.col("l_tax"), "x4": F.col("l_extendedprice") / 1e5}
    names = list(base)[1:]
    terms = dict(base)
    for i, a in enumerate(names):
        for b in names[i:]:
            terms[f"{a}{b}"] = base[a] * base[b]
    s, c = harmonics("l_shipdate")
    terms |= {"season_s": s, "season_c": c, "is_r": one_hot("l_returnflag", ["N", "R"])[0], "is_a": one_hot("l_returnflag", ["N", "A"])[0], "is_f": one_hot("l_linestatus", ["O", "F"])[0]}
    return design(lineitem, terms)


def line_terms(lineitem: DataFrame, n: int) -> DataFrame:
    """``c0..``: the first ``n`` (at most 49) of a row of well-scaled terms: a constant, the four numbers, their products, flags,
    seasons of growing order, and powers of what is centred."""
    base = [F.col("l_quantity") / 50, 10 * F.col("l_discount"), 10 * F.col("l_tax"), F.col("l_extendedprice") / 1e5]
    flags = [one_hot("l_returnflag", ["N", "R"])[0], one_hot("l_returnflag", ["N", "A"])[0], one_hot("l_linestatus", ["O", "F"])[0]]
    products = [a * b for i, a in enumerate(base) for b in base[i + 1 :]]
    centred = [2 * x - 1 for x in base]
    terms = [intercept(), *base, *flags[:2], *harmonics("l_shipdate", 8), *products, *(p for x in centred for p in powers(x, 6)[1:])]
    return design(lineitem, {f"c{i}": t for i, t in enumerate(terms[:n])})


def orders10(orders: DataFrame) -> DataFrame:
    status = one_hot("o_orderstatus", ["F", "O", "P"])
    priority = one_hot("o_orderpriority", ["1-URGENT", "2-HIGH", "3-MEDIUM", "4-NOT SPECIFIED", "5-LOW"])
    terms = {"x0": intercept(), "x1": F.col("o_totalprice") / 1e5, "x2": F.datediff("o_orderdate", F.lit("1995-01-01")) / 1e3}
    return design(orders, terms | {f"s{i}": c for i, c in enumerate(status)} | {f"p{i}": c for i, c in enumerate(priority)})


def emb64(embeddings: DataFrame, dims: int = 64) -> DataFrame:
    return embeddings.select(F.col("vec_id").alias("row_id"), F.transform(F.slice("embedding", 1, dims), lambda v: v.cast("double")).alias("x"))


def star(li: DataFrame, orders: DataFrame, part: DataFrame, supplier: DataFrame, nation: DataFrame, region: DataFrame) -> DataFrame:
    """Six tables joined on their keys; Catalyst broadcasts what is small enough and orders the rest."""
    j = li.join(orders, li.l_orderkey == orders.o_orderkey).join(part, li.l_partkey == part.p_partkey).join(supplier, li.l_suppkey == supplier.s_suppkey)
    j = j.join(nation, F.col("s_nationkey") == nation.n_nationkey).join(region, nation.n_regionkey == region.r_regionkey)
    return design(j, {"x0": intercept(), "x1": F.col("l_quantity") / 50, "x2": F.col("o_totalprice") / 1e6, "x3": F.col("p_size") / 50.0, "x4": F.col("s_acctbal") / 1e4, "x5": F.when(F.col("r_regionkey") == 0, 1.0).otherwise(0.0)})
