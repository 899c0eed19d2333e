"""The relational operators around a synopsis, as functions of DataFrames.

Thin, so that Catalyst sees plain plans; each adds a default or a guard that a user
of synopses would otherwise write again (null-safe keys, checked broadcasts, ties).
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from strataset import runtime
from strataset.functions import weights


def column(c) -> Column:
    return c if isinstance(c, Column) else F.expr(c)


# rows
def project(df: DataFrame, **exprs) -> DataFrame:
    """name=expression pairs, as text or columns."""
    return df.select(*[column(e).alias(n) for n, e in exprs.items()])


def where(df: DataFrame, *conditions) -> DataFrame:
    return reduce(lambda d, c: d.where(column(c)), conditions, df)


def bands(value: str, cuts: dict[str, float], rest: str) -> Column:
    """The first name whose upper bound the value is below; rest where none is, null for a null value."""
    out = None
    for name, upper in sorted(cuts.items(), key=lambda x: x[1]):
        test = F.col(value) < upper
        out = F.when(test, name) if out is None else out.when(test, name)
    return out.when(F.col(value).isNotNull(), rest)


def bernoulli(df: DataFrame, rid: list[str], fraction: float, seed=7) -> DataFrame:
    """Each row with probability fraction, by a hash of its id: the same rows in any layout and after any retry."""
    return df.where(weights.hashed(rid, seed) < fraction)


def sample_by(df: DataFrame, key: str, fractions: dict, rid: list[str], seed=7) -> DataFrame:
    """A fraction for each stratum; strata without one are left out."""
    share = reduce(lambda c, kv: F.when(F.col(key) == kv[0], F.lit(kv[1])).otherwise(c), fractions.items(), F.lit(0.0))
    return df.where(weights.hashed(rid, seed) < share)


# joins
def join(left: DataFrame, right: DataFrame, on, how: str = "inner", hint: str | None = None, null_safe: bool = False) -> DataFrame:
    """Equi-join on (left, right) column pairs. hint 'broadcast' is kept only where right is measured to be small enough."""
    pairs = [(p, p) if isinstance(p, str) else p for p in on]
    if hint == "broadcast":
        if runtime.measure(right)[1] <= runtime.BROADCAST_LIMIT:
            right = F.broadcast(right)
    elif hint:
        right = right.hint(hint)
    if not null_safe and all(a == b for a, b in pairs):
        return left.join(right, [a for a, _ in pairs], how)
    test = [left[a].eqNullSafe(right[b]) if null_safe else left[a] == right[b] for a, b in pairs]
    return left.join(right, reduce(lambda x, y: x & y, test), how)


def theta(left: DataFrame, right: DataFrame, condition) -> DataFrame:
    """Any condition: nested loops with a small right side, which is measured and refused beyond the limit."""
    if runtime.measure(right)[1] > runtime.BROADCAST_LIMIT:
        raise ValueError("the right side of a theta join must fit a broadcast")
    return left.join(F.broadcast(right), column(condition))


def bin_join(df: DataFrame, bins: DataFrame, by: str, value: str) -> DataFrame:
    """Each row with its bin (by, lo, hi] of the same group: an equi-join with a range check."""
    b = bins.withColumnRenamed(by, "_by")
    return df.join(b, df[by].eqNullSafe(b["_by"]) & (df[value] > b["lo"]) & (df[value] <= b["hi"])).drop("_by")


# aggregates
def agg(df: DataFrame, by: list, **aggregates) -> DataFrame:
    return df.groupBy(*by).agg(*[column(a).alias(n) for n, a in aggregates.items()])


def arg_min(df: DataFrame, by: list, value: str, key: str) -> DataFrame:
    """The key of the least (value, key) of each group: ties go to the smaller key."""
    return df.groupBy(*by).agg(F.min(F.struct(value, key))[key].alias(key))


def ndv(df: DataFrame, by: list, col: str, exact: bool = True) -> DataFrame:
    return df.groupBy(*by).agg((F.count_distinct(col) if exact else F.approx_count_distinct(col)).alias("distinct"))


def grouping(df: DataFrame, kind: str, cols: list[str], sets: list[list[str]] | None = None, **aggregates) -> DataFrame:
    """kind: rollup, cube or sets (with the list of sets)."""
    out = [column(a).alias(n) for n, a in aggregates.items()]
    if kind == "sets":
        return df.groupingSets([[F.col(c) for c in s] for s in sets], *cols).agg(*out)
    return getattr(df, kind)(*cols).agg(*out)


def pivot(df: DataFrame, by: str, col: str, values: list, aggregate) -> DataFrame:
    """One column a listed value: fixed output, one pass."""
    return df.groupBy(by).pivot(col, values).agg(column(aggregate))


def groups_with(df: DataFrame, by: list, least: int) -> DataFrame:
    return df.groupBy(*by).agg(F.count(F.lit(1)).alias("n")).where(F.col("n") >= least)


def quantiles(df: DataFrame, by: list, col: str, q: float, how: str = "exact") -> DataFrame:
    """how: exact (interpolated), approx (a value of the data), or kll (a mergeable sketch of bounded size)."""
    if how == "kll":
        sketch = df.groupBy(*by).agg(F.expr(f"kll_sketch_agg_double(cast({col} AS DOUBLE))").alias("_s"))
        return sketch.select(*by, F.expr(f"kll_sketch_get_quantile_double(_s, {q}D)").alias("q"))
    return df.groupBy(*by).agg((F.percentile(col, q) if how == "exact" else F.percentile_approx(col, q, 1000)).alias("q"))


def moments(df: DataFrame, by: list, x: str, y: str | None = None) -> DataFrame:
    extra = [F.corr(x, y).alias("corr"), F.covar_samp(x, y).alias("cov")] if y else []
    return df.groupBy(*by).agg(F.var_samp(x).alias("var"), F.stddev_samp(x).alias("sd"), *extra)


def mode(df: DataFrame, by: list, col: str) -> DataFrame:
    """The commonest value of each group; of equally common ones the least."""
    n = df.groupBy(*by, col).agg(F.count(F.lit(1)).alias("_n"))
    return n.groupBy(*by).agg(F.min(F.struct((-F.col("_n")).alias("m"), col))[col].alias("mode"))


def kset_array(ranked: DataFrame, by: list, fields: list[str]) -> DataFrame:
    """The k records of each group of a synopsis as one array in rank order: at most k a group are collected."""
    return ranked.groupBy(*by).agg(F.sort_array(F.collect_list(F.struct("rank", *fields))).alias("records"))


# windows
def rank(df: DataFrame, by: list, order: list, **functions) -> DataFrame:
    w = Window.partitionBy(*by).orderBy(*order)
    return df.withColumns({n: f.over(w) for n, f in functions.items()})


def running(df: DataFrame, by: list, order, frame: tuple = (Window.unboundedPreceding, 0), kind: str = "rows", **aggregates) -> DataFrame:
    """Aggregates over a frame of rows or of a range of the order's values."""
    w = Window.partitionBy(*by).orderBy(order)
    w = w.rowsBetween(*frame) if kind == "rows" else w.rangeBetween(*frame)
    return df.withColumns({n: column(a).over(w) for n, a in aggregates.items()})


# order
def sort(df: DataFrame, *keys, within: bool = False) -> DataFrame:
    """keys: (column, 'asc' or 'desc', 'first' or 'last' for nulls); over the whole table, or within each partition."""
    cols = [getattr(F.col(c), f"{way}_nulls_{nulls}")() for c, way, nulls in keys]
    return df.sortWithinPartitions(*cols) if within else df.orderBy(*cols)


def top(df: DataFrame, order: list, k: int, offset: int = 0) -> DataFrame:
    """k rows after the first `offset`: k + offset rows a task."""
    return df.orderBy(*order).limit(k + offset).offset(offset)


def largest_groups(df: DataFrame, by: str, r: int) -> DataFrame:
    return df.groupBy(by).agg(F.count(F.lit(1)).alias("n")).orderBy(F.desc("n"), by).limit(r)


# sets
def union(*dfs: DataFrame, distinct: bool = False) -> DataFrame:
    """By name; a column that one side lacks is null there."""
    out = reduce(lambda a, b: a.unionByName(b, allowMissingColumns=True), dfs)
    return out.distinct() if distinct else out


def intersect(a: DataFrame, b: DataFrame, all: bool = False) -> DataFrame:  # noqa: A002
    return a.intersectAll(b) if all else a.intersect(b)


def except_(a: DataFrame, b: DataFrame, all: bool = False) -> DataFrame:  # noqa: A002
    return a.exceptAll(b) if all else a.subtract(b)


# values
def decimal(c: str, digits: int = 2) -> Column:
    """Exact arithmetic for money; null where the text or number does not fit."""
    return F.expr(f"try_cast({c} AS DECIMAL(18,{digits}))")


def url_host(url: str) -> Column:
    return F.lower(F.regexp_extract(url, "://([^/?#]*)", 1))
