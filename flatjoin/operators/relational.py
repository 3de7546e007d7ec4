"""Join and grouping operators around the planner: semi-join reduction, as-of and range joins,
salted joins for hub keys, k-hop expansion, degrees, per-group top-k."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def fresh(name: str, *frames: DataFrame) -> str:
    """A column name that none of the frames has, whatever the case."""
    taken = {c.lower() for d in frames for c in d.columns}
    while name in taken:
        name += "_"
    return name


def semi_join_reduce(inputs: list[DataFrame], attributes: list[str], selective: int) -> list[DataFrame]:
    """Star inputs shrunk to the keys of a selective member."""
    keys = inputs[selective].select(*attributes).distinct()
    return [d if k == selective else d.join(keys, attributes, "left_semi") for k, d in enumerate(inputs)]


def asof_join(left: DataFrame, right: DataFrame, on: list[str], left_time: str, right_time: str, values: list[str]) -> DataFrame:
    """Each left row with the values of the latest right row of its key at or before its time.

    One union and one window over key and time: no row pairs are made. Right rows of equal
    time are ordered by their values, the last one counts. A key's rows are sorted, with spill, not held.
    """
    t, side, held, last = (fresh(n, left, right) for n in ("_t", "_side", "_held", "_last"))
    packed = F.struct(*(F.col(v) for v in values))
    a = left.select("*", F.col(left_time).alias(t), F.lit(1).alias(side), F.lit(None).cast(right.select(packed.alias("h")).schema["h"].dataType).alias(held))
    b = right.select(*on, F.col(right_time).alias(t), F.lit(0).alias(side), packed.alias(held))
    w = Window.partitionBy(*on).orderBy(t, side, held).rowsBetween(Window.unboundedPreceding, Window.currentRow)
    both = a.unionByName(b, allowMissingColumns=True).withColumn(last, F.last(held, ignorenulls=True).over(w))
    return both.where(F.col(side) == 1).select(*left.columns, *(F.col(last)[v].alias(v) for v in values))


def range_join(points: DataFrame, ranges: DataFrame, value: str, low: str, high: str, width: float) -> DataFrame:
    """Points inside [low, high] by bins of ``width``: an equi-join, then the exact test."""
    name = fresh("_cell", points, ranges)
    cell = lambda c: F.floor(F.col(c) / width).cast("bigint")
    cut = ranges.withColumn(name, F.explode(F.sequence(cell(low), cell(high))))
    return points.withColumn(name, cell(value)).join(cut, name).where(F.col(value).between(F.col(low), F.col(high))).drop(name)


def salted_join(big: DataFrame, small: DataFrame, on: list[str], salts: int = 16) -> DataFrame:
    """Inner join for hub keys: the big side is dealt over ``salts``, the small side repeated."""
    salt = fresh("_salt", big, small)
    left = big.withColumn(salt, F.pmod(F.xxhash64(*big.columns), F.lit(salts)))
    right = small.withColumn(salt, F.explode(F.sequence(F.lit(0).cast("bigint"), F.lit(salts - 1).cast("bigint"))))
    return left.join(right, [*on, salt]).drop(salt)


def top_k(df: DataFrame, group: list[str], order: list[Column], k: int) -> DataFrame:
    """First k rows of each group; Spark keeps k rows of a group and task before the shuffle."""
    rank = fresh("_rank", df)
    return df.withColumn(rank, F.row_number().over(Window.partitionBy(*group).orderBy(*order))).where(F.col(rank) <= k).drop(rank)


def degrees(triples: DataFrame) -> DataFrame:
    """Out and in degree of every term that is a subject or object."""
    ends = triples.select(F.explode(F.array(F.struct(F.col("s").alias("term"), F.lit(1).alias("o"), F.lit(0).alias("i")), F.struct(F.col("o").alias("term"), F.lit(0).alias("o"), F.lit(1).alias("i")))).alias("e"))
    return ends.groupBy("e.term").agg(F.sum("e.o").alias("out_degree"), F.sum("e.i").alias("in_degree"))


def k_hop_store(triples: DataFrame, k: int = 2) -> DataFrame:
    """(root, s, p, o): for each subject the triples within k forward steps, for 1 <= k.

    Hub objects repeat their triples for each root, so ``k`` beyond 2 grows fast.
    """
    edges = triples.select("s", "p", "o")
    out = edges.select(F.col("s").alias("root"), "s", "p", "o")
    front = out
    for _ in range(k - 1):
        step = edges.select(F.col("s").alias("s2"), F.col("p").alias("p2"), F.col("o").alias("o2"))
        front = front.select("root", F.col("o").alias("_at")).distinct().join(step, F.col("_at") == F.col("s2")).select("root", F.col("s2").alias("s"), F.col("p2").alias("p"), F.col("o2").alias("o"))
        out = out.unionByName(front)
    return out.distinct()
