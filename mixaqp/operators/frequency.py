"""Frequency tables: rows of each key, exact or estimated from a sample."""
from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

# Fewer sampled rows in a group than this, on average, and the table is counted exactly.
LEAST_SUPPORT = 100
COUNTS = ("n", "nx", "ny", "nxy")


def ft_exact(df: DataFrame, keys: tuple[str, ...]) -> DataFrame:
    """Rows of each key by one partial and final aggregation."""
    return df.groupBy(*keys).agg(F.count(F.lit(1)).cast("double").alias("n"))


def ft_from_sample(sample: DataFrame, keys: tuple[str, ...], rows: int, sampled: int) -> DataFrame:
    """Sample counts scaled by rows / sampled."""
    return sample.groupBy(*keys).agg((F.count(F.lit(1)) * (rows / max(1, sampled))).alias("n"))


def ft_counts(df: DataFrame, keys: tuple[str, ...], scale: float = 1.0) -> DataFrame:
    """What the models need of each key of a view: all rows (n), rows with x (nx), with y (ny),
    and with both (nxy). A range holds no row without x, and a sum none without y."""
    x, y = F.col("x").isNotNull(), F.col("y").isNotNull()
    kinds = {"n": F.count(F.lit(1)), "nx": F.count_if(x), "ny": F.count_if(y), "nxy": F.count_if(x & y)}
    return df.groupBy(*keys).agg(*[(c * float(scale)).alias(k) for k, c in kinds.items()])


def update_ft(ft: DataFrame, batch: DataFrame, keys: tuple[str, ...], sign: int = 1) -> DataFrame:
    """The table after an insert (or, with sign -1, a delete) of ``batch``, whatever counts it has."""
    counts = [c for c in COUNTS if c in ft.columns]
    new = ft_exact(batch, keys) if counts == ["n"] else ft_counts(batch, keys)
    return ft.unionByName(new.withColumns({c: F.col(c) * sign for c in counts})).groupBy(*keys).agg(*[F.sum(c).alias(c) for c in counts])


def restrict(ft: DataFrame, equals: dict[str, object]) -> DataFrame:
    """Rows that meet equality predicates; a list of values is IN."""
    for c, v in equals.items():
        ft = ft.where(F.col(c).isin(*v) if isinstance(v, (list, tuple, set)) else F.col(c) == v)
    return ft


def group_support(sample: DataFrame, group: tuple[str, ...]) -> DataFrame:
    """Rows per group in the sample: groups, fewest, mean and most."""
    per = sample.groupBy(*group).agg(F.count(F.lit(1)).alias("n"))
    return per.agg(F.count(F.lit(1)).alias("n_groups"), F.min("n").alias("fewest"), F.avg("n").alias("mean"), F.max("n").alias("most"))


def choose_ft(sample: DataFrame, group: tuple[str, ...], least: int = LEAST_SUPPORT) -> DataFrame:
    """'exact' where the sample has too few rows a group, else 'sample'."""
    counts = sample.agg(F.count(F.lit(1)).alias("sampled"), F.count_distinct(F.struct(*group)).alias("n_groups"))
    return counts.withColumn("ft", F.when(F.col("sampled") < F.col("n_groups") * least, "exact").otherwise("sample"))


def missing_groups(truth: DataFrame, sample: DataFrame, group: tuple[str, ...]) -> DataFrame:
    """Groups of the table that the sample doesn't hold."""
    return truth.select(*group).distinct().join(sample.select(*group).distinct(), list(group), "left_anti")
