"""The ordinary operators, as Catalyst has them."""

from __future__ import annotations

from pyspark.sql import DataFrame

from ..model import On, pairs


def _renamed(right: DataFrame, on: On):
    from pyspark.sql import functions as F

    return right.select(*[F.col(f"`{r}`").alias(f"__k{i}") for i, (_, r) in enumerate(pairs(on))])


def _equal(left: DataFrame, on: On):
    from ..operators.semi import key_match

    return key_match(left, on)


def semi(left: DataFrame, right: DataFrame, on: On) -> DataFrame:
    """Left rows with a match (EXISTS, IN)."""
    return left.join(_renamed(right, on), _equal(left, on), "left_semi")


def anti(left: DataFrame, right: DataFrame, on: On, null_aware: bool = False) -> DataFrame:
    """Left rows without a match: NOT EXISTS, or NOT IN if ``null_aware``."""
    if not null_aware:
        return left.join(_renamed(right, on), _equal(left, on), "left_anti")
    ((l, r),) = pairs(on)
    return left.sparkSession.sql(f"SELECT * FROM {{l}} WHERE `{l}` NOT IN (SELECT `{r}` FROM {{r}})", l=left, r=right)


def difference(left: DataFrame, right: DataFrame) -> DataFrame:
    return left.subtract(right)


def difference_all(left: DataFrame, right: DataFrame) -> DataFrame:
    return left.exceptAll(right)


def intersection(left: DataFrame, right: DataFrame) -> DataFrame:
    return left.intersect(right)


def intersection_all(left: DataFrame, right: DataFrame, via: str = "native") -> DataFrame:
    """Natively, or as two differences: L - (L - R)."""
    if via == "two_differences":
        return left.exceptAll(left.exceptAll(right))
    return left.intersectAll(right)
