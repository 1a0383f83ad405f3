"""Rules that drop candidates which cannot be the best of a round."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .delta import with_donor, with_ends


def unowned(facility: int) -> Column:
    """Neither end is owned by the facility (on ``ou, ov``)."""
    return ~(F.coalesce(F.col("ou") == facility, F.lit(False)) | F.coalesce(F.col("ov") == facility, F.lit(False)))


def dominated() -> Column:
    """A road of no smaller saving lies on a shortest path to the near end (on ``pmax, saving``)."""
    return F.col("pmax") >= F.col("saving")


def no_donor(facility: int) -> Column:
    """The better-served end is not owned by the facility (on ``donor_owner``)."""
    return F.coalesce(F.col("donor_owner") != facility, F.lit(True))


def ownership(candidates: DataFrame, labels: DataFrame, facility: int) -> DataFrame:
    """Keep the roads that have an end owned by the facility."""
    return with_ends(candidates, labels).where(~unowned(facility)).select(*candidates.columns)


def dominance(candidates: DataFrame) -> DataFrame:
    """Drop the dominated roads (needs ``pmax, saving``)."""
    return candidates.where(~dominated())


def donor(candidates: DataFrame, labels: DataFrame, facility: int) -> DataFrame:
    """Keep the roads whose better-served end is owned by the facility; adds ``donor`` and ``dd``, its distance."""
    return with_donor(candidates, labels).where(~no_donor(facility)).select(*candidates.columns, "donor", "dd")
