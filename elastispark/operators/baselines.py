"""Controls: views that the layered analysis is compared with."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import RESOURCE, SERVICE, VM
from .space import MinMaxSpace


def vm_only(gated: DataFrame) -> DataFrame:
    """Bounds of machines alone, blind to the structure."""
    return MinMaxSpace().fit(gated.where(F.col("level") == VM))


def service_only(gated: DataFrame) -> DataFrame:
    return MinMaxSpace().fit(gated.where(F.col("level") == SERVICE))


def resource_only(gated: DataFrame) -> DataFrame:
    """Bounds of the resource dimension alone."""
    return MinMaxSpace().fit(gated.where(F.col("dim") == RESOURCE))


def static_service(load: DataFrame, capacity: float, vms: int, price: float = 0.12) -> DataFrame:
    """A fixed deployment under a load (window_start, clients, elastic_cost): its cost and where it is overrun."""
    fixed = F.lit(float(vms) * price)
    return load.select("window_start", "clients", fixed.alias("static_cost"), "elastic_cost", F.try_divide(fixed, F.col("clients")).alias("static_cost_client"), F.try_divide("elastic_cost", "clients").alias("elastic_cost_client"), (F.col("clients") > capacity).alias("overload"))
