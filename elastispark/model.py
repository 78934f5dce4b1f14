"""Levels, dimensions and table schemas."""

from __future__ import annotations

from pyspark.sql import types as T

VM, CLUSTER, UNIT, TOPOLOGY, SERVICE = "VM", "VIRTUAL_CLUSTER", "SERVICE_UNIT", "SERVICE_TOPOLOGY", "SERVICE"
#: From the machines up.  Clusters and units both stand above machines.
RANK = {VM: 0, CLUSTER: 1, UNIT: 1, TOPOLOGY: 2, SERVICE: 3}
LEVELS = (VM, CLUSTER, UNIT, TOPOLOGY, SERVICE)
COST, QUALITY, RESOURCE = "cost", "quality", "resource"


def _schema(text: str) -> T.StructType:
    return T._parse_datatype_string(text)


ELEMENT = "service_id string, element_id string, name string, level string, parent_id string, cluster_id string, valid_from timestamp, valid_to timestamp"
CLOSURE = "ancestor_id string, ancestor_level string, descendant_id string, descendant_level string, hops int"
MEASUREMENT = "element_id string, ts timestamp, metric string, value double"
SNAPSHOT = "window_start timestamp, element_id string, level string, metric string, unit string, dim string, value double, derived boolean"
REQUIREMENT = "req_id string, element_id string, metric string, lower double, upper double, lower_incl boolean, upper_incl boolean"
CODEBOOK = "element_id string, cell int, row int, col int, weights array<double>, hits bigint"
PATHWAY = "element_id string, group_id int, centroid array<double>, members array<int>, hits bigint, encounter_rate double, deviation double, aad double, class string"
