"""Fixed schemas of the engine's tables, checked where a table enters an operator."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql.types import _parse_datatype_string

TRAJECTORY = "object_id long, ts timestamp, x double, y double"
POSITIONS = "tick int, object_id long, x long, y long, virtual boolean"
MEMBERS = "tick int, cluster_id long, object_id long, x long, y long"
CLUSTERS = "tick int, cluster_id long, size int, x0 long, y0 long, x1 long, y1 long"
CELLS = "tick int, cluster_id long, cx long, cy long, n int"
EDGES = "tick int, src long, dst long"
CROWDS = "crowd_id string, start_tick int, end_tick int, length int, path string"
STEPS = "crowd_id string, pos int, tick int, cluster_id long"
SIGNATURES = "crowd_id string, object_id long, words array<long>"
GATHERINGS = "crowd_id string, start_tick int, end_tick int, length int, path string, participators string"
OPEN = "seq_id string, end_cluster long, length int, is_crowd boolean, path string"
PATTERNS = "kind string, pattern_id string, objects string, ticks string, n_obj int, n_ticks int"


class SchemaError(ValueError):
    pass


def require_schema(df: DataFrame, ddl: str) -> DataFrame:
    """``df`` with the columns of ``ddl`` in order; other columns go, missing ones or other types raise."""
    have = {f.name: f.dataType for f in df.schema.fields}
    for f in _parse_datatype_string(ddl).fields:
        if f.name not in have:
            raise SchemaError(f"column {f.name} is missing; there are {sorted(have)}")
        if have[f.name].simpleString() != f.dataType.simpleString():
            raise SchemaError(f"column {f.name} is {have[f.name].simpleString()}, expected {f.dataType.simpleString()}")
    return df.select(*(f.name for f in _parse_datatype_string(ddl).fields))


@dataclass(frozen=True)
class GatheringParams:
    """Thresholds: neighbourhood radius and core size of a cluster; least size of a cluster, length of a crowd and
    distance between its neighbours; least presence of a participator and number of them in each cluster.

    ``eps`` and ``delta`` are whole numbers in the units of the fixed-point coordinates.
    """

    eps: int
    min_pts: int
    m_c: int
    k_c: int
    delta: int
    k_p: int
    m_p: int

    def __post_init__(self):
        for name, value in vars(self).items():
            if not isinstance(value, int) or value <= 0:
                raise ValueError(f"{name} must be a whole number above 0, not {value!r}")
        if self.delta < 3:
            raise ValueError("delta below 3 units has no grid cell; use a finer fixed-point scale")

    def but(self, **changes) -> GatheringParams:
        return GatheringParams(**(vars(self) | changes))
