"""Settings of an audit."""

from __future__ import annotations

from dataclasses import dataclass, field


@dataclass(frozen=True)
class AuditConfig:
    """Limits and choices; the defaults are those of the published experiments where they are stated."""

    radius: float = 1000.0
    threshold: float = 0.6
    merge_threshold: float = 0.6
    split: bool = True
    recluster: bool = True
    alt_scope: str = "both"  # both, verdict, removal, none
    majority: str = "strict"  # strict: more than half; half: half or more
    count_inherited: bool = True
    merge_policy: str = "component"  # component, rounds, one, driver
    max_rounds: int | None = None  # raise beyond; rounds end by themselves
    multi_parent: str = "smallest"  # a stop in several areas: smallest area, or closure of areas that share stops
    tiling: str = "half"  # tile, half, cross
    crs: str = "plane"
    keep_pairs: bool = True  # else the repair scores pairs as it meets them, where nothing else asks for them
    grids: tuple[tuple[float, float], ...] = field(default=((5000.0, 0.0), (5000.0, 0.5), (50000.0, 0.0), (50000.0, 0.5), (500000.0, 0.0), (500000.0, 0.5)))


#: Similarities are kept as whole millionths, so that sums do not depend on their order.
UNIT = 1_000_000

#: The tag keys that hold names, in the order in which they claim a text.
LABEL_KEYS = (
    "name", "gtfs_name", "loc_name", "nat_name", "official_name", "ref_name", "reg_name", "short_name", "sorting_name", "uic_name", "alt_name",
)

#: Tags that make an object part of the station hierarchy (level, key, values).
TAG_RULES = (
    (2, "public_transport", ("stop_area_group",)),
    (1, "public_transport", ("stop_area",)),
    (0, "public_transport", ("stop_position", "platform", "stop", "halt", "station")),
    (0, "highway", ("bus_stop", "platform")),
    (0, "railway", ("halt", "tram_stop", "stop", "platform")),
    (0, "tram", ("stop", "platform")),
    (0, "subway", ("stop", "platform")),
)
