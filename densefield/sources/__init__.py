"""Inputs: moving-object carriers over the given tables, update logs, and a seeded generator."""

from .carriers import CARRIERS, carrier, carrier_sql  # noqa: F401
from .generator import MovingObjects  # noqa: F401
from .logs import read_updates, write_updates  # noqa: F401
from .sinks import geojson, write_by_tick, write_geojson, write_wkt  # noqa: F401
