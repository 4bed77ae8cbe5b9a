"""Explicit schemas of the derived tables."""

from __future__ import annotations

#: One row for each segment that a trip drove; energy in whole milliwatt-hours, so that sums do not depend on order.
TRIP = (
    "trip_id long, vehicle_id long, started_at timestamp, regime_true int, pos int, segment_id int, src int, dst int, "
    "length_m double, speed double, accel double, duration_s double, vehicle_factor double, energy_mwh long"
)
SEGMENT = "segment_id int, src int, dst int, length_m double, free_speed double, ring_step int"
SIGNATURE = "path array<int>, regime int, base array<double>, slope array<double>, n_trips int, objective double"
EDGE_LINK = "page_id long, src string, dst string"
