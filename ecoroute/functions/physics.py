"""Energy of a vehicle on a segment, and its split into a part of air drag and a part per vehicle factor."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

#: Rolling resistance, drag constant, air density (kg/m3), gravity (m/s2), joules in a kWh.
C_RR, C_AIR, RHO, G, JOULES = 0.01, 0.6, 1.2, 9.81, 3.6e6


def vehicle_factor(mass: Column, efficiency: Column) -> Column:
    return mass / efficiency


def base_part(area: Column, speed: Column, duration: Column, efficiency: Column, c_air: float = C_AIR, rho: float = RHO) -> Column:
    """Joules against air drag: independent of the mass."""
    return F.lit(0.5 * c_air * rho) * area * speed * speed * speed * duration / efficiency


def slope_part(speed: Column, accel: Column, duration: Column, c_rr: float = C_RR, g: float = G) -> Column:
    """Joules per unit of vehicle factor."""
    return duration * (accel * speed + F.lit(c_rr * g) * speed)


def work(mass: Column, area: Column, efficiency: Column, speed: Column, accel: Column, duration: Column) -> Column:
    """Joules at the battery: power of acceleration, rolling and drag over the duration."""
    power = mass * accel * speed + F.lit(C_RR * G) * mass * speed + F.lit(0.5 * C_AIR * RHO) * area * speed * speed * speed
    return power * duration / efficiency
