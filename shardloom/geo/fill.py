"""Radial fill: shards of equal cost around the costliest cities that are left.

Works on cities, of which there are at most a million or so, on the driver with numpy.
"""

from __future__ import annotations

import heapq
import math
from collections import deque
from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame

from .cost import haversine_km

MOST_CITIES = 2_000_000
_TINY = 1e-9


@dataclass
class City:
    city: int
    country: int
    cost: float
    lat: float
    lon: float
    pop: int = 0


@dataclass
class Portion:
    city: int
    shard: int
    frac: float
    cum_lo: float
    cum_hi: float


def fill(cities: list[City], n_shards: int, border_bonus_km: float = math.inf, centre_by: str = "cost") -> tuple[list[Portion], list[int]]:
    """Portions of cities in shards, and the centre of each shard.

    A shard starts at the largest remaining city and takes others by distance, those of its
    current country as if border_bonus_km nearer; the current country is the centre's until it is
    used up, then that of the nearest city left.  With a finite bonus the country is chosen
    anew after each city.  The city that overflows the quota is cut.
    """
    ids = np.array([c.city for c in cities])
    country = np.array([c.country for c in cities])
    lat, lon = np.array([c.lat for c in cities]), np.array([c.lon for c in cities])
    whole = np.array([c.cost for c in cities], float)
    left = whole.copy()
    size = left if centre_by == "cost" else np.array([c.pop for c in cities], float)
    quota = whole.sum() / n_shards
    used = np.zeros(len(cities))
    portions, centres = [], []
    for shard in range(n_shards):
        rest = np.flatnonzero(left > _TINY * max(quota, 1))
        if not len(rest):
            break
        weight = left if centre_by == "cost" else np.where(left > 0, size, -1.0)
        centre = rest[np.lexsort((ids[rest], -weight[rest]))[0]]
        centres.append(int(ids[centre]))
        km = haversine_km(lat[centre], lon[centre], lat, lon)
        room = quota if shard < n_shards - 1 else math.inf

        def give(k: int) -> None:
            nonlocal room
            amount = min(left[k], room)
            a = used[k] / whole[k]
            used[k] += amount
            left[k] -= amount
            if left[k] <= _TINY * max(quota, 1):
                used[k], left[k] = whole[k], 0.0
            b = used[k] / whole[k]
            portions.append(Portion(int(ids[k]), shard, float(b - a), float(a), float(b)))
            room -= amount

        if math.isinf(border_bonus_km):
            near = {}
            for k in rest[np.lexsort((ids[rest], km[rest]))]:
                near.setdefault(country[k], len(near) + 1)
            near[country[centre]] = 0
            turn = np.array([near[country[k]] for k in rest])
            for k in rest[np.lexsort((ids[rest], km[rest], turn))]:
                if room <= _TINY * quota:
                    break
                give(k)
        else:
            # a queue of each country by distance; the nearest heads compete, the current country's with its bonus
            order = rest[np.lexsort((ids[rest], km[rest]))]
            own: dict[int, deque] = {}
            for k in order.tolist():
                own.setdefault(int(country[k]), deque()).append(k)
            heads = [(km[q[0]], ids[q[0]], c) for c, q in own.items()]
            heapq.heapify(heads)
            now = int(country[centre])
            while heads and room > _TINY * quota:
                c = heads[0][2]
                if own.get(now) and (km[own[now][0]] - border_bonus_km, ids[own[now][0]]) < heads[0][:2]:
                    c = now
                k = own[c].popleft()
                if heads[0][2] == c:
                    heapq.heappop(heads)
                else:  # by its bonus; there is one head for each country, so the heap is short
                    heads.remove((km[k], ids[k], c))
                    heapq.heapify(heads)
                if own[c]:
                    heapq.heappush(heads, (km[own[c][0]], ids[own[c][0]], c))
                now = c
                give(k)
    return portions, centres


def collect(cities: DataFrame) -> list[City]:
    rows = cities.select("city", "country", "cost", "lat", "lon", "pop").limit(MOST_CITIES + 1).collect()
    if len(rows) > MOST_CITIES:
        raise ValueError(f"more than {MOST_CITIES} cities; group them first")
    return sorted((City(r["city"], r["country"], r["cost"], r["lat"], r["lon"], r["pop"]) for r in rows), key=lambda c: c.city)


def radial_fill(cities: DataFrame, n_shards: int, border_bonus_km: float = math.inf, centre_by: str = "cost") -> tuple[DataFrame, list[int]]:
    """(city, shard, frac, cum_lo, cum_hi), and the centres."""
    portions, centres = fill(collect(cities), n_shards, border_bonus_km, centre_by)
    frame = cities.sparkSession.createDataFrame([(p.city, p.shard, p.frac, p.cum_lo, p.cum_hi) for p in portions], "city int, shard int, frac double, cum_lo double, cum_hi double")
    return frame, centres
