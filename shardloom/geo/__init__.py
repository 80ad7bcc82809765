"""Geographic initial placement: city costs, radial fill, dealing to machines, placing of nodes."""

from .cost import city_stats, cost, haversine_km, locate
from .deal import deal_blocks, deal_cyclic, main_cities
from .fill import City, Portion, fill, radial_fill
from .place import drift, place, place_new

__all__ = ["City", "Portion", "city_stats", "cost", "deal_blocks", "deal_cyclic", "drift", "fill", "haversine_km", "locate", "main_cities", "place", "place_new", "radial_fill"]
