"""The public names of the engine."""

from partialsky.domains.order import PoDomain
from partialsky.operators.dynamic import DynamicQuery, GroupStore, QueryCache, dynamic_skyline, query_point_skyline
from partialsky.operators.static import progressive_skyline, static_skyline
from partialsky.spec import SkylineSpec, po, to

__all__ = ["PoDomain", "DynamicQuery", "GroupStore", "QueryCache", "SkylineSpec", "dynamic_skyline", "po", "progressive_skyline", "query_point_skyline", "static_skyline", "to"]
