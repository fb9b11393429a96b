"""Connected components of an edge table, by alternating large-star and small-star rounds; see :func:`graphprox.graph.star_components`."""

from __future__ import annotations

from ..graph import star_components as components
from ..session import release

__all__ = ["components", "release"]
