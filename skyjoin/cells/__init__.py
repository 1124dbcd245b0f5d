"""Cell schemes: which cell a point is in, and which cells a disc touches."""

from .base import Cells
from .healpix import HealpixCells
from .latlon import LatLonCells
from .triangles import TriangleCells
from .zones import ZoneCells

__all__ = ["Cells", "HealpixCells", "LatLonCells", "TriangleCells", "ZoneCells"]
