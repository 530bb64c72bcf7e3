"""Column functions: grid arithmetic, rectangles, Chebyshev terms."""

from .scalar import (  # noqa: F401
    cell_of,
    cheb_t,
    floor_div,
    heading_octant,
    morton,
    rect_area,
    rect_overlap,
    rect_wkt,
    speed,
    tick_of,
)
