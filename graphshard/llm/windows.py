"""How windows and bands are chosen for containment search: shared by the license and benchmark scans.

Queries are partitioned by size: class c holds those of ``2**c`` to ``2**(c+1) - 1`` shingles. The windows of a class are long
enough that any run as long as its largest query lies whole inside one of them, and short enough that a window that
contains ``t`` of a query has a Jaccard similarity of at least ``least_jaccard(c, t)`` to it, whatever the text's length.
"""

from __future__ import annotations

import math
from typing import NamedTuple


class Layout(NamedTuple):
    length: int
    stride: int


def size_class(shingles: int) -> int:
    return max(0, shingles.bit_length() - 1)


def layout(c: int) -> Layout:
    stride = max(1, 2**c // 4)
    return Layout(2 ** (c + 1) - 1 + stride, stride)


def least_jaccard(c: int, containment: float) -> float:
    """Over all sizes q of the class: containment * q shared, of the window's and the query's shingles together."""
    q = 2**c
    return containment * q / (layout(c).length + (1 - containment) * q)


def bands_needed(jaccard: float, rows: int, miss: float) -> int:
    """Bands of ``rows`` minima so that a pair of this similarity shares none with probability ``miss`` at most."""
    return math.ceil(math.log(miss) / math.log1p(-(jaccard**rows)))


def bands_for(classes: list[int], containment: float, rows: int = 1, miss: float = 1e-6) -> int:
    return max((bands_needed(least_jaccard(c, containment), rows, miss) for c in classes), default=1)
