from .base import Props, Semiring
from .builtin import (
    INF, absorptive, boolean, counting, divisor, every_edge, features, polynomial, posbool, product, regular, series, shortest_label, some_edge, topk, tropical,
)

__all__ = [
    "INF", "Props", "Semiring", "absorptive", "boolean", "counting", "divisor", "every_edge", "features", "polynomial", "posbool", "product", "regular", "series", "shortest_label", "some_edge", "topk", "tropical",
]
